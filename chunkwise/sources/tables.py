"""Given tables with declared schemas, and the star schema built from them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from datetime import date, timedelta
from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..session import BROADCAST_BYTES, estimated_bytes

#: Columns that each table must have, with Spark's type names.
SCHEMAS = {
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "region": "r_regionkey int, r_name string",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
}


class SchemaDrift(ValueError):
    """A table lacks a declared column or holds it in another type."""


#: (application, path) -> schema found by the first read; later reads spare the footer job.
_found: dict[tuple[str, str], StructType] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; its schema is read and checked once an application, and enforced by the reader afterwards."""
    place = spark.sparkContext.applicationId, f"{sf_dir}/{name}.parquet"
    if place in _found:
        return spark.read.schema(_found[place]).parquet(place[1])
    df = spark.read.parquet(place[1])
    if name in SCHEMAS:
        have = dict(df.dtypes)
        for column in SCHEMAS[name].split(", "):
            c, kind = column.split(" ")
            if have.get(c) != kind:
                raise SchemaDrift(f"{name}.{c}: {have.get(c)} instead of {kind}")
    _found[place] = df.schema
    return df


def lineorder(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fact: order lines with their order's attributes; money as decimals, so that sums are exact in any order."""
    lines, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    joined = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    money = "decimal(12,2)"
    return joined.select(
        F.col("l_orderkey").alias("lo_orderkey"), F.col("l_linenumber").alias("lo_linenumber"), F.col("o_custkey").alias("lo_custkey"), F.col("l_partkey").alias("lo_partkey"), F.col("l_suppkey").alias("lo_suppkey"),
        F.col("o_orderdate").cast("date").alias("lo_orderdate"), (F.year("o_orderdate") * 10000 + F.month("o_orderdate") * 100 + F.dayofmonth("o_orderdate")).alias("lo_datekey"), F.col("o_orderpriority").alias("lo_orderpriority"),
        F.col("l_quantity").cast(money).alias("lo_quantity"), F.col("l_extendedprice").cast(money).alias("lo_extendedprice"), F.col("o_totalprice").cast(money).alias("lo_ordtotalprice"), F.col("l_discount").cast("decimal(4,2)").alias("lo_discount"), F.col("l_tax").cast("decimal(4,2)").alias("lo_tax"),
        (F.col("l_extendedprice").cast(money) * (F.lit(1) - F.col("l_discount").cast("decimal(4,2)"))).alias("lo_revenue"), F.col("l_shipdate").cast("date").alias("lo_shipdate"), F.col("l_returnflag").alias("lo_returnflag"),
    )


#: The calendar that orders may fall in.
FIRST_DAY, LAST_DAY = date(1992, 1, 1), date(2003, 12, 31)


def date_dim(spark: SparkSession) -> DataFrame:
    """One row per day of the calendar, as a local relation: the planner itself evaluates filters over it."""
    days = (FIRST_DAY + timedelta(i) for i in range((LAST_DAY - FIRST_DAY).days + 1))
    rows = ", ".join(f"({d:%Y%m%d}, date'{d}', {d.year}, {d.month}, {d.year * 100 + d.month}, {d.isocalendar()[1]})" for d in days)
    return spark.sql(f"select * from values {rows} as t(d_datekey, d_date, d_year, d_month, d_yearmonthnum, d_week)")


def places(spark: SparkSession, sf_dir: str, name: str, prefix: str) -> DataFrame:
    """supplier or customer with nation, region and city."""
    key = {"s": "s_suppkey", "c": "c_custkey"}[prefix]
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    joined = table(spark, sf_dir, name).join(F.broadcast(nation), F.col(f"{prefix}_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    more = [F.col("c_mktsegment")] if prefix == "c" else []
    return joined.select(key, F.col("n_name").alias(f"{prefix}_nation"), F.col("r_name").alias(f"{prefix}_region"), F.concat_ws("-", "n_name", (F.col(key) % 10).cast("string")).alias(f"{prefix}_city"), F.col(f"{prefix}_acctbal"), *more)


def part_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    number = F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int")
    return table(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").alias("p_category"), F.ceil(number / 5).cast("int").alias("p_mfgr"), F.concat("p_brand", F.lit("-"), F.lpad(F.col("p_size").cast("string"), 2, "0")).alias("p_brand1"), "p_size", "p_type", (F.col("p_retailprice").cast("decimal(12,2)") * F.lit("0.6").cast("decimal(2,1)")).alias("p_cost"))


@dataclass(frozen=True)
class Dimension:
    """A table of a star: its name in SQL, how to read it, the equi-join with the fact, and a table that bounds its rows."""

    name: str
    load: Callable[[], DataFrame]
    fact_key: str
    key: str
    base: Callable[[], DataFrame] | None = None


@dataclass(frozen=True)
class StarSchema:
    """One fact and its dimensions, by the short names that queries use.

    key: the fact's partition key (an integer, or anything with ``partitioner`` "hash"). spread: the
    columns whose hash picks a row's chunk. clustered: the integer column that chunk files are sorted
    by and zone maps are kept of. indexed: columns with bloom filters in the chunk files.
    """

    name: str
    fact: Callable[[], DataFrame]
    dimensions: dict[str, Dimension]
    key: str
    spread: tuple[str, ...]
    clustered: str | None = None
    indexed: tuple[str, ...] = ()
    partitioner: str = "portable"

    def dimension_named(self, name: str) -> str | None:
        return next((k for k, d in self.dimensions.items() if d.name == name), None)


def mapped_star(spark: SparkSession, sf_dir: str) -> StarSchema:
    """The star made of the given tables."""
    of = lambda name: lambda: table(spark, sf_dir, name)
    dimensions = {
        "d": Dimension("date_dim", cache(lambda: date_dim(spark)), "lo_datekey", "d_datekey"),
        "p": Dimension("part", cache(lambda: part_dim(spark, sf_dir)), "lo_partkey", "p_partkey", of("part")),
        "s": Dimension("supplier", cache(lambda: places(spark, sf_dir, "supplier", "s")), "lo_suppkey", "s_suppkey", of("supplier")),
        "c": Dimension("customer", cache(lambda: places(spark, sf_dir, "customer", "c")), "lo_custkey", "c_custkey", of("customer")),
    }
    return StarSchema("lineorder", lambda: lineorder(spark, sf_dir), dimensions, "lo_orderkey", ("lo_orderkey", "lo_linenumber", "lo_partkey", "lo_suppkey"), "lo_datekey", ("lo_partkey", "lo_suppkey", "lo_custkey"))


def schema_of(spark: SparkSession, where: str | StarSchema) -> StarSchema:
    """A star as given, or that of a folder of the given tables."""
    return where if isinstance(where, StarSchema) else mapped_star(spark, where)


#: How much larger than its columnar file a dimension may be in memory.
EXPANSION = 4


def replicated(dimension: Dimension) -> DataFrame:
    """A dimension with a broadcast hint where it is small enough.

    A base table bounds it: joins with nation and region keep its rows, while Catalyst's estimate of
    the joined frame multiplies their sizes.
    """
    dim = dimension.load()
    return F.broadcast(dim) if fits(dimension) else dim


@cache
def fits(dimension: Dimension) -> bool:
    """Whether a dimension is small enough to be replicated; asked once for each star."""
    size = EXPANSION * estimated_bytes(dimension.base()) if dimension.base is not None else estimated_bytes(dimension.load())
    return size <= BROADCAST_BYTES


def star(spark: SparkSession, where: str | StarSchema, dims: str | tuple[str, ...], fact: DataFrame | None = None) -> DataFrame:
    """The fact joined with the dimensions named; small dimensions are replicated by broadcast."""
    schema = schema_of(spark, where)
    out = schema.fact() if fact is None else fact
    for name in dims:
        d = schema.dimensions[name]
        out = out.join(replicated(d), F.col(d.fact_key) == F.col(d.key))
    return out


#: The same star in DuckDB's SQL, for oracles.
STAR_SQL = """lo AS (SELECT l_orderkey AS lo_orderkey, l_linenumber AS lo_linenumber, o_custkey AS lo_custkey, l_partkey AS lo_partkey, l_suppkey AS lo_suppkey, CAST(o_orderdate AS DATE) AS lo_orderdate,
 CAST(strftime(o_orderdate, '%Y%m%d') AS INTEGER) AS lo_datekey, o_orderpriority AS lo_orderpriority, CAST(l_quantity AS DECIMAL(12,2)) AS lo_quantity, CAST(l_extendedprice AS DECIMAL(12,2)) AS lo_extendedprice,
 CAST(o_totalprice AS DECIMAL(12,2)) AS lo_ordtotalprice, CAST(l_discount AS DECIMAL(4,2)) AS lo_discount, CAST(l_tax AS DECIMAL(4,2)) AS lo_tax, CAST(l_extendedprice AS DECIMAL(12,2)) * (1 - CAST(l_discount AS DECIMAL(4,2))) AS lo_revenue,
 CAST(l_shipdate AS DATE) AS lo_shipdate, l_returnflag AS lo_returnflag FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
 p AS (SELECT p_partkey, p_brand AS p_category, CAST(ceil(CAST(regexp_extract(p_brand, '(\\d+)$', 1) AS INTEGER) / 5) AS INTEGER) AS p_mfgr, p_brand || '-' || lpad(CAST(p_size AS VARCHAR), 2, '0') AS p_brand1, p_size, p_type, CAST(p_retailprice AS DECIMAL(12,2)) * CAST(0.6 AS DECIMAL(2,1)) AS p_cost FROM part),
 s AS (SELECT s_suppkey, n_name AS s_nation, r_name AS s_region, n_name || '-' || (s_suppkey % 10) AS s_city, s_acctbal FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
 c AS (SELECT c_custkey, n_name AS c_nation, r_name AS c_region, n_name || '-' || (c_custkey % 10) AS c_city, c_acctbal, c_mktsegment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
 star AS (SELECT *, CAST(year(lo_orderdate) AS INTEGER) AS d_year, CAST(month(lo_orderdate) AS INTEGER) AS d_month, CAST(year(lo_orderdate) * 100 + month(lo_orderdate) AS INTEGER) AS d_yearmonthnum, CAST(week(lo_orderdate) AS INTEGER) AS d_week FROM lo JOIN p ON lo_partkey = p_partkey JOIN s ON lo_suppkey = s_suppkey JOIN c ON lo_custkey = c_custkey)"""
