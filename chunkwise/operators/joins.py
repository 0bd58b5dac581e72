"""Joins beyond the star: co-partitioned, value-list, rechunked, range, interval and as-of."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import BROADCAST_BYTES, estimated_bytes, small
from ..sources.layout import portable_part


def co_partitioned(left: DataFrame, right: DataFrame, left_key: str, right_key: str, n: int) -> DataFrame:
    """Both sides dealt by the join key in the same way: partitions join locally."""
    a = left.withColumn("__part", portable_part(left_key, n))
    b = right.withColumn("__part2", portable_part(right_key, n))
    return a.join(b, (F.col("__part") == F.col("__part2")) & (F.col(left_key) == F.col(right_key))).drop("__part", "__part2")


def co_partitioned_tables(left: DataFrame, right: DataFrame, left_key: str, right_key: str, n: int) -> tuple[DataFrame, list[str]]:
    """(join, names): both sides kept as tables bucketed by the join key, whose join moves no row; the caller drops the tables.

    The names are those of the tables in the session's catalog.
    """
    spark, mark, out, names = left.sparkSession, uuid.uuid4().hex, [], []
    for side, key, df in (("left", left_key, left), ("right", right_key, right)):
        names.append(f"chunkwise_{side}_{mark}")
        df.repartition(n, key).write.bucketBy(n, key).sortBy(key).saveAsTable(names[-1])
        out.append(spark.table(names[-1]))
    return out[0].join(out[1], F.col(left_key) == F.col(right_key)), names


def needed_keys(fact: DataFrame, key: str) -> DataFrame:
    """Each chunk's distinct join keys: what a chunk asks the other side for."""
    return fact.select("part_id", "chunk_id", key).distinct()


#: Distinct keys up to which a value list is written into the other side's scan.
LITERAL_LIMIT = 1000


def value_list(fact: DataFrame, dim: DataFrame, key: str, dim_key: str, literal_limit: int = LITERAL_LIMIT) -> DataFrame:
    """The keys that the fact holds go out, matching rows come back, and join locally.

    Few keys become a literal list that the other side's files are filtered by, and what comes back is
    replicated; more keys are a semi-join.
    """
    keys = fact.select(F.col(key).alias("__wanted")).where(F.col(key).isNotNull()).distinct()
    few = keys.limit(literal_limit + 1).collect()
    if len(few) <= literal_limit:
        fetched = small(dim.where(F.col(dim_key).isin(*[r[0] for r in few]))) if few else dim.limit(0)
    else:
        fetched = dim.join(keys, F.col(dim_key) == F.col("__wanted"), "left_semi")
    return fact.join(fetched, F.col(key) == F.col(dim_key))


def value_list_shipped(fact: DataFrame, dim: DataFrame, key: str, dim_key: str, n: int) -> DataFrame:
    """Keys sent out and dimension rows sent back to chunks that live on another worker."""
    asked = needed_keys(fact, key).join(dim.select(dim_key).withColumn("home", portable_part(dim_key, n)), F.col(key) == F.col(dim_key))
    return asked.agg(F.count("*").alias("keys_sent"), F.count_if(F.col("home") != F.col("part_id")).alias("rows_shipped"))


def rechunk(left: DataFrame, right: DataFrame, left_key: str, right_key: str, p: int) -> DataFrame:
    """Re-cut the right side by its join key; each of its rows moves once, then chunk pairs join."""
    a = left.withColumn("__chunk", portable_part(left_key, p))
    b = right.withColumn("__chunk2", portable_part(right_key, p)).repartition(p, "__chunk2")
    return a.join(b.hint("shuffle_hash"), (F.col("__chunk") == F.col("__chunk2")) & (F.col(left_key) == F.col(right_key))).drop("__chunk", "__chunk2")


def rechunk_shipped(side: DataFrame, old_key: str, new_key: str, n: int) -> DataFrame:
    return side.agg(F.count("*").alias("rows"), F.count_if(portable_part(old_key, n) != portable_part(new_key, n)).alias("rows_shipped"))


def rechunk_skew(side: DataFrame, key: str, p: int) -> DataFrame:
    """Rows of each new chunk against their mean."""
    sizes = side.groupBy(portable_part(key, p).alias("chunk")).agg(F.count("*").alias("rows"))
    return sizes.agg(F.max("rows").alias("largest"), (F.sum("rows").cast("double") / p).alias("mean")).withColumn("ratio", F.round(F.col("largest") / F.col("mean"), 6))


def costs(fact: DataFrame, side: DataFrame, key: str, side_key: str, n: int, fact_partition_key: str) -> DataFrame:
    """One row: rows shipped over n workers by each strategy. The fact has part_id; the side is dealt by its key.

    replicate: every row of the side to all workers but its own. value_list: keys asked for, and rows
    back that lie elsewhere. rechunk_fact: fact rows whose place by the join key is another one.
    co_partition: nothing where the fact is dealt by the join key already, else not possible.
    """
    asked = fact.select("part_id", key).distinct()
    back = asked.join(side.select(side_key).withColumn("home", portable_part(side_key, n)), F.col(key) == F.col(side_key)).where("home <> part_id")
    moved = fact.where(portable_part(key, n) != F.col("part_id"))
    parts = [side.agg((F.count("*") * (n - 1)).alias("replicate")), asked.agg(F.count("*").alias("asked")), back.agg(F.count("*").alias("back")), moved.agg(F.count("*").alias("rechunk_fact"))]
    out = parts[0]
    for p in parts[1:]:
        out = out.join(F.broadcast(p))  # one row each
    free = F.lit(0 if key == fact_partition_key else None).cast("long")
    return out.select("replicate", (F.col("asked") + F.col("back")).alias("value_list"), "rechunk_fact", free.alias("co_partition"))


def choose(cost: DataFrame, side: DataFrame) -> str:
    """The strategy that ships least; a side is replicated only while it fits in memory."""
    row = cost.first().asDict()
    if estimated_bytes(side) > BROADCAST_BYTES:
        row.pop("replicate")
    return min((v, k) for k, v in row.items() if v is not None)[1]


def nested_loop(left: DataFrame, right: DataFrame, condition: Column) -> DataFrame:
    """A join without an equality: the right side is replicated where its size allows; otherwise Spark chooses."""
    return left.join(small(right), condition)


def range_band(rows: DataFrame, bands: DataFrame, value: str, low: str, high: str) -> DataFrame:
    """low <= value < high against a small band table."""
    return rows.join(small(bands), (F.col(value) >= F.col(low)) & (F.col(value) < F.col(high)))


def interval_join(points: DataFrame, spans: DataFrame, value: str, low: str, high: str, width: int) -> DataFrame:
    """low <= value <= high by equal bins, so that it stays an equi-join at any size."""
    a = points.withColumn("__bin", F.floor(F.col(value) / width))
    b = spans.withColumn("__bin2", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, F.col("__bin") == F.col("__bin2")).where((F.col(value) >= F.col(low)) & (F.col(value) <= F.col(high))).drop("__bin", "__bin2")


def as_of(left: DataFrame, right: DataFrame, by: str, on: str, carried: list[str]) -> DataFrame:
    """For each left row, the carried columns of the latest right row of the same key strictly before it; one shuffle."""
    both = left.select(F.col(by), F.col(on), F.lit(1).alias("__side"), F.struct(*left.columns).alias("__l"), F.lit(None).alias("__r")).unionByName(right.select(F.col(by), F.col(on), F.lit(0).alias("__side"), F.lit(None).alias("__l"), F.struct(*carried).alias("__r")))
    w = Window.partitionBy(by).orderBy(on, F.desc("__side")).rowsBetween(Window.unboundedPreceding, -1)
    found = both.withColumn("__last", F.last("__r", ignorenulls=True).over(w)).where("__side = 1")
    return found.select("__l.*", *[F.col(f"__last.{c}").alias(f"right_{c}") for c in carried])
