"""Star queries, their split into chunk subqueries, and the merge."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import RunParams
from ..session import small
from ..sources import layout, tables
from ..sources.tables import StarSchema
from .aggregates import HOLISTIC, REGISTRY, Agg, chunk_states, finals, merged_states

#: Value ranges into which the values of a group are cut to find its median.
MEDIAN_RANGES = 256


@dataclass(frozen=True)
class StarQuery:
    """One fact, some dimensions (by short name), a conjunction, group keys and aggregates, all as SQL expressions."""

    dims: str | tuple[str, ...] = ""
    where: str = "true"
    keys: tuple[tuple[str, str], ...] = ()
    aggs: tuple[Agg, ...] = ()
    having: str | None = None
    order: tuple[str, ...] = ()
    limit: int | None = None
    rows: tuple[tuple[str, str], ...] = field(default=())  # select-project-join output, where there are no aggregates
    out: tuple[tuple[str, str], ...] = field(default=())  # output over keys and aggregates, after the merge; all of them where empty

    def fingerprint(self, *context: object) -> str:
        return hashlib.sha256("|".join(map(str, (self, *context))).encode()).hexdigest()[:16]


def chunked(schema: StarSchema, run: RunParams, fact: DataFrame | None = None) -> DataFrame:
    """The fact with part_id and chunk_id."""
    base = schema.fact() if fact is None else fact
    return layout.with_chunks_hashed(layout.with_partition(base, schema.key, run.n, schema.partitioner), run.m, list(schema.spread))


def bound(spark: SparkSession, where: str | StarSchema, q: StarQuery, run: RunParams | None, fact: DataFrame | None = None) -> DataFrame:
    """Qualifying joined rows; with a run, part_id and chunk_id tell each row's chunk."""
    schema = tables.schema_of(spark, where)
    base = schema.fact() if fact is None else fact
    if run is not None and "chunk_id" not in base.columns:
        base = chunked(schema, run, base)
    return tables.star(spark, schema, q.dims, base).where(q.where)


def _named(rows: DataFrame, q: StarQuery) -> DataFrame:
    return rows.select("*", *[F.expr(e).alias(f"k__{n}") for n, e in q.keys])


def _split(q: StarQuery) -> tuple[list[Agg], list[Agg]]:
    return [a for a in q.aggs if a.kind not in HOLISTIC], [a for a in q.aggs if a.kind in HOLISTIC]


def partials(rows: DataFrame, q: StarQuery) -> DataFrame:
    """What the chunk subqueries return, with part_id and chunk_id.

    Aggregates: per group, mergeable states. Holistic ones besides: (group, value, count) rows, told
    apart by ``kind``. No aggregates: the rows themselves, without repeats where there are keys.
    """
    if not q.aggs:
        listed = rows.select("part_id", "chunk_id", *[F.expr(e).alias(n) for n, e in q.rows or q.keys])
        return listed.distinct() if q.keys else listed
    plain, holistic = _split(q)
    named, groups = _named(rows, q), [F.col(f"k__{n}").alias(n) for n, _ in q.keys]
    states = named.groupBy("part_id", "chunk_id", *groups).agg(F.count("*").alias("__rows"), *chunk_states(plain))
    if not holistic:
        return states
    out = states.withColumn("kind", F.lit(0))
    for i, a in enumerate(holistic, 1):
        value = F.expr(a.args[0])
        counted = named.where(value.isNotNull()).groupBy("part_id", "chunk_id", *groups, value.alias(f"v{i}")).agg(F.count("*").alias("n")).withColumn("kind", F.lit(i))
        out = out.unionByName(counted, allowMissingColumns=True)
    return out


def merge(parts: DataFrame, q: StarQuery) -> DataFrame:
    """Second aggregation over chunk results, then having, order and limit. Never on the driver."""
    names = [n for n, _ in q.keys]
    if not q.aggs:
        rows = parts.select(*[n for n, _ in q.rows or q.keys])
        return finish(rows.distinct() if q.keys else rows, q)
    plain, holistic = _split(q)
    states = parts.where("kind = 0") if holistic else parts
    merged = states.groupBy(*names).agg(*([F.sum("__rows").alias("__rows")] if "__rows" in parts.columns else []), *merged_states(plain))
    values = merged.select(*names, *finals(plain))
    for i, a in enumerate(holistic, 1):
        counts = parts.where(F.col("kind") == i).groupBy(*names, F.col(f"v{i}").alias("v")).agg(F.sum("n").alias("n"))
        found = _holistic(counts, a, names)
        keyed = [f"j__{n}" for n in names]
        right = found.toDF(*keyed, a.alias)
        same: Column = F.lit(True)
        for n, j in zip(names, keyed, strict=True):
            same = same & F.col(n).eqNullSafe(F.col(j))
        values = values.join(right, same, "left").drop(*keyed) if names else values.join(small(right), same, "left")
        if a.kind == "count_distinct":
            values = values.withColumn(a.alias, F.coalesce(F.col(a.alias), F.lit(0).cast("long")))
        if a.cast:
            values = values.withColumn(a.alias, F.col(a.alias).cast(a.cast))
    return finish(values.select(*names, *[a.alias for a in q.aggs]), q)


def finish(df: DataFrame, q: StarQuery) -> DataFrame:
    df = df.where(q.having) if q.having else df
    df = df.orderBy(*[F.expr(o[1:]).desc() if o[0] == "-" else F.expr(o) for o in q.order]) if q.order else df
    df = df.limit(q.limit) if q.limit is not None else df
    return df.select(*[F.expr(e).alias(n) for n, e in q.out]) if q.out else df


def execute(spark: SparkSession, where: str | StarSchema, q: StarQuery, run: RunParams | None = None, fact: DataFrame | None = None) -> DataFrame:
    """run None: directly, as one query (the baseline). Otherwise chunk subqueries and a merge, in one plan."""
    rows = bound(spark, where, q, run, fact)
    if run is not None:
        return merge(partials(rows, q), q)
    plain, holistic = _split(q)
    if holistic or not q.aggs:
        return merge(partials(rows.withColumn("part_id", F.lit(0)).withColumn("chunk_id", F.lit(0)), q), q)
    states = _named(rows, q).groupBy(*[F.col(f"k__{n}").alias(n) for n, _ in q.keys]).agg(*chunk_states(plain))
    return finish(states.select(*[n for n, _ in q.keys], *finals(plain)), q)


def _holistic(counts: DataFrame, a: Agg, names: list[str]) -> DataFrame:
    """(keys, value) of an exact holistic aggregate, from (keys, v, n) rows of the whole fact."""
    if a.kind == "count_distinct":
        return counts.groupBy(*names).agg(F.count("*").alias(a.alias))
    if a.kind == "mode":  # the most frequent, of those the least
        return counts.groupBy(*names).agg(F.min(F.struct((-F.col("n")).alias("n"), "v")).getField("v").alias(a.alias))
    return _median(counts, a.alias, names)


def _median(counts: DataFrame, alias: str, names: list[str]) -> DataFrame:
    """Medians by value ranges: counts per range tell which one holds the middle, and only that one is ranked.

    No task sorts a whole group. Ranges are approximate quantiles of each group's values; any ranges
    give the exact result.
    """
    rows = counts.select(*names, "v", "n", F.col("v").cast("double").alias("x"))
    cuts = rows.groupBy(*names).agg(F.percentile_approx("x", [i / MEDIAN_RANGES for i in range(1, MEDIAN_RANGES)], F.lit(4 * MEDIAN_RANGES)).alias("cuts"))
    same: Column = F.lit(True)
    for n in names:
        same = same & F.col(f"a.{n}").eqNullSafe(F.col(f"b.{n}"))
    ranged = rows.alias("a").join(cuts.alias("b"), same) if names else rows.alias("a").join(small(cuts).alias("b"), same)
    ranged = ranged.select("a.*", F.size(F.filter("b.cuts", lambda c: c <= F.col("a.x"))).alias("range"))
    sizes = ranged.groupBy(*names, "range").agg(F.sum("n").alias("size"))
    inside = Window.partitionBy(*(names or [F.lit(1)]))  # at most MEDIAN_RANGES rows a group
    sizes = sizes.withColumn("before", F.sum("size").over(inside.orderBy("range")) - F.col("size")).withColumn("total", F.sum("size").over(inside))
    low, high = F.expr("(total + 1) div 2"), F.expr("total div 2 + 1")
    holds = lambda r: (F.col("before") < r) & (F.col("before") + F.col("size") >= r)
    middle = sizes.where(holds(low) | holds(high)).select(*names, "range", "before", "total")
    near = ranged.alias("a").join(small(middle).alias("b"), same & (F.col("a.range") == F.col("b.range"))).select("a.*", "b.before", "b.total")
    upto = F.col("before") + F.sum("n").over(Window.partitionBy(*names, "range").orderBy("x", "v"))
    ranked = near.withColumn("upto", upto)
    least = lambda r: F.min(F.when(F.col("upto") >= r, F.col("x")))
    return ranked.groupBy(*names).agg(((least(low) + least(high)) / 2).alias(alias))


def oracle(q: StarQuery) -> str:
    """The undecomposed query in SQL, for comparison."""
    sql = {"count": "count({})", "sum": "sum({})", "min": "min({})", "max": "max({})", "count_if": "count_if({})", "bool_and": "bool_and({})", "bool_or": "bool_or({})", "bit_and": "bit_and({})", "bit_or": "bit_or({})", "bit_xor": "bit_xor({})", "count_distinct": "count(DISTINCT {})", "median": "median(CAST({} AS DOUBLE))"}
    names = ", ".join(f"{e} AS {n}" for n, e in q.rows or q.keys)
    parts = []
    for a in q.aggs:
        value = sql[a.kind].format(", ".join(a.args))
        kind = {"double": "DOUBLE", "bigint": "BIGINT", "int": "INTEGER", None: None}[a.cast] or ("BIGINT" if a.kind.startswith("count") else None)
        parts.append(f"CAST({value} AS {kind}) AS {a.alias}" if kind else f"{value} AS {a.alias}")
    chosen = ", ".join(x for x in (names, *parts) if x)
    distinct = "DISTINCT " if q.keys and not q.aggs else ""
    group = f" GROUP BY {', '.join(e for _, e in q.keys)}" if q.keys and q.aggs else ""
    inner = f"WITH {tables.STAR_SQL} SELECT {distinct}{chosen} FROM star WHERE {q.where}{group}"
    tail = f" WHERE {q.having}" if q.having else ""
    tail += f" ORDER BY {', '.join(f'{o[1:]} DESC' if o[0] == '-' else o for o in q.order)}" if q.order else ""
    tail += f" LIMIT {q.limit}" if q.limit is not None else ""
    return f"SELECT * FROM ({inner}){tail}"


def with_limits(q: StarQuery, **changes) -> StarQuery:
    return replace(q, **changes)


__all__ = ["REGISTRY", "StarQuery", "bound", "chunked", "execute", "finish", "merge", "oracle", "partials"]
