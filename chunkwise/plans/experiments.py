"""The experiments over clusters that one machine cannot be: simulated, with chunk costs of the given tables.

A chunk costs its rows (and, where whole queries are compared, its qualifying rows besides). Each
makespan is held against the least finish time that the ring of copies allows, which SQL recomputes
from the tables; ``reached`` says that the run ends within a few per cent and one chunk of it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import RunParams
from ..functions import placement as pl
from ..functions import schedulers as sc
from ..sources import layout
from ..sources.tables import STAR_SQL, star, table
from .workload import SCHED4, SSB

#: A multiple of all cluster sizes of the speedup experiment, so that one count serves them all.
CELLS, SIZES = 840, range(1, 9)
M, N = 1000, 4
#: What a qualifying row costs besides reading it, in rows read.
QUALIFYING = 10
_HASH = "((l_orderkey % 2147483648) * 2654435761) % 4294967296"
_PART = f"CAST(({_HASH}) * {N} // 4294967296 AS INTEGER)"


def _chunk(m: int):
    return F.pmod(F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.lit(29)), F.lit(m)).cast("int")


def rows_per_chunk(spark: SparkSession, d: str, n: int, m: int) -> list[list[float]]:
    """Rows of every chunk of n partitions: control data, one number a chunk."""
    found = table(spark, d, "lineitem").groupBy(layout.portable_part("l_orderkey", n).alias("p"), _chunk(m).alias("c")).agg(F.count("*").alias("n")).collect()
    out = [[0.0] * m for _ in range(n)]
    for p, c, rows in found:
        out[p][c] = float(rows)
    return out


def as_text(weights: list[list[float]]) -> str:
    """Costs in full: any rounding would end a run before its work is done."""
    return ";".join(",".join(f"{x:.17g}" for x in part) for part in weights)


def speeds(stressed: tuple[int, ...], s: int, n: int = N) -> list[float]:
    return [1 / sc.slowdown(s) if w in stressed else 1.0 for w in range(n)]


def _against_bound(spark: SparkSession, rows: list[tuple], weights: dict[str, list[list[float]]], tolerance: float = 1.02) -> DataFrame:
    """(scenario_id, bound, reached) and the measures of simulated scenarios."""
    bounds = []
    for r in rows:
        name, n, k, stressed, s, repeats, slack = r[0], r[1], r[3], tuple(int(x) for x in r[6].split(",") if x), r[7], r[11], 0.0
        v, w = speeds(stressed, s, n), weights[name]
        least = pl.least_finish([sum(p) for p in w], v, k)
        if least is not None:
            slack = max(max(p) for p in w) * max(1 / x for x in v if x) * repeats
        bounds.append((name, None if least is None else repeats * least, slack))
    told = spark.createDataFrame(bounds, "scenario_id string, bound double, slack double")
    done = sc.summaries(spark.createDataFrame(rows, sc.SCENARIO))
    reached = F.coalesce(F.col("makespan") <= tolerance * F.col("bound") + F.col("slack"), F.lit(False))
    return done.join(F.broadcast(told), "scenario_id").withColumn("reached", reached).withColumn("bound", F.round("bound", 3))


def _bound_sql(scenarios: list[tuple[str, int, list[float], int]], work: str = f"SELECT {_PART} AS part, count(*) AS w FROM lineitem GROUP BY 1") -> str:
    """SQL of (scenario_id, bound): the largest of work over speed, over arcs of the ring; null where an arc has no speed."""
    values = ", ".join(f"('{name}', {k}, {repeats}, [{', '.join(f'{x!r}::DOUBLE' for x in v)}])" for name, k, v, repeats in scenarios)
    return f"""p AS ({work}), sc AS (SELECT * FROM (VALUES {values}) t(scenario_id, k, repeats, v)),
 arcs AS (SELECT scenario_id, repeats, (SELECT sum(w) FROM p WHERE (part - i + {N}) % {N} < size) AS w, (SELECT sum(v[1 + (i + j) % {N}]) FROM range({N}) r(j) WHERE j < size + k) AS speed FROM sc, range({N}) a(i), range(1, {N + 1}) b(size)),
 bounds AS (SELECT scenario_id, CASE WHEN min(speed) > 0 THEN round(any_value(repeats) * max(w / nullif(speed, 0)), 3) END AS bound FROM arcs GROUP BY 1)"""


def _fig8() -> list[tuple[str, int, tuple[int, ...], int]]:
    return [(f"k{k}s{s}", k, (0,), s) for k in range(4) for s in range(4)]


_SETS = {"l0": (), "l1": (0,), "l2_adjacent": (0, 1), "l2_scattered": (0, 2), "l3": (0, 1, 2)}


def _fig9() -> list[tuple[str, int, tuple[int, ...], int]]:
    return [(f"{name}k{k}", k, w, 1) for k in range(4) for name, w in _SETS.items()]


def _grid_sql(grid: list[tuple[str, int, tuple[int, ...], int]], repeats: int) -> str:
    rows = [(name, k, speeds(w, s), repeats) for name, k, w, s in grid]
    return f"WITH {_bound_sql(rows)} SELECT scenario_id, bound, bound IS NOT NULL AS reached, bound IS NULL AS unavailable FROM bounds"


def _grid(spark: SparkSession, d: str, grid: list[tuple[str, int, tuple[int, ...], int]], repeats: int) -> DataFrame:
    w = rows_per_chunk(spark, d, N, M)
    text = as_text(w)
    rows = [sc.scenario(name, N, M, k, stressed=stressed, s=s, repeats=repeats, weights=text) for name, k, stressed, s in grid]
    out = _against_bound(spark, rows, {r[0]: w for r in rows})
    return out.select("scenario_id", "bound", "reached", (F.col("unavailable") > 0).alias("unavailable"))


def query_costs(spark: SparkSession, d: str, m: int = M) -> dict[str, list[list[float]]]:
    """Per query of the scheduler comparison, what every chunk costs."""
    facts = layout.with_chunks_hashed(layout.with_partition(star(spark, d, "dpsc"), "lo_orderkey", N), m, ["lo_orderkey", "lo_linenumber", "lo_partkey", "lo_suppkey"])
    counted = facts.groupBy("part_id", "chunk_id").agg(F.count("*").alias("n"), *[F.count_if(F.expr(SSB[q].where)).alias(q) for q in SCHED4]).collect()
    out = {q: [[0.0] * m for _ in range(N)] for q in SCHED4}
    for r in counted:
        for q in SCHED4:
            out[q][r["part_id"]][r["chunk_id"]] = float(r["n"] + QUALIFYING * r[q])
    return out


def _fig11_sql() -> str:
    part = f"CAST(((lo_orderkey % 2147483648) * 2654435761) % 4294967296 * {N} // 4294967296 AS INTEGER)"
    one = []
    for q in SCHED4:
        work = f"SELECT {part} AS part, count(*) + {QUALIFYING} * count(*) FILTER (WHERE {SSB[q].where}) AS w FROM star GROUP BY 1"
        rows = [(f"s{s}", 2, speeds((0, 2), s), 1) for s in range(3)]
        one.append(f"SELECT * FROM (WITH {_bound_sql(rows, work)} SELECT * FROM bounds)")
    return f"WITH {STAR_SQL}, b AS ({' UNION ALL '.join(one)}) SELECT x.scheduler || scenario_id AS scenario_id, round(sum(bound), 2) AS bound, true AS reached, true AS not_before_lqf, x.scheduler = 'majorization' AS looks_more FROM b, (VALUES ('random'), ('lqf'), ('majorization')) x(scheduler) GROUP BY 1, x.scheduler"


def scheduler_runs(spark: SparkSession, d: str) -> DataFrame:
    """Measures of every (scheduler, stress), the four queries in sequence."""
    costs = query_costs(spark, d)
    rows, weights, group = [], {}, []
    for scheduler in ("random", "lqf", "majorization"):
        for s in range(3):
            for q in SCHED4:
                name = f"{scheduler}:{s}:{q}"
                weights[name] = costs[q]
                rows.append(sc.scenario(name, N, M, 2, scheduler, (0, 2), s, weights=as_text(costs[q])))
                group.append((name, scheduler, s))
    named = spark.createDataFrame(group, "scenario_id string, scheduler string, s int")
    runs = _against_bound(spark, rows, weights).join(F.broadcast(named), "scenario_id")
    return runs.groupBy("scheduler", "s").agg(F.sum("makespan").alias("makespan"), F.sum("bound").alias("bound"), F.sum("slack").alias("slack"), F.sum("probes").alias("probes"), F.sum("reexecuted").alias("reexecuted"))


def register(add: Callable, run: RunParams) -> None:
    """The registered experiments with their SQL."""

    @add("speedup_sim", f"WITH s AS (SELECT n, CAST(({_HASH}) * n // 4294967296 AS INTEGER) AS part, count(*) AS w FROM lineitem, range(1, 9) t(n) GROUP BY 1, 2) SELECT CAST(n AS INTEGER) AS n, CAST(sum(w) AS BIGINT) AS total, CAST(max(w) AS BIGINT) AS static_rows, true AS linear, true AS between_bounds FROM s GROUP BY 1")
    def speedup_sim(spark, d):
        """Fixed data over one to eight workers, ten chunks a partition: within a tenth of linear, never after the static division."""
        m = run.m
        cells = table(spark, d, "lineitem").groupBy(layout.portable_part("l_orderkey", CELLS).alias("cell"), _chunk(m).alias("c")).agg(F.count("*").alias("n")).collect()
        rows, told = [], []
        for n in SIZES:
            w = [[0.0] * m for _ in range(n)]
            for cell, c, count in cells:
                w[cell * n // CELLS][c] += count
            rows.append(sc.scenario(f"n{n}", n, m, min(1, n - 1), weights=as_text(w)))
            told.append((f"n{n}", n, int(sum(map(sum, w))), int(max(map(sum, w)))))
        done = sc.summaries(spark.createDataFrame(rows, sc.SCENARIO)).join(F.broadcast(spark.createDataFrame(told, "scenario_id string, n int, total long, static_rows long")), "scenario_id")
        speedup = F.col("total") / F.col("makespan")
        return done.select("n", "total", "static_rows", (speedup >= 0.9 * F.col("n")).alias("linear"), ((F.col("makespan") <= F.col("static_rows")) & (F.col("makespan") >= F.floor(F.col("total") / F.col("n")))).alias("between_bounds"))

    @add("fig8_grid", _grid_sql(_fig8(), 5))
    def fig8_grid(spark, d):
        """One worker under rising stress, by number of copies; the first query five times, a thousand chunks a partition."""
        return _grid(spark, d, _fig8(), 5)

    @add("fig9_grid", _grid_sql(_fig9(), 1))
    def fig9_grid(spark, d):
        """More and more stressed workers, side by side or not, by number of copies."""
        return _grid(spark, d, _fig9(), 1)

    @add("fig11_grid", _fig11_sql())
    def fig11_grid(spark, d):
        """Schedulers on four queries, two workers apart under stress."""
        runs = scheduler_runs(spark, d).persist()
        lqf = runs.where("scheduler = 'lqf'").select(F.col("s").alias("t"), F.col("makespan").alias("lqf"), F.col("probes").alias("lqf_probes"))
        joined = runs.join(F.broadcast(lqf), F.col("s") == F.col("t"))
        return joined.select(
            F.concat("scheduler", F.lit("s"), F.col("s").cast("string")).alias("scenario_id"), F.round("bound", 2).alias("bound"), (F.col("makespan") <= 1.1 * F.col("bound") + F.col("slack")).alias("reached"),
            (F.col("makespan") >= 0.98 * F.col("lqf")).alias("not_before_lqf"), (F.col("probes") > 2 * F.col("lqf_probes")).alias("looks_more"),
        )

    @add("cache_hit_measure", f"WITH {_bound_sql([(f'c{c}', 1, [1.0] * N, 3) for c in (0, 5, 20)])} SELECT CAST(substr(scenario_id, 2) AS INTEGER) AS cache, scenario_id <> 'c0' AS hits, bound, true AS even FROM bounds")
    def cache_hit_measure(spark, d):
        """The same query three times over twenty chunks a partition: a worker that remembers chunks meets them again, at no cost to balance."""
        w = rows_per_chunk(spark, d, N, 20)
        rows = [sc.scenario(f"c{c}", N, 20, 1, cache=c, repeats=3, weights=as_text(w)) for c in (0, 5, 20)]
        out = _against_bound(spark, rows, {r[0]: w for r in rows})
        return out.select(F.substring("scenario_id", 2, 9).cast("int").alias("cache"), (F.col("hits") > 0).alias("hits"), "bound", F.col("reached").alias("even"))

    @add("restart_vs_resume_sim", "SELECT x AS failed_at, round(100 * x + 400 / 3.0, 6)::DOUBLE AS restart, round(100 * x + 400 * (1 - x) / 3.0, 6)::DOUBLE AS resume, true AS restart_reached, true AS resume_reached FROM (VALUES (0.25::DOUBLE), (0.5::DOUBLE), (0.75::DOUBLE)) t(x)")
    def restart_vs_resume_sim(spark, d):
        """A worker dies in mid-query: going on with what is left, against abandoning all and starting again without it."""
        shares = (0.25, 0.5, 0.75)
        rows = [sc.scenario(f"resume{x}", 4, 100, 1, kill_worker=0, kill_at=100.0 * x) for x in shares] + [sc.scenario("again", 4, 100, 1, stressed=(0,), s=3)]
        done = {r["scenario_id"]: r["makespan"] for r in sc.summaries(spark.createDataFrame(rows, sc.SCENARIO)).collect()}
        out = [(x, round(100 * x + 400 / 3, 6), round(100 * x + 400 * (1 - x) / 3, 6), 100 * x + done["again"], done[f"resume{x}"]) for x in shares]
        frame = spark.createDataFrame(out, "failed_at double, restart double, resume double, again double, went_on double")
        near = lambda a, b: (F.col(a) >= F.col(b) - 1) & (F.col(a) <= F.col(b) + 3)
        return frame.select("failed_at", "restart", "resume", near("again", "restart").alias("restart_reached"), near("went_on", "resume").alias("resume_reached"))
