import threading

import duckdb
import pytest
from pyspark.sql import functions as F

from chunkwise import catalog
from chunkwise.catalog import ORACLES, QUERIES
from chunkwise.config import RunParams
from chunkwise.functions import placement, schedulers
from chunkwise.plans import admit, experiments
from chunkwise.plans.aggregates import agg
from chunkwise.plans.engine import Engine, Faults, PartitionUnavailable, WorkerLost
from chunkwise.plans.ledger import Entry, Ledger
from chunkwise.plans.star import StarQuery, execute, merge, partials
from chunkwise.plans.workload import MERGES, SSB
from chunkwise.sources import layout

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(rows):
    return sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", ["ssb_3_1", "agg_distributive", "agg_median_hist", "cube_merge", "chunk_sizes", "ring_placement_fig2", "majorization_choice_fig4", "share_over_time", "join_value_list", "delete_by_chunk", "snapshot_read", "join_asof_events"])
def test_against_sql(spark, sf, name):
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got = QUERIES[name](spark, sf)
    want = db.execute(ORACLES[name])
    order = [[c[0] for c in want.description].index(c) for c in got.columns]
    assert plain(map(tuple, got.collect())) == plain(tuple(r[i] for i in order) for r in want.fetchall())


def test_merge_example(spark):
    parts = spark.createDataFrame([(0, 0, 1006, 20, 425), (0, 1, 1006, 54, 318)], "part_id int, chunk_id int, k int, n__v long, low__v int")
    q = StarQuery(keys=(("k", "k"),), aggs=(agg("n", "count", "1"), agg("low", "min", "x")))
    assert [tuple(r) for r in merge(parts, q).collect()] == [(1006, 74, 318)]


def test_average_is_not_an_average_of_averages(spark):
    parts = spark.createDataFrame([(0, 0, 1, 10.0, 1), (0, 1, 1, 90.0, 3)], "part_id int, chunk_id int, k int, a__s double, a__n long")
    q = StarQuery(keys=(("k", "k"),), aggs=(agg("a", "avg", "x"),))
    assert merge(parts, q).collect()[0]["a"] == 25.0


@pytest.mark.parametrize("n,m", [(1, 1), (3, 7)])
def test_any_cut_gives_the_direct_answer(spark, sf, n, m):
    q = SSB["ssb_4_1"]
    direct, cut = execute(spark, sf, q), execute(spark, sf, q, RunParams(n=n, m=m, k=0))
    assert plain(map(tuple, direct.collect())) == plain(map(tuple, cut.collect()))


def test_admission(spark):
    assert {name: admit.check(spark, text).kind for name, _, text in admit.EXAMPLES} == {name: kind for name, kind, _ in admit.EXAMPLES}


def test_resume_runs_only_what_is_left(spark, sf):
    engine = Engine(spark, sf, RunParams(n=2, m=3, k=1))
    engine.load()
    q = SSB["ssb_3_1"]
    engine.waves(q, batch=2, stop_after=1)
    left = engine.pending(q).count()
    assert 0 < left < 6
    got = engine.waves(q, batch=3)
    assert engine.pending(q).count() == 0
    assert plain(map(tuple, got.collect())) == plain(map(tuple, execute(spark, sf, q).collect()))
    other = SSB["ssb_1_1"]
    with pytest.raises(PartitionUnavailable):
        engine.waves(other, down=(0, 1))


def test_any_loss_formulas_agree(spark):
    for n, k in ((4, 1), (5, 2), (6, 1)):
        assert placement.any_loss(n, k, 0.1) == pytest.approx(placement.any_loss_exact(spark, n, k, 0.1).collect()[0]["any_loss"], abs=1e-9)


@pytest.mark.parametrize("name", ["random", "lqf", "majorization"])
@pytest.mark.parametrize("k", [1, 2])
def test_every_chunk_wins_once_under_a_kill(name, k):
    out = schedulers.simulate(4, 12, k, [1.0, 2.0, 1.0, 1.0], schedulers.make(name, 3), kills={2: 3.5})
    won = [(t[2], t[3]) for t in out.trace if t[6] == "won"]
    assert len(won) == len(set(won)) == 48 and sum(t[6] == "lost" for t in out.trace) <= 1


def test_ring_bound_and_unavailability():
    dead = [float("inf"), 1.0, 1.0, 1.0]
    assert schedulers.simulate(4, 300, 1, dead, schedulers.make("lqf")).makespan >= 400
    assert schedulers.simulate(4, 10, 0, dead, schedulers.make("lqf")).unavailable == 1


def test_overhead_sweep_runs_every_chunk(spark, sf):
    from chunkwise.plans.sweep import overhead_sweep

    rows = overhead_sweep(spark, sf, SSB["ssb_1_1"], (1, 3), RunParams(n=2, k=1)).collect()
    assert [(r["m"], r["chunks"]) for r in rows] == [(1, 2), (3, 6)]
    assert all(r["in_engine"] > 0 and r["beside"] >= 0 and 2 * r["seconds"] == pytest.approx(r["chunks"] * (r["in_engine"] + r["beside"])) for r in rows)


def test_failed_and_slow_workers_are_made_up_for(spark, sf):
    """A killed worker's chunks are tried again by others, and a hung one's run twice; the ledger tells."""
    q, hung = SSB["ssb_2_1"], threading.Event()
    engine = Engine(spark, sf, RunParams(n=3, m=2, k=1))
    engine.load()

    def trouble(w, job):
        if w == 0:
            raise WorkerLost("gone")
        if w == 1 and job == 1:
            hung.wait(20)

    got = engine.waves(q, batch=1, faults=Faults(trouble, lambda w: w != 0))
    assert plain(map(tuple, got.collect())) == plain(map(tuple, execute(spark, sf, q).collect()))
    entries = engine.ledger(q).entries()
    assert {(e.part_id, e.chunk_id) for e in entries if e.outcome == "won"} == {(p, c) for p in range(3) for c in range(2)}
    assert max(e.attempt for e in entries) >= 2 and any(e.outcome == "lost" for e in entries) and any(e.again for e in entries)
    assert engine.pending(q).count() == 0 and engine.status(q).agg({"complete": "sum"}).first()[0] == 6
    assert engine.metrics(q).first()["lost"] >= 1


def test_worker_returns_when_it_answers(spark, sf):
    engine = Engine(spark, sf, RunParams(n=2, m=2, k=0))
    engine.load()
    tries = []

    def once(w, job):
        tries.append(w)
        if w == 0 and tries.count(0) == 1:
            raise WorkerLost("for a while")

    got = engine.waves(SSB["ssb_1_1"], batch=1, faults=Faults(once))
    assert plain(map(tuple, got.collect())) == plain(map(tuple, execute(spark, sf, SSB["ssb_1_1"]).collect()))
    with pytest.raises(PartitionUnavailable):
        engine.waves(SSB["ssb_1_2"], faults=Faults(lambda w, job: (_ for _ in ()).throw(WorkerLost("x")) if w == 1 else None, lambda w: w != 1))


def test_a_query_that_cannot_run_ends_with_its_error(spark, sf):
    engine = Engine(spark, sf, RunParams(n=1, m=1, k=0, patience=2))
    engine.load()
    with pytest.raises(Exception, match="DIVIDE_BY_ZERO|zero"):
        engine.waves(StarQuery(where="lo_quantity / 0 > 1 or raise_error('zero') is null", aggs=(agg("n", "count", "1"),)))


@pytest.mark.parametrize("name", ["agg_count_distinct", "spj_union", "distinct_merge"])
def test_waves_run_every_form(spark, sf, name):
    engine = Engine(spark, sf, RunParams(n=2, m=2, k=1))
    engine.load()
    assert plain(map(tuple, engine.waves(MERGES[name]).collect())) == plain(map(tuple, execute(spark, sf, MERGES[name]).collect()))


def test_reload_and_other_parameters_take_no_old_results(spark, sf):
    q = MERGES["agg_filter"]
    want = plain(map(tuple, execute(spark, sf, q).collect()))
    first = Engine(spark, sf, RunParams(n=2, m=2, k=1))
    first.load()
    assert plain(map(tuple, first.waves(q).collect())) == want
    second = Engine(spark, sf, RunParams(n=2, m=3, k=1), first.path)
    second.load()
    assert plain(map(tuple, second.waves(q).collect())) == want
    second.delete(F.col("lo_suppkey") > 5)
    less = plain(map(tuple, second.waves(q).collect()))
    assert less != want and plain(map(tuple, second.waves(q, version=1).collect())) == want
    assert plain(map(tuple, second.query(q).collect())) == less


def test_copies_are_written_and_compared(spark, sf):
    engine = Engine(spark, sf, RunParams(n=2, m=2, k=1))
    engine.load(copies=2)
    engine.update(F.col("lo_suppkey") == 3, {"lo_quantity": F.col("lo_quantity") + 1})
    assert engine.store.copies() == 2
    sums = [tuple(engine.store.read(copy=c).agg(F.sum("lo_quantity"), F.count("*")).first()) for c in (0, 1)]
    assert sums[0] == sums[1]


def test_explain_and_errors(spark, sf):
    engine = Engine(spark, sf, RunParams(n=2, m=2, k=1))
    engine.load()
    told = engine.explain("select d_year, sum(lo_revenue) from lineorder, date_dim where lo_datekey = d_datekey and d_year = 1996 group by d_year")
    assert told["mode"] == "split" and told["key_range"] == (19960101, 19961231) and told["chunks"] == 4 and told["joins"] == {"d": "replicate"}
    assert engine.explain("select lo_orderkey from lineorder limit 3")["verdict"] == admit.REJECTED
    with pytest.raises(admit.NonDeterministicQuery):
        engine.sql("select count(*) from lineorder where rand() < 2")
    with pytest.raises(admit.QueryRejected):
        engine.sql("select count(*) from lineorder a, lineorder b")
    ranked = engine.sql("select lo_suppkey, rank() over (order by sum(lo_revenue)) as r from lineorder group by lo_suppkey")
    assert ranked.count() == 10


@pytest.mark.parametrize("values", [[], [None], [3], [1, 2], [5, 5, 5, 1], list(range(100)), [0.5] * 40 + [9.0]])
def test_median_by_ranges(spark, values):
    import statistics

    rows = spark.createDataFrame([(0, i % 3, "g", None if v is None else float(v)) for i, v in enumerate(values)] + [(0, 0, None, 1.0)], "part_id int, chunk_id int, k string, v double")
    q = StarQuery(keys=(("k", "k"),), aggs=(agg("m", "median", "v"), agg("d", "count_distinct", "v"), agg("n", "count", "v")))
    got = {r["k"]: (r["m"], r["d"], r["n"]) for r in merge(partials(rows, q), q).collect()}
    real = [v for v in values if v is not None]
    assert got[None] == (1.0, 1, 1)
    if values:
        assert got["g"] == (float(statistics.median(real)) if real else None, len(set(real)), len(real))


def test_ledger_compacts(spark, tmp_path):
    ledger = Ledger(spark, str(tmp_path))
    for i in range(70):
        ledger.add([Entry(0, i, 1, 0, f"j{i}", "won", 0.0, 0.0, 0.0, float(i))])
    assert [e.chunk_id for e in ledger.entries()] == list(range(70)) and len(ledger.files.names(ledger.folder)) < 20


def test_slots_run_side_by_side(spark, sf):
    engine = Engine(spark, sf, RunParams(n=1, m=4, k=0, slots=2))
    engine.load()
    engine.waves(SSB["ssb_1_1"], batch=1).collect()
    e = sorted(engine.ledger(SSB["ssb_1_1"]).entries(), key=lambda x: x.started)
    assert any(b.started < a.finished for a, b in zip(e, e[1:]))


def test_dealt_chunks_differ_by_at_most_one(spark):
    rows = layout.with_partition(spark.range(1000).withColumn("x", F.col("id") % 7), "id", 3)
    got = layout.with_chunks_dealt(rows, 7).groupBy("part_id", "chunk_id").count().groupBy("part_id").agg((F.max("count") - F.min("count")).alias("gap"), F.sum("count").alias("n")).collect()
    assert all(r["gap"] <= 1 for r in got) and sum(r["n"] for r in got) == 1000


def test_data_per_worker(spark):
    manifest = spark.createDataFrame([(p, c, 100) for p in range(4) for c in range(2)], "part_id int, chunk_id int, bytes long")
    got = placement.bytes_per_worker(placement.ring(spark, 4, 2), manifest, 7).collect()
    assert [r["fact_bytes"] for r in got] == [600] * 4 and got[0]["all_bytes"] == 607


def test_chunk_costs_reach_the_simulator_in_full(spark):
    costs = [[3600123.0, 0.1, 36000001.0], [1234567.5, 0.0, 1 / 3]]
    row = dict(zip((c.split()[0] for c in schedulers.SCENARIO.split(", ")), schedulers.scenario("a", 2, 3, 0, weights=experiments.as_text(costs)), strict=True))
    assert schedulers.outcome_of(row).makespan == sum(costs[0])


def test_bytes_of_replicated_rows_are_counted_not_estimated(spark, sf, monkeypatch):
    rows = spark.createDataFrame([("é", 1, 2.0, True), (None, None, 3.0, None), ("abc", 5, None, False)], "`a.b` string, i int, x double, b boolean")
    assert layout.value_bytes(rows) == 2 + 3 + 2 * 4 + 2 * 8 + 2 and layout.value_bytes(rows.limit(0)) == 0
    seen, real = [], layout.value_bytes
    monkeypatch.setattr(layout, "value_bytes", lambda df: seen.append(real(df)) or seen[-1])
    assert [tuple(r) for r in QUERIES["bytes_per_worker"](spark, sf).collect()] == [(4, True, True)] and len(seen) == 3 and all(seen)


def test_bytes_of_files_that_lack_rows_do_not_count(spark, sf, monkeypatch):
    engine = Engine(spark, sf, RunParams(n=4, m=2, k=1))
    engine.load()
    engine.delete(F.col("lo_suppkey") == 3)
    monkeypatch.setattr(catalog, "loaded", lambda spark, d: engine)
    assert QUERIES["bytes_per_worker"](spark, sf).first()["each_copy_counted"] is False
