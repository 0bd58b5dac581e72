"""The coordinator: loading, admission, chunk execution with a durable ledger, recovery, writes and measures.

Fused mode is one Spark plan over chunk files; Spark's scheduler hands tasks to idle slots and retries
lost ones. Wave mode drives logical workers from the driver. Each takes batches of chunks by a queue
policy, runs one Spark job per batch, and commits its partial results. A worker whose job fails is
down until it answers a ping, and its chunks go back to their queues; a worker without queued chunks
runs unfinished ones of its partitions again, and the first to finish wins. A committed chunk is never
run again, also after a driver crash. PySpark cannot pin a job to a machine, so logical workers stand
for machines in wave mode.
"""

from __future__ import annotations

import hashlib
import random
import threading
import time
import uuid
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from ..config import RunParams
from ..functions import schedulers
from ..functions.schedulers import State, make
from ..operators.mutate import VersionedChunks
from ..session import shared_folder, small
from ..sources import tables
from ..sources.tables import StarSchema
from . import admit, sqlsplit
from .ledger import DUPLICATE, LOST, WON, Entry, Ledger, winners
from .star import StarQuery, bound, chunked, execute, merge, partials


class PartitionUnavailable(RuntimeError):
    def __init__(self, parts: list[int]):
        super().__init__(f"no live holder of partitions {parts}")
        self.parts = parts


class WorkerLost(RuntimeError):
    """A logical worker does not answer."""


@dataclass
class Faults:
    """Trouble put into logical workers, for tests and experiments.

    before: called with (worker, number of its job) ahead of each job; may sleep or raise WorkerLost.
    answers: whether a worker answers a ping.
    """

    before: Callable[[int, int], None] = lambda worker, job: None
    answers: Callable[[int], bool] = lambda worker: True


@dataclass(frozen=True)
class Running:
    """An attempt under way at chunks of one partition."""

    job: str
    worker: int
    part: int
    chunks: tuple[int, ...]
    chosen: float
    again: bool


class Dispatch:
    """What the coordinator knows of a run: queues, who runs what, who is down, what is done. All under one lock."""

    def __init__(self, run: RunParams, left: list[tuple[int, int]], down: tuple[int, ...], batch: int, stop_after: int | None):
        queues = [sorted(c for p, c in left if p == part) for part in range(run.n)]
        self.run, self.batch, self.stop_after = run, batch, stop_after
        self.state = State(run.n, run.k, run.direction, queues, [[1.0] * (max(q, default=0) + 1) for q in queues])
        self.scheduler = make(run.scheduler, run.seed)
        self.todo, self.running, self.failed = set(left), {}, Counter()
        self.gone, self.down, self.silent = frozenset(down), set(down), Counter()
        self.jobs, self.error, self.stopped = 0, None, False
        self.changed = threading.Condition()

    def over(self) -> bool:
        return self.error is not None or not self.todo or self.stopped

    def choose(self, w: int) -> Running | None:
        """Work for an idle worker, or None for now; the caller holds the lock."""
        if self.stop_after is not None and self.jobs >= self.stop_after:
            self.stopped = True
            self.changed.notify_all()
            return None
        picked, again = self.scheduler.choose(self.state, w), False
        if picked is not None:
            part = picked[0]
            chunks = tuple(self.state.queues[part][: self.batch])
            for c in chunks:
                self.state.take(part, c)
        else:
            found = self.unfinished(w) if self.run.reexecute else None
            if found is None:
                return None
            (part, chunks), again = found, True
        self.jobs += 1
        job = Running(uuid.uuid4().hex, w, part, chunks, time.time(), again)
        self.running[job.job] = job
        return job

    def unfinished(self, w: int) -> tuple[int, tuple[int, ...]] | None:
        """Chunks that others run and this worker holds: of the fewest attempts, the earliest assigned."""
        copies = Counter((r.part, c) for r in self.running.values() for c in r.chunks)
        mine = {(r.part, c) for r in self.running.values() if r.worker == w for c in r.chunks}
        options = []
        for r in self.running.values():
            open_ = tuple(c for c in r.chunks if (r.part, c) in self.todo and (r.part, c) not in mine and copies[r.part, c] < self.run.max_copies)
            if r.part in self.state.visible[w] and open_:
                options.append((max(copies[r.part, c] for c in open_), r.chosen, r.part, open_))
        return min(options)[2:] if options else None

    def finished(self, r: Running) -> list[int]:
        """Settle a success: the chunks that this attempt won."""
        won = [c for c in r.chunks if (r.part, c) in self.todo]
        self.todo.difference_update((r.part, c) for c in won)
        del self.running[r.job]
        return won

    def lost(self, r: Running, error: Exception) -> None:
        """Settle a failure: the worker is down, and chunks that nobody else runs go back to their queue."""
        del self.running[r.job]
        self.down.add(r.worker)
        others = {(x.part, c) for x in self.running.values() for c in x.chunks}
        for c in r.chunks:
            if (r.part, c) in self.todo:
                self.failed[r.part, c] += 1
                if self.failed[r.part, c] >= self.run.patience:
                    self.error = error  # the chunk, not the workers
                if (r.part, c) not in others:
                    self.state.give_back(r.part, c)

    def pinged(self, w: int, answered: bool) -> None:
        self.silent[w] = 0 if answered else self.silent[w] + 1
        if answered:
            self.down.discard(w)
        lost = [w for w in self.down if w in self.gone or self.silent[w] >= self.run.patience]
        dead = sorted({p for p, _ in self.todo if all(h in lost for h in self.state.holders[p])})
        if dead and self.error is None:
            self.error = PartitionUnavailable(dead)


class Engine:
    def __init__(self, spark: SparkSession, where: str | StarSchema, run: RunParams | None = None, path: str | None = None):
        """where: a star, or a folder of the given tables."""
        self.spark, self.schema, self.run = spark, tables.schema_of(spark, where), run or RunParams()
        self.path = path or shared_folder(spark, "engine")
        self.store = VersionedChunks(spark, f"{self.path}/chunks", self.schema.name, self.schema.clustered, self.schema.indexed)
        self._frames: dict[int, DataFrame] = {}
        self._digests: dict[int, str] = {}

    # --- data -------------------------------------------------------------------------------------
    def load(self, copies: int = 1) -> int:
        """Bulk load: partition, chunk, write chunk files (copies of them for as many holders) and the manifest, as the next version."""
        return self.store.create(chunked(self.schema, self.run), copies)

    def fact(self, version: int | None = None) -> DataFrame:
        """The chunk files of a version; running queries keep the one they began with."""
        version = self.store.latest() if version is None else version
        if version not in self._frames:
            self._frames[version] = self.store.read(version)
        return self._frames[version]

    def manifest(self, version: int | None = None) -> DataFrame:
        return self.store.manifest(version)

    def analyze(self, columns: list[str], version: int | None = None) -> DataFrame:
        """Gather and keep statistics of fact columns: rows, nulls, least and largest as text, distinct values within some per cent."""
        fact = self.fact(version)
        one = [F.struct(F.lit(c).alias("column"), F.count("*").alias("rows"), F.count_if(F.col(c).isNull()).alias("nulls"), F.min(c).cast("string").alias("least"), F.max(c).cast("string").alias("most"), F.approx_count_distinct(c, 0.01).alias("distinct")).alias(f"s{i}") for i, c in enumerate(columns)]
        told = fact.agg(*one).select(F.explode(F.array(*[f"s{i}" for i in range(len(columns))])).alias("s")).select("s.*")
        where = f"{self.path}/statistics/v{self.store.latest() if version is None else version}"
        told.write.mode("overwrite").parquet(where)
        return self.spark.read.parquet(where)

    def insert(self, rows: DataFrame, seed: int | None = None) -> int:
        """New rows into one chunk picked at random."""
        return self.store.insert(rows, self.run.seed if seed is None else seed)

    def update(self, where: Column, changes: dict[str, Column]) -> int:
        return self.store.update(where, changes)

    def delete(self, where: Column) -> int:
        return self.store.delete(where)

    # --- queries ----------------------------------------------------------------------------------
    def key_range(self, q: StarQuery) -> tuple[int, int] | None:
        """Least and largest clustered key that can qualify, by the conjuncts over that key's dimension; None: any."""
        found = next(((n, d) for n, d in self.schema.dimensions.items() if n in q.dims and d.fact_key == self.schema.clustered), None)
        if found is None:
            return None
        dim = found[1].load()
        mine = [text for text, names in sqlsplit.conjuncts(self.spark, q.where) if names and names <= set(dim.columns)]
        if not mine:
            return None
        keys = [r[0] for r in dim.where(" and ".join(f"({x})" for x in mine)).select(found[1].key).collect()]  # a dimension with one row per key of the zone maps
        return (min(keys), max(keys)) if keys else (1, 0)

    def pruned(self, q: StarQuery, version: int | None = None) -> DataFrame:
        """The fact with the query's key range pushed to the chunk files."""
        fact, span = self.fact(version), self.key_range(q)
        return fact if span is None else fact.where(F.col(self.schema.clustered).between(*span))

    def query(self, q: StarQuery, mode: str = "fused", version: int | None = None, **settings) -> DataFrame:
        if mode == "fused":
            return execute(self.spark, self.schema, q, self.run, self.pruned(q, version))
        return self.waves(q, version=version, **settings)

    def sql(self, text: str, mode: str = "fused", version: int | None = None) -> DataFrame:
        """Admit SQL text and run it: split into chunk subqueries and merged where its form allows, as it stands over the chunk files elsewhere."""
        verdict = admit.check(self.spark, text, self.schema.name)
        if verdict.kind == admit.REJECTED:
            raise (admit.NonDeterministicQuery if verdict.reason == admit.UNREPEATABLE else admit.QueryRejected)(verdict.reason)
        plain = self._as_text(text, version)
        if verdict.kind == admit.DIM_ONLY:
            self._dimension_run(text)
            return plain
        q = sqlsplit.split(self.spark, text, self.schema)
        if q is None:
            return plain
        done = self.query(q, mode, version)
        return done.select(*[F.col(c).cast(f.dataType).alias(f.name) for c, f in zip(done.columns, plain.schema.fields, strict=True)])

    def _dimension_run(self, text: str) -> None:
        """Pick a worker at random for a text that any of them can run, and note it in a ledger of its own."""
        ledger, now = Ledger(self.spark, f"{self.path}/dimension-runs"), time.time()
        worker = random.Random(f"{self.run.seed}:{len(ledger.entries())}").randrange(self.run.n)
        ledger.add([Entry(-1, -1, 1, worker, hashlib.sha256(text.encode()).hexdigest()[:16] + uuid.uuid4().hex[:8], WON, now, now, now, now)])

    def _as_text(self, text: str, version: int | None) -> DataFrame:
        session, mark = self.spark.newSession(), uuid.uuid4().hex
        frames = {self.schema.name: self.fact(version).drop("part_id", "chunk_id"), **{d.name: d.load() for d in self.schema.dimensions.values()}}
        for name, df in frames.items():
            df.createOrReplaceGlobalTempView(f"{name}_{mark}")
            session.sql(f"create or replace temp view {name} as select * from global_temp.{name}_{mark}")
        try:
            return session.sql(text)  # names are resolved here; the views are not needed any more
        finally:
            for name in frames:
                self.spark.catalog.dropGlobalTempView(f"{name}_{mark}")

    def explain(self, text: str) -> dict[str, object]:
        """Verdict, subquery template, merge, chunks that can qualify, and how each dimension is joined."""
        verdict = admit.check(self.spark, text, self.schema.name)
        out: dict[str, object] = {"verdict": verdict.kind, "reason": verdict.reason}
        q = sqlsplit.split(self.spark, text, self.schema) if verdict.kind == admit.STAR else None
        if q is None:
            return out | {"mode": "as text" if verdict.kind != admit.REJECTED else "none"}
        span = self.key_range(q)
        kept = self.manifest() if span is None else self.manifest().where((F.col("max_key") >= span[0]) & (F.col("min_key") <= span[1]))
        joins = {n: "replicate" if tables.fits(self.schema.dimensions[n]) else "shuffle" for n in q.dims}
        states = [f"{a.kind}({', '.join(a.args)})" for a in q.aggs]
        return out | {
            "mode": "split", "subquery": f"select {', '.join([*(e for _, e in q.keys or q.rows), *states])} from {self.schema.name}_chunk join {', '.join(self.schema.dimensions[n].name for n in q.dims) or 'nothing'} where {q.where}",
            "merge": "union" if not q.aggs else "second aggregation by " + (", ".join(e for _, e in q.keys) or "nothing"), "key_range": span, "chunks": kept.count(), "joins": joins,
        }

    # --- waves ------------------------------------------------------------------------------------
    def folder(self, q: StarQuery, version: int | None = None) -> str:
        """Where a run's results lie: by the query, the layout, and the contents of every chunk."""
        version = self.store.latest() if version is None else version
        if version not in self._digests:
            self._digests[version] = self.store.digest(version)
        return f"{self.path}/runs/{q.fingerprint(self.run.layout(), self._digests[version])}"

    def ledger(self, q: StarQuery, version: int | None = None) -> Ledger:
        return Ledger(self.spark, self.folder(q, version))

    def _chunks(self, version: int | None) -> list[tuple[int, int]]:
        return sorted((r["part_id"], r["chunk_id"]) for r in self.manifest(version).select("part_id", "chunk_id").collect())  # control data: one row per chunk

    def pending(self, q: StarQuery, version: int | None = None) -> DataFrame:
        won = self.ledger(q, version).won()
        return self.spark.createDataFrame([x for x in self._chunks(version) if x not in won], "part_id int, chunk_id int")

    def status(self, q: StarQuery, version: int | None = None) -> DataFrame:
        won = self.ledger(q, version).won()
        rows = [(p, int((p, c) in won)) for p, c in self._chunks(version)]
        return self.spark.createDataFrame(rows, "part_id int, done int").groupBy("part_id").agg(F.sum("done").alias("complete"), (F.count("*") - F.sum("done")).alias("left"))

    def resume(self, q: StarQuery, **settings) -> DataFrame:
        """Run what is left of an interrupted run."""
        return self.waves(q, **settings)

    def waves(self, q: StarQuery, batch: int = 5, down: tuple[int, ...] = (), stop_after: int | None = None, faults: Faults | None = None, version: int | None = None) -> DataFrame:
        """Run what is not committed yet on logical workers, then merge. stop_after ends early, as a crash would."""
        spark, run, faults = self.spark, self.run, faults or Faults()
        version = self.store.latest() if version is None else version
        path, ledger, fact = self.folder(q, version), self.ledger(q, version), self.pruned(q, version)
        tried = Counter((e.part_id, e.chunk_id) for e in ledger.entries())
        won = ledger.won()
        d = Dispatch(run, [x for x in self._chunks(version) if x not in won], tuple(down), batch, stop_after)
        schema = partials(bound(spark, self.schema, q, None, fact), q).schema

        def attempt(r: Running, number: int) -> None:
            faults.before(r.worker, number)
            spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"worker-{r.worker}")
            spark.sparkContext.setJobGroup(r.job, f"worker {r.worker}: {len(r.chunks)} chunks of partition {r.part}", True)
            rows = bound(spark, self.schema, q, None, fact.where((F.col("part_id") == r.part) & F.col("chunk_id").isin(*r.chunks)))
            partials(rows, q).write.parquet(f"{path}/parts/job={r.job}")

        def work(w: int) -> None:
            number = 0
            while True:
                with d.changed:
                    if d.over():
                        return
                    r = None if w in d.down else d.choose(w)
                    if r is None and w not in d.down and not d.over():
                        d.changed.wait(run.ping_seconds)
                        continue
                if r is None:
                    answered = w not in d.gone and faults.answers(w)
                    with d.changed:
                        d.pinged(w, answered)
                        d.changed.notify_all()
                    if not answered:
                        time.sleep(run.ping_seconds)
                    continue
                number += 1
                started, error = time.time(), None
                try:
                    attempt(r, number)
                except Exception as e:  # whatever befalls a worker is the worker's: others take over
                    error = e
                ended = time.time()
                with d.changed:
                    if error is not None and d.over():
                        return  # cancelled, as the answer is complete without it
                    mine = set(r.chunks) if error is not None else set(d.finished(r))
                    for c in r.chunks:
                        tried[r.part, c] += 1
                    outcome = lambda c: LOST if error is not None else WON if c in mine else DUPLICATE  # noqa: B023, E731
                    entries = [Entry(r.part, c, tried[r.part, c], w, r.job, outcome(c), r.chosen, started, ended, time.time(), r.again) for c in r.chunks]
                    ledger.add(entries)
                    if error is not None:
                        d.lost(r, error)
                    d.changed.notify_all()

        dead = sorted({p for p, _ in d.todo if all(h in d.gone for h in d.state.holders[p])})
        if dead:
            raise PartitionUnavailable(dead)
        threads = [threading.Thread(target=work, args=(w,), daemon=True) for w in range(run.n) if w not in d.gone for _ in range(run.slots)]
        for t in threads:
            t.start()
        with d.changed:
            while not d.over():
                d.changed.wait(1.0)
            late = list(d.running.values()) if not d.stopped else []
        if not d.stopped:
            for r in late:  # copies still running when the answer is complete
                spark.sparkContext.cancelJobGroup(r.job)
        else:
            for t in threads:
                t.join()
        if d.error is not None:
            raise d.error
        winner = ledger.won()
        if not winner:
            return merge(spark.createDataFrame([], schema), q)
        parts = spark.read.schema(StructType([*schema.fields, StructField("job", StringType())])).parquet(f"{path}/parts")
        kept = spark.createDataFrame([(p, c, e.job) for (p, c), e in winner.items()], "part_id int, chunk_id int, job string")
        return merge(parts.join(small(kept), ["part_id", "chunk_id", "job"], "left_semi"), q)

    # --- measures ---------------------------------------------------------------------------------
    def simulate(self, scenarios: list[tuple]) -> DataFrame:
        """Measures of what-if clusters (see ``functions.schedulers.scenario``)."""
        return schedulers.summaries(self.spark.createDataFrame(scenarios, schedulers.SCENARIO))

    def metrics(self, q: StarQuery, version: int | None = None) -> DataFrame:
        """One row of a run's measures, from its ledger: completion, busy seconds, work shares, attempts, waste."""
        e = self.ledger(q, version).frame()
        busy = F.col("finished") - F.col("started")
        return e.agg(
            (F.max("committed") - F.min("chosen")).alias("completion"), F.sum(busy).alias("busy"), F.count("*").alias("attempts"), F.count_if(F.col("outcome") == WON).alias("chunks"),
            F.count_if("again").alias("reexecuted"), F.count_if(F.col("outcome") == DUPLICATE).alias("duplicates"), F.count_if(F.col("outcome") == LOST).alias("lost"),
            F.coalesce(F.sum(F.when(F.col("outcome") != WON, busy)), F.lit(0.0)).alias("wasted"), F.countDistinct("worker").alias("workers"),
        )

    def coordinator(self, q: StarQuery, version: int | None = None) -> DataFrame:
        """One row: jobs handed out and run per second, result rows per chunk, and whether handing out or merging could hold a run up.

        Handing out is the time from choosing a job until it starts; merging is in danger where a chunk
        returns a tenth of its rows or more.
        """
        e = self.ledger(q, version).frame().dropDuplicates(["job"])
        rates = e.agg(F.count("*").alias("jobs"), (F.count("*") / F.greatest(F.sum(F.col("started") - F.col("chosen")), F.lit(1e-9))).alias("handed_out"), (F.count("*") / F.greatest(F.sum(F.col("finished") - F.col("started")), F.lit(1e-9))).alias("run"))
        parts = partials(bound(self.spark, self.schema, q, None, self.pruned(q, version)), q).groupBy("part_id", "chunk_id").agg(F.count("*").alias("n"))
        merged = parts.agg(F.avg("n").alias("rows_per_chunk"))
        size = self.manifest(version).agg(F.avg("rows").alias("chunk_rows"))
        out = rates.join(F.broadcast(merged)).join(F.broadcast(size))  # one row each
        return out.withColumn("assignment_holds_up", F.col("handed_out") < F.col("run")).withColumn("merge_holds_up", F.coalesce(F.col("rows_per_chunk") >= F.col("chunk_rows") / 10, F.lit(False)))

    def shares(self, q: StarQuery, version: int | None = None) -> DataFrame:
        """Chunks won and busy seconds per worker."""
        e = self.ledger(q, version).frame()
        return e.groupBy("worker").agg(F.count_if(F.col("outcome") == WON).alias("chunks"), F.sum(F.col("finished") - F.col("started")).alias("busy"))

    def overhead_split(self, q: StarQuery, version: int | None = None) -> DataFrame:
        """Mean seconds per job by cause: choosing and handing out, delivering results, fixed start and end of a subquery, and work proper.

        The fixed part is measured with a subquery over no rows, at most what the least job took.
        """
        empty = f"{self.folder(q, version)}/probe-{uuid.uuid4().hex}"
        began = time.time()
        partials(bound(self.spark, self.schema, q, None, self.fact(version).where("part_id = -1")), q).write.parquet(empty)
        fixed = time.time() - began
        jobs = self.ledger(q, version).frame().groupBy("job").agg(*[F.max(c).alias(c) for c in ("chosen", "started", "finished", "committed")])
        ran = F.col("finished") - F.col("started")
        start_stop = F.least(F.min(ran), F.lit(fixed))
        return jobs.agg(F.count("*").alias("jobs"), F.avg(F.col("started") - F.col("chosen")).alias("scheduling"), F.avg(F.col("committed") - F.col("finished")).alias("delivery"), start_stop.alias("start_stop"), (F.avg(ran) - start_stop).alias("work"), ((F.max("committed") - F.min("chosen")) / F.count("*")).alias("per_job"))


__all__ = ["Engine", "Faults", "PartitionUnavailable", "WorkerLost", "winners"]
