"""Measured runs over the number of chunks: what a chunk costs in the engine and beside it."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession

from ..config import RunParams
from ..sources.tables import StarSchema
from .engine import Engine
from .star import StarQuery

SWEPT = "m int, chunks long, seconds double, in_engine double, beside double"


def overhead_sweep(spark: SparkSession, where: str | StarSchema, q: StarQuery, chunk_counts: tuple[int, ...] = (2, 5, 10), run: RunParams | None = None) -> DataFrame:
    """One row per chunk count: chunks run, wall seconds, and per chunk the seconds in the engine and the workers' seconds beside it.

    Every chunk is a subquery of its own, run by logical workers. Loading is not timed. The time in the
    engine is the ledger's, from a subquery's start until its results are written; beside it lie dispatch,
    commits, waiting and the merge.
    """
    run, out = run or RunParams(), []
    for m in chunk_counts:
        engine = Engine(spark, where, replace(run, m=m))
        engine.load()
        began = time.time()
        engine.waves(q, batch=1).write.format("noop").mode("overwrite").save()
        seconds = time.time() - began
        found = engine.metrics(q).first()
        chunks, inside = found["chunks"], found["busy"] or 0.0
        out.append((m, chunks, seconds, inside / max(chunks, 1), (run.n * seconds - inside) / max(chunks, 1)))
    return spark.createDataFrame(out, SWEPT)
