"""Nearest neighbours by cosine with one vantage-point tree per shard.

Vectors are scaled to unit length, where Euclidean distance is a metric and orders as cosine does.
Every vector belongs to the cell of its nearest pivot (a few vectors picked by hash); a cell is cut into
shards of a bounded size, each with its own tree. A query searches its own cell first. The k-th best
score found there bounds the rest: a cell, and a subtree, is skipped where the triangle inequality,
with the margin multiplied by ``slack``, shows that it cannot hold a nearer vector. slack one is exact;
above one prunes more and may miss neighbours. Scores are in double precision on the original vectors,
and the shards' answers meet in a top-k by query.

Scale: every vector is sent once (once more for each million queries), to a task that grows a shard's
tree and answers the queries sent to it batch by batch; memory holds one shard and one batch. Queries
go only to cells that can matter. Pivots and radii are bounded by ``MOST_PIVOTS``.

Cases: vectors that are null, zero, or hold null or non-finite components take no part, neither do
rows without an id; vectors of different lengths are never compared, each length is searched among its
own; ties go to the smaller id; equal vectors are separate candidates; a row is never its own neighbour
(rows that repeat an id are one another's candidates only under another id); fewer candidates than k:
all come back; empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

SHARD_ROWS = 8192
MOST_PIVOTS = 1024
#: Queries beyond which a shard is grown in a further task.
COPY_QUERIES = 1_000_000
LEAF = 128
#: What rounding may do to a distance.
ROUNDING = 1e-7
FOUND = "query_id long, vec_id long, score double"


def build_tree(unit: np.ndarray, rng: np.random.Generator, leaf: int = LEAF):
    """Nested (vantage row, low/high of each side's distances, near, far) tuples over row numbers, or a leaf array."""

    def grow(rows: np.ndarray):
        if len(rows) <= leaf:
            return rows
        at = rows[rng.integers(len(rows))]
        far = np.linalg.norm(unit[rows] - unit[at], axis=1)
        middle = np.median(far)
        inside = far <= middle
        if inside.all():
            inside = far < middle
            if not inside.any():
                return rows  # all equally far: no split tells them apart
        return at, (far[inside].min(), far[inside].max()), (far[~inside].min(), far[~inside].max()), grow(rows[inside]), grow(rows[~inside])

    return grow(np.arange(len(unit)))


def search(tree, unit: np.ndarray, ids: np.ndarray, raw: np.ndarray, norms: np.ndarray, q_ids: np.ndarray, q_raw: np.ndarray, k: int, slack: float, floor: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(scores, ids) of the k nearest of each query, -inf and the largest integer where there are fewer.

    floor: scores below which a query's neighbours need not be found.
    """
    floor = np.full(len(q_ids), -np.inf) if floor is None else floor
    q_norms = np.sqrt((q_raw * q_raw).sum(1))
    q_unit = q_raw / q_norms[:, None]
    best = np.full((len(q_ids), k), -np.inf)
    who = np.full((len(q_ids), k), np.iinfo(np.int64).max)

    def visit(node, active: np.ndarray) -> None:
        if not len(active):
            return
        if isinstance(node, np.ndarray):
            # one product at a time keeps the sum's order the same wherever the vector lies
            dots = np.einsum("qd,nd->qn", q_raw[active], raw[node], optimize=False)
            got = dots / (q_norms[active][:, None] * norms[node][None, :])
            got[ids[node][None, :] == q_ids[active][:, None]] = -np.inf
            scores = np.hstack([best[active], got])
            names = np.hstack([who[active], np.broadcast_to(ids[node], got.shape)])
            names = np.where(np.isneginf(scores), np.iinfo(np.int64).max, names)
            order = np.lexsort((names, -scores), axis=1)[:, :k]
            best[active] = np.take_along_axis(scores, order, 1)
            who[active] = np.take_along_axis(names, order, 1)
            return
        at, near_span, far_span, near, far = node
        d = np.linalg.norm(q_unit[active] - unit[at], axis=1)
        sides = [(near_span, near), (far_span, far)]
        first = d <= (near_span[1] + far_span[0]) / 2
        for turn in (0, 1):
            for side, (span, below) in enumerate(sides):
                # each query takes its nearer side first
                mine = first if (side == 0) == (turn == 0) else ~first
                group = active[mine]
                if not len(group):
                    continue
                gap = np.maximum(np.maximum(span[0] - d[mine], d[mine] - span[1]), 0)
                reach = reached(np.maximum(best[group, -1], floor[group]))
                visit(below, group[~(gap * slack > reach)])

    visit(tree, np.arange(len(q_ids)))
    return best, who


def usable(rows: DataFrame, key: str, vector: str) -> DataFrame:
    """(id, v): rows that take part, components as doubles."""
    v = F.transform(F.col(vector), lambda x: x.cast("double"))
    out = rows.select(F.col(key).cast("long").alias("id"), v.alias("v")).where("id is not null and v is not null and size(v) > 0")
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("v", lambda x: x != 0)
    return out.where(fine)


def reached(score: np.ndarray) -> np.ndarray:
    """The distance on the unit sphere that belongs to a cosine, with room for rounding."""
    return np.sqrt(np.maximum(2 - 2 * score, 0)) + ROUNDING


def _stacked(vectors: pd.Series) -> np.ndarray:
    return np.stack(vectors.to_list()).astype(np.float64) if len(vectors) else np.zeros((0, 0))


def _units(raw: np.ndarray) -> np.ndarray:
    return raw / np.sqrt((raw * raw).sum(1))[:, None] if len(raw) else raw


def _distances(vectors: pd.Series, pivots: np.ndarray) -> np.ndarray:
    unit = _units(_stacked(vectors))
    return np.stack([np.linalg.norm(unit - p, axis=1) for p in pivots], axis=1) if len(unit) else np.zeros((0, len(pivots)))


def celled(fit: DataFrame, pivots: np.ndarray) -> DataFrame:
    """(id, v, cell, far): the nearest pivot and the distance to it; one narrow pass."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            d = _distances(b["v"], pivots)
            yield b.assign(cell=d.argmin(1).astype("int32"), far=d.min(1)) if len(b) else b.assign(cell=[], far=[]).astype({"cell": "int32", "far": "float64"})

    return fit.mapInPandas(run, "id long, v array<double>, cell int, far double")


def answered(data: DataFrame, asked: DataFrame, k: int, slack: float) -> DataFrame:
    """(query_id, vec_id, score): of every shard the k nearest of the queries sent to it.

    data: (shard, id, v), asked: (shard, id, v, floor). Rows meet shard by shard, vectors first; the
    tree is grown once and queries pass in the batches they come in.
    """

    def found_in(tree: tuple, q: pd.DataFrame) -> pd.DataFrame:
        grown, unit, ids, raw, norms = tree
        q_ids = q["id"].to_numpy()
        best, who = search(grown, unit, ids, raw, norms, q_ids, _stacked(q["v"]), k, slack, q["floor"].to_numpy())
        held = ~np.isneginf(best) & (best >= q["floor"].to_numpy()[:, None])
        return pd.DataFrame({"query_id": np.repeat(q_ids, held.sum(1)), "vec_id": who[held], "score": best[held]})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shard, held, tree = None, [], None
        for b in batches:
            for key, part in b.groupby("shard", sort=False):
                if key != shard:
                    shard, held, tree = key, [], None
                here, q = part[part["kind"] == 0], part[part["kind"] == 1]
                if len(here):
                    held.append(here[["id", "v"]])
                if len(q) and (held or tree):
                    if tree is None:
                        whole = pd.concat(held)
                        raw, held = _stacked(whole["v"]), []
                        norms = np.sqrt((raw * raw).sum(1))
                        unit = raw / norms[:, None]
                        tree = build_tree(unit, np.random.default_rng(1)), unit, whole["id"].to_numpy(), raw, norms
                    yield found_in(tree, q)

    rows = data.select("shard", F.lit(0).alias("kind"), "id", "v", F.lit(0.0).alias("floor")).unionByName(asked.select("shard", F.lit(1).alias("kind"), "id", "v", "floor"))
    return rows.repartition("shard").sortWithinPartitions("shard", "kind", "id").mapInPandas(run, FOUND)


def _ranked(found: DataFrame, k: int) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k)


def _nearest(fit: DataFrame, queries: DataFrame, total: int, k: int, slack: float, shard_rows: int) -> DataFrame:
    """The same for vectors of one length."""
    wanted = max(1, min(MOST_PIVOTS, -(-total // shard_rows)))
    picked = fit.select("v").orderBy(F.xxhash64("id", F.lit(5)), "id").limit(wanted).collect()  # bounded by MOST_PIVOTS
    pivots = np.unique(_units(np.array([r["v"] for r in picked])), axis=0)
    cells = cut(celled(fit, pivots))
    sizes = {r["cell"]: (r["n"], r["radius"]) for r in cells.groupBy("cell").agg(F.count("*").alias("n"), F.max("far").alias("radius")).collect()}
    shards = [max(1, -(-sizes.get(c, (0, 0.0))[0] // shard_rows)) for c in range(len(pivots))]
    radii = np.array([sizes[c][1] if c in sizes else -np.inf for c in range(len(pivots))])
    asked = cut(celled(queries, pivots))
    copies = max(1, -(-asked.count() // COPY_QUERIES))
    of_cell = F.element_at(F.lit(shards).cast("array<bigint>"), F.col("cell") + 1)

    piece = F.pmod(F.xxhash64("id", F.lit(7)), of_cell)
    data = cells.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1)))).select(F.concat_ws("-", F.col("cell").cast("string"), piece.cast("string"), F.col("copy").cast("string")).alias("shard"), "id", "v")

    def sent(rows: DataFrame) -> DataFrame:
        """Queries to every shard of their cell."""
        copy = F.pmod(F.xxhash64("id", F.lit(6)), F.lit(copies))
        return rows.withColumn("piece", F.explode(F.sequence(F.lit(0).cast("long"), of_cell - 1))).select(F.concat_ws("-", F.col("cell").cast("string"), F.col("piece").cast("string"), copy.cast("string")).alias("shard"), "id", "v", "floor")

    first = cut(_ranked(answered(data, sent(asked.withColumn("floor", F.lit(float("-inf")))), k, slack), k))
    if len(pivots) == 1:
        return first
    floors = first.where(F.col("rank") == k).select(F.col("query_id").alias("id"), F.col("score").alias("floor")).groupBy("id").agg(F.min("floor").alias("floor"))
    bounded = asked.join(floors, "id", "left").withColumn("floor", F.coalesce("floor", F.lit(float("-inf"))))

    def others(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            d = _distances(b["v"], pivots)
            gap = np.maximum(d - radii[None, :], 0)
            near = ~(gap * slack > reached(b["floor"].to_numpy())[:, None]) if len(b) else gap > 0
            if len(b):
                near[np.arange(len(b)), b["cell"].to_numpy()] = False
            yield pd.DataFrame({"id": b["id"], "v": b["v"], "floor": b["floor"], "cells": [np.flatnonzero(x).astype("int32") for x in near]})

    further = bounded.select("id", "v", "cell", "floor").mapInPandas(others, "id long, v array<double>, floor double, cells array<int>")
    second = answered(data, sent(further.select("id", "v", "floor", F.explode("cells").alias("cell"))), k, slack)
    return _ranked(first.drop("rank").unionByName(second), k)


def nearest(rows: DataFrame, is_query: Column, k: int = 5, slack: float = 1.0, key: str = "vec_id", vector: str = "embedding", shard_rows: int = SHARD_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest rows of each query row."""
    fit = cut(usable(rows, key, vector))
    out = None
    for r in fit.groupBy(F.size("v").alias("n")).count().orderBy("n").collect():  # one row per length of vector
        own = fit.where(F.size("v") == r["n"])
        found = _nearest(own, own.where(is_query), r["count"], k, slack, shard_rows).select("query_id", "rank", "vec_id", "score")
        out = found if out is None else out.unionByName(found)
    return out if out is not None else rows.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
