"""Text-quality classifier: random Fourier features, ridge by normal equations, isotonic calibration.

Each text is reduced to a fixed vector of whole-text statistics; a seeded random Fourier map turns
the standardised vector into features whose inner products approximate a Gaussian kernel. Every
partition of the labelled rows emits the rows of its own Gram matrix, Spark sums them, and one
fixed-size system is solved on the driver. Raw scores of a fold kept out of that fit are binned on a
fixed grid and pooled into a non-decreasing map from score to probability.

Scale: labels meet texts before any text is read in Python, by broadcast while they are small. The driver only ever holds the Gram matrix, the standardisation vectors and the calibration
grid, whose sizes are parameters. Scoring is one narrow pass that carries all columns.

Cases: null and empty texts get the statistics of an empty text and a score; labels that are null or
not 0/1 and rows without a partner are left out of the fit; repeated rows count as often as they
occur; with no usable label every score is the neutral 0.5; with one class the score is its rate;
an empty table gives an empty result; other columns pass through, a column of the score's name gives
way to it.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, fold, numbered, renamed, small

#: Byte groups whose shares of the text are statistics.
BYTE_GROUPS = ("aeiou", "bcdfghjklmnpqrstvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " \t\r\x0b\x0c", "\n", ".", ",;:", "!", "?", "|", "#*&%$@^~`", "()[]{}<>", "\"'", "-_+=/\\")
STATISTICS = len(BYTE_GROUPS) + 16
#: Partitions whose sums meet in one task, and rows of statistics aimed at per partition of a fit.
SUMMED_PARTITIONS, FITTED_ROWS = 256, 20_000
#: Labels up to this estimate are replicated to the texts; beyond, texts and labels are shuffled.
LABEL_BYTES = 64 << 20


def statistics_of(text: str | None) -> np.ndarray:
    """Fixed-length statistics of one whole text."""
    data = (text or "").encode("utf-8", "surrogatepass")
    codes = np.frombuffer(data, dtype=np.uint8)
    counts = np.bincount(codes, minlength=256)
    size = max(1, len(data))
    groups = [counts[list(g.encode())].sum() / size for g in BYTE_GROUPS]
    found = data.split()
    n = max(1, len(found))
    seen = Counter(found)
    top = [c for _, c in seen.most_common(3)]
    lengths = np.fromiter(map(len, found), dtype=np.int64, count=len(found)) if found else np.zeros(1, dtype=np.int64)
    lines = [x for x in data.split(b"\n") if x.strip()]
    m = max(1, len(lines))
    trigrams = Counter(zip(found, found[1:], found[2:], strict=False))
    share = counts[counts > 0] / size
    same = codes[1:] == codes[:-1]
    more = [
        np.log1p(len(data)), np.log1p(len(found)), np.log1p(len(lines)), lengths.mean(), lengths.std(), min(lengths.max(), 60),
        len(seen) / n, (top[0] if top else 0) / n, sum(top) / n, (lengths <= 3).mean(), counts[128:].sum() / size,
        1 - len(set(lines)) / m if lines else 0.0, np.log1p(len(data) / m), 1 - len(trigrams) / max(1, len(found) - 2) if len(found) > 2 else 0.0,
        float(-(share * np.log(share)).sum()) if len(data) else 0.0, float(same.mean()) if len(same) else 0.0,
    ]
    return np.array(groups + more, dtype=np.float64)


@dataclass(frozen=True)
class QualityModel:
    mean: np.ndarray
    scale: np.ndarray
    directions: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    grid: np.ndarray
    levels: np.ndarray

    def features(self, stats: np.ndarray) -> np.ndarray:
        return fourier((stats - self.mean) / self.scale, self.directions, self.phases)

    def raw(self, stats: np.ndarray) -> np.ndarray:
        return self.features(stats) @ self.weights

    def score(self, stats: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(self.raw(stats), self.grid, self.levels), 0.0, 1.0)


def fourier(x: np.ndarray, directions: np.ndarray, phases: np.ndarray) -> np.ndarray:
    """Random Fourier features, the standardised inputs themselves and a constant."""
    x = np.clip(x, -8, 8)
    waves = np.sqrt(2.0 / directions.shape[1]) * np.cos(x @ directions + phases)
    return np.hstack([waves, x / 8.0, np.ones((len(x), 1))])


def pooled(sums: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Non-decreasing least-squares fit to bin means (pool adjacent violators)."""
    blocks: list[list[float]] = []
    for s, c in zip(sums, counts, strict=True):
        blocks.append([float(s), float(c), 1])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            s2, c2, n2 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + s2, blocks[-1][1] + c2, blocks[-1][2] + n2]
    return np.concatenate([np.full(int(n), s / c if c else 0.0) for s, c, n in blocks]) if blocks else np.zeros(0)


def _summed(rows: DataFrame, function, schema: str) -> dict[int, np.ndarray]:
    """Per-partition (i, values) arrays, summed by i on executors; a fixed number of rows reaches the driver.

    Sums go over runs of partitions first and then over those, so that no task reads an array of every partition.
    """
    from pyspark import TaskContext

    def told(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        run = TaskContext.get().partitionId() // SUMMED_PARTITIONS
        for b in function(batches):
            yield b.assign(run=run)

    def added(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"i": [key[0]], "values": [np.sum(np.stack(g["values"].to_list()), axis=0)], "run": [int(g["run"].iloc[0])]})

    wide = f"{schema}, run int"
    by_run = rows.mapInPandas(told, wide).groupBy("i", "run").applyInPandas(added, wide)
    return {r["i"]: np.array(r["values"]) for r in by_run.groupBy("i").applyInPandas(added, wide).collect()}


def fit(docs: DataFrame, labels: DataFrame, usable: Column | None = None, key: str = "doc_id", text: str = "text", label: str = "quality", waves: int = 192, width: float = 5.0, ridge: float = 1e-3, bins: int = 512, seed: int = 7) -> QualityModel:
    """Fit on all labelled rows for which usable holds; the smallest of four crc32 folds calibrates."""

    def stats(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"stats": [statistics_of(t) for t in b["__text"]], "y": b["y"], "aside": b["aside"]})

    known = labels.where(F.col(label).isin(0, 1)).select(F.col(key).alias("__key"), F.col(label).cast("double").alias("y"))
    known = known.where(usable.cast("boolean")) if usable is not None else known
    known = known.withColumn("aside", F.crc32(F.concat(F.lit("fold"), F.col("__key").cast("string")).cast("binary")) % 4 == 0)
    texts = docs.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))
    labelled = texts.join(small(known, LABEL_BYTES), "__key").select("__text", "y", "aside")  # only labelled texts are described
    rows = cut(labelled.mapInPandas(stats, "stats array<double>, y double, aside boolean"))
    rows = rows.coalesce(max(1, min(rows.rdd.getNumPartitions(), -(-rows.count() // FITTED_ROWS))))

    def moments(batches):
        total = np.zeros(2 * STATISTICS + 2)
        for b in batches:
            if len(b):
                x = np.stack(b["stats"].to_list())
                total += np.concatenate([x.sum(0), (x * x).sum(0), [len(x), b["y"].sum()]])
        yield pd.DataFrame({"i": [0], "values": [total]})

    rng = np.random.default_rng(seed)
    directions, phases = rng.normal(size=(STATISTICS, waves)) / width, rng.uniform(0, 2 * np.pi, waves)
    size = waves + STATISTICS + 1
    total = _summed(rows, moments, "i int, values array<double>").get(0, np.zeros(2 * STATISTICS + 2))
    n, positive = total[-2], total[-1]
    mean = total[:STATISTICS] / max(n, 1)
    scale = np.sqrt(np.maximum(total[STATISTICS:-2] / max(n, 1) - mean**2, 0))
    scale = np.where(scale < 1e-9, 1.0, scale)
    flat = QualityModel(mean, scale, directions, phases, np.zeros(size), np.array([0.0]), np.array([positive / n if n else 0.5]))
    if not n or positive in (0, n):
        return flat

    def gram(batches):
        total = np.zeros((size, size + 1))
        for b in batches:
            b = b[~b["aside"]]
            if len(b):
                z = fourier((np.stack(b["stats"].to_list()) - mean) / scale, directions, phases)
                total[:, :size] += z.T @ z
                total[:, size] += z.T @ b["y"].to_numpy()
        yield pd.DataFrame({"i": range(size), "values": list(total)})

    sums = _summed(rows, gram, "i int, values array<double>")
    whole = np.stack([sums[i] for i in range(size)])
    weights = np.linalg.solve(whole[:, :size] + ridge * max(n, 1) / size * np.eye(size), whole[:, size])
    grid = np.linspace(-0.5, 1.5, bins)

    def binned(batches):
        total = np.zeros((2, bins))
        for b in batches:
            b = b[b["aside"]]
            if len(b):
                raw = fourier((np.stack(b["stats"].to_list()) - mean) / scale, directions, phases) @ weights
                at = np.clip(np.searchsorted(grid, raw), 0, bins - 1)
                np.add.at(total[0], at, b["y"].to_numpy())
                np.add.at(total[1], at, 1)
        yield pd.DataFrame({"i": [0, 1], "values": list(total)})

    sums = _summed(rows, binned, "i int, values array<double>")
    filled = sums[1] > 0
    if not filled.any():
        return flat
    # One pseudo-observation at each end keeps the map inside (0, 1) where few rows fall.
    levels = pooled(np.concatenate([[0.0], sums[0][filled], [1.0]]), np.concatenate([[1.0], sums[1][filled], [1.0]]))
    return QualityModel(mean, scale, directions, phases, weights, np.concatenate([[-0.6], grid[filled], [1.6]]), levels)


def score(docs: DataFrame, model: QualityModel, text: str = "text", column: str = "quality_score") -> DataFrame:
    """docs with a score column between 0 and 1; one narrow pass."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a few hundred kB, fixed by the parameters

    def run(values: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for v in values:
            yield pd.Series(shared.value.score(np.stack([statistics_of(t) for t in v])) if len(v) else [], dtype="float64")

    return docs.withColumn(column, F.pandas_udf(run, "double")(F.col(text).cast("string")))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, key: str = "doc_id", text: str = "text", **settings) -> DataFrame:
    """Documents whose score reaches the threshold, with the columns of docs."""
    model = fit(docs, labels, fold(F.col("__key"), 5) != 0, key, text, **settings)
    rows, names = numbered(docs)
    return score(rows, model, names[text], "__score").where(F.col("__score") >= threshold).select(*renamed(names))
