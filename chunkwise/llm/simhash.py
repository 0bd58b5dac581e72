"""SimHash near-duplicate grouping with pigeonring candidate filtering.

A fingerprint is a 64-bit majority vote over the XXH64 values of a text's word shingles. Two texts
link when their fingerprints differ in at most two bits; groups are the components of those links.

Candidates: the 64 bits form a ring of segments. If two fingerprints differ in at most k bits, some
rotation has a chain of consecutive segments whose cumulative difference after l segments never
exceeds l*k/m. The leading part of each chain has a budget below one, so it must agree exactly and
serves as an equi-join key; the rest of the chain is tested before the full Hamming distance.

Bounds: one row per distinct fingerprint and rotation. A bucket with more than ``bucket_limit``
distinct fingerprints is never paired; its rows are keyed by every value one free bit away instead,
which finds the same links in linear space (two fingerprints differ in at most two bits exactly when
they share such a value) and holds at most 64 rows a key.

Cases: null and blank texts have fingerprint zero and link like any other; fewer words than a
shingle make one shingle of all of them; an empty table gives an empty result; repeated rows all
come back with the same component; a null doc_id takes part but never names a component unless the
whole component has none; other columns are ignored, or kept as they are where documents come back,
whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWER_BYTES, components, cut, numbered, renamed

FINGERPRINT_BITS = 64
LINK_BITS = 2


def fingerprint_of(text: str | None, shingle: int = 3) -> int:
    """Unsigned fingerprint of one text."""
    import numpy as np
    from xxhash import xxh64_digest

    found = (text or "").encode("utf-8", "surrogatepass").translate(LOWER_BYTES).split()
    if not found:
        return 0
    size = min(shingle, len(found))
    votes, total, step = np.zeros(FINGERPRINT_BITS, dtype=np.int64), len(found) - size + 1, 1 << 16
    for start in range(0, total, step):
        part = found[start : min(start + step, total) + size - 1]
        digests = b"".join([xxh64_digest(b" ".join(s), 42) for s in zip(*(part[i:] for i in range(size)), strict=False)])
        votes += np.unpackbits(np.frombuffer(digests, dtype=np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(votes * 2 > total).tobytes(), "big")


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = 3) -> DataFrame:
    """(key, fp): one signed 64-bit fingerprint per row; one narrow pass, no shuffle."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            values = [fingerprint_of(t, shingle) for t in batch["__text"]]
            yield pd.DataFrame({"__key": batch["__key"], "fp": [v - (1 << 64) if v >> 63 else v for v in values]})

    kind = docs.schema[key].dataType.simpleString()
    picked = docs.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))
    return picked.mapInPandas(run, f"__key {kind}, fp long").withColumnRenamed("__key", key)


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def segment_masks(segments: int) -> list[int]:
    """Bit masks of the ring's segments, as even in width as 64 allows."""
    edges = [round(i * FINGERPRINT_BITS / segments) for i in range(segments + 1)]
    return [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:], strict=False)]


def key_masks(segments: int, bits: int = LINK_BITS) -> list[int]:
    """Per rotation: the mask of the chain's leading segments, whose budget is below one."""
    masks = segment_masks(segments)
    exact = max(x for x in range(1, segments + 1) if x * bits // segments == 0)
    return [sum(masks[(r + j) % segments] for j in range(exact)) for r in range(segments)]


def chain_holds(rotation: Column, a: Column, b: Column, segments: int, bits: int = LINK_BITS) -> Column:
    """Every prefix of the chain that starts at this rotation stays within its share of the budget."""
    masks, differ, out = segment_masks(segments), a.bitwiseXOR(b), None
    for r in range(segments):
        held, mask, budget = F.lit(True), 0, -1
        for length in range(1, segments + 1):
            mask |= masks[(r + length - 1) % segments]
            if (now := length * bits // segments) >= 0:
                held, budget = held & (F.bit_count(differ.bitwiseAND(F.lit(_signed(mask)))) <= now), now
        out = F.when(rotation == r, held) if out is None else out.when(rotation == r, held)
    return out


def links(fps: DataFrame, segments: int = 5, bucket_limit: int = 64) -> DataFrame:
    """Edges (u, v) that join distinct fingerprints of column fp into the link components.

    Ordinary buckets give every link; oversized ones give a spanning part of theirs (same components).
    """
    keys = key_masks(segments)
    rotated = fps.select("fp", F.explode(F.array(*[F.struct(F.lit(r).alias("rot"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("key")) for r, m in enumerate(keys)])).alias("k")).select("fp", "k.rot", "k.key")
    sizes = rotated.groupBy("rot", "key").agg(F.count("*").alias("n")).where("n > 1")
    shared = cut(rotated.join(sizes, ["rot", "key"]))
    small = shared.where(F.col("n") <= bucket_limit).select("rot", "key", "fp")
    pairs = small.withColumnRenamed("fp", "u").join(small.withColumnRenamed("fp", "v"), ["rot", "key"]).where("u < v")
    pairs = pairs.where(chain_holds(F.col("rot"), F.col("u"), F.col("v"), segments) & (F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= LINK_BITS)).select("u", "v")
    near = None
    for r, m in enumerate(keys):
        free = [1 << b for b in range(FINGERPRINT_BITS) if not m >> b & 1]
        near = (F.when if near is None else near.when)(F.col("rot") == r, F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(_signed(b))) for b in free]))
    large = shared.where(F.col("n") > bucket_limit).select("rot", "fp", F.explode(near).alias("mid"))
    stars = large.groupBy("rot", "mid").agg(F.collect_set("fp").alias("near")).where(F.size("near") > 1)
    stars = stars.select(F.array_min("near").alias("v"), F.explode("near").alias("u")).where("u <> v").select("u", "v")
    return pairs.unionByName(stars).distinct()


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = 3, segments: int = 5, bucket_limit: int = 64) -> DataFrame:
    """One row per document: key, fingerprint (16 hex digits), component_id (smallest key of its group)."""
    marked = cut(fingerprints(docs, key, text, shingle))
    distinct = cut(marked.groupBy("fp").agg(F.min(key).alias("first")))
    rooted = distinct.join(components(links(distinct.select("fp"), segments, bucket_limit)), F.col("fp") == F.col("node"), "left")
    rooted = rooted.select("fp", "first", F.coalesce("root", "fp").alias("root"))
    named = rooted.join(rooted.groupBy("root").agg(F.min("first").alias("component_id")), "root").select("fp", "component_id")
    return marked.join(named, "fp").select(F.col(key), F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one_per_group(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float | None = None, **settings: int) -> DataFrame:
    """The document of each group with the smallest key, once, with the columns of docs.

    Groups are those of near fingerprints, or with a similarity those of ``nearcopies``.

    Rows that repeat a key with the same text come back once. Rows without a key cannot be named by
    a group; of those, one per distinct text stays.
    """
    rows, names = numbered(docs)
    key, text = names[key], names[text]
    keyed = rows.where(F.col(key).isNotNull())
    if similarity is None:
        groups = near_duplicates(keyed, key, text, **settings)
    else:
        from . import nearcopies

        groups = nearcopies.groups(keyed, key, text, similarity=similarity, **settings)
    kept = groups.where(F.col(key) == F.col("component_id")).select(key).distinct()
    named = rows.join(kept, key, "left_semi").withColumn("__text_hash", F.xxhash64(text)).dropDuplicates([key, "__text_hash"])
    nameless = rows.where(F.col(key).isNull()).dropDuplicates([text])
    return named.drop("__text_hash").unionByName(nameless).select(*renamed(names))
