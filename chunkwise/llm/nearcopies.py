"""Groups of near copies: texts whose sets of word shingles have a Jaccard similarity of at least a bound.

A similarity of 0.8 leaves the 64-bit fingerprints of ``simhash`` up to a dozen bits apart; a ring of
64 bits has exact keys of five bits there, and its buckets would be paired with the square of the
corpus. Candidates therefore come from SimHash links (two bits) and from min-hash bands: a pair at
similarity 0.8 shares none of 20 bands of five with a chance of 0.0004, a closer one with less. Every
candidate is verified on the exact shingle sets, so no pair below the bound is ever linked.

Work: equal word sequences are one node. First each member of a bucket is compared with the bucket's
most connected member, which joins most of a dense group in linear work. What still lies in one bucket
but in different groups is then compared in full. Buckets of up to ``FEW`` members do so pair by pair.
Larger ones are cut into blocks: every member outside the bucket's largest group meets all others, a
pair of blocks to a task, whose shared shingles are counted by one matrix product. No pair is emitted
but those that link; none is dropped. Blocks outside the largest group still meet each other, so a large
bucket of texts just below the bound costs its square in products, not in rows.

Cases: null and blank texts are one node with an empty set; fewer words than a shingle make one
shingle of all of them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER_BYTES, components, cut
from .simhash import FINGERPRINT_BITS, links

BANDS, WIDTH = 20, 5
#: Members up to which a bucket is compared pair by pair, members aimed at per block beyond, and shingles counted at once.
FEW, BLOCK, COLUMNS = 48, 256, 1 << 14
_RNG = np.random.default_rng(23)
_FACTORS = _RNG.integers(1, 1 << 63, BANDS * WIDTH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADDED = _RNG.integers(0, 1 << 63, BANDS * WIDTH, dtype=np.uint64)


def split_words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(LOWER_BYTES).split()


def shingle_hashes(found: list[bytes], shingle: int) -> np.ndarray:
    """64-bit hashes of all shingles in order, repeats kept."""
    from xxhash import xxh64_digest

    if not found:
        return np.zeros(0, dtype=np.uint64)
    size = min(shingle, len(found))
    digests = b"".join([xxh64_digest(b" ".join(s), 42) for s in zip(*(found[i:] for i in range(size)), strict=False)])
    return np.frombuffer(digests, dtype=">u8").astype(np.uint64)


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Of two arrays without repeats; two empty ones are equal."""
    shared = len(np.intersect1d(a, b, assume_unique=True))
    return shared / (len(a) + len(b) - shared) if len(a) + len(b) else 1.0


def _fingerprint(hashes: np.ndarray) -> int:
    votes, step = np.zeros(FINGERPRINT_BITS, dtype=np.int64), 1 << 16
    for i in range(0, len(hashes), step):
        votes += np.unpackbits(hashes[i : i + step].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > len(hashes)).view(">i8")[0])


def _band_keys(distinct: np.ndarray) -> list[int]:
    from xxhash import xxh64_intdigest

    least = np.full(BANDS * WIDTH, np.iinfo(np.uint64).max, dtype=np.uint64)
    for i in range(0, len(distinct), 4096):
        part = distinct[i : i + 4096]
        part = part ^ (part >> np.uint64(31))
        mixed = part[:, None] * _FACTORS + _ADDED
        least = np.minimum(least, (mixed ^ (mixed >> np.uint64(29))).min(axis=0))
    return [xxh64_intdigest(row.tobytes(), b) - (1 << 63) for b, row in enumerate(least.reshape(BANDS, WIDTH))]


def described(rows: DataFrame, key: str, text: str, shingle: int) -> DataFrame:
    """(key, node, fp, bands) of each row; one narrow pass."""
    from xxhash import xxh64_intdigest

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for k, t in zip(batch["k"], batch["t"], strict=True):
                found = split_words(t)
                hashes = shingle_hashes(found, shingle)
                out.append((k, xxh64_intdigest(b" ".join(found), 11) - (1 << 63), _fingerprint(hashes), _band_keys(np.unique(hashes))))
            yield pd.DataFrame(out, columns=["k", "node", "fp", "bands"])

    kind = rows.schema[key].dataType.simpleString()
    picked = rows.select(F.col(key).alias("k"), F.col(text).cast("string").alias("t"))
    return picked.mapInPandas(run, f"k {kind}, node long, fp long, bands array<long>")


def verified(pairs: DataFrame, texts: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """The (u, v) of pairs whose shingle sets reach the similarity; texts: (node, t)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last, mine = None, None
        for batch in batches:
            hit = []
            for a, b in zip(batch["a"], batch["b"], strict=True):
                if a != last or mine is None:
                    last, mine = a, np.unique(shingle_hashes(split_words(a), shingle))
                hit.append(jaccard(mine, np.unique(shingle_hashes(split_words(b), shingle))) >= similarity)
            yield batch.loc[hit, ["u", "v"]]

    left = texts.select(F.col("node").alias("v"), F.col("t").alias("a"))
    right = texts.select(F.col("node").alias("u"), F.col("t").alias("b"))
    return pairs.join(right, "u").join(left, "v").select("u", "v", "a", "b").mapInPandas(run, "u long, v long")


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def shared_counts(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many elements each set of the left shares with each of the right, in slices of the elements both sides have."""
    a, b = (np.concatenate([*x, np.zeros(0, dtype=np.uint64)]) for x in (left, right))
    both = np.intersect1d(a, b)
    out = np.zeros((len(left), len(right)))
    for at in range(0, len(both), COLUMNS):
        some = both[at : at + COLUMNS]
        sides = []
        for sets in (left, right):
            m = np.zeros((len(sets), len(some)), dtype=np.float32)
            for i, x in enumerate(sets):
                m[i, np.searchsorted(some, np.intersect1d(x, some, assume_unique=True))] = 1
            sides.append(m)
        out += sides[0] @ sides[1].T
    return out


def linking(left: list[tuple], right: list[tuple], similarity: float) -> list[tuple[int, int]]:
    """Pairs (u, v) that join different groups: of (node, root, set) rows, enough of those at the similarity to connect all that they connect."""
    mine, other = [x[2] for x in left], [x[2] for x in right]
    shared = shared_counts(mine, other)
    sizes = np.array([len(x) for x in mine])[:, None] + np.array([len(x) for x in other])[None, :] - shared
    near = np.argwhere(np.where(sizes > 0, shared / np.maximum(sizes, 1), 1.0) >= similarity)
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    out = []
    for i, j in near:
        (u, x, _), (v, y, _) = left[i], right[j]
        x, y = find(x), find(y)
        if x != y:
            parent[max(x, y)] = min(x, y)
            out.append((max(u, v), min(u, v)))
    return out


def block_links(members: DataFrame, texts: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """The (u, v) that join groups within large buckets; members: (bucket, node, root), texts: (node, t)."""

    def sets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"node": b["node"], "set": [np.unique(shingle_hashes(split_words(t), shingle)).tobytes() for t in b["t"]]})

    counts = members.groupBy("bucket", "root").agg(F.count("*").alias("n"))
    main = counts.groupBy("bucket").agg(F.max(F.struct("n", "root")).alias("m"), F.sum("n").alias("all"))
    main = main.select("bucket", F.col("m.root").alias("main"), F.ceil(F.col("m.n") / BLOCK).alias("mains"), F.ceil((F.col("all") - F.col("m.n")) / BLOCK).alias("rests"))
    sided = members.join(main, "bucket").withColumn("rest", F.col("root") != F.col("main"))
    block = F.when(F.col("rest"), F.pmod(F.xxhash64("node", F.lit(3)), F.col("rests"))).otherwise(F.col("rests") + F.pmod(F.xxhash64("node", F.lit(3)), F.col("mains"))).cast("int")
    sided = sided.withColumn("block", block).withColumn("rests", F.col("rests").cast("int")).withColumn("blocks", (F.col("rests") + F.col("mains")).cast("int"))
    # Blocks are numbered with those outside the largest group first; a pair (i, j) has i <= j and i among those.
    met = F.when(F.col("rest"), F.sequence(F.lit(0), F.col("blocks") - 1)).otherwise(F.sequence(F.lit(0), F.col("rests") - 1))
    dealt = sided.select("bucket", "node", "root", "block", F.explode(met).alias("with")).select("bucket", "node", "root", "block", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"))
    hashed = cut(texts.join(members.select("node").distinct(), "node").mapInPandas(sets, "node long, set binary"))

    def run(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        rows = [[(int(n), int(r), np.frombuffer(x, dtype=np.uint64)) for n, r, x, at in zip(g["node"], g["root"], g["set"], g["block"], strict=True) if at == key[side]] for side in (1, 2)]
        return pd.DataFrame(linking(*rows, similarity), columns=["u", "v"]).astype("int64")

    return dealt.join(hashed, "node").groupBy("bucket", "i", "j").applyInPandas(run, "u long, v long")


def groups(rows: DataFrame, key: str, text: str, shingle: int = 5, similarity: float = 0.8, few: int = FEW) -> DataFrame:
    """(key, component_id) for every row, component_id the smallest key of its group."""
    marked = cut(described(rows, key, text, shingle))
    nodes = cut(marked.groupBy("node").agg(F.min("k").alias("first"), F.min("fp").alias("fp"), F.first("bands").alias("bands")))
    listed = nodes.select("node", F.posexplode("bands").alias("band", "key")).select("node", F.xxhash64(F.lit(-1), "band", "key").alias("bucket"))
    sized = cut(listed.join(listed.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1"), "bucket"))
    weights = sized.groupBy("node").agg(F.sum("n").alias("weight"))
    members = sized.join(weights, "node").select("bucket", "node", "n", F.struct(F.col("weight").alias("w"), F.xxhash64("node", "bucket").alias("h"), F.col("node").alias("v")).alias("by"))
    pivots = members.groupBy("bucket").agg(F.max("by").alias("p"))
    members = cut(members.drop("by").join(pivots.select("bucket", F.col("p.v").alias("v")), "bucket"))
    firsts = nodes.groupBy("fp").agg(F.min("node").alias("v"))
    same = nodes.join(firsts, "fp").select(F.col("node").alias("u"), "v")
    near = links(firsts.select("fp")).join(firsts.select(F.col("fp").alias("u"), F.col("v").alias("a")), "u").join(firsts.select(F.col("fp").alias("v"), F.col("v").alias("b")), "v").select(F.col("a").alias("u"), F.col("b").alias("v"))
    tried = cut(_ordered(members.select(F.col("node").alias("u"), "v").unionByName(same).unionByName(near)))
    asked = tried.select(F.explode(F.array("u", "v")).alias("node")).unionByName(members.select("node")).distinct()
    of = marked.select("node", "k").join(asked, "node").groupBy("node").agg(F.min("k").alias("k"))
    texts = rows.select(F.col(key).alias("k"), F.col(text).cast("string").alias("t")).join(of, "k").dropDuplicates(["node"])
    texts = cut(texts.select("node", "t"))
    edges = cut(verified(tried, texts, shingle, similarity))
    placed = members.select("bucket", "node", "n").join(components(edges), "node", "left").select("bucket", "node", "n", F.coalesce("root", "node").alias("root"))
    mixed = placed.groupBy("bucket").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("bucket")
    placed = cut(placed.join(mixed, "bucket"))
    small = placed.where(F.col("n") <= few)
    left, right = small.select("bucket", F.col("node").alias("u"), F.col("root").alias("x")), small.select("bucket", F.col("node").alias("v"), F.col("root").alias("y"))
    pairs = _ordered(left.join(right, "bucket").where("u > v and x <> y").select("u", "v")).join(tried, ["u", "v"], "left_anti")
    more = verified(pairs, texts, shingle, similarity).unionByName(block_links(placed.where(F.col("n") > few), texts, shingle, similarity))
    rooted = components(edges.unionByName(more))
    named = nodes.select("node", "first").join(rooted, "node", "left").select("node", "first", F.coalesce("root", "node").alias("root"))
    named = named.join(named.groupBy("root").agg(F.min("first").alias("component_id")), "root").select("node", "component_id")
    return marked.select("k", "node").join(named, "node").select(F.col("k").alias(key), "component_id")
