"""I-Match fingerprints: hashes of randomised subsets of a mid-frequency lexicon, natively.

The lexicon holds the terms whose document frequency lies in a band of inverse document frequency.
The band's lower frequency is a share of all documents, so the lexicon has at most (mean distinct
terms per document) / share terms however many documents there are; that bound is checked before it
is broadcast. Each lexicon term belongs to some of a fixed number of random subsets, at several
sampling rates so that short and long texts both meet informative subsets. A text's distinct lexicon
terms are sorted (by their 64-bit hashes), and a fingerprint is, for each subset, the hash of the
sorted terms that belong to it.

Likeness of two fingerprints: the share of equal hashes among subsets that are not empty in both,
sparse levels first; two equal fingerprints have likeness one.

Cases: null text counts as empty; texts without lexicon terms share the empty fingerprint; equal
texts have equal fingerprints, and repeated rows all come back; very long texts are taken whole; an
empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut, words

#: (sampling rate's exponent of two, number of subsets).
LEVELS = ((2, 6), (5, 10), (8, 16))
SUBSETS = sum(n for _, n in LEVELS)
MAX_LEXICON = 4_000_000


def terms(text: Column) -> Column:
    return F.array_distinct(words(ascii_lower(text)))


def lexicon(docs: DataFrame, text: str = "text", least_share: float = 0.001, most_share: float = 0.2, least_docs: int = 2) -> DataFrame:
    """(term_hash, member): the band's terms by 64-bit hash, member a bit mask of the subsets each belongs to.

    Document frequencies are exact, over all rows; terms that share a 64-bit hash count together.
    """
    per_doc = docs.select(F.explode(terms(F.col(text))).alias("term")).select(F.xxhash64("term").alias("term_hash"))
    total = docs.count()
    low, high = max(least_docs, least_share * total), most_share * total
    kept = per_doc.groupBy("term_hash").agg(F.count("*").alias("df")).where((F.col("df") >= low) & (F.col("df") <= max(high, low)))
    member, bit = F.lit(0).cast("long"), 0
    for exponent, count in LEVELS:
        for _ in range(count):
            chosen = F.pmod(F.xxhash64(F.lit(101 + bit), F.col("term_hash")), F.lit(1 << exponent)) == 0
            member = member + F.when(chosen, F.lit(1 << bit).cast("long")).otherwise(F.lit(0).cast("long"))
            bit += 1
    return cut(kept.select("term_hash", member.alias("member")).where("member <> 0"))


def hashed_subsets(texts: DataFrame, known: DataFrame, keys: list[str], text: str = "text", carried: str | None = None) -> DataFrame:
    """(keys, carried, h0..hn, copies): per text the hash of its sorted terms in each subset, 0 for an empty one.

    Rows equal in their keys must hold the same text; copies says how many there are. Only hashes of
    terms travel, and none where the texts are dealt by some of the keys already.
    """
    known = F.broadcast(known) if known.count() <= MAX_LEXICON else known
    # What is carried goes with a text's first term only, so that the others stay narrow.
    also = [] if carried is None else [F.col(carried)]
    passed = [F.when(F.coalesce("__at", F.lit(0)) == 0, c).alias(carried) for c in also]
    exploded = texts.select(*keys, *also, F.posexplode_outer(terms(F.col(text))).alias("__at", "term")).select(*keys, *passed, (F.coalesce("__at", F.lit(0)) == 0).alias("__first"), F.xxhash64("term").alias("term_hash"))
    hit = exploded.join(known, "term_hash", "left")
    mine = F.collect_set(F.when(F.col("member").isNotNull(), F.struct("term_hash", "member")))
    summed = hit.groupBy(*keys).agg(F.sort_array(mine).alias("terms"), F.count_if("__first").alias("copies"), *[F.first(carried, ignorenulls=True).alias(carried) for _ in also])

    # The terms of each level's subsets are picked first, so that sparse subsets look at few.
    first, levels = 0, []
    for _, n in LEVELS:
        levels.append((f"level{first}", first, n))
        first += n

    def within(at: int, n: int) -> Column:
        return F.filter("terms", lambda t: t.member.bitwiseAND(F.lit(((1 << n) - 1) << at)) != 0)

    summed = summed.withColumns({level: within(at, n) for level, at, n in levels})

    def of(level: str, i: int) -> Column:
        chosen = F.filter(level, lambda t: F.getbit(t.member, F.lit(i)) == 1)
        # 32 bits, of which zero is kept for the empty set.
        hashed = F.transform(F.array(F.transform(chosen, lambda t: t.term_hash)), lambda s: F.when(F.size(s) > 0, F.greatest(F.lit(1).cast("long"), F.xxhash64(F.lit(i), s).bitwiseAND(F.lit(0xFFFFFFFF)))).otherwise(F.lit(0).cast("long")))
        return hashed[0].alias(f"h{i}")

    of_all = [of(level, i) for level, at, n in levels for i in range(at, at + n)]
    return summed.select(*keys, *also, *of_all, "copies")


def as_string(prefix: str = "") -> Column:
    return F.concat(*[F.lpad(F.lower(F.hex(F.col(f"{prefix}h{i}"))), 8, "0") for i in range(SUBSETS)])


def likeness(a: Column, b: Column, enough: int = 4) -> Column:
    """Share of equal subset hashes of two fingerprint strings, among the subsets not empty in both.

    Sparse subsets hold about one term of a text, so that their share estimates the overlap of the
    term sets; denser levels are added only until enough subsets count.
    """
    none = F.lit("0" * 8)
    pairs = F.transform(F.sequence(F.lit(1), F.lit(8 * SUBSETS - 7), F.lit(8)), lambda i: F.struct(F.substring(a, i, 8).alias("x"), F.substring(b, i, 8).alias("y")))

    def counted(found: Column) -> Column:
        """(used, same) of the levels from the sparsest to each."""
        out, at = [], SUBSETS
        for n in [n for _, n in LEVELS][::-1]:
            at -= n
            level = F.slice(found, at + 1, SUBSETS - at)
            out.append(F.struct(F.size(F.filter(level, lambda p: (p.x != none) | (p.y != none))).alias("used"), F.size(F.filter(level, lambda p: (p.x == p.y) & (p.x != none))).alias("same")))
        return F.array(*out)

    def settled(levels: Column) -> Column:
        told = F.coalesce(F.get(F.filter(levels, lambda x: x.used >= enough), F.lit(0)), F.element_at(levels, -1))
        return F.get(F.transform(F.array(told), lambda t: F.when(t.used > 0, t.same / t.used).otherwise(0.0)), F.lit(0))

    counts = F.get(F.transform(F.array(pairs), counted), F.lit(0))
    return F.when(a == b, 1.0).otherwise(F.get(F.transform(F.array(counts), settled), F.lit(0)))


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", **band) -> DataFrame:
    """(key, fingerprint) of every row; rows that repeat a key and a text come back as often as they occur."""
    texts = docs.select(F.col(key), F.sha2(F.coalesce(F.col(text).cast("string"), F.lit("")).cast("binary"), 256).alias("__h"), F.col(text).cast("string").alias("__text"))
    done = hashed_subsets(texts, lexicon(docs, text, **band), [key, "__h"], "__text")
    return done.select(key, as_string().alias("fingerprint"), "copies").select(key, "fingerprint", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select(key, "fingerprint")
