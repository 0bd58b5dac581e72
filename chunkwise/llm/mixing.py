"""Temperature mixing of sources to target weights.

Source weights are token shares raised to an exponent and normalised. The exponent is found by
bisection: the one whose source distribution has the target entropy. By default that closes half of
the gap between the natural entropy and the largest; an exponent below one flattens, one above
sharpens. Where meeting it would repeat a source more often than a limit, the exponent stops at the
limit; with one source, or sources of equal size, no exponent changes anything. Weights become token budgets; each
source realises its budget as whole passes plus part of one more. A pass is a permutation of the
source's blocks, and of the rows within a block, both by seeded hashes; the last pass ends at the
first row, in that order, with which the budget is met.

Scale: token counts are summed per (source, block) with map-side combining; only blocks in which a
source's last pass ends are ordered row by row. The sums of a bisection step are taken over the exact
sizes, on the driver or, beyond ``BROADCAST_SOURCES`` sources, by an aggregation. Each source's plan is one row, joined by broadcast up
to ``BROADCAST_SOURCES`` sources and by a shuffle beyond. Texts are never shuffled.

Cases: a null source is a source of its own; null and blank texts have no tokens, and are taken in
passes like any other row; equal rows share their place and are taken together; sources without
tokens keep one pass; an empty table gives an empty result; other columns pass through whatever their
names, but columns of the names a mix adds (``mix_pass``, ``mix_turn``, ``mix_place``) give way to them.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, numbered, renamed

BROADCAST_SOURCES = 50_000
BLOCK_BITS = 12


@dataclass(frozen=True)
class MixTarget:
    """Aim of a mix: the entropy of the weights over sources with tokens.

    entropy_share: a share of the largest possible entropy. Otherwise gap_share: so much of the gap
    between the natural entropy and the largest one is closed, which some exponent meets on any
    corpus. Neither: as flat as repetition allows.
    """

    entropy_share: float | None = None
    gap_share: float | None = 0.5
    max_repeats: float = 2.0
    budget_share: float = 1.0
    seed: int = 17


@dataclass(frozen=True)
class Shares:
    """Natural shares of the sources with tokens; sums(a) gives the sums of share**a and of share**a * log(share)."""

    live: int
    least: float
    most: float
    sums: Callable[[float], tuple[float, float]]


def shares_of(sizes: list[tuple[int, int]]) -> Shares:
    """From (tokens, number of sources of that size)."""
    tokens, n = np.array(sizes, dtype=float).reshape(-1, 2)[np.array([t > 0 for t, _ in sizes], dtype=bool)].T
    share = tokens / max((tokens * n).sum(), 1.0)
    logs = np.log(share)

    def sums(a: float) -> tuple[float, float]:
        raised = n * np.exp(a * logs)
        return float(raised.sum()), float((raised * logs).sum())

    return Shares(int(n.sum()), share.min(initial=1.0), share.max(initial=0.0), sums)


def shares_in(listed: DataFrame) -> Shares:
    """The same from a table (tokens, n), each pair of sums by one aggregation."""
    listed = listed.where("tokens > 0")
    live, whole, least, most = listed.agg(F.sum("n"), F.sum(F.col("tokens") * F.col("n")), F.min("tokens"), F.max("tokens")).first()
    log = F.log(F.col("tokens") / F.lit(float(whole or 1)))

    def sums(a: float) -> tuple[float, float]:
        raised = F.col("n") * F.exp(F.lit(a) * log)
        return tuple(x or 0.0 for x in listed.agg(F.sum(raised), F.sum(raised * log)).first())

    return Shares(live or 0, (least or 0) / (whole or 1), (most or 0) / (whole or 1), sums)


def exponent_of(shares: Shares, target: MixTarget) -> float:
    """The exponent that meets the target's entropy, or the last one towards it that repeats no source beyond the limit.

    Below one where the corpus is more uneven than asked, above one where it is more even. Sources of
    equal size have one entropy at every exponent and keep it.
    """
    if shares.live < 2 or shares.most - shares.least <= 1e-15:
        return 1.0
    least, most = math.log(shares.least), math.log(shares.most)

    def measured(a: float) -> tuple[float, float]:
        """Entropy, and the most any source is repeated: the smallest one below an exponent of one, the largest above."""
        total, logged = shares.sums(a)
        repeats = target.budget_share * math.exp((a - 1) * (least if a < 1 else most)) / total
        return math.log(total) - a * logged / total, repeats

    natural, largest = measured(1.0)[0], math.log(shares.live)
    wanted = largest
    if target.entropy_share is not None:
        wanted = target.entropy_share * largest
    elif target.gap_share is not None:
        wanted = natural + target.gap_share * (largest - natural)
    limit = max(target.max_repeats, target.budget_share) + 1e-12

    def allowed(a: float) -> bool:
        entropy, repeats = measured(a)
        return repeats <= limit and (entropy <= wanted + 1e-12 if natural <= wanted else entropy >= wanted - 1e-12)

    good, bad = 1.0, 0.0
    if natural > wanted:
        bad = 2.0
        while bad < 1024 and allowed(bad):
            good, bad = bad, 2 * bad
    if allowed(bad):
        return bad
    for _ in range(60):
        mid = (good + bad) / 2
        good, bad = (mid, bad) if allowed(mid) else (good, mid)
    return good


def exponent_for(tokens: list[int], target: MixTarget) -> float:
    return exponent_of(shares_of([(t, 1) for t in tokens]), target)


def token_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text.cast("string"), F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def _placed(docs: DataFrame, source: str, key: str, text: str, seed: int) -> DataFrame:
    """Adds __tokens, __place (a seeded permutation value) and __block (its leading bits)."""
    place = F.xxhash64(F.lit(seed), F.col(key), F.col(source))
    out = docs.withColumn("__tokens", token_count(F.col(text))).withColumn("__place", place)
    return out.withColumn("__block", F.shiftrightunsigned("__place", 64 - BLOCK_BITS).cast("int"))


def _turn(block: Column, of_pass: Column, seed: int) -> Column:
    """Rank value of a block in one pass's permutation."""
    return F.xxhash64(F.lit(seed), of_pass, block)


def plan(docs: DataFrame, target: MixTarget | None = None, source: str = "source", key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per source: tokens, weight, budget, full passes, and where its last pass ends (end_turn, end_place)."""
    target = target or MixTarget()
    placed = _placed(docs.select(source, key, text), source, key, text, target.seed).select(F.col(source).alias("source"), "__block", "__place", "__tokens")
    placed = cut(placed)
    blocks = placed.groupBy("source", "__block").agg(F.sum("__tokens").alias("tokens"))
    blocks = cut(blocks)
    totals = cut(blocks.groupBy("source").agg(F.sum("tokens").alias("tokens")))
    found = totals.count()
    listed = totals.groupBy("tokens").agg(F.count("*").alias("n"))
    if found <= BROADCAST_SOURCES:
        shares = shares_of([(r["tokens"], r["n"]) for r in listed.collect()])
    else:
        shares = shares_in(cut(listed))
    whole = float(totals.agg(F.sum("tokens")).first()[0] or 1)
    exponent = exponent_of(shares, target)
    raw_total = shares.sums(exponent)[0] or 1.0
    weight = F.when(F.col("tokens") > 0, F.pow(F.col("tokens") / F.lit(whole), F.lit(exponent)) / F.lit(raw_total)).otherwise(0.0)
    budgets = totals.withColumn("exponent", F.lit(exponent)).withColumn("weight", weight)
    budgets = budgets.withColumn("budget", F.floor(F.col("weight") * F.lit(target.budget_share * whole) + 1e-6))
    budgets = budgets.withColumn("passes", F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens"))).otherwise(F.lit(1)).cast("long"))
    budgets = budgets.withColumn("rest", F.when(F.col("tokens") > 0, F.col("budget") - F.col("passes") * F.col("tokens")).otherwise(F.lit(0)))
    # Blocks in the order of the last pass: at most 2**BLOCK_BITS a source, whatever the number of rows.
    left = blocks.withColumnRenamed("tokens", "block_tokens").alias("a")
    ordered = left.join(budgets.where("rest > 0").alias("b"), F.col("a.source").eqNullSafe(F.col("b.source"))).select("a.source", "__block", "block_tokens", "rest", "passes")
    ordered = ordered.withColumn("turn", _turn(F.col("__block"), F.col("passes"), target.seed))
    before = F.sum("block_tokens").over(Window.partitionBy("source").orderBy("turn", "__block").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("block_tokens")
    ending = ordered.withColumn("before", before).where("before < rest and before + block_tokens >= rest and block_tokens > 0")
    rows = placed.alias("a").join(ending.alias("b"), F.col("a.source").eqNullSafe(F.col("b.source")) & (F.col("a.__block") == F.col("b.__block"))).select("a.source", "a.__block", "__place", "__tokens", "before", "rest", "turn")
    rows = rows.groupBy("source", "__block", "__place", "before", "rest", "turn").agg(F.sum("__tokens").alias("t"))
    upto = F.sum("t").over(Window.partitionBy("source", "__block").orderBy("__place").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    ends = rows.withColumn("upto", F.col("before") + upto).where("upto >= rest").groupBy("source").agg(F.min("__place").alias("end_place"), F.first("turn").alias("end_turn"), F.first("__block").alias("end_block"))
    out = budgets.alias("a").join(ends.alias("b"), F.col("a.source").eqNullSafe(F.col("b.source")), "left").select("a.*", "b.end_turn", "b.end_block", "b.end_place")
    out = cut(out)
    return F.broadcast(out) if found <= BROADCAST_SOURCES else out


def mix(docs: DataFrame, target: MixTarget | None = None, source: str = "source", key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs repeated to the target weights, with mix_pass (from 0), mix_turn and mix_place: ordering by these three gives each source's block permutations."""
    target = target or MixTarget()
    docs, names = numbered(docs)
    source, key, text = names[source], names[key], names[text]
    plans = plan(docs, target, source, key, text).select(F.col("source").alias("__s"), "passes", "end_turn", "end_block", "end_place")
    place = F.xxhash64(F.lit(target.seed), F.col(key), F.col(source))
    block = F.shiftrightunsigned(place, 64 - BLOCK_BITS).cast("int")
    rows = docs.withColumn("__place", place).withColumn("__block", block).join(plans, F.col(source).eqNullSafe(F.col("__s")))
    turn = _turn(F.col("__block"), F.col("passes"), target.seed)
    in_last = F.col("end_turn").isNotNull() & ((turn < F.col("end_turn")) | ((turn == F.col("end_turn")) & ((F.col("__block") < F.col("end_block")) | ((F.col("__block") == F.col("end_block")) & (F.col("__place") <= F.col("end_place"))))))
    copies = F.col("passes") + F.when(in_last, 1).otherwise(0)
    out = rows.withColumn("__copies", copies).where("__copies > 0").withColumn("mix_pass", F.explode(F.sequence(F.lit(0).cast("long"), F.col("__copies") - 1)))
    out = out.withColumn("mix_turn", _turn(F.col("__block"), F.col("mix_pass"), target.seed)).withColumn("mix_place", F.col("__place"))
    return out.select(*renamed(names, ("mix_pass", "mix_turn", "mix_place")), "mix_pass", "mix_turn", "mix_place")
