"""Katz backoff language model of any order, trained and applied in packed blocks.

Training counts use Good-Turing discounts up to ``top`` occurrences; n-grams seen fewer than ``least``
times are given back to the lower order. Backoff weights are normalised exactly: for every context the
kept n-grams' probabilities and the weighted lower-order rest sum to one, and the lowest order sums to
one over the training vocabulary, the end mark and one unknown word.

    p(w | c) = d(r) r / (N(c) + z(c))   if the n-gram is kept (r >= least training counts)
             = a(c) p(w | c')           otherwise, c' the context without its first word,
                                        a(c) = (1 - sum kept p(w | c)) / (1 - sum kept p(w | c'))
    p(w)     = d1(r) r / T              for known words; the rest of the mass is the unknown word's

z(c) is one where no discount applies to any kept n-gram of a context that has no other, so that
some mass is always left. Contexts never seen back off with weight one. Contexts do not reach beyond a
text; a text's first words have start marks before them.

Scale: rows are not tokens. A block packs some millions of tokens as numbers with its own word list;
blocks send their distinct words and n-grams (64-bit hashes, sorted) to hash partitions of the count
tables, partitions add the counts over blocks and answer each block in its own order, order by order. An
n-gram that holds a word or shorter n-gram which no other block has is the block's alone: its count is
known there and never sent, and the weight of a context that is a block's alone is worked out there. For
the rest, the first block that has an n-gram speaks for it in its context's sums, where some block may
need them, and blocks are told the weights of the contexts they need: those in which they back off, and
those of more than ``top`` counts in which they see no discount. Blocks and answers are dealt by the
block's number as they are checkpointed, so that no later step shuffles them. Memory is
bounded by block and partition size; counts, discounts and weights cover all training texts. Nothing but
the counts of counts reaches the driver.

Cases: null text counts as empty (its only token is the end mark); a null doc_id is in no held-out
fold; repeated rows count as often as they occur; an empty table gives an empty result; without
training rows every token is the unknown word; extra columns are ignored.
"""

from __future__ import annotations

import itertools
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWER_BYTES, cut_by, dropping_shuffles

BLOCK_TOKENS = 2_000_000
START = np.uint64(1)
END_HASH = np.uint64(2)
#: Answers of this kind and above hold the weights of an order's contexts.
WEIGHTS = 100
SENT = "part int, block long, kind int, words binary, counts binary"
SUMS = "part int, block long, needs boolean, words binary, counts binary, kept binary, lower binary"
ANSWER = "block long, part int, kind int, body binary, stats array<long>"
PACKED = "block long, docs binary, words binary, places binary, tokens binary, n_tokens long"
SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _press(data: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(data)


def _loosen(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def pack(a: np.ndarray) -> bytes:
    return _press(np.ascontiguousarray(a).tobytes())


def unpack(data: bytes, kind) -> np.ndarray:
    return np.frombuffer(_loosen(data), dtype=kind)


def pack_sorted(a: np.ndarray) -> bytes:
    """Sorted 64-bit numbers as byte planes of their differences."""
    steps = np.diff(a, prepend=np.uint64(0)).astype(np.uint64)
    return _press(np.ascontiguousarray(steps.view(np.uint8).reshape(-1, 8).T).tobytes())


def unpack_sorted(data: bytes) -> np.ndarray:
    planes = np.frombuffer(_loosen(data), dtype=np.uint8).reshape(8, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).reshape(-1).view(np.uint64), dtype=np.uint64)


def numbered_first(a: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct values, place of the first of each, each element's number), in order of first use."""
    number, distinct = pd.factorize(a)
    first = np.empty(len(distinct), dtype=np.int64)
    first[number[::-1]] = np.arange(len(a))[::-1]
    return np.asarray(distinct, dtype=a.dtype), first, number


def mixed(context: np.ndarray, word: np.ndarray) -> np.ndarray:
    """The hash of an n-gram from its context's and its last word's."""
    x = (context ^ (context >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + word * np.uint64(0xC2B2AE3D27D4EB4F)
    return x ^ (x >> np.uint64(32))


@dataclass(frozen=True)
class Discounts:
    """Good-Turing discounts of one order, for counts 0..top; above top there is none."""

    ratio: tuple[float, ...]

    def __call__(self, counts: np.ndarray) -> np.ndarray:
        table = np.array([*self.ratio, 1.0])
        return table[np.minimum(counts, len(table) - 1).astype(np.int64)]


def good_turing(counts_of_counts: list[int], top: int, least: int = 1) -> Discounts:
    """Katz's renormalised Good-Turing ratios from n_1..n_(top+1); counts below least get none of the mass.

    Where the counts of counts do not support a ratio in (0, 1), an absolute discount stands in.
    """
    n = [0, *counts_of_counts]
    tail = (top + 1) * n[top + 1] / n[1] if n[1] else 1.0
    plain = n[1] / (n[1] + 2 * n[2]) if n[1] + n[2] else 0.5
    out = [0.0]
    for r in range(1, top + 1):
        raw = (r + 1) * n[r + 1] / (r * n[r]) if n[r] else 1.0
        d = (raw - tail) / (1 - tail) if tail < 1 else 1.0
        d = d if 0 < d < 1 else 1 - min(0.9, max(plain, 0.1)) / r if r > 1 else 1 - min(0.9, max(plain, 0.1))
        out.append(d if r >= least else 0.0)
    return Discounts(tuple(out))


@dataclass(frozen=True)
class Level:
    """A block's n-grams of one order. Contexts of order two are its words, of higher orders the n-grams of the order below and a start."""

    context: np.ndarray  # of each token
    context_hash: np.ndarray
    grams: np.ndarray  # distinct context << 32 | word
    hashes: np.ndarray
    place: np.ndarray  # each token's n-gram
    sample: np.ndarray  # a token of each n-gram
    counts: np.ndarray  # in training texts
    held: np.ndarray  # whether held-out texts have it

    @property
    def gram_context(self) -> np.ndarray:
        return (self.grams >> np.uint64(32)).astype(np.int64)


class Block:
    """Tokens of a run of documents: words are numbered by their sorted hashes; each text is START, words, END."""

    def __init__(self, row):
        docs = unpack(row["docs"], np.int64).reshape(3, -1)
        self.ids, self.fold, self.sizes = docs
        self.hashes = unpack_sorted(row["words"])
        self.tokens = _unplanes32(row["places"])[_unplanes32(row["tokens"])]
        self.start = int(np.searchsorted(self.hashes, START))
        starts = np.concatenate([[0], np.cumsum(self.sizes)[:-1]]).astype(np.int64)
        self.first = np.zeros(len(self.tokens), dtype=bool)
        self.first[starts] = True
        self.owner = np.repeat(np.arange(len(self.sizes)), self.sizes)
        self.train = (self.fold == 0)[self.owner]

    def levels(self, order: int) -> list[Level]:
        """Orders two and up."""
        out: list[Level] = []
        context = np.empty(len(self.tokens), dtype=np.int64)
        before, context_hash, start = self.tokens, self.hashes, self.start
        for n in range(2, order + 1):
            context = np.empty(len(self.tokens), dtype=np.int64)
            context[1:] = before[:-1]
            context[self.first] = start
            joint = context.astype(np.uint64) << np.uint64(32) | self.tokens.astype(np.uint64)
            grams, sample, place = numbered_first(joint)
            hashes = mixed(context_hash[(grams >> np.uint64(32)).astype(np.int64)], self.hashes[(grams & np.uint64(0xFFFFFFFF)).astype(np.int64)])
            counts = np.bincount(place, weights=self.train, minlength=len(grams)).astype(np.int64)
            held = np.bincount(place, weights=~self.train, minlength=len(grams)) > 0
            out.append(Level(context, context_hash, grams, hashes, place, sample, counts, held))
            before, start = place, len(grams)
            context_hash = np.concatenate([hashes, np.array([START + np.uint64(n)], dtype=np.uint64)])
        return out


def tokenised(docs: DataFrame, held: Column, key: str, text: str) -> DataFrame:
    """Blocks (block, docs, words, tokens); one narrow pass."""
    from pyspark import TaskContext
    from xxhash import xxh64_digest, xxh64_intdigest

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        task, done = TaskContext.get().partitionId(), []
        names = numbering()
        ids, folds, sizes, tokens, held_tokens = [], [], [], [], 0

        def block() -> pd.DataFrame:
            listed = np.frombuffer(b"".join([xxh64_digest(w, 7) for w in names]), dtype=">u8").astype(np.uint64)
            listed = np.maximum(listed, np.uint64(64))  # the first few values are marks
            every = np.unique(np.concatenate([[START, END_HASH], listed]).astype(np.uint64))
            order = np.concatenate([np.searchsorted(every, [END_HASH]), np.searchsorted(every, listed)]).astype(np.uint32)
            got = np.concatenate(tokens)
            doc_rows = np.array([ids, folds, sizes], dtype=np.int64)
            done.append(1)
            number = xxh64_intdigest(f"{task}:{len(done)}".encode() + doc_rows.tobytes(), 1) >> 1
            out = pd.DataFrame({"block": [number], "docs": [pack(doc_rows)], "words": [pack_sorted(every)], "places": [_planes32(order)], "tokens": [_planes32(got)], "n_tokens": [len(got)]})
            for x in (ids, folds, sizes, tokens):
                x.clear()
            return out

        for b in batches:
            for k, h, t in zip(b["k"], b["h"], b["t"], strict=True):
                found = (t or "").encode("utf-8", "surrogatepass").translate(LOWER_BYTES).split()
                numbers = np.empty(len(found) + 1, dtype=np.uint32)
                numbers[:-1] = [names[w] for w in found]
                numbers[-1] = 0
                ids.append(MISSING if pd.isna(k) else int(k))
                folds.append(int(h))
                sizes.append(len(numbers))
                tokens.append(numbers)
                held_tokens += len(numbers)
                if held_tokens >= BLOCK_TOKENS:
                    yield block()
                    names, held_tokens = numbering(), 0
        if ids:
            yield block()

    picked = docs.select(F.col(key).cast("long").alias("k"), F.coalesce(held, F.lit(False)).cast("int").alias("h"), F.col(text).cast("string").alias("t"))
    return picked.mapInPandas(run, PACKED)


MISSING = -(1 << 63)


def numbering() -> defaultdict:
    """Words to numbers from one, in order of first use; frequent words so get small numbers, which pack well."""
    return defaultdict(itertools.count(1).__next__)


def _planes32(a: np.ndarray) -> bytes:
    return _press(np.ascontiguousarray(a.astype(np.uint32).view(np.uint8).reshape(-1, 4).T).tobytes())


def _unplanes32(data: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(_loosen(data), dtype=np.uint8).reshape(4, -1).T).reshape(-1).view(np.uint32)


def _part(hashes: np.ndarray, parts: int) -> np.ndarray:
    """Hash partition by the upper bits, so that a sorted list falls into runs."""
    return ((hashes >> np.uint64(40)) * np.uint64(parts) >> np.uint64(24)).astype(np.int64)


def _runs(where: np.ndarray) -> Iterator[tuple[int, slice]]:
    """(value, slice) of each run of a sorted array."""
    if len(where):
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(where)) + 1, [len(where)]])
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            yield int(where[a]), slice(a, b)


def _planes(a: np.ndarray) -> bytes:
    return _press(np.ascontiguousarray(a.astype(np.uint64).view(np.uint8).reshape(-1, 8).T).tobytes())


def _unplanes(data: bytes) -> np.ndarray:
    planes = np.frombuffer(_loosen(data), dtype=np.uint8).reshape(8, -1)
    return np.ascontiguousarray(planes.T).reshape(-1).view(np.uint64).astype(np.int64)


def _emitted(rows: Iterator[tuple], schema: str, most: int = 8_000_000) -> Iterator[pd.DataFrame]:
    """Rows as frames of a bounded number of bytes."""
    names, out, held = [c.split()[0] for c in schema.split(", ")], [], 0
    for r in rows:
        out.append(r)
        held += 64 + sum(len(x) for x in r if isinstance(x, bytes))
        if held > most:
            yield pd.DataFrame(out, columns=names)
            out, held = [], 0
    if out:
        yield pd.DataFrame(out, columns=names)


def word_requests(packed: DataFrame, parts: int) -> DataFrame:
    """Distinct words (kind 1) of each block with their training counts, by partition."""

    def of(row) -> Iterator[tuple]:
        b = Block(row)
        counts = np.bincount(b.tokens, weights=b.train, minlength=len(b.hashes)).astype(np.int64)
        counts[b.start] = int((b.fold == 0).sum())
        for p, s in _runs(_part(b.hashes, parts)):
            yield p, row["block"], 1, pack_sorted(b.hashes[s]), _planes32(counts[s])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for _, row in batch.iterrows():
                yield from _emitted(of(row), SENT)

    return packed.mapInPandas(run, SENT)


def gram_requests(packed: DataFrame, answered: DataFrame, parts: int, n: int, top: int) -> DataFrame:
    """N-grams (kind n) that other blocks may have too, with their training counts doubled, plus one where a held-out text has it, by partition.

    One row of kind -n has the counts of counts of the n-grams that are the block's alone.
    """

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        rows = []
        for _, row in left.iterrows():
            known = Known(Block(row), right, None, n, answered_to=n - 1)
            level, sent = known.levels[-1], known.sent(n)
            at = np.flatnonzero(sent)
            at = at[np.argsort(level.hashes[at])]
            hashes, counts = level.hashes[at], 2 * level.counts[at] + level.held[at]
            rows += [(p, row["block"], n, pack_sorted(hashes[s]), _planes32(counts[s])) for p, s in _runs(_part(hashes, parts))]
            rows.append((row["block"] % parts, row["block"], -n, b"", _planes32(_spectrum(level.counts[~sent], top))))
        return pd.DataFrame(rows, columns=[c.split()[0] for c in SENT.split(", ")])

    return packed.groupBy("block").cogroup(answered.groupBy("block")).applyInPandas(run, SENT)


def _spectrum(counts: np.ndarray, top: int) -> np.ndarray:
    """Counts of counts 1..top+1."""
    return np.bincount(np.minimum(counts, top + 2), minlength=top + 3)[1 : top + 2].astype(np.int64)


def answers(sent: DataFrame, top: int) -> DataFrame:
    """Total counts, in each block's order, doubled, plus one where no other block has it; for n-grams that times four, plus two where a held-out text has it, plus one for the block that speaks for it.

    Rows of block -1 hold a partition's total, number of types and counts of counts, as stats.
    """

    def run(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        part, kind = int(key[0]), int(key[1])
        if kind < 0:
            alone = np.sum([_unplanes32(x).astype(np.int64) for x in g["counts"]], axis=0)
            return pd.DataFrame([(-1, part, -kind, b"", np.array([0, 0, *alone], dtype=np.int64))], columns=["block", "part", "kind", "body", "stats"])
        lists = [unpack_sorted(x) for x in g["words"]]
        counts = np.concatenate([_unplanes32(x) for x in g["counts"]]).astype(np.int64)
        distinct, at, place = numbered_first(np.concatenate(lists))
        held = np.zeros(len(at), dtype=bool)
        if kind > 1:
            held[place[(counts & 1) == 1]] = True
            counts = counts >> 1
        total = np.bincount(place, weights=counts, minlength=len(at)).astype(np.int64)
        counted = np.where(distinct == START, 0, total) if kind == 1 else total
        out = [(-1, part, kind, b"", np.array([counted.sum(), (counted > 0).sum(), *_spectrum(counted, top)], dtype=np.int64))]
        answer = (2 * total + (np.bincount(place, minlength=len(at)) == 1))[place]
        if kind > 1:
            speaks = np.zeros(len(place), dtype=np.int64)
            speaks[at] = 1
            answer = 4 * answer + 2 * held[place] + speaks
        cuts = np.cumsum([0, *map(len, lists)])
        out += [(int(b), part, kind, _planes(answer[cuts[i] : cuts[i + 1]]), None) for i, b in enumerate(g["block"])]
        return pd.DataFrame(out, columns=["block", "part", "kind", "body", "stats"])

    return sent.groupBy("part", "kind").applyInPandas(run, ANSWER)


@dataclass(frozen=True)
class Spectrum:
    """What the driver knows of the corpus: totals, and the discounts of words and of each higher order."""

    tokens: int
    types: int
    words: Discounts
    grams: tuple[Discounts, ...]
    unknown: float
    top: int
    least: int

    def word_probability(self, counts: np.ndarray) -> np.ndarray:
        return np.where(counts > 0, self.words(counts) * counts * (1 - (self.unknown if self.even else 0)) / max(self.tokens, 1), self.unknown)

    @property
    def even(self) -> bool:
        """No discount applies to any word, so that all are scaled instead."""
        return all(r == 1.0 for r in self.words.ratio[1:])


def spectrum_of(one: list[int], grams: list[list[int]], top: int, least: int) -> Spectrum:
    """one: tokens, types and counts of counts of words; grams: counts of counts of orders two and up."""
    tokens, types, ones = one[0], one[1], one[2:]
    words = good_turing(ones, top)
    mass = sum((1 - words.ratio[r]) * r * ones[r - 1] for r in range(1, top + 1)) / tokens if tokens else 1.0
    if tokens and mass <= 0:  # no rare word: one occurrence is set aside
        words, mass = Discounts(tuple([0.0] + [1.0] * top)), 1 / (tokens + 1)
    return Spectrum(tokens, types, words, tuple(good_turing(g, top, least) for g in grams), mass, top, least)


class Known:
    """What a block knows of its n-grams after the answers, order by order; without a spectrum, no chances."""

    def __init__(self, b: Block, answered: pd.DataFrame, spectrum: Spectrum | None, order: int, answered_to: int | None = None):
        self.block, self.answered, self.spectrum = b, answered, spectrum
        told = self._body(1, _unplanes)
        self.words = told >> 1
        self.levels = b.levels(order)
        self.totals, self.held, self.speaks, self.alone = [], [], [], [(told & 1).astype(bool)]
        for kind, level in enumerate(self.levels[: (answered_to or order) - 1], 2):
            told = 8 * level.counts + 4 + 2 * level.held + 1
            at = np.flatnonzero(self.sent(kind))
            told[at[np.argsort(level.hashes[at])]] = self._body(kind, _unplanes)
            self.totals.append(told >> 3)
            self.alone.append((told & 4).astype(bool))
            self.held.append((told & 2).astype(bool))
            self.speaks.append((told & 1).astype(bool))
        self.chances = [spectrum.word_probability(self.words)] if spectrum else []

    def shorter(self, n: int) -> np.ndarray:
        """Each n-gram of order n without its first word: its place among those of the order below."""
        level = self.levels[n - 2]
        return self.block.tokens[level.sample] if n == 2 else self.levels[n - 3].place[level.sample]

    def context_alone(self, n: int) -> np.ndarray:
        """Contexts of order n that no other block has; all n-grams in them are this block's alone too."""
        return self.alone[0] if n == 2 else np.concatenate([self.alone[n - 2], [False]])

    def sent(self, n: int) -> np.ndarray:
        """N-grams of order n that other blocks may have: all of whose parts they have."""
        return ~(self.context_alone(n)[self.levels[n - 2].gram_context] | self.alone[n - 2][self.shorter(n)])

    def _body(self, kind: int, read) -> np.ndarray:
        g = self.answered[self.answered["kind"] == kind].sort_values("part")
        return np.concatenate([read(x) for x in g["body"]]) if len(g) else np.zeros(0, dtype=np.int64)

    def kept(self, n: int) -> np.ndarray:
        return np.where(self.totals[n - 2] >= self.spectrum.least, self.totals[n - 2], 0)

    def context_counts(self, n: int) -> np.ndarray:
        """Training counts of the contexts of order n."""
        return self.words if n == 2 else np.concatenate([self.totals[n - 3], [self.words[self.block.start]]])

    def lower(self, n: int) -> np.ndarray:
        """p(w | c') of each n-gram of order n."""
        return self.chances[n - 2][self.shorter(n)]

    def wanted(self, n: int) -> np.ndarray:
        """Shared contexts whose weight may matter somewhere: those of held-out texts, those where nothing may be discounted, all where n-grams are cut off."""
        counts = self.context_counts(n)
        if n == 2 or self.spectrum.least > 1:
            return ~self.context_alone(n)
        return (np.concatenate([self.held[n - 3], [True]]) | (counts > self.spectrum.top)) & ~self.context_alone(n)

    def matters(self, n: int) -> np.ndarray:
        """Contexts whose weight matters here: where some n-gram is not kept, or nothing may be discounted.

        Where a kept n-gram of the block is discounted, nothing was added to the context's total.
        """
        context, kept = self.levels[n - 2].gram_context, self.kept(n)
        mask = self.context_counts(n) > self.spectrum.top
        mask[context[self.spectrum.grams[n - 2](kept) < 1]] = False
        mask[context[kept == 0]] = True
        return mask

    def needed(self, n: int) -> np.ndarray:
        """Those of them that other blocks have too, sorted by hash."""
        at = np.flatnonzero(self.matters(n) & ~self.context_alone(n))
        return at[np.argsort(self.levels[n - 2].context_hash[at])]

    def sums(self, n: int, mine: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of some kept n-grams, by context: the discounted counts and the chances one order below."""
        context, size, kept = self.levels[n - 2].gram_context[mine], len(self.levels[n - 2].context_hash), self.kept(n)[mine]
        mass = np.bincount(context, weights=self.spectrum.grams[n - 2](kept) * kept, minlength=size)
        return mass, np.bincount(context, weights=self.lower(n)[mine], minlength=size)

    def climb(self, n: int) -> None:
        """Chances of the n-grams of order n, from those below and the weights answered."""
        level, kept = self.levels[n - 2], self.kept(n)
        signed = np.ones(len(level.context_hash))
        signed[self.needed(n)] = self._body(WEIGHTS + n, lambda x: unpack(x, np.float64))
        here = self.matters(n) & self.context_alone(n)
        alpha, added = weight(self.context_counts(n).astype(float), *self.sums(n, here[level.gram_context] & (kept > 0)))
        signed[here] = np.where(added, -alpha, alpha)[here]
        total = self.context_counts(n) + np.signbit(signed)
        at = level.gram_context
        with np.errstate(divide="ignore", invalid="ignore"):
            seen = self.spectrum.grams[n - 2](kept) * kept / total[at]
        self.chances.append(np.where(kept > 0, seen, np.abs(signed)[at] * self.lower(n)))


def context_sums(packed: DataFrame, answered: DataFrame, spectrum: Spectrum, parts: int, n: int) -> DataFrame:
    """Of order n, by partition: contexts with sums over the kept n-grams a block speaks for, and contexts whose weights it needs."""

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        rows = []
        for _, row in left.iterrows():
            known = Known(Block(row), right, spectrum, n)
            for m in range(2, n):
                known.climb(m)
            level, kept = known.levels[n - 2], known.kept(n)
            mine = known.speaks[n - 2] & (kept > 0) & known.wanted(n)[level.gram_context]
            mass, lower = known.sums(n, mine)
            at = np.unique(level.gram_context[mine])
            at = at[np.argsort(level.context_hash[at])]
            counts = known.context_counts(n)
            rows += [(p, row["block"], False, pack_sorted(level.context_hash[at[s]]), _planes32(counts[at[s]]), _real(mass[at[s]]), _real(lower[at[s]])) for p, s in _runs(_part(level.context_hash[at], parts))]
            at = known.needed(n)
            rows += [(p, row["block"], True, pack_sorted(level.context_hash[at[s]]), b"", b"", b"") for p, s in _runs(_part(level.context_hash[at], parts))]
        return pd.DataFrame(rows, columns=[c.split()[0] for c in SUMS.split(", ")])

    return packed.groupBy("block").cogroup(answered.groupBy("block")).applyInPandas(run, SUMS)


def _real(a: np.ndarray) -> bytes:
    """Doubles as byte planes, which pack well where values repeat."""
    return _press(np.ascontiguousarray(a.astype(np.float64).view(np.uint8).reshape(-1, 8).T).tobytes())


def _unreal(data: bytes) -> np.ndarray:
    planes = np.frombuffer(_loosen(data), dtype=np.uint8).reshape(8, -1)
    return np.ascontiguousarray(planes.T).reshape(-1).view(np.float64)


def backoff_weights(sums: DataFrame, n: int) -> DataFrame:
    """Answers of kind WEIGHTS + n: the weights of the contexts that each block needs, negative where one is added to a context's total."""

    def run(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        told, asked = g[~g["needs"]], g[g["needs"]]
        rows, known, signed = [], np.zeros(0, dtype=np.uint64), np.zeros(0)
        if len(told):
            known, at, place = numbered_first(np.concatenate([unpack_sorted(x) for x in told["words"]]))
            total = np.concatenate([_unplanes32(x) for x in told["counts"]])[at].astype(float)
            kept = np.bincount(place, weights=np.concatenate([_unreal(x) for x in told["kept"]]))
            lower = np.bincount(place, weights=np.concatenate([_unreal(x) for x in told["lower"]]))
            alpha, added = weight(total, kept, lower)
            order = np.argsort(known)
            known, signed = known[order], np.where(added, -alpha, alpha)[order]
        for b, x in zip(asked["block"], asked["words"], strict=True):
            wanted = unpack_sorted(x)
            at = np.minimum(np.searchsorted(known, wanted), max(len(known) - 1, 0))
            answer = np.where(known[at] == wanted, signed[at], 1.0) if len(known) else np.ones(len(wanted))
            rows.append((int(b), int(key[0]), WEIGHTS + n, pack(answer), None))
        return pd.DataFrame(rows, columns=["block", "part", "kind", "body", "stats"])

    return sums.groupBy("part").applyInPandas(run, ANSWER)


def weight(total: np.ndarray, kept: np.ndarray, lower: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Backoff weights of contexts, and whether their totals are raised by one to leave some mass.

    Without a discount all counts are whole and their sums exact; with one, less than the total is kept.
    """
    added = (kept > 0) & (kept >= total)
    with np.errstate(divide="ignore", invalid="ignore"):
        alpha = (1 - kept / (total + added)) / (1 - lower)
    return np.where(kept > 0, alpha, 1.0), added


def token_scores(packed: DataFrame, answered: DataFrame, spectrum: Spectrum, order: int) -> DataFrame:
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, row in left.iterrows():
            b = Block(row)
            known = Known(b, right, spectrum, order)
            for n in range(2, order + 1):
                known.climb(n)
            base_log = np.log10((known.words + 1) / (spectrum.tokens + spectrum.types + 1))
            each = np.log10(known.chances[-1])[known.levels[-1].place if order > 1 else b.tokens]
            n = len(b.ids)
            ids = pd.array(b.ids, dtype="Int64")
            ids[b.ids == MISSING] = pd.NA
            out.append(pd.DataFrame({
                "doc_id": ids, "held_out": b.fold == 1, "n_tokens": b.sizes, "n_known": np.bincount(b.owner, weights=known.words[b.tokens] > 0, minlength=n).astype(np.int64), "train_tokens": np.full(n, spectrum.tokens),
                "base_score": np.bincount(b.owner, weights=base_log[b.tokens], minlength=n), "score": np.bincount(b.owner, weights=each, minlength=n),
            }))
        return pd.concat(out) if out else pd.DataFrame(columns=[c.split()[0] for c in SCORES.split(", ")])

    return packed.groupBy("block").cogroup(answered.groupBy("block")).applyInPandas(run, SCORES)


def score(docs: DataFrame, held: Column, key: str = "doc_id", text: str = "text", order: int = 3, top: int = 5, part_tokens: int = 4_000_000, least: int = 1) -> DataFrame:
    """Score every text by a model of the order, trained on the rows for which held is false.

    N-grams with fewer than ``least`` training counts are not kept.
    Rows: doc_id, held_out, n_tokens, n_known, train_tokens, base_score (add-one unigrams), score (log10 probability).
    """
    if order < 1:
        raise ValueError(f"order {order}")
    with dropping_shuffles(docs.sparkSession):
        return _score(docs, held, key, text, order, top, part_tokens, least)


def _score(docs: DataFrame, held: Column, key: str, text: str, order: int, top: int, part_tokens: int, least: int) -> DataFrame:
    spark = docs.sparkSession
    width = int(spark.conf.get("spark.sql.shuffle.partitions"))
    packed = cut_by(tokenised(docs, held, key, text), "block", width)
    total = packed.agg(F.sum("n_tokens")).first()[0] or 0
    parts = max(width, -(-total // part_tokens))
    answered = cut_by(answers(word_requests(packed, parts), top), "block", width)
    for n in range(2, order + 1):
        answered = answered.unionByName(cut_by(answers(gram_requests(packed, answered.where("stats is null"), parts, n, top), top), "block", width))
    stats = answered.where("block = -1").select("kind", F.posexplode("stats").alias("i", "n")).groupBy("kind", "i").agg(F.sum("n").alias("n")).collect()
    got = {(r["kind"], r["i"]): r["n"] for r in stats}
    listed = {kind: [got.get((kind, i), 0) for i in range(top + 3)] for kind in range(1, order + 1)}
    spectrum = spectrum_of(listed[1], [listed[n][2:] for n in range(2, order + 1)], top, least)
    answered = answered.where("stats is null")  # a condition on block would hide that the union is dealt by it
    for n in range(2, order + 1):
        so_far = answered.where((F.col("kind") <= n) | (F.col("kind") >= WEIGHTS))
        answered = answered.unionByName(cut_by(backoff_weights(context_sums(packed, so_far, spectrum, parts, n), n), "block", width))
    return token_scores(packed, answered, spectrum, order)
