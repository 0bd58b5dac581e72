"""The language model against a plain recursion over dictionaries, at several orders."""

import math
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkwise.llm import katz, queries

TOP = 5


def tokens(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")) + ["</s>"]


def discounts(counts, least):
    """Katz's ratios by count, an absolute discount where the counts of counts are too thin."""
    n = [0] + [sum(v == r for v in counts.values()) for r in range(1, TOP + 2)]
    share = n[1] / (n[1] + 2 * n[2]) if n[1] + n[2] else 0.5
    beyond = (TOP + 1) * n[TOP + 1] / n[1] if n[1] else 1.0
    out = {}
    for r in range(1, TOP + 1):
        d = ((r + 1) * n[r + 1] / (r * n[r]) - beyond) / (1 - beyond) if n[r] and beyond < 1 else 1.0
        out[r] = d if 0 < d < 1 else 1 - min(0.9, max(share, 0.1)) / r
    return lambda r: 0.0 if r < least else out.get(r, 1.0)


class Slow:
    def __init__(self, train, order, least):
        self.order, self.least = order, least
        self.counts, self.follow = [None] * (order + 1), [None] * (order + 1)
        for n in range(1, order + 1):
            self.counts[n], self.follow[n] = Counter(), defaultdict(Counter)
            for t in train:
                w = tokens(t)
                padded = ["<s>"] * (n - 1) + w
                for i in range(len(w)):
                    gram = tuple(padded[i : i + n])
                    self.counts[n][gram] += 1
                    self.follow[n][gram[:-1]][gram[-1]] += 1
        self.total = sum(self.counts[1].values())
        self.d = [None, discounts(self.counts[1], 1)] + [discounts(self.counts[n], least) for n in range(2, order + 1)]
        self.unknown = sum((1 - self.d[1](r)) * r for r in self.counts[1].values()) / self.total if self.total else 1.0

    def chance(self, context, word):
        n = len(context) + 1
        if n == 1:
            r = self.counts[1][(word,)]
            return self.d[1](r) * r / self.total if r else self.unknown
        seen = self.follow[n][context]
        kept = {w: r for w, r in seen.items() if r >= self.least}
        if not kept:
            return self.chance(context[1:], word)
        total, mass = sum(seen.values()), sum(self.d[n](r) * r for r in kept.values())
        if total - mass <= 1e-9 * total:
            total += 1
        if word in kept:
            return self.d[n](kept[word]) * kept[word] / total
        return (1 - mass / total) / (1 - sum(self.chance(context[1:], w) for w in kept)) * self.chance(context[1:], word)

    def score(self, text):
        w = tokens(text)
        padded = ["<s>"] * (self.order - 1) + w
        return sum(math.log10(self.chance(tuple(padded[i : i + self.order - 1]), w[i])) for i in range(len(w)))


def corpus():
    rng = np.random.default_rng(2)
    alphabet = "a b c d e f g h i j k l m n o p".split()
    texts = [" ".join(rng.choice(alphabet[: 4 + i % 12], rng.integers(0, 30))) for i in range(50)]
    texts += ["b a b a b a " * 20, "the same words again", "the same words again", "Zz New", None, "", "solo", "same words"]
    return list(enumerate(texts)) + [(None, "the same words again")]


@pytest.mark.parametrize("order,least", [(1, 1), (2, 1), (2, 2), (3, 1), (4, 2)])
def test_scores_equal_plain_recursion(spark, order, least):
    rows = corpus()
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r for r in katz.score(frame, F.col("doc_id") % 4 == 1, order=order, least=least).collect()}
    slow = Slow([t for i, t in rows if i is None or i % 4 != 1], order, least)
    assert len(got) == len(rows)
    for i, t in rows:
        assert got[i]["score"] == pytest.approx(slow.score(t), abs=1e-9) and got[i]["n_tokens"] == len(tokens(t))
        assert got[i]["train_tokens"] == slow.total and got[i]["held_out"] == (i is not None and i % 4 == 1)
        assert got[i]["n_known"] == sum((w,) in slow.counts[1] for w in tokens(t))
        assert got[i]["base_score"] == pytest.approx(sum(math.log10((slow.counts[1][(w,)] + 1) / (slow.total + len(slow.counts[1]) + 1)) for w in tokens(t)))


def test_every_context_sums_to_one():
    rows = corpus()
    slow = Slow([t for _, t in rows], 3, 1)
    words = [w for (w,) in slow.counts[1]]
    for context in [("<s>", "<s>"), ("<s>", "a"), ("a", "b"), ("never", "seen"), ("same", "words")]:
        assert sum(slow.chance(context, w) for w in words) + slow.chance(context, "unheard of") == pytest.approx(1)


def test_small_blocks_and_partitions_change_nothing(spark, monkeypatch):
    frame = spark.createDataFrame(corpus(), "doc_id long, text string").repartition(4)
    want = {r["doc_id"]: r["score"] for r in katz.score(frame, F.col("doc_id") % 4 == 1).collect()}
    got = {r["doc_id"]: r["score"] for r in katz.score(frame, F.col("doc_id") % 4 == 1, part_tokens=50).collect()}
    assert got == pytest.approx(want)


def test_nothing_to_learn_from(spark, tmp_path):
    frame = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    alone = katz.score(frame, F.lit(True)).collect()[0]
    assert (alone["train_tokens"], alone["n_known"], alone["score"]) == (0, 0, 0.0)
    spark.createDataFrame([], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert queries.op7_katz_backoff(spark, str(tmp_path)).count() == 0


def test_trigrams_beat_bigrams_on_held_out_text(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2
    per_token = {}
    for order in (1, 2, 3):
        row = katz.score(docs, held, order=order).where("held_out").agg(F.sum("score") / F.sum("n_tokens"), F.sum("base_score") / F.sum("n_tokens")).first()
        per_token[order], base = row[0], row[1]
    assert per_token[2] > per_token[1] and per_token[2] > base + 0.5 and per_token[3] > per_token[2] - 0.05


def test_ngrams_of_one_block_are_not_sent(spark):
    """Two blocks share "a b c" only; what holds a word of one block stays there, and is counted all the same."""
    frame = spark.createDataFrame([(1, "a b c x1 x2 a b c"), (2, "y1 y2 y3 a b c")], "doc_id long, text string").repartitionByRange(2, "doc_id")
    packed = katz.tokenised(frame, F.lit(False), "doc_id", "text").localCheckpoint()
    assert packed.count() == 2
    told = katz.answers(katz.word_requests(packed, 2), TOP).localCheckpoint()
    sent = katz.gram_requests(packed, told.where("block <> -1"), 2, 2, TOP).localCheckpoint()
    # start-a, a-b, b-c, c-end in the first block; a-b, b-c, c-end in the second
    assert sum(len(katz.unpack_sorted(r["words"])) for r in sent.where("kind = 2").collect()) == 7
    stats = [r["stats"] for r in katz.answers(sent, TOP).where("block = -1").collect()]
    # of 11 distinct bigrams, a-b and b-c occur three times, c-end twice
    assert [sum(s[i] for s in stats) for i in (2, 3, 4)] == [8, 1, 2]


def test_blocks_and_answers_are_dealt_once(spark):
    """No step shuffles the blocks again, nor what they were told."""
    scored = katz.score(spark.createDataFrame(corpus(), "doc_id long, text string").repartition(3), F.col("doc_id") % 4 == 1)
    plan = scored._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapCoGroupsInPandas" in plan and "Exchange" not in plan


def test_weights_are_not_asked_for_where_a_discount_is_seen(spark):
    """Of two blocks, one sees the discounted "r t", the other only "r s"; both must ask for "p", which has no discount."""
    rows = [(1, "p q " * 8 + "r s " * 8 + "r t r t"), (2, "p q " * 8 + "r s " * 8), (3, "t t t t t q t q q q")]
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartitionByRange(3, "doc_id")
    packed = katz.tokenised(frame, F.lit(False), "doc_id", "text").localCheckpoint()
    told = katz.answers(katz.word_requests(packed, 1), TOP).localCheckpoint()
    told = told.unionByName(katz.answers(katz.gram_requests(packed, told.where("block <> -1"), 1, 2, TOP), TOP)).localCheckpoint()
    spectrum = katz.Spectrum(50, 6, katz.Discounts((0.0, *[0.5] * TOP)), (katz.Discounts((0.0, *[0.5] * TOP)),), 0.1, TOP, 1)
    asked = katz.context_sums(packed, told.where("block <> -1"), spectrum, 1, 2).where("needs").collect()
    have = {r["block"]: katz.Block(r) for r in packed.collect()}
    of = {r["block"]: {w for w in "pr" if _hash(w) in set(katz.unpack_sorted(r["words"]).tolist())} for r in asked}
    assert sorted((int(have[b].ids[0]), "".join(sorted(w))) for b, w in of.items() if w) == [(1, "p"), (2, "pr")]
    got = {r["doc_id"]: r["score"] for r in katz.score(frame, F.lit(False), order=3).collect()}
    slow = Slow([t for _, t in rows], 3, 1)
    assert got == pytest.approx({i: slow.score(t) for i, t in rows})


def _hash(word):
    from xxhash import xxh64_intdigest

    return xxh64_intdigest(word, 7)
