import math

import pytest

from chunkwise.llm import mixing


def entropy(tokens, a):
    raw = [(t / sum(tokens)) ** a for t in tokens if t]
    w = [r / sum(raw) for r in raw]
    return -sum(x * math.log(x) for x in w)


@pytest.mark.parametrize("tokens", [[1000, 1100, 900, 1050], [1000, 300, 300, 300], [50, 7, 7, 0, 9]])
def test_default_target_moves_even_flat_corpora(tokens):
    a = mixing.exponent_for(tokens, mixing.MixTarget())
    natural, largest = entropy(tokens, 1), math.log(sum(t > 0 for t in tokens))
    assert 0 < a < 1 and entropy(tokens, a) == pytest.approx((natural + largest) / 2)


def test_absolute_target_is_met_from_both_sides():
    for tokens in ([1000, 10, 20], [1000, 900, 950]):
        a = mixing.exponent_for(tokens, mixing.MixTarget(entropy_share=0.9, max_repeats=100))
        assert entropy(tokens, a) == pytest.approx(0.9 * math.log(3))


def test_target_out_of_reach():
    tokens = [100_000, 10, 10]
    a = mixing.exponent_for(tokens, mixing.MixTarget())
    raw = [(t / sum(tokens)) ** a for t in tokens]
    assert a < 1 and sum(tokens) * raw[1] / sum(raw) / 10 == pytest.approx(2)
    assert mixing.exponent_for([5, 5, 5], mixing.MixTarget(entropy_share=0.5)) == 1.0 == mixing.exponent_for([7, 0], mixing.MixTarget())


def test_given_documents_are_mixed(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    plan = mixing.plan(docs).collect()
    assert any(r["budget"] != r["tokens"] for r in plan) and 0 < plan[0]["exponent"] < 1
    assert sum(r["weight"] for r in plan) == pytest.approx(1)
