import pytest

from chunkwise.llm import mixing


def test_many_sources_as_few(spark, monkeypatch):
    """Above the switch sizes stay exact and sources without tokens stay empty."""
    rows = [(i, "w " * (7 * i % 1013), f"s{i}") for i in range(60)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    few = {r["source"]: r for r in mixing.plan(frame).collect()}
    monkeypatch.setattr(mixing, "BROADCAST_SOURCES", 10)
    many = {r["source"]: r for r in mixing.plan(frame).collect()}
    assert sum(r["weight"] for r in many.values()) == pytest.approx(1) and many["s0"]["weight"] == 0
    for s, r in few.items():
        assert many[s]["weight"] == pytest.approx(r["weight"]) and abs(many[s]["budget"] - r["budget"]) <= 1 and many[s]["passes"] == r["passes"]
