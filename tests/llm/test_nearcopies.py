import numpy as np

from chunkwise.llm import nearcopies, simhash


def edited(words, at):
    return [*words[:at], "changed", *words[at + 1 :]]


def test_edited_copies_leave_and_dense_groups_equal_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(5)
    fresh = lambda n: [f"w{x}" for x in rng.integers(0, 5000, n)]
    base, alone = fresh(120), [fresh(100) for _ in range(20)]
    texts = [base, *(edited(base, int(i)) for i in rng.integers(0, 120, 30))]
    texts += [x for a in alone for x in (a, edited(a, 30), edited(edited(edited(a, 10), 40), 70))]
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)] + [(900, None), (901, " "), (902, "a b")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    sets = [np.unique(nearcopies.shingle_hashes(nearcopies.split_words(t), 5)) for _, t in rows]
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if root[i] != root[j] and nearcopies.jaccard(sets[i], sets[j]) >= 0.8:
                root = [min(root[i], root[j]) if r in (root[i], root[j]) else r for r in root]
    want = {rows[i][0]: rows[r][0] for i, r in enumerate(root)}
    for few, block in ((48, 256), (2, 256), (2, 3)):
        monkeypatch.setattr(nearcopies, "BLOCK", block)
        got = {r["doc_id"]: r["component_id"] for r in nearcopies.groups(frame, "doc_id", "text", few=few).collect()}
        assert got == want


def test_shared_counts_equal_sets():
    rng = np.random.default_rng(2)
    draw = lambda n: [np.unique(rng.integers(0, 300, rng.integers(0, 90)).astype(np.uint64)) for _ in range(n)]
    left, right = draw(9), draw(5)
    want = [[len(set(a.tolist()) & set(b.tolist())) for b in right] for a in left]
    assert nearcopies.shared_counts(left, right).tolist() == want
    assert nearcopies.shared_counts([], right).shape == (0, 5)


def test_stage_drops_edited_copies(spark):
    import corpus_pipeline

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    kept = {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, "").select("doc_id").collect()}
    loose = simhash.keep_one_per_group(docs).count()
    assert len(kept) < loose and len(kept & {2, 56}) == 1
