import gzip
import math
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkwise.llm import chat, imatch, katz, mixing, pieces, quality, secrets, simhash, vptree, warc
from chunkwise.llm.common import components

ODD = [None, "", "  \t", "a", "a b", "The The the", "x " * 3000, "é" * 50, "token = \"24be64439e3e49cf46b2d7c90f3602a3d0b907ff\" end"]


def docs(spark, texts=ODD, first=0):
    rows = [(first + i, t, "en", f"s{i % 3}", None if t is None else len(t), "clash") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, __extra string")


def empty(spark):
    return docs(spark).limit(0)


def linked(prints):
    parent = list(range(len(prints)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 2:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


@pytest.mark.parametrize("limit", [64, 1])
def test_simhash_links_equal_brute_force(spark, limit):
    rng = np.random.default_rng(4)
    hubs = [int(x) for x in rng.integers(0, 1 << 62, 12)]
    prints = sorted({h ^ (1 << int(a)) ^ (1 << int(b)) for h in hubs for a, b in rng.integers(0, 63, (14, 2))} | set(hubs))
    frame = spark.createDataFrame([(p,) for p in prints], "fp long")
    got = {r["node"]: r["root"] for r in components(simhash.links(frame, bucket_limit=limit)).collect()}
    assert [prints.index(got.get(p, p)) for p in prints] == linked(prints)


def test_simhash_odd_rows(spark):
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs(spark).unionByName(docs(spark, first=100))).collect()}
    assert len(got) == 2 * len(ODD) and got[1] == got[0] == got[102] == 0 and got[108] == 8
    assert simhash.near_duplicates(empty(spark)).count() == 0
    kept = simhash.keep_one_per_group(docs(spark).unionByName(docs(spark)))
    assert kept.columns == docs(spark).columns and sorted(r["doc_id"] for r in kept.collect()) == [0, 3, 4, 5, 6, 7, 8]


def test_chat_tree_and_round_trip(spark):
    odd = "<|end|> \\p | \\ <|text|>"
    rows = [("t", 1, None, "user", odd, 0.0), ("t", 2, 1, "assistant", "good", 2.0), ("t", 3, 1, "assistant", "bad", 1.0), ("t", 4, 3, "user", None, 0.5), (None, 1, None, "user", "alone", 0.0)]
    messages = spark.createDataFrame(rows, "tree string, node long, parent long, role string, text string, score double")
    got = chat.conversations(messages, best=None)
    assert got.count() == 3
    best = chat.conversations(messages, best=1).where("tree = 't'").select(chat.read_back(F.col("formatted")).alias("t"), "formatted", "loss_spans").collect()[0]
    assert [(x["role"], x["text"]) for x in best["t"]] == [("user", odd), ("assistant", "good")]
    s = best["loss_spans"][0]
    assert best["formatted"][s["start"] : s["start"] + s["length"]] == "good"
    assert chat.conversations(messages.limit(0)).count() == 0


def test_imatch_equal_texts_and_empty(spark):
    got = imatch.fingerprints(docs(spark).unionByName(docs(spark, first=100)), least_docs=1, most_share=1.0).collect()
    by = {r["doc_id"]: r["fingerprint"] for r in got}
    assert len(got) == 2 * len(ODD) and all(by[i] == by[100 + i] for i in range(len(ODD))) and by[0] == by[1] == "0" * 8 * imatch.SUBSETS
    assert imatch.fingerprints(empty(spark)).count() == 0


def slow_viterbi(model, escaped):
    ids = {p: i for i, (p, k) in enumerate(zip(model.pieces, model.kinds)) if k == pieces.NORMAL}
    best = [0.0] + [-math.inf] * len(escaped)
    for j in range(1, len(escaped) + 1):
        best[j] = best[j - 1] + len(escaped[j - 1].encode()) * model.byte_score
        for i in range(max(0, j - model.longest), j):
            if escaped[i:j] in ids:
                best[j] = max(best[j], best[i] + model.score[ids[escaped[i:j]]])
    return best[-1]


def test_pieces_against_slow_viterbi(spark):
    model = pieces.build_model()
    for text in ("Hello world, thanonontioniner", "a  b   c", "日本 😀 x", "tab\there\nline", "üöä ß"):
        ids, score = model.encode(text)
        assert model.decode(ids) == text and score == pytest.approx(slow_viterbi(model, "▁" + text.replace(" ", "▁")))
    frame = docs(spark, [*ODD, "holds ▁ itself"])
    assert pieces.digest(frame, model).where("not restored").count() == 0 and pieces.digest(empty(spark), model).count() == 0
    back = pieces.decode_column(pieces.encode_column(frame, model), model, column="again")
    assert back.where("again <> coalesce(text, '')").count() == 0


def test_secrets_forest_and_masking(spark):
    model = secrets.train(secrets.findings_frame(spark, secrets.example_findings()))
    held = secrets.findings_frame(spark, secrets.example_findings(200, seed=99))
    votes = held.select("is_secret", *[F.expr(s).alias(n) for s, n in zip(secrets.feature_sql("value", "right(before, 48)", "left(after, 24)", model), secrets.FEATURES)])
    rows = votes.withColumn("vote", F.expr(secrets.forest_sql(model.forest, list(secrets.FEATURES)))).collect()
    assert np.mean([(r["vote"] >= 0.5) == r["is_secret"] for r in rows]) > 0.93
    assert all(r["vote"] == pytest.approx(secrets.forest_vote(model.forest, [r[n] for n in secrets.FEATURES])) for r in rows[:50])
    got = {r["doc_id"]: r for r in secrets.redact(docs(spark), model).collect()}
    assert got[8]["text"] == 'token = "[SECRET]" end' and got[8]["n_chars"] == len(got[8]["text"]) and got[0]["text"] is None and got[6]["text"] == ODD[6]
    assert secrets.redact(empty(spark), model).count() == 0


def test_quality_held_out(spark, sf):
    table = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality.fit(table, labels, F.crc32(F.col("__key").cast("string").cast("binary")) % 5 != 0)
    scored = quality.score(table, model).join(labels, "doc_id").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0)
    assert scored.agg(F.avg(((F.col("quality_score") >= 0.3).cast("int") == F.col("quality")).cast("double"))).first()[0] > 0.95
    assert quality.score(docs(spark), model).where("quality_score between 0 and 1").count() == len(ODD)
    assert quality.fit(empty(spark), labels).score(np.zeros((1, quality.STATISTICS)))[0] == 0.5
    assert list(quality.pooled(np.array([0.0, 1.0, 0.0]), np.array([1.0, 1.0, 1.0]))) == [0.0, 0.5, 0.5]


def test_warc_round_trip(spark, tmp_path):
    long = "é\r\n\r\n<p>" * 2000
    rows = [(1, "http://a", long), (2, "http://b", long), (2, "http://b", long), (3, None, None), (4, "x", "short"), (5, "y", "short")]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string")
    warc.write_archives(frame, str(tmp_path / "w"))
    got = warc.reassemble(warc.read_records(spark, str(tmp_path / "w"))).collect()
    assert sorted((r["page_id"], r["record_type"]) for r in got) == [(1, "revisit"), (2, "response"), (2, "response"), (3, "response"), (4, "response"), (5, "response")]
    assert {bytes(r["payload"]).decode() for r in got if r["payload"] is not None} == {long, "", "short"}
    data = gzip.compress(b"WARC/1.1\r\nContent-Length: 5\r\n\r\nabc")
    with pytest.raises((ValueError, KeyError)):
        list(warc.parse_archive(data))
    with pytest.raises(ValueError):
        warc.join_segments([(1, None, b"a"), (3, 2, b"b")], "r")


def test_vantage_point_exact(spark):
    rng = np.random.default_rng(0)
    data = rng.normal(size=(700, 8)).astype("float32")
    data[5], data[6] = data[4], 0
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(data)] + [(900, None), (901, [float("nan")] * 8), (902, [1.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = vptree.nearest(frame, F.col("id") % 50 == 0, shard_rows=250).collect()
    d = data.astype("float64")
    unit = d / np.maximum(np.linalg.norm(d, axis=1), 1e-12)[:, None]
    for q in range(0, 700, 50):
        s = unit @ unit[q]
        s[[q, 6]] = -9
        want = sorted(range(700), key=lambda i: (-s[i], i))[:5]
        assert [r["vec_id"] for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == q] == want
    assert vptree.nearest(frame.limit(0), F.col("id") % 50 == 0).count() == 0


def test_mixing_meets_target_and_budget(spark):
    texts = ["w " * 10] * 300 + ["v " * 10] * 60 + ["u " * 10] * 40
    rows = [(i, t, "abc"[(i >= 300) + (i >= 360)]) for i, t in enumerate(texts)] + [(1000, None, None)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    target = mixing.MixTarget(entropy_share=0.9)
    out = mixing.mix(frame, target)
    counts = {r["source"]: r["count"] for r in out.groupBy("source").count().collect()}
    plan = {r["source"]: r for r in mixing.plan(frame, target).collect()}
    assert counts[None] == 1
    for s in "abc":
        assert 0 <= counts[s] * 10 - plan[s]["budget"] < 10
        assert counts[s] * 10 <= 2 * plan[s]["tokens"] + 10
    w = [plan[s]["weight"] for s in "abc"]
    entropy = -sum(x * math.log(x) for x in w) / math.log(3)
    assert sum(w) == pytest.approx(1) and (abs(entropy - 0.9) < 1e-6 or max(counts[s] / n for s, n in zip("abc", (300, 60, 40))) > 1.95)
    assert mixing.mix(frame.limit(0), target).count() == 0


def test_pipeline_keeps_clean_documents(spark):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, "/root/testdata/sf0.01")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    assert len(corpus_pipeline.STAGES) == 5 and out.join(labels.where("quality = 0"), "doc_id").count() == 0 and out.count() > 700


HELPERS = "passes end_turn end_place __place __block __s __c0 __c1 mix_pass mix_turn mix_place fp root node __text __key __text_hash __h term_hash member k h t block part kind score __score quality_score stats y __values __pieces __found __new __raw payload".split()


def clashing(frame, but=()):
    return frame.select("*", *[F.lit(f"x{n}").alias(n) for n in HELPERS if n not in but])


def ordered(frame, columns):
    return sorted((tuple(r[c] for c in columns) for r in frame.collect()), key=repr)


@pytest.mark.parametrize(
    "work,own",
    [
        (lambda d: simhash.near_duplicates(d), ()),
        (lambda d: simhash.keep_one_per_group(d), ()),
        (lambda d: imatch.fingerprints(d, least_docs=1, most_share=1.0), ()),
        (lambda d: secrets.redact(d, secrets.SecretModel([1.0], (), (), ())), ()),
        (lambda d: mixing.mix(d), ("mix_pass", "mix_turn", "mix_place")),
        (lambda d: quality.score(d, quality.fit(d.limit(0), d.sparkSession.createDataFrame([(1, 1)], "doc_id long, quality int"))), ("quality_score",)),
        (lambda d: quality.keep_good(d, d.sparkSession.createDataFrame([(3, 1), (4, 0), (5, None), (None, 1)], "doc_id long, quality int")), ()),
        (lambda d: katz.score(d, F.col("doc_id") % 7 == 2), ()),
    ],
)
def test_clashing_names_change_nothing(spark, work, own):
    """Extra columns named like helpers, null keys and sources, and repeated rows: same rows, extras as they were."""
    rows = docs(spark).drop("__extra")
    rows = rows.unionByName(rows).unionByName(spark.createDataFrame([(None, None, None, None, None), (None, "a b", None, None, None)], rows.schema))
    plain, extra = work(rows), work(clashing(rows))
    assert ordered(plain, plain.columns) == ordered(extra, plain.columns)
    assert work(clashing(rows).limit(0)).count() == 0
    if set(HELPERS) <= set(extra.columns):
        kept = [n for n in HELPERS if n not in own]
        assert set(ordered(extra.select(*kept), kept)) == {tuple(f"x{n}" for n in kept)}


def test_archives_and_trees_beside_clashing_names(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "z" * 1200), (2, None, "z" * 1200), (None, "u", None), (3, "u\r\nX: y", "")], "page_id long, url string, html string")
    warc.write_archives(clashing(pages), str(tmp_path / "w"))
    got = warc.digest_table(warc.reassemble(warc.read_records(spark, str(tmp_path / "w")))).collect()
    assert sorted((r["page_id"] or 0, r["payload_bytes"], r["record_type"]) for r in got) == [(0, 0, "response"), (1, 1200, "revisit"), (2, 1200, "response"), (3, 0, "response")]
    turns = spark.createDataFrame([(1, 1, "user", "a"), (1, None, None, None), (None, 2, "assistant", "q"), (1, 1, "user", "a")], "conv_id long, turn long, role string, text string")
    got = chat.conversations(chat.linear_messages(clashing(turns))).select("tree", F.size(chat.read_back(F.col("formatted"))).alias("n")).collect()
    assert sorted((r["tree"] or 0, r["n"]) for r in got) == [(0, 1), (1, 3)]


def test_neighbours_rank_as_sql_does(spark):
    import duckdb

    from chunkwise.llm.queries import OP10_SQL, op10_vantage_point

    folder = "/root/testdata/sf0.01"
    db = duckdb.connect()
    db.execute(f"create view embeddings as select * from '{folder}/embeddings.parquet'")
    want = {(q, r): (v, s) for q, r, v, s in db.execute(OP10_SQL).fetchall()}
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in op10_vantage_point(spark, folder).collect()}
    assert got.keys() == want.keys() and all(got[k][0] == want[k][0] and got[k][1] == pytest.approx(want[k][1], abs=1e-9) for k in want)
