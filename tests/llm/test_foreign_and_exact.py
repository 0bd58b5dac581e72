"""Archives of other writers, exact search beyond one shard, mixing by hand, secrets in plain Python."""

import gzip
import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkwise.llm import mixing, queries, secrets, vptree, warc


# --- archives -------------------------------------------------------------------------------------
def record(version, fields, block):
    return b"\r\n".join([version, *fields, b"Content-Length: %d" % len(block), b"", block]) + b"\r\n\r\n"


PAGE = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n<p>caf\xc3\xa9</p>"
CHUNKED = b"HTTP/1.1 200 OK\r\ntransfer-encoding: gzip, Chunked\r\n\r\n4;x=y\r\nWiki\r\n5\r\npedia\r\n0\r\n\r\n"


def foreign():
    info = record(b"WARC/1.0", [b"WARC-Type: warcinfo", b"WARC-Record-ID: <urn:uuid:1>", b"Content-Type: application/warc-fields"], b"software: x\r\nformat: y\r\n")
    page = record(b"WARC/1.0", [b"warc-type: Response", b"warc-record-id: <urn:uuid:2>", b"WARC-Target-URI: <http://a/\xc3\xa9>", b"content-type: application/http;", b"\tmsgtype=response"], PAGE)
    other = record(b"WARC/0.18", [b"WARC-Type: response", b"WARC-Record-ID: <http://x/3>", b"Content-Type: application/http; msgtype=response", b"WARC-Payload-Digest: SHA1:" + hashlib.sha1(b"Wikipedia").hexdigest().upper().encode()], CHUNKED)
    plain = record(b"WARC/1.1", [b"WARC-Type: resource", b"WARC-Record-ID: <urn:uuid:4>", b"Content-Type: text/plain"], b"no http \r\n\r\n here")
    return [info, page, other, plain]


@pytest.mark.parametrize("form", ["plain", "members", "one member", "padded"])
def test_archives_of_other_writers(spark, tmp_path, form):
    parts = foreign()
    data = {"plain": b"".join(parts), "members": b"".join(map(gzip.compress, parts)), "one member": gzip.compress(b"".join(parts)), "padded": b"".join(gzip.compress(x) + b"\0" * 3 for x in parts)}[form]
    (tmp_path / "crawl-0001.warc.gz").write_bytes(data)
    got = {r["record_id"]: r for r in warc.reassemble(warc.read_records(spark, str(tmp_path))).collect()}
    assert {k: bytes(r["payload"]) for k, r in got.items()} == {"<urn:uuid:1>": b"software: x\r\nformat: y\r\n", "<urn:uuid:2>": b"<p>caf\xc3\xa9</p>", "<http://x/3>": b"Wikipedia", "<urn:uuid:4>": b"no http \r\n\r\n here"}
    assert got["<urn:uuid:2>"]["record_type"] == "response" and got["<urn:uuid:2>"]["page_id"] is None and got["<http://x/3>"]["digest"] == hashlib.sha1(b"Wikipedia").hexdigest()
    assert warc.digest_table(warc.reassemble(warc.read_records(spark, str(tmp_path)))).count() == 4


def test_large_members_unpack_as_a_stream():
    block = PAGE + b"z" * (3 * warc.UNPACKED)
    data = gzip.compress(record(b"WARC/1.0", [b"WARC-Type: response", b"WARC-Record-ID: a"], block)) * 2
    assert [len(r["block"]) for r in warc.parse_archive(data)] == [len(block)] * 2


@pytest.mark.parametrize(
    "data,said",
    [
        (b"HTTP/1.1 200 OK\r\n\r\n", "not a record"),
        (record(b"WARC/1.0", [b"WARC-Record-ID: <here>"], b"abc")[:-6], "<here>"),
        (b"WARC/1.0\r\nWARC-Record-ID: <there>\r\n\r\n", "<there>"),
        (b"WARC/1.0\r\nnonsense\r\n\r\n", "not a header field"),
        (b"WARC/1.0\r\nWARC-Type: x", "cut short"),
    ],
)
def test_broken_records_are_named(data, said):
    with pytest.raises(ValueError, match=re.escape(said)):
        list(warc.parse_archive(data))
    with pytest.raises(ValueError, match="r1.*cut short"):
        warc.payload_of("response", True, b"HTTP/1.1 200 OK\r\nTransfer-Encoding: chunked\r\n\r\n9\r\nabc", "r1")


def test_written_archives_are_members_of_whole_records(spark, tmp_path):
    rows = [(i, f"http://{i}", "é" * (i * 900)) for i in range(12)] + [(None, None, None), (3, "http://3", "é" * 2700)]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2)
    warc.write_archives(frame, str(tmp_path / "w"))
    files = sorted((tmp_path / "w").glob("part-*"))
    heads = 0
    for f in files:
        data, whole = f.read_bytes(), b""
        while data:
            d = zlib.decompressobj(31)
            part = d.decompress(data) + d.flush()
            assert part == b"\r\n\r\n" or part.startswith(b"WARC/1.1\r\n")
            heads += part != b"\r\n\r\n"
            whole, data = whole + part, d.unused_data
        assert len(list(warc.parse_archive(f.read_bytes()))) == len(list(warc.parse_archive(whole)))
    assert heads > len(rows)
    got = warc.digest_table(warc.reassemble(warc.read_records(spark, str(tmp_path / "w")))).collect()
    assert sorted((r["page_id"] if r["page_id"] is not None else -1, r["payload_bytes"], r["payload_digest"]) for r in got) == sorted((k if k is not None else -1, len((h or "").encode()), hashlib.sha1((h or "").encode()).hexdigest()) for k, _, h in rows)


def test_op9_of_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    assert queries.op9_warc(spark, str(tmp_path)).count() == 0


# --- search ---------------------------------------------------------------------------------------
@pytest.mark.parametrize("clustered", [False, True])
def test_search_over_many_cells_equals_brute_force(spark, clustered):
    rng = np.random.default_rng(1)
    data = rng.normal(size=(900, 6))
    if clustered:
        data = rng.normal(size=(9, 6))[rng.integers(0, 9, 900)] * 5 + data * 0.1
    data[100:400] = data[100]  # one vector a third of all rows
    data = data.astype("float32")
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(data)] + [(2000 + i, [float(i), 1.0]) for i in range(0, 100, 50)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = vptree.nearest(frame, F.col("id") % 50 == 0, shard_rows=60).collect()
    d = data.astype("float64")
    norm = np.sqrt((d * d).sum(1))
    for q in range(0, 900, 50):
        s = (d @ d[q]) / (norm * norm[q])
        s[q] = -9
        mine = sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == q)
        assert [m[0] for m in mine] == [1, 2, 3, 4, 5]
        want = sorted(range(900), key=lambda i: (-round(s[i], 12), i))[:5]
        assert [m[1] for m in mine] == want and [m[2] for m in mine] == pytest.approx([s[i] for i in want], abs=1e-12)
    assert [(r["vec_id"], r["rank"]) for r in got if r["query_id"] == 2000] == [(2050, 1)]


def test_relaxed_search_finds_most(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(rng.normal(size=(1200, 12)))]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    exact, loose = ({(r["query_id"], r["vec_id"]) for r in vptree.nearest(frame, F.col("id") % 50 == 0, slack=s, shard_rows=300).collect()} for s in (1.0, 1.5))
    assert len(exact) == 120 and len(exact & loose) >= 0.8 * len(exact)


# --- mixing ---------------------------------------------------------------------------------------
def test_mix_equals_permutations_by_hand(spark):
    """Budgets, whole passes, and the row at which the last pass ends, from the seeded hashes alone."""
    rows = [(i, "w " * (1 + i % 5), "abc"[0 if i < 150 else 1 if i < 190 else 2]) for i in range(200)] + [(300, "x y", "a"), (300, "x y", "a"), (301, None, "n")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    target = mixing.MixTarget(gap_share=0.6)
    hashed = frame.distinct().withColumn("place", F.xxhash64(F.lit(target.seed), "doc_id", "source")).select("doc_id", "source", "place", F.shiftrightunsigned("place", 64 - mixing.BLOCK_BITS).cast("int").alias("block")).collect()
    plans = {r["source"]: r for r in mixing.plan(frame, target).collect()}
    tokens = {(i, s): len((t or "").split()) for i, t, s in rows}
    times = {}
    for i, _, s in rows:
        times[i, s] = times.get((i, s), 0) + 1
    turns = {}
    wanted = spark.createDataFrame([(r["block"], p) for r in hashed for p in range(4)], "block int, p long").distinct().select("block", "p", F.xxhash64(F.lit(target.seed), "p", "block").alias("t"))
    for r in wanted.collect():
        turns[r["block"], r["p"]] = r["t"]
    want = {}
    for s in {r["source"] for r in hashed}:
        plan, mine = plans[s], [r for r in hashed if r["source"] == s]
        whole, rest = plan["passes"], plan["rest"]
        for r in mine:
            want[r["doc_id"], s] = whole * times[r["doc_id"], s]
        used = 0
        for r in sorted(mine, key=lambda r: (turns[r["block"], whole], r["block"], r["place"])):
            if used >= rest:
                break
            want[r["doc_id"], s] += times[r["doc_id"], s]
            used += tokens[r["doc_id"], s] * times[r["doc_id"], s]
    got = {(r["doc_id"], r["source"]): r["n"] for r in mixing.mix(frame, target).groupBy("doc_id", "source").agg(F.count("*").alias("n")).collect()}
    assert got == {k: v for k, v in want.items() if v}
    assert len({plans[s]["passes"] for s in "abc"}) > 1 and any(plans[s]["rest"] for s in "abc")


def test_op1_on_the_given_table_is_no_identity(spark):
    folder = "/root/testdata/sf0.01"
    out = queries.op1_temperature_mixing(spark, folder)
    assert out.where("mix_pass > 0").count() > 0 and out.select("doc_id").distinct().count() < spark.read.parquet(f"{folder}/documents.parquet").count()


# --- secrets --------------------------------------------------------------------------------------
def slow_features(value, before, after, model):
    odds, n = dict(model.weights), len(value)
    low = value.lower()
    runs = re.findall("[a-z]{3,}", low)
    return [
        float(n), len(re.findall("(?<=[a-z])[A-Z0-9]|(?<=[A-Z])[a-z0-9]|(?<=[0-9])[A-Za-z]", value)) / n,
        sum(low[i : i + 3] in model.triples for i in range(max(n - 2, 1))) / max(n - 2, 1), sum(len(w) for w in runs if w in model.words) / n,
        float(sum(value.count(c) for c in "/.")), sum(c in "0123456789" for c in value) / n, sum("A" <= c <= "Z" for c in value) / n, sum(not (c.isascii() and c.isalnum()) for c in value) / n,
        len(set(value)) / min(n, 40), float(bool(re.fullmatch("[0-9a-fA-F]+", value))), float(bool(re.search(r"(.)\1\1\1", value))),
        sum(odds.get(w, 0.0) for w in set(re.split("[^a-z0-9]+", before.lower()))), float(bool(re.search(r"[=:]\s*[\"']?$", before))), float(bool(re.search("[\"']$", before)) and bool(re.match("[\"']", after))),
    ]


TEXTS = [
    None, "", "plain words only", 'password = "Xk29!vTq" and more', "token: 24be64439e3e49cf46b2d7c90f3602a3d0b907ff.", "commit 24be64439e3e49cf46b2d7c90f3602a3d0b907ff fixes it",
    "api_key=AbC123xyz98 secret: required, pwd = 'os.environ'", "x" * 5000, ("token = 9f8e7d6c5b4a39281706f5e4d3c2b1a0 é " * 150), "the password: changeme", "https://example.org/a/long/path/that/goes/on/and/on", "ünïcode TOKEN = q8W2z7Lk4pX0 ende",
]


def test_scan_equals_plain_python(spark):
    import regex

    model = secrets.train(secrets.findings_frame(spark, secrets.example_findings(300)))
    frame = spark.createDataFrame([(i, t) for i, t in enumerate(TEXTS)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in secrets.scan(frame, model).withColumn("masked", secrets.masked()).collect()}
    assert len(got) == len(TEXTS)
    for i, t in enumerate(TEXTS):
        text, at, masked, want = t or "", 0, "", []
        matches = list(regex.finditer(secrets.CANDIDATE, text))
        for n, m in enumerate(matches):
            before = text[matches[n - 1].end() if n else 0 : m.start()][-secrets.CONTEXT_BEFORE :]
            after = text[m.end() : matches[n + 1].start() if n + 1 < len(matches) else len(text)][: secrets.CONTEXT_AFTER]
            vote = secrets.forest_vote(model.forest, slow_features(m[0], before, after, model))
            want.append((m[0], m.start() if vote >= 0.5 else None, vote >= 0.5))
            masked += text[at : m.start()] + ("[SECRET]" if vote >= 0.5 else m[0])
            at = m.end()
        assert [(c["value"], c["start"], c["is_secret"]) for c in got[i]["__found"]] == want and got[i]["masked"] == masked + text[at:]
    sure = lambda i: [c["value"] for c in got[i]["__found"] if c["is_secret"]]
    assert sure(3) == ["Xk29!vTq"] and sure(4)[0].startswith("24be") and not sure(5) and sure(6) == ["AbC123xyz98"] and len(sure(8)) == 150 and not sure(10) and sure(11) == ["q8W2z7Lk4pX0"]


def test_dictionary_is_counted_over_all_texts(spark):
    frame = spark.createDataFrame([(1, "Aab aab the"), (2, None), (3, "the xx aab9 aab")], "doc_id long, text string")
    assert secrets.corpus_words(frame) == [("aab", 3), ("the", 2)] and secrets.corpus_words(frame.limit(0)) == []
    assert secrets.triples_of([("abcd", 2), ("bcd", 1)]) == ("bcd", "abc")
    weights = dict(secrets.neighbour_weights([("my token", 1)] * 9 + [("a commit", 0)] * 9))
    assert weights["token"] > 1 and weights["commit"] < -1


# --- pieces ---------------------------------------------------------------------------------------
def test_long_segments_walk_as_short_ones():
    import random

    from chunkwise.llm import pieces

    model, rng = pieces.build_model(), random.Random(4)
    for alphabet in ("abcdefgh", "ontheri", "aé日😀", "▁a"):
        for n in (1, 7, 60, 240):
            segment = "".join(rng.choice(alphabet) for _ in range(n))
            assert model._walk(segment) == model._viterbi([segment])[0]
    text = "".join(rng.choice("etaoinshrdlu") for _ in range(100_000))
    ids, _ = model.encode(text)
    assert model.decode(ids) == text


# --- pipeline -------------------------------------------------------------------------------------
def test_pipeline_on_odd_rows(spark, tmp_path):
    import corpus_pipeline

    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (2, "", "en", "a", 0), (None, "word " * 400, "en", None, 2000), (3, "x" * 40000, "en", "b", 40000), (4, "token = 24be64439e3e49cf46b2d7c90f3602a3d0b907ff end", "en", "b", 52)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumn("__c0", F.lit("kept"))
    for name, part in (("some", frame), ("none", frame.limit(0))):
        part.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        spark.createDataFrame([(1, 1), (None, 0), (4, 1)], "doc_id long, quality int").write.parquet(f"{tmp_path}/{name}/labels.parquet")
    out = corpus_pipeline.run(spark, f"{tmp_path}/some")
    assert set(out.columns) == {"doc_id", "lang", "source", "n_chars", "__c0", "pieces"} and out.where("__c0 <> 'kept'").count() == 0
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0
