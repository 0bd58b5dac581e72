"""Reply trees, next-row links and I-Match against plain Python."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from chunkwise.llm import chat, imatch, queries
from chunkwise.llm.neighbours import with_next

MESSAGE = "tree string, node long, parent long, role string, text string, score double"


def slow_paths(rows):
    """Root-to-leaf paths by tree: {tree: [(score, leaf, [nodes from the root])]}, best first."""
    trees = {}
    for t, n, p, *_, s in rows:
        trees.setdefault(t, {})[n] = (p, s or 0.0)
    out = {}
    for t, nodes in trees.items():
        ways = {}
        for n in nodes:
            way, at = [], n
            while at is not None and at not in way:
                way.append(at)
                p = nodes[at][0]
                at = p if p in nodes and p != at else None
            if at is None:
                ways[n] = way[::-1]
        inner = {nodes[n][0] for n in ways if len(ways[n]) > 1}
        ranked = sorted((-sum(nodes[x][1] for x in w), n, w) for n, w in ways.items() if n not in inner)
        out[t] = [(-s, n, w) for s, n, w in ranked]
    return out


def test_cycles_and_self_parents_end(spark):
    rows = [("a", 1, 2, "user", "x", 1.0), ("a", 2, 2, "assistant", "y", 1.0), ("b", 1, 2, "user", "p", 0.0), ("b", 2, 1, "user", "q", 0.0), ("b", 3, 2, "user", "r", 0.0), ("b", 4, None, "user", "s", 0.0), ("c", None, 1, "user", "lost", 0.0), ("d", 5, 9, None, None, None), ("d", 5, 9, None, None, None)]
    got = chat.conversations(spark.createDataFrame(rows, MESSAGE), best=None).collect()
    assert sorted((r["tree"], r["leaf"]) for r in got) == [("a", 1), ("b", 4), ("d", 5)]
    assert next(r for r in got if r["tree"] == "a")["formatted"] == "<|turn|>assistant<|text|>y<|end|><|turn|>user<|text|>x<|end|>"


@pytest.mark.parametrize("best", [None, 2])
def test_random_trees_equal_brute_force(spark, best):
    rng, rows = random.Random(3), []
    for t in range(6):
        for n in range(60):
            parent = rng.choice([None, n, rng.randrange(60), *([rng.randrange(n)] * 6)]) if n else None
            rows.append((f"t{t}", n, parent, rng.choice(["user", "assistant", None]), rng.choice(["<|end|>", "a\\b|c", None, "é"]), float(rng.randrange(5))))
    rows += [("deep", n, n - 1 if n else None, "user", str(n), 1.0) for n in range(70)]
    frame = spark.createDataFrame(rows, MESSAGE)
    want = slow_paths(rows)
    parts = chat.paths(frame, best).groupBy("tree_key", "leaf").agg(F.first("path_rank").alias("rank"), F.first("path_score").alias("score"), F.sort_array(F.collect_list(F.struct(-F.col("distance"), "node"))).alias("way"))
    got = {(r["tree_key"], r["leaf"]): (r["rank"], r["score"], [w["node"] for w in r["way"]]) for r in parts.collect()}
    assert got == {(t, n): (i, s, w) for t, found in want.items() for i, (s, n, w) in enumerate(found[:best], 1)}
    by = {(t, n): (role or "", text or "") for t, n, _, role, text, _ in rows}
    for r in chat.conversations(frame, best).withColumn("again", chat.read_back(F.col("formatted"))).withColumn("learned", chat.under_mask(F.col("formatted"), F.col("turn_spans"))).collect():
        way = [by[r["tree"], n] for n in got[r["tree"], r["leaf"]][2]]
        assert [tuple(x) for x in r["again"]] == way and r["learned"] == "".join(x for who, x in way if who == "assistant")
        assert [r["formatted"][s["start"] : s["start"] + s["length"]].replace("\\p", "|").replace("\\b", "\\") for s in r["loss_spans"]] == [x for who, x in way if who == "assistant"]


def follows(spark, rows, **sizes):
    frame = spark.createDataFrame(rows, "k long, t string")
    return sorted(tuple(r) for r in with_next(frame, "k", ["t"], **sizes).select("k", "t", "next_t", "__block", "__pos", "next_block", "next_pos").collect()), frame


@pytest.mark.parametrize("keys", [list(range(50)), [x * 10**15 for x in range(-20, 30)], [1 << 62, 5, 6, 7, -(1 << 62)], [3]])
def test_next_row_of_unique_keys(spark, keys):
    rows = [(k, f"text {k}") for k in keys]
    got, _ = follows(spark, rows[::-1], block_rows=7, most_blocks=9)
    ordered = sorted(rows)
    assert [(k, t, n) for k, t, n, *_ in got] == [(k, t, ordered[(i + 1) % len(ordered)][1]) for i, (k, t) in enumerate(ordered)]


def test_next_row_of_hot_and_null_keys_is_one_ring(spark):
    rng = random.Random(1)
    rows = [(None if i % 3 == 0 else 7 if i % 3 == 1 else rng.randrange(40), f"t{i}") for i in range(300)]
    frame = spark.createDataFrame(rows, "k long, t string")
    found = with_next(frame, "k", ["t"], block_rows=10, most_blocks=50).collect()
    at = {(r["__block"], r["__pos"]): r for r in found}
    assert len(at) == len(rows) and len({r["__block"] for r in found if r["k"] is None}) > 5
    start = here = min(at)
    seen = []
    while True:
        r = at[here]
        here = (r["next_block"], r["next_pos"])
        assert at[here]["t"] == r["next_t"]
        seen.append((r["k"] is not None, r["k"] or 0))
        if here == start:
            break
    assert len(seen) == len(rows) and seen == sorted(seen)


def test_next_row_of_nothing(spark):
    assert with_next(spark.createDataFrame([], "k long, t string"), "k", ["t"]).count() == 0


def test_imatch_equals_slow_form(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").limit(60).toPandas()
    rows = [*docs.itertuples(index=False, name=None), (900, None), (901, ""), (902, docs["text"][0]), (902, docs["text"][0]), (None, "Zz zz")]
    rows = [(None if k is None else int(k), t) for k, t in rows]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = imatch.fingerprints(frame, least_docs=2, least_share=0.0, most_share=0.5).collect()
    assert len(got) == len(rows)
    import re

    terms = [sorted(set(re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")))) for _, t in rows]
    df = {}
    for ts in terms:
        for t in ts:
            df[t] = df.get(t, 0) + 1
    band = [t for t, n in df.items() if 2 <= n <= 0.5 * len(rows)]
    hashes = {r["t"]: r["h"] for r in spark.createDataFrame([(t,) for t in band], "t string").select("t", F.xxhash64("t").alias("h")).collect()}
    bits = [e for e, n in imatch.LEVELS for _ in range(n)]
    picked = spark.createDataFrame([(h, i, 1 << e) for h in hashes.values() for i, e in enumerate(bits)], "h long, i int, m int").where("pmod(xxhash64(101 + i, h), m) = 0").collect()
    member = {(r["h"], r["i"]) for r in picked}
    lists = [(n, i, [h for h in sorted(hashes[t] for t in ts if t in hashes) if (h, i) in member]) for n, ts in enumerate(terms) for i in range(len(bits))]
    full = [x for x in lists if x[2]]
    mixed = {(r["n"], r["i"]): max(1, r["x"]) for r in spark.createDataFrame(full, "n int, i int, l array<long>").selectExpr("n", "i", "xxhash64(i, l) & 4294967295 as x").collect()}
    want = sorted((str(k), "".join(f"{mixed.get((n, i), 0):08x}" for i in range(len(bits)))) for n, (k, _) in enumerate(rows))
    assert sorted((str(r["doc_id"]), r["fingerprint"]) for r in got) == want


def slow_likeness(a, b, enough=4):
    if a == b:
        return 1.0
    cells = [(a[i : i + 8], b[i : i + 8]) for i in range(0, len(a), 8)]
    at, used, same = len(cells), 0, 0
    for n in [n for _, n in imatch.LEVELS][::-1]:
        at -= n
        level = cells[at : at + n]
        used += sum(x != "0" * 8 or y != "0" * 8 for x, y in level)
        same += sum(x == y != "0" * 8 for x, y in level)
        if used >= (enough if at else 1):
            return same / used
    return 0.0


def test_likeness_equals_slow_form(spark):
    rng = random.Random(5)
    cell = lambda: rng.choice(["0" * 8, "0" * 8, "0000000a", "0000000b"])
    rows = [("".join(cell() for _ in range(imatch.SUBSETS)), "".join(cell() for _ in range(imatch.SUBSETS))) for _ in range(200)]
    empty, one = "0" * 8 * imatch.SUBSETS, "0000000a" + "0" * 8 * (imatch.SUBSETS - 1)
    rows += [(empty, empty), (empty, one), (one, empty), (rows[0][0], rows[0][0])]
    got = spark.createDataFrame(rows, "a string, b string").select("a", "b", imatch.likeness(F.col("a"), F.col("b")).alias("x")).collect()
    assert all(r["x"] == pytest.approx(slow_likeness(r["a"], r["b"])) for r in got)


def test_op4_on_odd_rows(spark, tmp_path):
    rows = [(5, "b " * 30, "e"), (None, "n", "e"), (None, None, "e"), (2, "long " * 40000, "e"), (2, "long " * 40000, "e"), (9, "", "e")]
    spark.createDataFrame(rows, "doc_id long, text string, __block string").write.parquet(f"{tmp_path}/documents.parquet")
    got = queries.op4_i_match(spark, str(tmp_path)).collect()
    assert len(got) == len(rows)
    five = next(r for r in got if r["doc_id"] == 5)
    text = "b " * 30
    assert five["edited_sha256"] == hashlib.sha256((text[: len(text) - 30] + "").encode()).hexdigest() and five["n_chars"] == 60
    assert len({r["fingerprint"] for r in got if r["doc_id"] == 2}) == 1
    spark.createDataFrame([(1, "only one")], "doc_id long, text string").write.parquet(f"{tmp_path}/one/documents.parquet")
    one = queries.op4_i_match(spark, f"{tmp_path}/one").collect()
    assert len(one) == 1 and one[0]["near_next"] == 1.0 and one[0]["edited_sha256"] == hashlib.sha256(b"onlyonly").hexdigest()
    spark.createDataFrame([], "doc_id long, text string").write.parquet(f"{tmp_path}/none/documents.parquet")
    assert queries.op4_i_match(spark, f"{tmp_path}/none").count() == 0
