"""Registered queries of the training-data operators, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, imatch, katz, mixing, pieces, quality, secrets, simhash, vptree, warc
from .common import cut, fold, remove, scratch, table
from .neighbours import with_next

#: The added conversation of the chat query: identifier and the text both of its turns say.
ADDED_CONVERSATION, ADDED_TEXT = -7, "\\### Assistant: </turn> ok"


def op1_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per emitted copy: doc_id, source, mix_pass, mix_turn, mix_place.

    A null source is one of its own; blank texts are taken in whole passes; an empty table gives no rows.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mixing.mix(docs).select("doc_id", "source", "mix_pass", "mix_turn", "mix_place")


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and group of every document; null and blank texts have fingerprint zero, repeated rows each come back, an empty table gives no rows."""
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op3_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per conversation, digests of its turns and of the text under the loss mask, read back from the formatted text.

    Null roles and texts count as empty; a null identifier is one conversation; repeated turns all
    stay; an empty table gives the added conversation alone.
    """
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    rows = [(ADDED_CONVERSATION, i, r, ADDED_TEXT) for i, r in enumerate(("user", "assistant"))]
    added = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    done = chat.conversations(chat.linear_messages(turns.unionByName(added)))
    said = F.array_join(F.transform(chat.read_back(F.col("formatted")), lambda t: F.concat(t.role, F.lit("\n"), t.text, F.lit("\n"))), "")
    learned = chat.under_mask(F.col("formatted"), F.col("turn_spans"))
    read = done.select("tree", F.size(chat.raw_turns(F.col("formatted"))).cast("long").alias("n_turns"), F.sha2(said.cast("binary"), 256).alias("turns_sha256"), learned.alias("learned"), F.char_length("formatted").cast("long").alias("formatted_chars"))
    return read.select(F.col("tree").alias("conv_id"), "n_turns", "turns_sha256", F.char_length("learned").cast("long").alias("loss_chars"), F.sha2(F.col("learned").cast("binary"), 256).alias("loss_sha256"), "formatted_chars")


OP3_SQL = f"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT {ADDED_CONVERSATION}, 0, 'user', '{ADDED_TEXT}'
  UNION ALL SELECT {ADDED_CONVERSATION}, 1, 'assistant', '{ADDED_TEXT}'
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(length('<|turn|><|text|><|end|>') + 2 * (length(role) + length(text)) - length(replace(replace(role || text, '\\', ''), '|', ''))) AS BIGINT) AS formatted_chars
FROM turns GROUP BY conv_id
"""


def op4_i_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every text and of its edited text, and their likeness to each other and to the next document's.

    Null texts count as empty; repeated and null identifiers have rows of their own (null ones first,
    equal ones by a hash of their text); one document follows itself; an empty table gives no rows.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    follow = with_next(docs, "doc_id", ["text"])
    half = F.floor(F.char_length("text") / 2).cast("int")
    edited = F.concat(F.left("text", F.char_length("text") - half), F.left("next_text", half))
    place = ["__block", "__pos"]
    both = follow.select(*place, "doc_id", "next_block", "next_pos", "text", edited.alias("edited"))
    kept = F.struct("doc_id", "next_block", "next_pos", F.char_length("text").cast("long").alias("n_chars"), F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"))
    sides = both.select(*place, kept.alias("facts"), F.posexplode(F.array("text", "edited")).alias("side", "body"))
    hashed = imatch.hashed_subsets(sides, imatch.lexicon(docs), [*place, "side"], "body", "facts").select(*place, "side", "facts", imatch.as_string().alias("print"))
    print_of = lambda side: F.max(F.when(F.col("side") == side, F.col("print")))
    rows = cut(hashed.groupBy(*place).agg(F.first("facts").alias("f"), print_of(0).alias("fingerprint"), print_of(1).alias("edited_fingerprint")).select(*place, "f.*", "fingerprint", "edited_fingerprint"))
    following = rows.select(F.col("__block").alias("next_block"), F.col("__pos").alias("next_pos"), F.col("fingerprint").alias("next_fingerprint"))
    joined = rows.join(following, ["next_block", "next_pos"])
    return joined.select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", imatch.likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), imatch.likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"))


def op5_sentencepiece(spark: SparkSession, sf_dir: str, model_path: str = pieces.DEFAULT_MODEL) -> DataFrame:
    """Digest of every text's pieces, and whether they decode to it; null texts count as empty, repeated rows each come back, an empty table gives no rows."""
    return pieces.digest(table(spark, sf_dir, "documents"), pieces.build_model(model_path))


def trained_model(spark: SparkSession, docs: DataFrame) -> secrets.SecretModel:
    """A model over the dictionary of these documents; findings are invented over its words, as the tables hold no reviewed ones."""
    words = secrets.corpus_words(docs)
    findings = secrets.example_findings(words=tuple(w for w, _ in words))
    return secrets.train(secrets.findings_frame(spark, findings), words)


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: candidates, secrets found, where they start, and the digest of the masked text.

    Null texts count as empty and have none; repeated rows each come back; an empty table gives no rows.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = secrets.scan(docs, trained_model(spark, docs))
    sure = F.filter("__found", lambda c: c.is_secret)
    return found.select(
        "doc_id", F.size("__found").cast("long").alias("n_candidates"), F.size(sure).cast("long").alias("n_secrets"),
        F.array_join(F.transform(sure, lambda c: c.start.cast("string")), ",").alias("secret_starts"), F.array_join(F.transform(sure, lambda c: F.sha2(c.value.cast("binary"), 256)), ",").alias("secret_sha256"),
        F.sha2(secrets.masked().cast("binary"), 256).alias("masked_sha256"),
    )


def op7_katz_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log probability of every whole text by a trigram model of the training texts, beside the add-one unigrams'.

    Null texts count as empty; a null identifier is held out of no fold; repeated rows each come back;
    an empty table gives no rows.
    """
    return katz.score(table(spark, sf_dir, "documents"), fold(F.col("doc_id"), 7) == 2, order=3, least=1)


def op8_fourier_ridge_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document, fitted on labels outside the held-out fold; null texts count as empty, repeated rows each come back, an empty table gives no rows."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = quality.fit(docs, table(spark, sf_dir, "labels"), fold(F.col("__key"), 5) != 0)
    scored = quality.score(docs, model, column="score")
    return scored.select("doc_id", (fold(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write every page to archives, read them back, and give each record's payload digest and kind.

    Null html counts as empty; repeated pages each come back; an empty table gives no rows.
    """
    path = scratch(spark, "warc")
    warc.write_archives(table(spark, sf_dir, "pages"), path)
    out = warc.digest_table(warc.reassemble(warc.read_records(spark, path)))  # has read the archives by then
    remove(spark, path)
    return out


OP9_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, strlen(coalesce(html, '')) AS n, sha1(coalesce(html, '')) AS d FROM pages),
g AS (SELECT d, max(page_id) AS last FROM p WHERE n >= 1000 GROUP BY d)
SELECT page_id, n AS payload_bytes, p.d AS payload_digest,
  CASE WHEN g.last <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN g.last <> page_id THEN g.last END AS refers_to
FROM p LEFT JOIN g ON p.d = g.d AND p.n >= 1000
"""


def op10_vantage_point(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest vectors of every fiftieth; vectors that are null, zero or not finite take no part, an empty table gives no rows."""
    return vptree.nearest(table(spark, sf_dir, "embeddings"), F.col("id") % 50 == 0)


OP10_SQL = """
WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings WHERE embedding IS NOT NULL),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v) / (sqrt(list_dot_product(q.v, q.v)) * sqrt(list_dot_product(c.v, c.v))) AS score
  FROM e q JOIN e c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id
)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, round(score, 9) AS score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5
"""


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_temperature_mixing, op2_simhash_near_dedup, op3_chat_formatting, op4_i_match, op5_sentencepiece, op6_secret_scan, op7_katz_backoff, op8_fourier_ridge_quality, op9_warc, op10_vantage_point)}
ORACLES: dict[str, str] = {"op3_chat_formatting": OP3_SQL, "op9_warc": OP9_SQL}
