"""Secret scan with a random forest that removes false positives, as native column expressions.

Candidates are long runs of key-like characters, and shorter values that a credential word is assigned
to. Each is described by its length, character transitions, dictionary coverage, path marks and
neighbouring words. The dictionary is counted from a corpus; what the neighbouring words weigh, and the
forest, are learned from a table of labelled findings. The forest gives the share of trees that call a
candidate a secret. The trained model is compiled to SQL expressions, so that scanning is a single
narrow pass inside the JVM: no shuffle, no Python.

Training reads at most ``MAX_FINDINGS`` labelled findings and ``MAX_WORDS`` dictionary words (documented
bounds) on the driver. Values under six characters, and those of under sixteen that no credential word
is assigned to, are no candidates.

Cases: null and empty texts have no candidate and stay as they are; a candidate's offsets count code
points from zero; overlapping runs do not occur; repeated rows give the same findings each; without
findings every candidate counts as a secret; without a corpus the fixed word parts are the dictionary;
an empty table gives an empty result; other columns pass through whatever their names, but columns of
the names a scan adds (``__pieces``, ``__found``) give way to them.
"""

from __future__ import annotations

import base64
import math
import random
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, numbered, renamed

#: What a candidate looks like, and the words that name credentials.
LONG = r"[A-Za-z0-9+/_\-]{16,}(?:\.[A-Za-z0-9+/_\-]{8,})*={0,2}"
NAMED = r"(?:[Tt]oken|TOKEN|[Ss]ecret|SECRET|[Pp]assw(?:or)?d|PASSW(?:OR)?D|[Pp]wd|PWD|[Aa]pi[_-]?[Kk]ey|API[_-]?KEY|[Aa]ccess[_-]?[Kk]ey|ACCESS[_-]?KEY)"
SHORT = rf"(?<=[=:]\s?[\"']?)(?<={NAMED}[\"']?\s?[=:]\s?[\"']?)[^\s\"',;<>]{{6,64}}"
CANDIDATE = rf"{LONG}|{SHORT}"
#: Common word parts; how much of a candidate they cover separates words from keys.
DICTIONARY = ("tion", "ment", "keit", "lich", "heit", "elle", "ción", "mente", "the", "and", "ing", "ent", "ion", "her", "for", "tha", "nth", "int", "ere", "ter", "est", "ers", "ati", "hat", "ate", "all", "eth", "hes", "ver", "his", "oft", "ith", "fth", "sth", "oth", "res", "ont", "ist", "und", "die", "der", "ein", "ich", "sch", "gen", "che", "que", "les", "des", "eau", "eux", "oir", "ier", "por", "con", "los", "las", "ado", "ida", "user", "name", "file", "path", "config", "value", "your", "here", "test", "data", "index", "node", "module", "package", "src", "lib", "bin", "usr", "home", "http", "www", "com", "org", "en", "er", "on", "re", "an", "ti", "es", "or", "te", "ed", "st", "nd", "ea", "ha", "ou", "sh", "wh", "ly", "bl", "ch", "ie", "ge", "be", "au", "tz", "pf")
CONTEXT_BEFORE, CONTEXT_AFTER = 48, 24
#: Pieces whose lengths are summed once for all candidates after them.
RUN = 64
MAX_FINDINGS, MAX_WORDS, MAX_TRIGRAMS, MAX_NEIGHBOURS, RARE = 20_000, 4096, 2000, 200, 100_000
FEATURES = ("length", "transitions", "coverage", "words", "slashes", "digits", "uppers", "symbols", "variety", "hexadecimal", "longest_same", "neighbours", "assigned", "quoted")


@dataclass(frozen=True)
class SecretModel:
    """A forest, the dictionary's words and letter triples, and the weights of neighbouring words."""

    forest: list
    words: tuple[str, ...]
    triples: tuple[str, ...]
    weights: tuple[tuple[str, float], ...]


def corpus_words(docs: DataFrame, text: str = "text") -> list[tuple[str, int]]:
    """The most frequent lower-case words of three letters or more of a corpus, with their counts over all texts.

    Words of a smaller share than one in RARE are left out first: at most RARE words are ever ranked.
    """
    found = docs.select(F.explode(F.regexp_extract_all(F.lower(F.coalesce(F.col(text).cast("string"), F.lit(""))), F.lit("(?<![a-z0-9])[a-z]{3,20}(?![a-z0-9])"), F.lit(0))).alias("w"))
    counts = cut(found.groupBy("w").agg(F.count("*").alias("n")))
    total = counts.agg(F.sum("n")).first()[0] or 0
    return [(r["w"], r["n"]) for r in counts.where(F.col("n") * RARE >= total).orderBy(F.desc("n"), "w").limit(MAX_WORDS).collect()]


def triples_of(words: list[tuple[str, int]]) -> tuple[str, ...]:
    """The most frequent letter triples of a dictionary."""
    seen: Counter = Counter()
    for w, n in words:
        for i in range(len(w) - 2):
            seen[w[i : i + 3]] += n
    return tuple(t for t, _ in sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:MAX_TRIGRAMS])


def neighbour_weights(findings: list[tuple[str, int]], least: int = 5) -> tuple[tuple[str, float], ...]:
    """Log odds of the words before a finding, from (before, is_secret); those that say most are kept."""
    yes, no = Counter(), Counter()
    for before, secret in findings:
        (yes if secret else no).update(set(re.split(r"[^a-z0-9]+", before.lower())) - {""})
    total = max(1, sum(x for _, x in findings)), max(1, sum(1 - x for _, x in findings))
    odds = {w: math.log((yes[w] + 0.5) / (total[0] + 1)) - math.log((no[w] + 0.5) / (total[1] + 1)) for w in yes | no if yes[w] + no[w] >= least}
    return tuple((w, round(v, 6)) for w, v in sorted(odds.items(), key=lambda x: (-abs(x[1]), x[0]))[:MAX_NEIGHBOURS])


def _listed(texts) -> str:
    return ", ".join("'" + t.replace("\\", "\\\\").replace("'", "\\'") + "'" for t in texts) or "''"


def feature_sql(value: str, before: str, after: str, model: SecretModel) -> list[str]:
    """SQL of the features, in the order of FEATURES, over three string expressions."""
    length = f"char_length({value})"
    share = lambda pattern: f"regexp_count({value}, '{pattern}') / {length}"
    runs = f"regexp_extract_all(lower({value}), '[a-z]{{3,}}', 0)"
    weights = ", ".join(f"'{w}', {v!r}D" for w, v in model.weights) or "'', 0.0D"
    return [
        f"cast({length} as double)",
        share("(?<=[a-z])[A-Z0-9]|(?<=[A-Z])[a-z0-9]|(?<=[0-9])[A-Za-z]"),
        f"size(filter(sequence(1, greatest({length} - 2, 1)), i -> substring(lower({value}), i, 3) in ({_listed(model.triples)}))) / greatest({length} - 2, 1)",
        f"aggregate(filter({runs}, w -> w in ({_listed(model.words)})), 0L, (a, w) -> a + char_length(w)) / {length}",
        f"cast(regexp_count({value}, '[/.]') as double)",
        share("[0-9]"),
        share("[A-Z]"),
        share("[^A-Za-z0-9]"),
        f"size(array_distinct(split({value}, ''))) / least({length}, 40)",
        f"cast({value} rlike '^[0-9a-fA-F]+$' as double)",
        f"cast({value} rlike '(.)\\\\1\\\\1\\\\1' as double)",
        f"aggregate(array_distinct(split(lower({before}), '[^a-z0-9]+')), 0.0D, (a, w) -> a + coalesce(try_element_at(map({weights}), w), 0.0D))",
        f"cast({before} rlike '[=:]\\\\s*[\"\\']?$' as double)",
        f"cast({before} rlike '[\"\\']$' and {after} rlike '^[\"\\']' as double)",
    ]


def example_findings(count: int = 900, seed: int = 11, words: tuple[str, ...] = ()) -> list[tuple[str, str, str, int]]:
    """Invented labelled findings (value, before, after, is_secret) over a corpus's words, for use where no reviewed ones exist."""
    rng, out = random.Random(seed), []
    pick, syllables = rng.choice, list(words) or [d for d in DICTIONARY if d.isascii()]
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    marks = "!@#$%^&*?+"
    word = lambda n: "".join(pick(syllables) for _ in range(n))
    prose = lambda: " ".join(word(1 if words else rng.randint(1, 3)) for _ in range(5)) + " "
    for _ in range(count):
        hexes = "".join(pick("0123456789abcdef") for _ in range(pick((32, 40, 64))))
        mixed = "".join(pick(letters) for _ in range(rng.randint(20, 48)))
        packed = base64.b64encode(rng.randbytes(rng.randint(15, 40))).decode()
        short = "".join(pick(letters + (marks if rng.random() < 0.5 else "")) for _ in range(rng.randint(7, 15)))
        name = pick(("token", "api_key", "secret", "password", "auth_token", "access key", "client_secret"))
        plain = pick(("token", "api_key", "secret", "password", "pwd", "access_key"))
        sign, mark = pick((" = ", "=", ": ", " ")), pick(("", '"', "'"))
        out.append((pick((hexes, mixed, packed)), prose() + name + sign + mark, mark + " " + prose(), 1))
        out.append((pick(("ghp_", "sk_live_", "xoxb-", "AKIA", "glpat-")) + mixed, prose() + mark, mark + " " + prose(), 1))
        out.append((short, prose() + plain + pick((" = ", "=", ": ")) + mark, mark + " " + prose(), 1))
        kind = rng.randrange(7)
        value = (word(rng.randint(5, 9)), word(6).upper(), "".join(pick("0123456789") for _ in range(16)), "/" + "/".join(word(2) for _ in range(4)), pick("-_=x*0") * rng.randint(16, 40) if kind == 4 else "-" * 20, hexes, "your_" + word(3) + "_here_" + name.replace(" ", "_"))[kind]
        value = value.replace("*", "x")
        context = {5: pick(("commit ", "sha256: ", "md5 checksum ", "revision ")), 6: name + sign + mark}.get(kind, name + " " if rng.random() < 0.15 else "")
        out.append((value, prose() + context, " " + prose(), 0))
        out.append((word(rng.randint(5, 9)), prose(), pick((". ", " ", ", ")) + prose(), 0))
        tame = pick((word(2), word(1) + "_" + word(1), "string", "required", "undefined", "os.environ", "<" + word(1) + ">", "${" + word(1).upper() + "}", "********", "changeme", word(1) + "()"))
        out.append((tame + ("x" * max(0, 6 - len(tame))), prose() + plain + pick((" = ", "=", ": ")) + mark, mark + " " + prose(), 0))
    return out


def findings_frame(spark, rows: list[tuple[str, str, str, int]]) -> DataFrame:
    return spark.createDataFrame(rows, "value string, before string, after string, is_secret int")


def _tree(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int, tries: int):
    """A classification tree grown by Gini gain: a leaf's share of positives, or (feature, cut, low, high)."""
    if depth == 0 or len(y) < 4 or y.min() == y.max():
        return float(y.mean())
    best = None
    for f in rng.choice(x.shape[1], size=min(tries, x.shape[1]), replace=False):
        order = np.argsort(x[:, f], kind="stable")
        v, t = x[order, f], np.cumsum(y[order])
        at = np.flatnonzero(v[1:] > v[:-1])
        if not len(at):
            continue
        n, left, total = len(y), at + 1.0, t[-1]
        p, q = t[at] / left, (total - t[at]) / (n - left)
        cost = left * p * (1 - p) + (n - left) * q * (1 - q)
        i = int(np.argmin(cost))
        if best is None or cost[i] < best[0]:
            best = (cost[i], int(f), float((v[at[i]] + v[at[i] + 1]) / 2))
    if best is None:
        return float(y.mean())
    low = x[:, best[1]] <= best[2]
    return best[1], best[2], _tree(x[low], y[low], rng, depth - 1, tries), _tree(x[~low], y[~low], rng, depth - 1, tries)


def train(findings: DataFrame, words: list[tuple[str, int]] | None = None, trees: int = 15, depth: int = 7, tries: int = 5, seed: int = 3) -> SecretModel:
    """A model from labelled findings (value, before, after, is_secret) and a dictionary; rows with a null value or label are left out.

    Bounded: at most MAX_FINDINGS rows are read, those of smallest hash. Without rows, every candidate counts as a secret.
    """
    words = [(d, 1) for d in DICTIONARY] if words is None else words
    clean = findings.where("value is not null and value <> '' and is_secret in (0, 1)").select("value", F.coalesce("before", F.lit("")).alias("before"), F.coalesce("after", F.lit("")).alias("after"), "is_secret", F.xxhash64("value", "before", "after").alias("h"))
    bounded = clean.orderBy("h", "value", "before", "after", "is_secret").limit(MAX_FINDINGS)
    listed = [(r["before"][-CONTEXT_BEFORE:], int(r["is_secret"])) for r in bounded.select("before", "is_secret").collect()]
    model = SecretModel([1.0], tuple(w for w, _ in words), triples_of(words), neighbour_weights(listed))
    if not listed:
        return model
    parts = f"right(before, {CONTEXT_BEFORE})", f"left(after, {CONTEXT_AFTER})"
    described = bounded.select(*[F.expr(s).alias(n) for s, n in zip(feature_sql("value", *parts, model), FEATURES, strict=True)], "is_secret", "h")
    data = np.array([list(r)[:-1] for r in described.orderBy("h", *FEATURES, "is_secret").collect()], dtype=float)
    x, y, rng = data[:, :-1], data[:, -1], np.random.default_rng(seed)
    drawn = [rng.integers(0, len(y), len(y)) for _ in range(trees)]
    return SecretModel([_tree(x[d], y[d], rng, depth, tries) for d in drawn], model.words, model.triples, model.weights)


def forest_sql(forest: list, names: list[str]) -> str:
    """The mean vote of the forest as one SQL expression over named features."""

    def node(t) -> str:
        return f"{t:.6f}D" if isinstance(t, float) else f"CASE WHEN {names[t[0]]} <= {t[1]!r}D THEN {node(t[2])} ELSE {node(t[3])} END"

    return f"(({') + ('.join(map(node, forest))})) / {len(forest)}"


def forest_vote(forest: list, features: list[float]) -> float:
    """The same vote for one row of plain numbers (for tests)."""
    total = 0.0
    for t in forest:
        while not isinstance(t, float):
            t = t[2] if features[t[0]] <= t[1] else t[3]
        total += round(t, 6)
    return total / len(forest)


def scan(docs: DataFrame, model: SecretModel, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """docs with __pieces (texts between candidates) and __found (value, start, vote, is_secret) arrays."""
    rows, names = numbered(docs)
    whole = F.coalesce(F.col(names[text]).cast("string"), F.lit(""))
    pattern = F.lit(CANDIDATE)
    out = rows.withColumn("__values", F.regexp_extract_all(whole, pattern, F.lit(0)))
    out = out.withColumn("__pieces", F.when(F.size("__values") > 0, F.split(whole, CANDIDATE, -1)).otherwise(F.array(whole)))
    raw = F.transform(F.col("__values"), lambda v, i: F.struct(v.alias("value"), F.right(F.element_at(F.col("__pieces"), i + 1), F.lit(CONTEXT_BEFORE)).alias("before"), F.left(F.element_at(F.col("__pieces"), i + 2), F.lit(CONTEXT_AFTER)).alias("after"), i.alias("i")))
    out = out.withColumn("__raw", raw)
    described = ", ".join(f"'{n}', {s}" for s, n in zip(feature_sql("c.value", "c.before", "c.after", model), FEATURES, strict=True))
    out = out.withColumn("__described", F.expr(f"transform(__raw, c -> named_struct('value', c.value, 'i', c.i, {described}))"))
    out = out.withColumn("__voted", F.expr(f"transform(__described, c -> named_struct('value', c.value, 'i', c.i, 'vote', {forest_sql(model.forest, [f'c.{n}' for n in FEATURES])}))"))
    # Lengths up to a candidate: of whole runs of RUN pieces, and of those since the last run.
    out = out.withColumn("__sizes", F.expr("transform(__values, (v, i) -> cast(char_length(v) + char_length(__pieces[i]) as bigint))"))
    out = out.withColumn("__runs", F.expr(f"transform(sequence(0, size(__sizes) div {RUN}), g -> aggregate(slice(__sizes, g * {RUN} + 1, {RUN}), 0L, (a, x) -> a + x))"))
    starts = f"aggregate(slice(__runs, 1, c.i div {RUN}), 0L, (a, x) -> a + x) + aggregate(slice(__sizes, (c.i div {RUN}) * {RUN} + 1, c.i % {RUN}), 0L, (a, x) -> a + x) + char_length(__pieces[c.i])"
    found = f"transform(__voted, c -> named_struct('value', c.value, 'start', case when c.vote >= {threshold}D then {starts} end, 'vote', c.vote, 'is_secret', c.vote >= {threshold}D))"
    return out.withColumn("__found", F.expr(found)).select(*renamed(names, ("__pieces", "__found")), "__pieces", "__found")


def masked(replacement: str = "[SECRET]") -> Column:
    """The scanned text with its secrets replaced; everything else is kept to the letter."""
    mark = replacement.replace("'", "\\'")
    return F.expr(f"concat(__pieces[0], array_join(transform(__found, (c, i) -> concat(case when c.is_secret then '{mark}' else c.value end, __pieces[i + 1])), ''))")


def redact(docs: DataFrame, model: SecretModel, text: str = "text", chars: str = "n_chars", replacement: str = "[SECRET]", threshold: float = 0.5) -> DataFrame:
    """docs with secrets masked in the text column; chars, where present, follows changed texts."""
    changed = F.exists("__found", lambda c: c.is_secret)
    rows, names = numbered(docs)
    out = scan(rows, model, names[text], threshold).withColumn("__new", F.when(changed, masked(replacement)))
    updated = {text: F.coalesce(F.col("__new"), F.col(names[text]))}
    if chars in names:
        updated[chars] = F.when(F.col("__new").isNotNull(), F.char_length("__new").cast(docs.schema[chars].dataType)).otherwise(F.col(names[chars]))
    return out.select(*[updated.get(c, F.col(v)).alias(c) for c, v in names.items()])
