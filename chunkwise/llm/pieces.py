"""Unigram piece encoding and decoding: Viterbi over a double-array trie with log scores.

The vocabulary is read from a SentencePiece model file (its path is a parameter). A file with
log-probability scores is used as it is; one whose scores are merge ranks (0, -1, -2, ...) is given
Zipf log scores by rank, since ranks are no log probabilities. White space is escaped with the marker
U+2581 and a leading marker is added; characters no piece covers become byte pieces.

Pieces never hold a marker behind another character, so that a best path splits exactly before each
run of markers, and around characters of no piece. Texts are cut there; distinct segments are
encoded together, trie steps and Viterbi updates running over all of them at once, and remembered
up to a bound; long ones are walked character by character, in linear time. Nothing is truncated. The
model's text normaliser is not applied, so that decoding restores texts; models with user-defined
pieces, or with markers inside pieces, are refused.

Cases: null text is treated as empty, an empty text has no pieces; decoding restores every text
exactly (U+2581 in a text is written as byte pieces); an empty table gives an empty result; other
columns pass through.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StructField, StructType

MARKER = "▁"
DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
NORMAL, USER_DEFINED, BYTE = 1, 4, 6
NO_SCORE = -1e18
REMEMBERED = 200_000
BATCH_CELLS = 250_000
CHUNK_CHARS = 1_500_000
SLICE_ROWS = 256
#: Characters beyond which a segment is walked on its own.
LONG_SEGMENT = 256


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        b = data[at]
        value |= (b & 127) << shift
        at, shift = at + 1, shift + 7
        if b < 128:
            return value, at


def _fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(number, value) of each field of a protocol-buffer message."""
    at = 0
    while at < len(data):
        head, at = _varint(data, at)
        if head & 7 == 0:
            value, at = _varint(data, at)
        else:
            size, at = (8, at) if head & 7 == 1 else (4, at) if head & 7 == 5 else _varint(data, at)
            value, at = data[at : at + size], at + size
        yield head >> 3, value


def read_vocabulary(path: str) -> list[tuple[str, float, int]]:
    """(piece, score, kind) by id; kind 1 is an ordinary piece, 6 a byte."""
    out = []
    with open(path, "rb") as f:
        data = f.read()
    for number, value in _fields(data):
        if number == 1:
            item = dict(_fields(value))
            score = np.frombuffer(item[2], dtype="<f4")[0] if 2 in item else 0.0
            out.append((item.get(1, b"").decode(), float(score), int(item.get(3, NORMAL))))
    return out


def log_scores(vocabulary: list[tuple[str, float, int]]) -> list[float]:
    """Scores as natural-log probabilities; merge ranks are replaced by normalised Zipf scores."""
    ranked = [i for i, (_, s, kind) in enumerate(vocabulary) if kind == NORMAL]
    values = [vocabulary[i][1] for i in ranked]
    if not values or any(v != int(v) for v in values):
        return [s for _, s, _ in vocabulary]
    norm = math.log(sum(1 / (r + 2) for r in range(len(ranked))))
    out = [0.0] * len(vocabulary)
    for rank, i in enumerate(sorted(ranked, key=lambda i: -vocabulary[i][1])):
        out[i] = -math.log(rank + 2) - norm
    return out


@dataclass
class PieceModel:
    """Arrays of the double-array trie and of the pieces; small and of fixed size, so it is broadcast."""

    base: np.ndarray
    check: np.ndarray
    value: np.ndarray
    alphabet: dict[str, int]
    score: np.ndarray
    pieces: list[str]
    kinds: list[int]
    byte_ids: np.ndarray
    byte_score: float
    longest: int
    _known: dict[str, tuple[bytes, float]] = field(default_factory=dict)
    _split: re.Pattern | None = None
    _codes: np.ndarray | None = None
    _bytes: list[bytes] | None = None
    _lists: tuple | None = None

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("_known", "_split", "_codes", "_bytes", "_lists")}

    def __setstate__(self, state):
        self.__dict__.update(state, _known={}, _split=None, _codes=None, _bytes=None, _lists=None)

    def segments(self, text: str) -> list[str]:
        """Independent parts of an escaped text: runs of markers with what follows, and single foreign characters."""
        if self._split is None:
            own = re.escape("".join(c for c in self.alphabet if c != MARKER))
            self._split = re.compile(f"{MARKER}+[{own}]*|[{own}]+|.", re.DOTALL)
        return self._split.findall(text)

    def encode(self, text: str) -> tuple[np.ndarray, float]:
        return next(iter(self.encode_all([text])))

    def encode_all(self, texts: Iterable[str]) -> Iterator[tuple[np.ndarray, float]]:
        """(ids, log score) of each text; the score of a byte piece is byte_score."""
        held, size = [], 0
        for text in texts:
            held.append(text)
            size += len(text)
            if size > CHUNK_CHARS:
                yield from self._encode_chunk(held)
                held, size = [], 0
        yield from self._encode_chunk(held)

    def _encode_chunk(self, texts: list[str]) -> Iterator[tuple[np.ndarray, float]]:
        # A marker that a text itself holds is foreign: it is spelled in bytes, so that decoding is exact.
        found = [[self.segments((MARKER + part if n == 0 else part).replace(" ", MARKER)) for n, part in enumerate(t.split(MARKER))] if t else [] for t in texts]
        known = self._known
        every = {s for parts in found for part in parts for s in part}
        # Long segments are walked one by one and not remembered.
        long = {s: self._walk(s) for s in every if len(s) > LONG_SEGMENT}
        every.difference_update(long)
        fresh = every.difference(known)
        if len(known) + len(fresh) > REMEMBERED:
            known.clear()
            fresh = every
        self._learn(list(fresh))
        mark = self.byte_ids[list(MARKER.encode())].astype("<i4").tobytes()
        for parts in found:
            ids: list[bytes] = []
            total = 0.0
            for n, part in enumerate(parts):
                if n:
                    ids.append(mark)
                    total += 3 * self.byte_score
                got = [known[s] if s in known else long[s] for s in part]
                ids += [g for g, _ in got]
                total += sum([v for _, v in got])
            yield np.frombuffer(b"".join(ids), dtype="<i4"), total

    def _learn(self, fresh: list[str]) -> None:
        fresh.sort(key=len)
        start = 0
        while start < len(fresh):
            end = start + 1
            while end < len(fresh) and (end - start + 1) * len(fresh[end]) <= BATCH_CELLS:
                end += 1
            group = fresh[start:end]
            self._known.update(zip(group, self._viterbi(group), strict=True))
            start = end

    def _viterbi(self, group: list[str]) -> list[tuple[bytes, float]]:
        """Best paths of many segments at once. Ties: the longer last piece wins."""
        if self._codes is None:
            self._codes = np.full(0x110000, -1, dtype=np.int32)
            self._codes[[ord(c) for c in self.alphabet]] = list(self.alphabet.values())
        sizes = np.fromiter(map(len, group), dtype=np.int64, count=len(group))
        width = int(sizes.max())
        points = np.frombuffer("".join(group).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        filled = np.arange(width)[None, :] < sizes[:, None]
        codes = np.zeros((len(group), width), dtype=np.int32)
        codes[filled] = self._codes[points]
        spelled = np.zeros((len(group), width))
        spelled[filled] = 1 + (points >= 0x80) + (points >= 0x800) + (points >= 0x10000)
        best = np.full((len(group), width + 1), NO_SCORE)
        best[:, 0] = 0
        came = np.zeros((len(group), width + 1), dtype=np.int32)
        piece = np.full((len(group), width + 1), -1, dtype=np.int32)
        for i in range(width):
            rows = np.flatnonzero(sizes > i)
            state = np.zeros(len(rows), dtype=np.int64)
            # Spelling one character in bytes is always possible.
            spell = best[rows, i] + spelled[rows, i] * self.byte_score
            better = spell > best[rows, i + 1]
            at = rows[better]
            best[at, i + 1], came[at, i + 1], piece[at, i + 1] = spell[better], i, -1
            for j in range(i, min(width, i + self.longest)):
                code = codes[rows, j]
                inside = (code > 0) & (sizes[rows] > j)
                rows, state, code = rows[inside], state[inside], code[inside]
                if not len(rows):
                    break
                after = self.base[state] + code
                after = np.where(after < len(self.check), after, 0)
                held = self.check[after] == state + 1
                rows, state = rows[held], after[held]
                if not len(rows):
                    break
                ids = self.value[state]
                ends = ids >= 0
                at, got = rows[ends], ids[ends]
                value = best[at, i] + self.score[got]
                better = value > best[at, j + 1]
                at = at[better]
                best[at, j + 1], came[at, j + 1], piece[at, j + 1] = value[better], i, got[better]
        # All paths are walked back together; places[row, step] is the step-th last piece.
        places = np.zeros((len(group), width), dtype=np.int32)
        steps = np.zeros(len(group), dtype=np.int64)
        bytes_in = np.zeros(len(group), dtype=bool)
        rows, at = np.arange(len(group)), sizes.copy()
        while len(rows):
            got = piece[rows, at]
            places[rows, steps[rows]] = got
            steps[rows] += 1
            bytes_in[rows] |= got < 0
            at = came[rows, at].astype(np.int64)
            rows, at = rows[at > 0], at[at > 0]
        value = best[np.arange(len(group)), sizes].tolist()
        packed = np.ascontiguousarray(places[:, ::-1]).astype("<i4").tobytes()
        out = [(packed[4 * (i * width + width - n) : 4 * (i + 1) * width], v) for i, (n, v) in enumerate(zip(steps.tolist(), value, strict=True))]
        for row in np.flatnonzero(bytes_in):
            path, at = [], len(group[row])
            while at:
                was, got = int(came[row, at]), int(piece[row, at])
                path += [got] if got >= 0 else self.byte_ids[list(group[row][was:at].replace(MARKER, " ").encode("utf-8", "surrogatepass"))][::-1].tolist()
                at = was
            out[row] = (np.array(path[::-1], dtype="<i4").tobytes(), value[row])
        return out

    def _walk(self, segment: str) -> tuple[bytes, float]:
        """The same for one segment, character by character; linear in its length."""
        if self._lists is None:
            self._lists = self.base.tolist(), self.check.tolist(), self.value.tolist(), self.score.tolist()
        base, check, value, score = self._lists
        slots, n = len(check), len(segment)
        codes = [self.alphabet.get(c, -1) for c in segment]
        best, came, piece = [0.0] + [NO_SCORE] * n, [0] * (n + 1), [-1] * (n + 1)
        for i in range(n):
            here, state = best[i], 0
            spell = here + len(segment[i].encode("utf-8", "surrogatepass")) * self.byte_score
            if spell > best[i + 1]:
                best[i + 1], came[i + 1], piece[i + 1] = spell, i, -1
            for j in range(i, n):
                code = codes[j]
                after = base[state] + code
                if code <= 0 or after >= slots or check[after] != state + 1:
                    break
                state = after
                got = value[state]
                if got >= 0 and here + score[got] > best[j + 1]:
                    best[j + 1], came[j + 1], piece[j + 1] = here + score[got], i, got
        path, at = [], n
        while at:
            if piece[at] >= 0:
                path.append(piece[at])
            else:
                path += self.byte_ids[list(segment[came[at] : at].replace(MARKER, " ").encode("utf-8", "surrogatepass"))][::-1].tolist()
            at = came[at]
        return np.array(path[::-1], dtype="<i4").tobytes(), best[n]

    def decode(self, ids: Iterable[int]) -> str:
        """The text of piece ids: byte pieces are joined, markers become spaces, the leading one goes."""
        if self._bytes is None:
            self._bytes = [bytes([int(p[1:-1], 16)]) if k == BYTE else p.replace(MARKER, " ").encode() for p, k in zip(self.pieces, self.kinds, strict=True)]
        return b"".join([self._bytes[i] for i in (ids.tolist() if isinstance(ids, np.ndarray) else ids)]).decode("utf-8", "surrogatepass")[1:]


def build_model(path: str = DEFAULT_MODEL) -> PieceModel:
    """Read a model file and lay its ordinary pieces out in a double array."""
    vocabulary = read_vocabulary(path)
    if any(kind == USER_DEFINED for *_, kind in vocabulary):
        raise ValueError("user-defined pieces, which take precedence over scores, are not handled")
    scores = log_scores(vocabulary)
    usable = {p: i for i, (p, _, kind) in enumerate(vocabulary) if kind == NORMAL and p}
    inner = next((p for p in usable if MARKER in p.lstrip(MARKER)), None)
    if inner is not None:  # segments would not be independent
        raise ValueError(f"piece {inner!r} holds a marker behind another character")
    often = Counter(c for p in usable for c in p)
    alphabet = {c: n for n, (c, _) in enumerate(sorted(often.items(), key=lambda x: (-x[1], x[0])), 1)}
    children: list[dict[int, int]] = [{}]
    ends = [-1]
    for p, i in usable.items():
        node = 0
        for c in p:
            step = alphabet[c]
            if step not in children[node]:
                children[node][step] = len(children)
                children.append({})
                ends.append(-1)
            node = children[node][step]
        ends[node] = i
    used = bytearray(b"\1")  # slot 0 is the root
    parent, offset, piece_at = {0: -1}, {}, {}  # parent: slot of the parent + 1
    single = several = 1  # where nodes with one child, and with more, begin to look for room
    queue = [(0, 0)]
    for node, slot in queue:
        if ends[node] >= 0:
            piece_at[slot] = ends[node]
        steps = sorted(children[node])
        if not steps:
            continue
        at, tries = max(1, (single if len(steps) == 1 else several) - steps[0]), 0
        while True:
            if at + steps[-1] >= len(used):
                used.extend(bytes(at + steps[-1] + 1 - len(used) + 4096))
            if not any(used[at + x] for x in steps):
                break
            at, tries = at + 1, tries + 1
        if len(steps) == 1:
            single = max(single, at + steps[0])
        elif tries > 64:  # leave a crowded stretch behind
            several = at + steps[0]
        offset[slot] = at
        for x in steps:
            used[at + x] = 1
            parent[at + x] = slot + 1
            queue.append((children[node][x], at + x))
    base, check, value = np.zeros(len(used), np.int32), np.zeros(len(used), np.int32), np.full(len(used), -1, np.int32)
    for target, found in ((base, offset), (check, parent), (value, piece_at)):
        target[list(found)] = list(found.values())
    byte_ids = np.zeros(256, dtype=np.int64)
    for i, (p, _, kind) in enumerate(vocabulary):
        if kind == BYTE:
            byte_ids[int(p[1:-1], 16)] = i
    lowest = min(scores[i] for i in usable.values())
    return PieceModel(base, check, value, alphabet, np.array(scores), [p for p, _, _ in vocabulary], [k for _, _, k in vocabulary], byte_ids, lowest - 10.0, max(map(len, usable)))


def encode_column(docs: DataFrame, model: PieceModel, text: str = "text", column: str = "pieces") -> DataFrame:
    """docs with an array of piece ids (a column of that name is replaced); texts become Python strings a slice at a time."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    docs = docs.drop(column)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                found = [ids for ids, _ in shared.value.encode_all(t or "" for t in part.column(names.index(text)).to_pylist())]
                ends = np.cumsum([0, *map(len, found)])
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(found), pa.int32()))
                yield pa.RecordBatch.from_arrays([*part.columns, lists], names=[*names, column])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(column, ArrayType(IntegerType()))]))


def decode_column(docs: DataFrame, model: PieceModel, pieces: str = "pieces", column: str = "text") -> DataFrame:
    """docs with the text of an array of piece ids."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for b in batches:
            yield pd.Series([shared.value.decode(ids if ids is not None else ()) for ids in b], dtype=object)

    return docs.withColumn(column, F.pandas_udf(run, "string")(F.col(pieces)))


def digest(docs: DataFrame, model: PieceModel, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key, n_pieces, n_bytes (byte pieces), ids_sha256 (of the ids as little-endian 32-bit), log_score, restored (decoding gives the text)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = shared.value
        fallback = np.array([k == BYTE for k in m.kinds])
        for b in batches:
            texts = [t or "" for t in b["__text"]]
            out = []
            for k, t, (ids, score) in zip(b["__key"], texts, m.encode_all(texts), strict=True):
                out.append((k, len(ids), int(fallback[ids].sum()) if len(ids) else 0, hashlib.sha256(ids.tobytes()).hexdigest(), score, m.decode(ids) == t))
            yield pd.DataFrame(out, columns=["__key", "n_pieces", "n_bytes", "ids_sha256", "log_score", "restored"]).astype({"__key": b["__key"].dtype})

    picked = docs.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))
    return picked.mapInPandas(run, f"__key {kind}, n_pieces long, n_bytes long, ids_sha256 string, log_score double, restored boolean").withColumnRenamed("__key", key)
