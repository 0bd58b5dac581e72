"""WARC writing with segmentation and deduplication, and reading of archives of any origin with segment reassembly.

Writing: payloads become HTTP responses in chunked transfer framing; of equal payloads of at least
``least_dedup`` bytes one record stays a response and the others become revisits that name it. A
record block longer than a segment is cut into a first segment and continuation records. Record ids
are named by content, so that a record written again after a lost executor has its old name. Every
record begins a gzip member of its own. Archives are written by Spark's text sink, so files land
wherever Spark can write, with a bounded number of records each.

Reading: versions, header names in any case, record ids and digests are those of the format, not of
our writer; plain files and files of one or many gzip members are unpacked as a stream, a record at a
time. Continuations are grouped by the origin they name, ordered by segment number, checked for gaps
and against the total length, and the chunked framing of the joined block is decoded. A broken record
raises an error that names it.

Cases: null html counts as empty; repeated page ids stay separate records; rows equal in page id,
address and html share a record id and come back as often as they were written, all as responses where
one is; rows without a page id never stand for others; empty tables give an archive without records;
records without a page id of ours have a null one; extra columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, dropping_shuffles

#: Fixed values of the format.
VERSION, EOL = "WARC/1.1", "\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Our own header fields: the page's identifier, and that of the page a revisit stands for.
PAGE_KEY, REFERS_KEY = "X-Page-Key", "X-Refers-To-Page-Key"
RECORDS_PER_FILE = 4000
#: Bytes taken in at once: packed ones (a member's rest is copied, so few), and unpacked ones.
PACKED, UNPACKED = 1 << 14, 1 << 20
PARSED = "record_id string, record_type string, page_id long, uri string, digest string, refers_to long, refers_record string, origin string, segment int, total long, http boolean, block binary"
OUT = "record_id string, record_type string, page_id long, uri string, digest string, refers_to long, refers_record string, payload binary"
NAMES = [c.split()[0] for c in OUT.split(", ")][:-1]


def decide(pages: DataFrame, least_dedup: int = 1000, key: str = "page_id", uri: str = "url", body: str = "html") -> DataFrame:
    """pages with __payload, __digest, __bytes and, for revisits, refers_to and __refers_uri of the response.

    Of equal payloads, the response is the row of the largest key (of those, of the largest address).
    """
    payload = F.coalesce(F.col(body).cast("string"), F.lit(""))
    address = F.coalesce(F.col(uri).cast("string"), F.lit(""))
    rows = pages.withColumn("__payload", payload).withColumn("__bytes", F.octet_length("__payload").cast("long")).withColumn("__digest", F.sha1(F.col("__payload").cast("binary"))).withColumn("__uri", address)
    long_ones = rows.where((F.col("__bytes") >= least_dedup) & F.col(key).isNotNull()).groupBy("__digest").agg(F.max(F.struct(F.col(key).alias("key"), F.col("__uri").alias("uri"))).alias("__last"), F.count("*").alias("__n")).where("__n > 1").select("__digest", "__last")
    joined = rows.join(long_ones, "__digest", "left")
    repeats = F.col(key).isNotNull() & ((F.col("__last.key") != F.col(key)) | (F.col("__last.uri") != F.col("__uri")))
    return joined.withColumn("refers_to", F.when(repeats, F.col("__last.key"))).withColumn("__refers_uri", F.when(repeats, F.col("__last.uri"))).drop("__last")


def record_name(key: int | None, uri: str, digest: str, part: int) -> str:
    """A record id by content."""
    h = hashlib.sha1(f"{key}|{part}|{digest}|{uri}".encode("utf-8", "surrogatepass")).hexdigest()
    return f"<urn:uuid:{h[:8]}-{h[8:12]}-5{h[13:16]}-8{h[17:20]}-{h[20:32]}>"


def framed(payload: str, step: int) -> str:
    """Chunked transfer framing of a text, cut at characters, each chunk at most step of them."""
    out = []
    for at in range(0, len(payload), step):
        piece = payload[at : at + step]
        out.append(f"{len(piece.encode('utf-8', 'surrogatepass')):x}{EOL}{piece}{EOL}")
    return "".join(out) + f"0{EOL}{EOL}"


def records_of(page_id: int | None, uri: str, payload: str, digest: str, refers_to: tuple[int, str] | None, segment_chars: int, chunk_chars: int) -> list[bytes]:
    """The records of one page, each without the terminator."""
    digest32 = base64.b32encode(bytes.fromhex(digest)).decode()
    head = f"HTTP/1.1 200 OK{EOL}Content-Type: text/html; charset=utf-8{EOL}Transfer-Encoding: chunked{EOL}{EOL}"
    block = head if refers_to is not None else head + framed(payload, chunk_chars)
    parts = [block[i : i + segment_chars] for i in range(0, len(block), segment_chars)]
    out, origin = [], record_name(page_id, uri, digest, 1)
    total = len(block.encode("utf-8", "surrogatepass"))
    for n, part in enumerate(parts, 1):
        data = part.encode("utf-8", "surrogatepass")
        kind = "continuation" if n > 1 else "revisit" if refers_to is not None else "response"
        lines = [VERSION, f"WARC-Type: {kind}", f"WARC-Record-ID: {record_name(page_id, uri, digest, n)}", "WARC-Date: 2024-01-01T00:00:00Z", f"WARC-Target-URI: {re.sub(r'[\r\n]', '', uri)}"]
        if page_id is not None:
            lines += [f"{PAGE_KEY}: {page_id}"]
        if n == 1:
            lines += [f"WARC-Payload-Digest: sha1:{digest32}", "Content-Type: application/http; msgtype=response"]
        if refers_to is not None:
            lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_name(*refers_to, digest, 1)}", f"{REFERS_KEY}: {refers_to[0]}"]
        if len(parts) > 1:
            lines += [f"WARC-Segment-Number: {n}"]
        if n > 1:
            lines += [f"WARC-Segment-Origin-ID: {origin}"]
            if n == len(parts):
                lines += [f"WARC-Segment-Total-Length: {total}"]
        out.append(EOL.join([*lines, f"Content-Length: {len(data)}", "", ""]).encode("utf-8", "surrogatepass") + data)
    return out


def member(data: bytes) -> bytes:
    return gzip.compress(data, 6, mtime=0)


def write_archives(pages: DataFrame, path: str, least_dedup: int = 1000, segment_chars: int = 4096, chunk_chars: int = 1500, key: str = "page_id", uri: str = "url", body: str = "html") -> None:
    """Write one record (or one segmented record) per row; each is a gzip member, and so is each record terminator."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = zip(b["k"], b["u"], b["p"], b["d"], b["r"], b["ru"], strict=True)
            yield pd.DataFrame({"value": [member(x) for k, u, p, d, r, ru in rows for x in records_of(None if pd.isna(k) else int(k), u, p, d, None if pd.isna(r) else (int(r), ru), segment_chars, chunk_chars)]})

    with dropping_shuffles(pages.sparkSession):  # nothing reads them again
        chosen = decide(pages, least_dedup, key, uri, body).select(F.col(key).cast("long").alias("k"), F.col("__uri").alias("u"), F.col("__payload").alias("p"), F.col("__digest").alias("d"), F.col("refers_to").cast("long").alias("r"), F.col("__refers_uri").alias("ru"))
        # Bytes pass through a string column unchanged; the separator is given in an encoding of one byte a character.
        packed = chosen.mapInPandas(run, "value binary").select(F.col("value").cast("string").alias("value"))
        packed.write.option("lineSep", member(2 * EOL.encode()).decode("latin-1")).option("encoding", "ISO-8859-1").option("maxRecordsPerFile", RECORDS_PER_FILE).text(path)


class Unpacked:
    """A file's bytes read in order; gzip members are unpacked a part at a time, others taken as they are."""

    def __init__(self, data: bytes):
        self.data, self.at, self.held = data, 0, bytearray()
        self.unpack = zlib.decompressobj(31) if data[:2] == b"\x1f\x8b" else None

    def more(self) -> bool:
        """Take in a further part; False at the end."""
        if self.at >= len(self.data) and (self.unpack is None or not self.unpack.unconsumed_tail):
            return False
        if self.unpack is None:
            self.held += self.data[self.at : self.at + UNPACKED]
            self.at += UNPACKED
            return True
        fed = self.unpack.unconsumed_tail
        if not fed:
            fed = self.data[self.at : self.at + PACKED]
            self.at += len(fed)
        self.held += self.unpack.decompress(fed, UNPACKED)
        if self.unpack.eof:  # the next member, past any padding
            left = self.unpack.unused_data
            self.at -= len(left)
            while self.at < len(self.data) and self.data[self.at] == 0:
                self.at += 1
            self.unpack = zlib.decompressobj(31)
        return True

    def skip_blank(self) -> bool:
        """Pass over line ends; False where nothing is left."""
        while True:
            n = next((i for i, c in enumerate(self.held) if c not in b"\r\n"), len(self.held))
            del self.held[:n]
            if self.held:
                return True
            if not self.more():
                return False

    def head(self) -> bytes | None:
        """Everything up to the next blank line; None where there is none."""
        seen = 0
        while True:
            ends = [(at, size) for mark, size in ((b"\r\n\r\n", 4), (b"\n\n", 2)) if (at := self.held.find(mark, seen)) >= 0]
            if ends:
                at, size = min(ends)
                out = bytes(self.held[:at])
                del self.held[: at + size]
                return out
            seen = max(0, len(self.held) - 3)
            if not self.more():
                return None

    def take(self, n: int) -> bytes:
        while len(self.held) < n and self.more():
            pass
        out = bytes(self.held[:n])
        del self.held[:n]
        return out


def sha1_hex(value: str | None) -> str | None:
    """A digest field as bare lower-case hex where it is a SHA-1 in base 32 or 16; other digests as they stand."""
    if value is None:
        return None
    label, _, digits = value.strip().rpartition(":")
    if label.lower() in ("sha1", "sha-1", ""):
        if re.fullmatch(r"[A-Za-z2-7]{32}", digits):
            return base64.b32decode(digits.upper()).hex()
        if re.fullmatch(r"[0-9A-Fa-f]{40}", digits):
            return digits.lower()
    return value.strip()


def head_fields(lines: list[str], name: str) -> dict[str, str]:
    """Header fields by lower-case name; folded lines are joined, of repeated fields the first counts."""
    out: dict[str, str] = {}
    last = None
    for text in lines:
        if text[:1] in (" ", "\t") and last:
            out[last] += " " + text.strip()
            continue
        field, colon, value = text.partition(":")
        if not colon:
            raise ValueError(f"{name}: not a header field: {text[:60]!r}")
        last = field.strip().lower()
        out.setdefault(last, value.strip())
    return out


def parse_archive(data: bytes) -> Iterator[dict]:
    """The records of one archive file."""
    source, number = Unpacked(data), 0
    while source.skip_blank():
        number += 1
        raw = source.head()
        if raw is None:
            raise ValueError(f"record {number}: header is cut short")
        first, *lines = raw.decode("utf-8", "replace").replace("\r\n", "\n").split("\n")
        if not re.fullmatch(r"WARC/\d+\.\d+", first.strip()):
            raise ValueError(f"record {number}: not a record: {first[:60]!r}")
        head = head_fields(lines, f"record {number}")
        name = head.get("warc-record-id", f"record {number}")
        try:
            size, segment = int(head["content-length"]), int(head.get("warc-segment-number", 0))
            total = int(head["warc-segment-total-length"]) if "warc-segment-total-length" in head else None
        except (KeyError, ValueError) as e:
            raise ValueError(f"record {name}: {e}") from e
        block = source.take(size)
        if len(block) != size:
            raise ValueError(f"record {name} is cut short: {len(block)} of {size} bytes")
        whole = lambda field, head=head: int(head[field]) if re.fullmatch(r"-?\d{1,18}", head.get(field, "")) else None
        kind = head.get("warc-type", "").lower()
        yield {
            "record_id": name, "record_type": kind, "page_id": whole(PAGE_KEY.lower()), "uri": head.get("warc-target-uri", "").strip("<>") or None, "digest": sha1_hex(head.get("warc-payload-digest")), "refers_to": whole(REFERS_KEY.lower()), "refers_record": head.get("warc-refers-to"),
            "origin": head.get("warc-segment-origin-id", name), "segment": segment, "total": total, "http": kind in ("response", "revisit", "continuation") and head.get("content-type", "").lower().startswith("application/http"), "block": block,
        }


def read_records(spark: SparkSession, path: str, pattern: str = "*") -> DataFrame:
    """All records of the archives under a path, segments still apart. A task holds one file as stored, unpacked record by record."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for data in b["content"]:
                rows = []
                held = 0
                for r in parse_archive(bytes(data)):
                    rows.append(r)
                    held += len(r["block"])
                    if held > 8_000_000:
                        yield _typed(rows)
                        rows, held = [], 0
                if rows:
                    yield _typed(rows)

    files = spark.read.format("binaryFile").option("pathGlobFilter", pattern).option("recursiveFileLookup", "true").load(path).select("content")
    return files.mapInPandas(run, PARSED)


def _typed(rows: list[dict]) -> pd.DataFrame:
    out = pd.DataFrame(rows)
    for c in ("page_id", "refers_to", "total"):
        out[c] = out[c].astype("Int64")
    return out


def join_segments(parts: list[tuple[int, int | None, bytes]], name: str) -> bytes:
    """Blocks of one record in order of segment number; gaps and a wrong total length are errors."""
    parts = sorted(parts, key=lambda p: p[0])
    block = b"".join(p[2] for p in parts)
    if len(parts) > 1 or parts[0][0]:
        if [p[0] for p in parts] != list(range(1, len(parts) + 1)) or parts[-1][1] is None:
            raise ValueError(f"record {name}: segments {[p[0] for p in parts]} are not whole")
        if parts[-1][1] != len(block):
            raise ValueError(f"record {name}: {len(block)} bytes, {parts[-1][1]} declared")
    return block


def http_body(block: bytes) -> bytes:
    """The body of an HTTP response, with chunked framing decoded."""
    head, _, body = block.partition(b"\r\n\r\n")
    if not re.search(rb"(?im)^transfer-encoding:[^\r\n]*\bchunked\b", head):
        return body
    out, at = [], 0
    while body:
        end = body.find(b"\r\n", at)
        digits = body[at:end].split(b";")[0].strip()
        if end < 0 or not re.fullmatch(rb"[0-9A-Fa-f]+", digits):
            raise ValueError(f"chunked framing is broken at byte {at}")
        size = int(digits, 16)
        if not size:
            break
        if end + 2 + size > len(body):
            raise ValueError("chunked framing is cut short")
        out.append(body[end + 2 : end + 2 + size])
        at = end + 2 + size + 2
    return b"".join(out)


def payload_of(kind: str, http: bool, block: bytes, name: str) -> bytes | None:
    """What a record carries: nothing for revisits, the decoded body of HTTP messages, else the block."""
    if kind == "revisit":
        return None
    try:
        return http_body(block) if http else block
    except ValueError as e:
        raise ValueError(f"record {name}: {e}") from e


def reassemble(records: DataFrame) -> DataFrame:
    """One row per record: record_id, record_type, page_id, uri, digest, refers_to, refers_record, payload (null for revisits).

    Records in one piece are decoded where they were read; only segments are shuffled, by their origin.
    """

    def alone(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            got = b[NAMES].copy()
            got["payload"] = [payload_of(k, h, bytes(x), n) for k, h, x, n in zip(b["record_type"], b["http"], b["block"], b["record_id"], strict=True)]
            yield got

    def joined(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            got, payloads = b[NAMES].copy(), []
            for parts, name, kind, http, copies, rows in zip(b["parts"], b["record_id"], b["record_type"], b["http"], b["copies"], b["rows"], strict=True):
                if kind is None or pd.isna(kind) or rows != copies * len(parts):
                    raise ValueError(f"record {name}: segments are not whole")
                payloads.append(payload_of(kind, http, join_segments([(p["segment"], None if pd.isna(p["total"]) else int(p["total"]), bytes(p["block"])) for p in parts], name), name))
            got["payload"] = payloads
            got = got.loc[got.index.repeat(b["copies"])]
            yield got

    single = records.where("segment = 0").mapInPandas(alone, OUT)
    first = F.when(F.col("segment") == 1, F.struct(*NAMES, "http"))
    grouped = records.where("segment > 0").groupBy("origin").agg(F.max(first).alias("head"), F.count_if(F.col("segment") == 1).alias("copies"), F.count("*").alias("rows"), F.collect_set(F.struct("segment", "total", "block")).alias("parts"))
    grouped = grouped.select(F.col("origin").alias("record_id"), *[F.col(f"head.{c}").alias(c) for c in [*NAMES[1:], "http"]], "parts", "copies", "rows")
    return single.unionByName(grouped.mapInPandas(joined, OUT))


def digest_table(records: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to; a revisit's bytes are those of the response it names.

    A declared SHA-1 must be that of the payload; where there is none, it is computed.
    """
    own = F.sha1("payload")
    told = F.col("digest").rlike("^[0-9a-f]{40}$")
    checked = F.when(~F.coalesce(told, F.lit(False)), own).when(F.col("payload").isNull() | (own == F.col("digest")), F.col("digest")).otherwise(F.raise_error(F.concat(F.lit("digest differs: "), F.col("record_id"))))
    seen = records.select("record_id", "page_id", "record_type", "refers_to", "refers_record", F.octet_length("payload").cast("long").alias("own"), checked.alias("payload_digest"))
    seen = cut(seen)  # payloads are read once; what follows joins a few numbers a record
    named = seen.where("record_type = 'response'").groupBy(F.col("record_id").alias("refers_record")).agg(F.max("own").alias("named_bytes"))
    a = seen.where("record_type <> 'revisit'").select("page_id", F.col("own").alias("payload_bytes"), "payload_digest", "record_type", "refers_to")
    b = seen.where("record_type = 'revisit'").join(named, "refers_record", "left").select("page_id", F.col("named_bytes").alias("payload_bytes"), "payload_digest", "record_type", "refers_to")
    return a.unionByName(b)
