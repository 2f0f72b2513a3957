"""WARC archives in Zstandard: a dictionary in a leading skippable frame, then one frame for each record.

Archives are rows (archive, content), as Spark's binaryFile source gives them, so they can be kept in any
storage that Spark reads. Each holds about ``ARCHIVE_BYTES`` of records at most, unless a single one is larger.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_schema, cut, meet, sampled, ship

ARCHIVE_BYTES = 8 << 20
SAMPLE_PAGES, SAMPLE_CHARS, DICTIONARY_BYTES = 400, 16_384, 65_536
#: Fixed values of the formats.
SKIPPABLE = 0x184D2A5D
IDENTICAL = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "1970-01-01T00:00:00Z"
FIELDS = "archive string, position long, record_type string, record_id string, target_uri string, refers_to string, payload_bytes long, payload_sha1 string, payload binary, error string"


def sha1_of(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record(record_type: str, record_id: str, uri: str | None, payload: bytes, refers_to: str | None = None) -> bytes:
    """One WARC/1.1 record; a revisit keeps the HTTP head alone, which tells the full payload's length."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if record_type == "revisit" else head + payload
    lines = ["WARC/1.1", f"WARC-Type: {record_type}", f"WARC-Record-ID: <{record_id}>", f"WARC-Date: {DATE}"]
    if uri:
        lines.append("WARC-Target-URI: " + re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", uri))
    if refers_to is not None:
        lines += [f"WARC-Profile: {IDENTICAL}", f"WARC-Refers-To: <{refers_to}>"]
    lines += [f"WARC-Payload-Digest: {sha1_of(payload)}", f"WARC-Block-Digest: {sha1_of(block)}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(raw: bytes) -> dict:
    """Fields of one record; ValueError says what is wrong with it."""
    head, mark, rest = raw.partition(b"\r\n\r\n")
    first, *lines = head.decode("utf-8").split("\r\n")
    if not mark or not re.fullmatch(r"WARC/1\.[01]", first):
        raise ValueError("no WARC version line or end of headers")
    fields = {}
    for line in lines:
        name, colon, value = line.partition(":")
        if not colon or not name.strip():
            raise ValueError(f"bad header line {line[:60]!r}")
        fields[name.strip().lower()] = value.strip()
    for name in ("warc-type", "warc-record-id", "warc-date", "content-length"):
        if name not in fields:
            raise ValueError(f"no {name}")
    if not fields["content-length"].isdigit():
        raise ValueError("content-length is no number")
    size = int(fields["content-length"])
    block, tail = rest[:size], rest[size:]
    if len(block) != size or tail != b"\r\n\r\n":
        raise ValueError("content-length does not match the block")
    if "warc-block-digest" in fields and fields["warc-block-digest"] != sha1_of(block):
        raise ValueError("block digest does not match")
    http, mark, payload = block.partition(b"\r\n\r\n")
    told = re.search(rb"(?im)^content-length:\s*(\d+)\s*$", http.replace(b"\r\n", b"\n"))
    if not mark or not told:
        raise ValueError("no HTTP head with a length")
    length, kind = int(told[1]), fields["warc-type"]
    if kind == "revisit":
        if payload or "warc-refers-to" not in fields:
            raise ValueError("a revisit holds a payload or names no record")
    elif len(payload) != length or fields.get("warc-payload-digest", sha1_of(payload)) != sha1_of(payload):
        raise ValueError("payload length or digest does not match")
    digest = fields.get("warc-payload-digest", sha1_of(payload)).removeprefix("sha1:")
    return {
        "record_type": kind, "record_id": fields["warc-record-id"].strip("<>"), "target_uri": fields.get("warc-target-uri"), "refers_to": fields["warc-refers-to"].strip("<>") if "warc-refers-to" in fields else None,
        "payload_bytes": length, "payload_sha1": base64.b32decode(digest).hex(), "payload": None if kind == "revisit" else payload,
    }


def leading_dictionary(content: bytes) -> tuple[zstandard.ZstdCompressionDict | None, int]:
    """The dictionary of the leading skippable frame (itself compressed or not), and where the records begin."""
    if len(content) < 8 or struct.unpack_from("<I", content)[0] != SKIPPABLE:
        return None, 0
    size = struct.unpack_from("<I", content, 4)[0]
    data = content[8 : 8 + size]
    if len(data) != size:
        raise ValueError("the dictionary frame is cut short")
    if data[:4] == b"\x28\xb5\x2f\xfd":
        data = zstandard.ZstdDecompressor().decompressobj().decompress(data)
    return zstandard.ZstdCompressionDict(data) if data else None, 8 + size


def frames(content: bytes):
    """(position, bytes) of every frame, decoded one by one."""
    words, at = leading_dictionary(content)
    decoder = zstandard.ZstdDecompressor(dict_data=words) if words else zstandard.ZstdDecompressor()
    view = memoryview(content)
    while at < len(content):
        start, frame, parts = at, decoder.decompressobj(), []
        while not frame.eof:
            if at >= len(content):
                raise ValueError(f"the frame at {start} is cut short")
            piece = view[at : at + 65_536]
            parts.append(frame.decompress(piece))
            at += len(piece)
        at -= len(frame.unused_data)
        yield start, b"".join(parts)


def read_archives(archives: DataFrame, name_col: str = "archive", content_col: str = "content") -> DataFrame:
    """A row for each record (see FIELDS). What is broken is told in ``error``, other fields then being null;
    after a broken frame an archive cannot be read further. Null contents give no rows."""
    ship(archives.sparkSession)
    schema = arrow_schema(archives.sparkSession, FIELDS)

    def run(batches):
        for batch in batches:
            for name, content in zip(batch.column(0), batch.column(1), strict=True):
                rows, held, name = [], 0, name.as_py()
                found = frames(content.as_py() or b"")
                while True:
                    row = dict.fromkeys(schema.names) | {"archive": name}
                    try:
                        position, raw = next(found)
                        row |= {"position": position} | parse(raw)
                        held += len(raw)
                    except StopIteration:
                        break
                    except (ValueError, zstandard.ZstdError) as e:
                        row["error"] = str(e)
                    rows.append(row)
                    if held > 4 << 20:
                        yield pa.RecordBatch.from_pylist(rows, schema=schema)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=schema)

    return archives.select(F.col(name_col).alias("archive"), F.col(content_col).alias("content")).mapInArrow(run, FIELDS)


def train_dictionary(pages: DataFrame, text_col: str = "html", id_col: str = "page_id") -> bytes:
    """From a bounded sample: the pages with the smallest hash of their id. Few or alike pages serve as they are."""
    h = F.xxhash64(id_col)
    few = sampled(pages.select(h.alias("h")), "h", SAMPLE_PAGES)
    most = few.agg(F.max("h")).first()[0]
    text = F.substring(F.coalesce(text_col, F.lit("")), 1, SAMPLE_CHARS)
    near = pages.where(h <= most).select(text.alias("t")).limit(2 * SAMPLE_PAGES).collect() if most is not None else []
    samples = [record("response", "urn:x-page:0", None, t.encode()) for t in sorted(r.t for r in near)]
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples[:16])[:DICTIONARY_BYTES] or record("response", "urn:x-page:0", None, b"")


def payload_verdicts(pages: DataFrame, min_bytes: int = 1000) -> DataFrame:
    """(page_id, sha, refers_to): of equal payloads of at least so many bytes all but that of the largest page_id refer to it.

    Digests alone are shuffled; a digest that a third of the pages share is reduced before the shuffle.
    """
    sha = pages.select("page_id", F.octet_length("html").alias("size"), F.sha1(F.encode("html", "utf-8")).alias("sha"))
    large = cut(sha.where(F.col("size") >= min_bytes))
    last = large.groupBy("sha", "size").agg(F.max("page_id").alias("last"), F.count("*").alias("n")).where("n > 1").select(F.col("sha").alias("s"), F.col("size").alias("z"), "last", "n")
    return meet(large, last, [("sha", "s"), ("size", "z")], "n", large.count()).where("page_id < last").select("page_id", "sha", F.col("last").alias("refers_to"))


def write_archives(pages: DataFrame, min_bytes: int = 1000) -> DataFrame:
    """(archive, content) of archives with a record for every row of (page_id, url, html), null html as empty.

    Pages with a null page_id are responses always. The frame is cut to the shared checkpoint folder: what
    is read from it later has been written.
    """
    spark = pages.sparkSession
    ship(spark)
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    words = train_dictionary(p)
    v = payload_verdicts(p, min_bytes).select(F.col("page_id").alias("v_id"), F.col("sha").alias("v_sha"), "refers_to").distinct()
    keyed = p.withColumn("sha", F.sha1(F.encode("html", "utf-8")))
    told = keyed.join(v, (F.col("page_id") == F.col("v_id")) & (F.col("sha") == F.col("v_sha")), "left").select("page_id", "url", "html", "refers_to")
    kind = arrow_schema(spark, "archive string, content binary")

    def urn(i: int | None) -> str:
        return f"urn:x-page:{'null' if i is None else i}"

    def run(batches):
        from pyspark import TaskContext

        encoder = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(words))
        lead = struct.pack("<II", SKIPPABLE, len(words)) + words
        part, parts, size, n = TaskContext.get().partitionId(), [lead], 0, 0

        def archive():
            return pa.RecordBatch.from_arrays([pa.array([f"pages-{part:06d}-{n:06d}.warc.zst"]), pa.array([b"".join(parts)], pa.binary())], schema=kind)

        for batch in batches:
            for page, url, html, refers in zip(*batch.columns, strict=True):
                refers = refers.as_py()
                raw = record("response" if refers is None else "revisit", urn(page.as_py()), url.as_py(), html.as_py().encode(), None if refers is None else urn(refers))
                if size and size + len(raw) > ARCHIVE_BYTES:
                    yield archive()
                    parts, size, n = [lead], 0, n + 1
                parts.append(encoder.compress(raw))
                size += len(raw)
        if size:
            yield archive()

    return cut(told.mapInArrow(run, "archive string, content binary"))


def load_archives(spark: SparkSession, path: str) -> DataFrame:
    """Records of archive files (*.warc.zst) below a path that Spark can read."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.zst").option("recursiveFileLookup", "true").load(path)
    return read_archives(files, "path", "content")


def page_of(urn):
    """The page_id in a record's URN, null where the page had none."""
    return F.expr(f"try_cast(substring({urn}, {len('urn:x-page:') + 1}) as long)")
