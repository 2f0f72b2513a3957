"""Context-triggered piecewise hashing: fingerprints whose likeness survives local edits.

A rolling hash of the last 7 bytes ends a chunk wherever it hits a value that depends on the block size alone,
so chunks realign after an edit. A fingerprint is the block size and one symbol of 12 bits for each
chunk, at that size and at twice that size. Fingerprints of equal or neighbouring block sizes are compared by
the edit distance (insertions and deletions) of their signatures.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, documents, partitions

SPAN = 7
LEAST_BLOCK = 3
AIM = 48
MOST = 96
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
STEP = 1 << 20


def boundaries(data: bytes, block: int) -> tuple[np.ndarray, np.ndarray]:
    """Ends of chunks at the block size, and those among them that also end one at twice the size."""
    x = np.frombuffer(data, np.uint8)
    ends, wide = [], []
    for at in range(0, len(x), STEP):
        lead = min(at, SPAN - 1)
        part = np.zeros(min(STEP, len(x) - at) + SPAN - 1, np.uint32)
        part[SPAN - 1 - lead :] = x[at - lead : at + STEP]
        n = len(part) - SPAN + 1
        total = np.zeros(n, np.uint32)
        shifted = np.zeros(n, np.uint32)
        for age in range(SPAN):
            c = part[SPAN - 1 - age : SPAN - 1 - age + n]
            total += c * np.uint32(SPAN - age + 1)
            shifted ^= c << np.uint32(5 * age)
        total += shifted
        hit = np.flatnonzero(total % np.uint32(block) == block - 1)
        ends.append(hit + at + 1)
        wide.append((total[hit] % np.uint32(2 * block)) == 2 * block - 1)
    ends = np.concatenate(ends) if ends else np.empty(0, np.int64)
    return ends, ends[np.concatenate(wide)] if len(ends) else ends


def signature(data: bytes, ends: np.ndarray) -> str:
    """Two letters for each chunk; beyond the most chunks the last takes all that is left."""
    stops = ends[: MOST - 1].tolist()
    if not stops or stops[-1] < len(data):
        stops.append(len(data))
    out, start = [], 0
    for stop in stops if data else ():
        h = xxhash.xxh3_64_intdigest(data[start:stop])
        out.append(ALPHABET[h & 63] + ALPHABET[h >> 6 & 63])
        start = stop
    return "".join(out)


def fingerprint(text: str) -> str:
    data, block = text.encode(), LEAST_BLOCK
    while block * AIM < len(data):
        block *= 2
    narrow, wide = boundaries(data, block)
    return f"{block}:{signature(data, narrow)}:{signature(data, wide)}"


def common_symbols(a: list[str], b: list[str]) -> int:
    """Length of the longest common subsequence, bit-parallel."""
    full, seen = (1 << len(a)) - 1, {}
    for i, s in enumerate(a):
        seen[s] = seen.get(s, 0) | 1 << i
    row = full
    for s in b:
        u = row & seen.get(s, 0)
        row = ((row + u) | (row - u)) & full
    return len(a) - row.bit_count()


def likeness(f: str, g: str) -> float:
    """1 - edit distance / total length of the best comparable signatures; 1 if equal, 0 if sizes do not fit."""
    if f == g:
        return 1.0
    (p, *fs), (q, *gs) = f.split(":"), g.split(":")
    p, q = int(p), int(q)
    pairs = [(fs[0], gs[0]), (fs[1], gs[1])] if p == q else [(fs[0], gs[1])] if p == 2 * q else [(fs[1], gs[0])] if q == 2 * p else []
    best = 0.0
    for a, b in pairs:
        a, b = ([s[i : i + 2] for i in range(0, len(s), 2)] for s in (a, b))
        if a and b:
            best = max(best, 2 * common_symbols(a, b) / (len(a) + len(b)))
    return best


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint) of every whole text; null as empty."""
    from .common import map_batches

    return map_batches(documents(docs), lambda b: [b.column("doc_id"), [fingerprint(t) for t in b.column("text").to_pylist()]], "doc_id long, fingerprint string")


def with_next(docs: DataFrame, rows, schema: str) -> DataFrame:
    """Calls rows(doc_id, text, next text) for every row in descending doc_id (ties by text); the last row's next is the first.

    Rows go to ranges of doc_id whose upper ends are ids that occur, so the range below needs exactly the
    rows of its own upper end copied to the range above as its closing rows: one shuffle of the texts, and no
    window over all of them.
    """
    from .common import arrow_schema

    spark = docs.sparkSession
    d = documents(docs).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID)))
    n = max(2, partitions(spark))
    stat = d.agg(F.max("doc_id").alias("top"), F.expr(f"percentile_approx(doc_id, array({','.join(f'{i / n:.9f}' for i in range(1, n))}), 100000)").alias("cuts")).first()
    cuts = np.array(sorted({c for c in stat.cuts or [] if c < stat.top}), np.int64)
    top = stat.top if stat.top is not None else 0
    target = arrow_schema(spark, schema)

    def deal(batches):
        for b in batches:
            ids = b.column("doc_id").to_numpy()
            bucket = np.searchsorted(cuts, ids)
            yield pa.RecordBatch.from_arrays([pa.array(bucket, pa.int32()), pa.array(np.zeros(len(ids), bool)), *b.columns], names=["bucket", "closing", "doc_id", "text"])
            again = np.flatnonzero(np.isin(ids, cuts) | (ids == top))
            if len(again):
                up = np.where(ids[again] == top, 0, bucket[again] + 1)
                yield pa.RecordBatch.from_arrays([pa.array(up, pa.int32()), pa.array(np.ones(len(again), bool)), *(c.take(pa.array(again)) for c in b.columns)], names=["bucket", "closing", "doc_id", "text"])

    dealt = d.mapInArrow(deal, "bucket int, closing boolean, doc_id long, text string").repartition(n, "bucket").sortWithinPartitions("bucket", "closing", F.desc("doc_id"), "text")

    def run(batches):
        held, done = None, -1
        for b in batches:
            out = []
            for bucket, closing, doc, text in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                if held is not None:
                    if held[0] != bucket:
                        raise AssertionError("a range came without its closing row")
                    out.append(rows(None if held[1] == NULL_ID else held[1], held[2], text))
                    held = None
                if not closing:
                    held = bucket, doc, text
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*out, strict=True), target, strict=True)], schema=target)
        if held is not None:
            raise AssertionError("a range came without its closing row")

    return dealt.mapInArrow(run, schema)


def edit_survival(docs: DataFrame) -> DataFrame:
    """Fingerprints of each text and of its edited form (see ``with_next``), and how like they are.

    The edited form has the last half of the code points replaced by as many from the start of the next
    document (or all it has). Empty texts have the empty fingerprint, which is like itself only.
    """

    def rows(doc, text, following):
        half = len(text) // 2
        edited = text[: len(text) - half] + following[:half]
        own, other, after = fingerprint(text), fingerprint(edited), fingerprint(following)
        return doc, len(text), hashlib.sha256(edited.encode()).hexdigest(), own, other, likeness(own, other), likeness(own, after)

    return with_next(docs, rows, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
