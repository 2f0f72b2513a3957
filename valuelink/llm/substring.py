"""Repeated word windows across documents, by Rabin-Karp hashes counted in Spark.

Every window of ``window`` consecutive words has a polynomial hash, rolled by prefix sums modulo 2**64. A word
goes if a window that covers it also starts in a document with a smaller id; covered windows merge into
maximal intervals.

Equal windows hold the same word 8-grams and so the same smallest 8-gram hash, its anchor. Only anchors
(about one for twenty words) are counted for all documents; windows whose anchor occurs in one document alone
cannot repeat and are not shuffled. The others are counted by (anchor, hash), 128 bits in all. Documents with
the same word sequence are settled by a hash of the whole: all but the one with the smallest id lose every
window, and only that one takes part in the count.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, cut, documents, hold, keyed, map_batches, meet, partitions, trim

GRAM = 8
BASE = 0x9E3779B97F4A7C15
MASK = (1 << 64) - 1
INVERSE = pow(BASE, -1, 1 << 64)
_words: dict[bytes, int] = {}
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base ** 0 .. base ** (n - 1) modulo 2**64, kept and grown by doubling."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        full = np.full(max(4096, 1 << (n - 1).bit_length()), base, np.uint64)
        full[0] = 1
        have = _powers[base] = np.cumprod(full, dtype=np.uint64)
    return have[:n]


def word_hashes(words: list[bytes]) -> np.ndarray:
    hold(_words)
    if len(_words) > 300_000:
        _words.clear()
    for w in set(words).difference(_words):
        _words[w] = xxhash.xxh3_64_intdigest(w)
    return np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(29))


def rolled(prefix: np.ndarray, size: int) -> np.ndarray:
    """Hashes of all windows of so many words, from the prefix sums of word * BASE ** position."""
    n = len(prefix) - size
    return mix((prefix[size:] - prefix[:n]) * powers(INVERSE, n))


def windows_of(words: list[bytes], window: int) -> tuple[np.ndarray, np.ndarray]:
    """(anchor, hash) of every window, as unsigned 64-bit arrays."""
    if len(words) < window:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    h = word_hashes(words)
    prefix = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * powers(BASE, len(h)), dtype=np.uint64)])
    gram = min(GRAM, window)
    low, span, have = rolled(prefix, gram), window - gram + 1, 1
    while have < span:  # smallest of ``have`` neighbours, doubled until it spans a window
        step = min(have, span - have)
        low = np.minimum(low[: len(low) - step], low[step:])
        have += step
    return low, rolled(prefix, window)


def anchors(docs: DataFrame, window: int) -> DataFrame:
    """(doc_id, k, n_words, s1, s2, anchors): two hashes of the word sequence, and its distinct anchors."""

    def rows(batch):
        n_words, s1, s2, found = [], [], [], []
        for text in batch.column("text").to_pylist():
            words = text.encode().split()
            whole = xxhash.xxh3_128_intdigest(b" ".join(words))
            n_words.append(len(words))
            s1.append((whole >> 64) - (1 << 63))
            s2.append((whole & MASK) - (1 << 63))
            found.append(np.unique(windows_of(words, window)[0]).view(np.int64))
        offsets = np.concatenate([[0], np.cumsum([len(x) for x in found])])
        flat = np.concatenate(found) if found else np.empty(0, np.int64)
        return [batch.column("doc_id"), batch.column("k"), n_words, s1, s2, pa.LargeListArray.from_arrays(offsets, flat).cast(pa.list_(pa.int64()))]

    return map_batches(docs, rows, "doc_id long, k long, n_words long, s1 long, s2 long, anchors array<long>")


def removal_intervals(docs: DataFrame, window: int = 50) -> DataFrame:
    """(doc_id, k, whole, intervals): what each document loses, as maximal [a, b) word positions.

    ``whole`` marks copies of a document with a smaller id, which lose every word. Documents that lose nothing
    do not appear; a null doc_id counts as NULL_ID, smaller than all others.
    """
    return _removals(docs, _dealt(docs), window).withColumn("doc_id", F.nullif("doc_id", F.lit(NULL_ID)))


def remove_repeats(docs: DataFrame, window: int = 50, rest: bool = False) -> DataFrame:
    """(doc_id, text, n_words, n_removed, kept) for every row; kept words are joined by one space.

    With ``rest`` the other columns come along, packed in a struct of that name.
    Null text has no words; texts of under ``window`` words lose none. Rows that share a doc_id count as one
    document (their windows do not remove each other); equal rows come out equal.
    """
    d = _dealt(docs, rest)
    r = _removals(docs, d.drop("rest"), window).withColumnsRenamed({"doc_id": "r_id", "k": "r_k"})
    j = d.join(r, (F.col("doc_id") == F.col("r_id")) & (F.col("k") == F.col("r_k")), "left").select("doc_id", "text", "whole", "intervals", *["rest"] * rest)
    also = f", rest {j.schema['rest'].dataType.simpleString()}" if rest else ""

    def rows(batch):
        n_words, n_removed, kept = [], [], []
        for text, whole, spans in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
            words = text.encode().split()
            stay, at = [], 0
            for span in [{"a": 0, "b": len(words)}] if whole else spans or ():
                stay += words[at : span["a"]]
                at = span["b"]
            stay += words[at:]
            n_words.append(len(words))
            n_removed.append(len(words) - len(stay))
            kept.append(b" ".join(stay).decode())
        return [batch.column(0), batch.column(1), n_words, n_removed, kept, *batch.columns[4:]]

    return map_batches(j, rows, "doc_id long, text string, n_words long, n_removed long, kept string" + also).withColumn("doc_id", F.nullif("doc_id", F.lit(NULL_ID)))


def _dealt(docs: DataFrame, rest: bool = False) -> DataFrame:
    """Texts dealt out by document once; the exchange is shared by every later use in the same plan."""
    d = keyed(documents(docs, rest=rest)).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID)))
    return d.repartition(partitions(docs.sparkSession), "doc_id", "k")


def _removals(docs: DataFrame, d: DataFrame, window: int) -> DataFrame:
    """``d`` holds the same texts dealt out; the anchors need no exchange of the texts."""
    plain = keyed(documents(docs)).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID)))
    seen = cut(anchors(plain, window).where(F.col("n_words") >= window))
    # copies of one text may be many: only sequences that two documents hold are joined, the hot ones without a shuffle
    first = seen.groupBy("s1", "s2").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most"), F.count("*").alias("n")).where("least < most").select(F.col("s1").alias("f1"), F.col("s2").alias("f2"), "least", "n")
    ranked = meet(seen, first, [("s1", "f1"), ("s2", "f2")], "n", seen.count(), "left").withColumn("least", F.coalesce("least", "doc_id"))
    copies = ranked.where("doc_id <> least").select("doc_id", "k", F.lit(True).alias("whole"), F.lit(None).cast("array<struct<a:int,b:int>>").alias("intervals")).distinct()
    own = ranked.where("doc_id = least").select("doc_id", "k", F.explode("anchors").alias("anchor"))
    shared = own.groupBy("anchor").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("anchor")
    wanted = own.join(shared, "anchor", "left_semi").groupBy("doc_id", "k").agg(F.collect_set("anchor").alias("anchors"))
    found = _window_rows(d, cut(wanted), window)
    least = found.groupBy("anchor", "h").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select(F.col("anchor").alias("l_anchor"), F.col("h").alias("l_h"), "low")
    later = found.join(least, (F.col("anchor") == F.col("l_anchor")) & (F.col("h") == F.col("l_h")) & (F.col("doc_id") > F.col("low")))
    starts = later.groupBy("doc_id", "k").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("pos")))).alias("pos"))

    def rows(batch):
        spans = []
        for pos in batch.column("pos").to_pylist():
            p = np.array(pos)
            edge = np.flatnonzero(np.diff(p) > window) + 1
            spans.append([{"a": int(x[0]), "b": int(x[-1]) + window} for x in np.split(p, edge)])
        return [batch.column("doc_id"), batch.column("k"), [False] * len(spans), spans]

    return copies.unionByName(map_batches(starts, rows, "doc_id long, k long, whole boolean, intervals array<struct<a:int,b:int>>"))


def _window_rows(d: DataFrame, wanted: DataFrame, window: int) -> DataFrame:
    """(anchor, h, doc_id, k, pos): every distinct window of a wanted anchor, with its positions in the document."""
    w = wanted.withColumnsRenamed({"doc_id": "w_id", "k": "w_k"})
    j = d.join(w, (F.col("doc_id") == F.col("w_id")) & (F.col("k") == F.col("w_k"))).select("doc_id", "k", "text", "anchors")
    kind = pa.schema([("anchor", pa.int64()), ("h", pa.int64()), ("doc_id", pa.int64()), ("k", pa.int64()), ("pos", pa.list_(pa.int32()))])

    def run(batches):
        for batch in batches:
            for doc, k, text, only in zip(batch.column(0), batch.column(1), batch.column(2), batch.column(3), strict=True):
                low, h = windows_of(text.as_py().encode().split(), window)
                pos = np.flatnonzero(np.isin(low, only.values.to_numpy().view(np.uint64)))
                pos = pos[np.argsort(h[pos], kind="stable")]
                own = h[pos]
                edge = np.concatenate([[0], np.flatnonzero(own[1:] != own[:-1]) + 1]) if len(pos) else np.empty(0, np.int64)
                n, head = len(edge), pos[edge]
                places = pa.ListArray.from_arrays(pa.array(np.concatenate([edge, [len(pos)]]), pa.int32()), pa.array(pos.astype(np.int32)))
                yield pa.RecordBatch.from_arrays([pa.array(low[head].view(np.int64)), pa.array(h[head].view(np.int64)), pa.array(np.full(n, doc.as_py(), np.int64)), pa.array(np.full(n, k.as_py(), np.int64)), places], schema=kind)
        trim()

    return j.mapInArrow(run, "anchor long, h long, doc_id long, k long, pos array<int>")
