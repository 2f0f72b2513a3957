"""Line deduplication with DataFrame functions alone.

A line's key is the line without ASCII white space at its ends, A-Z lower-cased. Keys of at least
``min_chars`` code points found in at least ``min_docs`` documents lose all their lines except those of the
largest doc_id that holds them. Keys are compared by two 64-bit hashes.

Keys with more than a quarter of a task's even share of all lines (so at most four a task, a proven bound) are
aggregated map-side and broadcast; the lines of all other keys are range-partitioned by hash and sorted by document (largest first)
and position, where a window streams over them: the first row of a key names the document that keeps it.
The decision is returned as sparse 63-bit words per document, never as text.
"""

from __future__ import annotations

import string

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import NULL_ID, SPACES, cut, documents, hot_share, keyed, partitions

BITS = 63


def line_key(line):
    """ASCII lines may use lower(), which is faster; elsewhere only A-Z may change."""
    bare = F.btrim(line, F.lit(SPACES))
    return F.when(F.length(bare) == F.octet_length(bare), F.lower(bare)).otherwise(F.translate(bare, string.ascii_uppercase, string.ascii_lowercase))


def repeated_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """(doc_id, k, pos) of every line to drop; ids as in ``documents`` but null as NULL_ID."""
    d = keyed(documents(docs)).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID)))
    every = d.select("doc_id", "k", F.posexplode(F.split("text", "\n")).alias("pos", "line")).where(F.length(F.btrim("line", F.lit(SPACES))) >= min_chars)
    lines = cut(every.withColumn("key", line_key(F.col("line"))).select("doc_id", "k", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), F.col("key")).alias("h2")))
    least = max(1, lines.count() // hot_share(docs.sparkSession))
    hot = lines.groupBy("h1", "h2").agg(F.count("*").alias("n")).where(F.col("n") > least).select("h1", "h2")
    wide = lines.join(F.broadcast(hot), ["h1", "h2"])
    verdict = wide.groupBy("h1", "h2").agg(F.max("doc_id").alias("keeper"), F.count_distinct("doc_id").alias("docs")).where(F.col("docs") >= min_docs)
    from_hot = lines.join(F.broadcast(verdict), ["h1", "h2"]).where("doc_id <> keeper").select("doc_id", "k", "pos")
    cold = lines.join(F.broadcast(hot), ["h1", "h2"], "left_anti").repartitionByRange(partitions(docs.sparkSession), "h1", "h2").sortWithinPartitions("h1", "h2", F.desc("doc_id"), "pos")
    w = Window.partitionBy("h1", "h2").orderBy(F.desc("doc_id"))
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    from_cold = cold.select("*", F.first("doc_id").over(w).alias("keeper"), F.dense_rank().over(w).alias("nth")).withColumn("docs", F.max("nth").over(whole)).where((F.col("docs") >= min_docs) & (F.col("doc_id") != F.col("keeper"))).select("doc_id", "k", "pos")
    return from_hot.union(from_cold)


def drop_bitmaps(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """(doc_id, k, words, n_dropped): the set bits of the sparse words are the lines that go.

    Documents that keep every line do not appear. Repeated rows share one bitmap.
    """
    hit = repeated_lines(docs, min_chars, min_docs)
    word = hit.groupBy("doc_id", "k", F.floor(F.col("pos") / BITS).cast("int").alias("idx")).agg(F.expr(f"bit_or(shiftleft(1L, pos % {BITS}))").alias("bits"))
    return word.groupBy("doc_id", "k").agg(F.array_sort(F.collect_list(F.struct("idx", "bits"))).alias("words"), F.sum(F.bit_count("bits")).alias("n_dropped"))


def drop_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, rest: bool = False) -> DataFrame:
    """(doc_id, text, n_lines, n_dropped, kept) for every row; kept is the text without the dropped lines.

    With ``rest`` the other columns come along, packed in a struct of that name.
    Null and empty texts hold one empty line. Rows with a null doc_id count as one document before all
    others; equal rows come out equal; an empty table gives no rows.
    """
    d = keyed(documents(docs, rest=rest))
    b = drop_bitmaps(docs, min_chars, min_docs).withColumnsRenamed({"doc_id": "b_id", "k": "b_k"})
    j = d.join(b, (F.coalesce("doc_id", F.lit(NULL_ID)) == F.col("b_id")) & (F.col("k") == F.col("b_k")), "left")
    mask = F.expr(
        f"cast(array_join(transform(words, (e, i) -> concat(repeat('0', {BITS} * (e.idx - coalesce(get(words, i - 1).idx, -1) - 1)), rpad(reverse(bin(e.bits)), {BITS}, '0'))), '') as binary)"
    )
    return j.withColumn("mask", mask).withColumn("lines", F.split("text", "\n")).select("doc_id", "text", F.size("lines").cast("long").alias("n_lines"), F.coalesce("n_dropped", F.lit(0)).cast("long").alias("n_dropped"), F.when(F.col("words").isNull(), F.col("text")).otherwise(F.expr("array_join(filter(lines, (x, i) -> coalesce(substring(mask, i + 1, 1) <> X'31', true)), '\n')")).alias("kept"), *["rest"] * rest)
