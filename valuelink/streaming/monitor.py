"""References that arrive as a stream: dangling ones by window, new values, and signatures kept up to date."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from valuelink.operators.ind_exact import update_signatures


def read_stream(spark: SparkSession, path: str, schema, files: int = 1000) -> DataFrame:
    """At most so many files in a micro-batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def with_time(stream: DataFrame, ts: str, watermark: str) -> DataFrame:
    """Parquet times load without a zone; a watermark needs one."""
    return stream.withColumn("at", F.col(ts).cast("timestamp")).withWatermark("at", watermark)


def monitor_references(stream: DataFrame, ts: str, dep: str, keys: DataFrame, key: str, window: str = "1 hour", watermark: str = "2 hours", slide: str | None = None, session_gap: str | None = None) -> DataFrame:
    """(start, end, n_rows, n_dangling) for each tumbling, sliding or session window of the stream.

    The referenced keys are a static frame; rows later than the watermark are dropped, as streams do.
    """
    k = keys.select(F.col(key).alias("known_key")).distinct()
    joined = with_time(stream, ts, watermark).join(k, F.col(dep) == F.col("known_key"), "left")
    by = F.session_window("at", session_gap) if session_gap else F.window("at", window, slide) if slide else F.window("at", window)
    group = [by.alias("w")] + ([F.col(dep).alias("dep")] if session_gap else [])
    out = joined.groupBy(*group).agg(F.count("*").alias("n_rows"), F.count_if(F.col(dep).isNotNull() & F.col("known_key").isNull()).alias("n_dangling"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *(["dep"] if session_gap else []), "n_rows", "n_dangling")


def new_values(stream: DataFrame, ts: str, columns: list[str], watermark: str) -> DataFrame:
    """The first row of each value within the watermark."""
    return with_time(stream, ts, watermark).dropDuplicatesWithinWatermark(columns)


def drain(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs over all that is there and gives the rows (for tests and reports)."""
    q = stream.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def maintain_signatures(stream: DataFrame, to_signatures, path: str, checkpoint: str):
    """A foreachBatch query that merges each batch's signatures into a table; versions are directories, so a retried batch rewrites its own."""

    def merge(batch: DataFrame, number: int) -> None:
        spark, sig = batch.sparkSession, to_signatures(batch)
        if number:
            sig = update_signatures(spark.read.parquet(f"{path}/v{number - 1}"), sig)
        sig.write.mode("overwrite").parquet(f"{path}/v{number}")

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_profile(stream: DataFrame, column: str, watermark_ts: str, watermark: str = "2 hours", window: str = "1 day") -> DataFrame:
    """(start, rows, distinct_estimate, min_len, max_len, nondigit) for each window: what the accession test needs, kept as sketches."""
    v = F.col(column).cast("string")
    out = with_time(stream, watermark_ts, watermark).groupBy(F.window("at", window).alias("w")).agg(F.count(v).alias("rows"), F.approx_count_distinct(v).alias("distinct_estimate"), F.min(F.length(v)).alias("min_len"), F.max(F.length(v)).alias("max_len"), F.count_if(v.rlike("[^0-9]")).alias("nondigit"))
    return out.select(F.col("w.start").alias("start"), "rows", "distinct_estimate", "min_len", "max_len", "nondigit")


def latest_version(spark: SparkSession, path: str) -> str | None:
    """The newest version below a path that Spark can read, wherever it lies; None without any."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    folder = jvm.org.apache.hadoop.fs.Path(path)
    names = [s.getPath().getName() for s in folder.getFileSystem(conf).listStatus(folder)]
    return max((n for n in names if n[:1] == "v" and n[1:].isdigit()), key=lambda n: int(n[1:]), default=None)
