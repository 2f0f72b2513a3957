"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import tempfile
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Stands for a null document id wherever ids are compared: such rows sort before every other document.
NULL_ID = -(2**63)
#: ASCII white space, the separators of words.
SPACES = " \t\n\x0b\x0c\r"
#: Texts that a Python worker holds at once.
STEP_ROWS = 1000


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Keep the folder that the session names; only where none is named (tests) make one."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="valuelink-cp-"))


def cut(df: DataFrame) -> DataFrame:
    """Write a frame to the shared checkpoint folder and go on from there, so that no executor loss undoes it."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def ship(spark: SparkSession) -> None:
    """Give the executors this package, once a context; the driver serves the archive itself."""
    sc = spark.sparkContext
    if getattr(sc, "_valuelink_shipped", False):
        return
    package = Path(__file__).resolve().parents[1]
    target = Path(tempfile.mkdtemp(prefix="valuelink-code-")) / "valuelink_code.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in package.rglob("*.py"):
            z.write(p, p.relative_to(package.parent))
    sc.addPyFile(str(target))
    sc._valuelink_shipped = True


def documents(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", rest: bool = False) -> DataFrame:
    """(doc_id, text) of any frame, null text as empty; further columns are left or packed into ``rest``, so none can clash."""
    ship(df.sparkSession)
    own = [F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")]
    if rest:
        others = [F.col(f"`{c}`") for c in df.columns if c not in (id_col, text_col)]
        own.append(F.struct(*others).alias("rest") if others else F.lit(True).alias("rest"))
    return df.select(*own)


def like(df: DataFrame, model: DataFrame, text: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The columns of ``model`` from (doc_id, the named text, rest); n_chars follows the text."""
    made = {id_col: F.col("doc_id"), text_col: F.col(text), "n_chars": F.length(text).cast("long")}
    return df.select(*[(made[c] if c in made else F.col(f"rest.`{c}`")).alias(c) for c in model.columns])


def keyed(df: DataFrame) -> DataFrame:
    """Adds k, a digest of the text: (doc_id, k) tells rows of one id and unlike texts apart, and equal rows share it."""
    return df.withColumn("k", F.xxhash64("text"))


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def map_batches(df: DataFrame, rows: Callable, schema: str, forget: Callable | None = None) -> DataFrame:
    """mapInArrow where rows(batch as dict of lists) gives a list of columns in the order of the schema.

    ``forget`` ends a task: workers that wait for their next one hold what it clears no longer.
    """
    ship(df.sparkSession)
    target = arrow_schema(df.sparkSession, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, STEP_ROWS):
                columns = rows(whole.slice(at, STEP_ROWS))
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) and c.type == t.type else pa.array(c, t.type) for c, t in zip(columns, target, strict=True)], schema=target)
        if forget:
            forget()
        trim()

    return df.mapInArrow(run, schema)


def trim() -> None:
    """Give freed memory back at the end of a task, where the C library can: workers live on for the next."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def arrow_schema(spark: SparkSession, schema: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    return to_arrow_schema(StructType.fromDDL(schema))


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def hot_share(spark: SparkSession) -> int:
    """Keys with more than one in so many of all rows count as hot: four in each task at most, so there are at most so many of them."""
    return max(1024, 4 * partitions(spark))


def meet(left: DataFrame, right: DataFrame, on: list[tuple[str, str]], n: str, total: int, how: str = "inner") -> DataFrame:
    """left joined to ``right``, which has one row for each key and in ``n`` how many rows of left hold it.

    The rows of hot keys stay where they are: their right rows, of which there are ``hot_share`` at most, are
    broadcast. All others meet in an equi-join, where no key has more than a quarter of a task's even share. ``left`` is
    read twice and should stand on storage; the columns of ``right`` but ``n`` come along. No two columns share a name.
    """
    least = max(1, total // hot_share(left.sparkSession))
    hot, cold = F.broadcast(right.where(F.col(n) > least).drop(n)), right.where(F.col(n) <= least).drop(n)

    same = [F.col(a) == F.col(b) for a, b in on]
    return left.join(hot, same).unionByName(left.join(hot, same, "left_anti").join(cold, same, how))


def sampled(df: DataFrame, hash_col: str, n: int) -> DataFrame:
    """The n rows with the smallest hash. A share of the hash space known to hold them is cut out first, so that
    what the tasks send to the driver together follows n, not their number."""
    total = max(1, df.count())
    share = min(1.0, (2 * n + 100) / total)
    bound = int(-(2**63) + share * (2**64 - 1)) if share < 1 else 2**63 - 1
    return df.where(F.col(hash_col) <= bound).orderBy(hash_col).limit(n)


_held: list[dict] = []


def hold(*caches: dict) -> None:
    """Python workers live on from stage to stage: the caches of one operator replace those of another."""
    if not _held or _held[0] is not caches[0]:
        for c in _held:
            c.clear()
        _held[:] = caches
