"""A data source as a set of named relations."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

#: The given tables as three sources.
SOURCES = {
    "trade": ["region", "nation", "customer", "supplier", "part", "orders", "lineitem"],
    "corpus": ["documents", "labels", "benchmark", "conversations", "embeddings"],
    "web": ["pages", "events"],
}


@dataclass
class Catalog:
    """Relations by name, in order, each with the source that it belongs to.

    ``columnar`` names those whose columns can be read one by one at no further cost (Parquet, ORC).
    """

    tables: dict[str, DataFrame]
    source_of: dict[str, str] = field(default_factory=dict)
    columnar: frozenset[str] = frozenset()

    def only(self, *names: str) -> Catalog:
        return Catalog({n: self.tables[n] for n in names}, {n: self.source_of.get(n, "") for n in names}, self.columnar & set(names))

    def source(self, name: str) -> Catalog:
        return self.only(*[t for t in self.tables if self.source_of.get(t) == name])

    def __or__(self, other: Catalog) -> Catalog:
        return Catalog(self.tables | other.tables, self.source_of | other.source_of, (self.columnar - set(other.tables)) | other.columnar)

    def register(self) -> Catalog:
        """Temporary views by relation name, for SQL users."""
        for name, df in self.tables.items():
            df.createOrReplaceTempView(name)
        return self


def load_catalog(spark: SparkSession, sf_dir: str, tables: list[str] | None = None, source: str | None = None) -> Catalog:
    """Parquet relations below a directory; nothing but names is assumed of them."""
    own = {t: s for s, names in SOURCES.items() for t in names if source in (None, s) and (tables is None or t in tables)}
    return Catalog({t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in own}, own, frozenset(own))


def load_flat(spark: SparkSession, path: str, fmt: str, name: str, schema: str | None = None, **options) -> Catalog:
    """One relation from csv, json, text or orc files. Without a schema csv columns stay strings: declared or guessed types are not relied upon."""
    reader = spark.read.format(fmt).options(**options)
    return Catalog({name: (reader.schema(schema) if schema else reader).load(path)}, {name: name}, frozenset({name} if fmt in ("parquet", "orc") else ()))


def load_jdbc(spark: SparkSession, url: str, tables: list[str], source: str, partition_column: str | None = None, bounds: tuple[int, int] | None = None, parts: int = 64, **options) -> Catalog:
    """Relations of a database; with a numeric partition column the read is split into ranges between its bounds.

    Rows outside the bounds fall into the first and the last range and rows whose partition column is null into the
    first, so all are read; without bounds the column's smallest and largest value are asked for first.
    """

    def ends(table: str) -> tuple[int, int]:
        ask = f"(select min({partition_column}) as lo, max({partition_column}) as hi from {table}) ends"
        r = spark.read.format("jdbc").options(url=url, dbtable=ask, **options).load().first()
        return (0, 1) if r[0] is None else (int(r[0]), int(r[1]) + 1)

    return Catalog({t: _jdbc(spark, url, t, partition_column, bounds or ends(t), parts, options) if partition_column else _jdbc(spark, url, t, None, (0, 0), 1, options) for t in tables}, dict.fromkeys(tables, source))


def _jdbc(spark: SparkSession, url: str, table: str, partition_column: str | None, bounds: tuple[int, int], parts: int, options: dict) -> DataFrame:
    split = {"partitionColumn": partition_column, "lowerBound": bounds[0], "upperBound": bounds[1], "numPartitions": parts} if partition_column else {}
    return spark.read.format("jdbc").options(url=url, dbtable=table, **split, **options).load()


def source_bytes(cat: Catalog) -> dict[str, int]:
    """Bytes of the files of each source, from the file system that holds them; relations without files count nothing."""
    out: dict[str, int] = {}
    for t, df in cat.tables.items():
        spark = df.sparkSession
        conf, jvm = spark.sparkContext._jsc.hadoopConfiguration(), spark.sparkContext._jvm
        paths = [jvm.org.apache.hadoop.fs.Path(f) for f in df.inputFiles()]
        own = cat.source_of.get(t, "")
        out[own] = out.get(own, 0) + sum(p.getFileSystem(conf).getFileStatus(p).getLen() for p in paths)
    return out
