"""Near duplicates of texts without links: shingles, MinHash bands, and verification on the shingles.

Texts with one set of word shingles are one node. Nodes that agree in a band of minima are candidates. Each meets the
smallest node of its bands first; similar ones become one component. Then only nodes that are outside the largest
component of a band meet the other nodes of that band, so a group of thousands of copies costs one comparison
a member and no pair of its own. Every link is verified by the Jaccard similarity of the two sets.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from valuelink.operators.links import duplicate_clusters
from valuelink.plans.signatures import materialize
from valuelink.plans.skew import join_with_hot_keys

#: A pair at similarity 0.8 shares no band with probability (1 - 0.8 ** 4) ** 24, under 1e-5.
BANDS, ROWS = 24, 4


def shingle_set(text: str, size: int) -> np.ndarray:
    """Sorted distinct hashes of the word shingles; a shorter text is one shingle, one without words none."""
    words = text.encode().lower().split()
    if not words:
        return np.empty(0, np.uint64)
    n = max(1, len(words) - size + 1)
    return np.unique(np.array([xxhash.xxh3_64_intdigest(b" ".join(words[i : i + size])) for i in range(n)], np.uint64))


def text_nodes(df: DataFrame, key: str, text: str, size: int) -> DataFrame:
    """(key, node, n, bands, shingles) of every row; null text as empty. ``shingles`` are packed longs."""
    factors = np.random.default_rng(11).integers(0, 2**63, BANDS * ROWS).astype(np.uint64) * np.uint64(2) + np.uint64(1)
    kind = df.schema[key].dataType.simpleString()

    def run(batches):
        for b in batches:
            node, n, bands, packed = [], [], [], []
            for t in b.column(1).to_pylist():
                s = shingle_set(t or "", size)
                raw = s.tobytes()
                low = np.full(BANDS * ROWS, np.uint64(2**64 - 1))
                for at in range(0, len(s), 4096):
                    np.minimum(low, (factors[:, None] * s[None, at : at + 4096]).min(1), out=low)
                low = low.reshape(BANDS, ROWS)
                node.append(xxhash.xxh3_64_intdigest(raw) - (1 << 63))
                n.append(len(s))
                bands.append([xxhash.xxh3_64_intdigest(low[i].tobytes(), i) - (1 << 63) for i in range(BANDS)] if len(s) else [])
                packed.append(raw)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(node, pa.int64()), pa.array(n, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(packed, pa.binary())], names=["key", "node", "n", "bands", "shingles"])

    return df.select(key, text).mapInArrow(run, f"key {kind}, node long, n long, bands array<long>, shingles binary")


def verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Those of the distinct (u, v) whose sets have a Jaccard similarity of num / den; a node in many pairs is no hot key."""
    pairs = materialize(pairs)
    total = pairs.count()
    for end in ("u", "v"):
        often = pairs.groupBy(F.col(end).alias("p")).agg(F.count("*").alias("times"))
        side = sets.join(often, F.col("node") == F.col("p")).select(F.col("node").alias(f"{end}_node"), F.col("shingles").alias(f"{end}_set"), "times")
        pairs = join_with_hot_keys(pairs, side, [(end, f"{end}_node")], "times", total).drop(f"{end}_node")
        pairs = materialize(pairs) if end == "u" else pairs

    def run(batches):
        for b in batches:
            keep = []
            for i, (x, y) in enumerate(zip(b.column("u_set"), b.column("v_set"), strict=True)):
                x, y = (np.frombuffer(s.as_py(), np.uint64) for s in (x, y))
                both = len(np.intersect1d(x, y, assume_unique=True))
                if den * both >= num * (len(x) + len(y) - both):
                    keep.append(i)
            at = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("u").take(at), b.column("v").take(at)], names=["left_key", "right_key"])

    return pairs.mapInArrow(run, "left_key long, right_key long")


def similar_texts(df: DataFrame, key: str, text: str, size: int = 5, threshold: tuple[int, int] = (4, 5)) -> DataFrame:
    """(key, cluster) of every row: the smallest key that a chain of texts of at least this similarity reaches.

    Texts without words, null ones among them, are each a cluster of their own. Repeated keys come out as often
    as they came in; an empty table gives no rows.
    """
    num, den = threshold
    every = materialize(text_nodes(df, key, text, size))
    nodes = materialize(every.where("n > 0").groupBy("node").agg(F.first("n").alias("n"), F.first("bands").alias("bands"), F.first("shingles").alias("shingles")))
    sets = nodes.select("node", "shingles")
    banded = nodes.select("node", "n", F.explode("bands").alias("band"))
    shared = banded.groupBy("band").agg(F.min(F.struct("node", "n")).alias("low"), F.count("*").alias("members")).where("members > 1").select(F.col("band").alias("s_band"), F.col("low.node").alias("low"), F.col("low.n").alias("low_n"), "members")
    near = materialize(join_with_hot_keys(banded, shared, [("band", "s_band")], "members", banded.count()).drop("s_band"))
    sizes = f"{den} * least({{0}}, {{1}}) >= {num} * greatest({{0}}, {{1}})"  # else the sizes alone rule the pair out
    links = materialize(verified(near.where("node <> low").where(sizes.format("n", "low_n")).select(F.col("low").alias("u"), F.col("node").alias("v")).distinct(), sets, num, den))
    parts = labelled(near.select("band", "node", "n"), duplicate_clusters(links))
    # nodes outside the largest component of their band meet all others of the band
    size_of = parts.groupBy("band", "part").agg(F.count("*").alias("m"))
    top = size_of.groupBy("band").agg(F.max_by("part", F.struct("m", "part")).alias("largest"), F.count("*").alias("parts")).where("parts > 1").select(F.col("band").alias("t_band"), "largest")
    few = parts.join(top, F.col("band") == F.col("t_band")).where("part <> largest").select(F.col("band").alias("f_band"), F.col("node").alias("f_node"), F.col("n").alias("f_n"), F.col("part").alias("f_part"))
    across = parts.join(few, F.col("band") == F.col("f_band")).where("part <> f_part").where(sizes.format("n", "f_n"))
    more = verified(across.select(F.least("node", "f_node").alias("u"), F.greatest("node", "f_node").alias("v")).distinct(), sets, num, den)
    label = duplicate_clusters(links.union(more))
    told = labelled(every.where("n > 0").select("key", "node"), label)
    low = told.groupBy(F.col("part").alias("p")).agg(F.min("key").alias("cluster"), F.count("*").alias("rows"))
    told = materialize(told)
    named = join_with_hot_keys(told, low, [("part", "p")], "rows", told.count()).select("key", "cluster")
    return named.union(every.where("n = 0").select("key", F.col("key").alias("cluster")))


def labelled(df: DataFrame, clusters: DataFrame) -> DataFrame:
    """Adds part: the cluster of the node, or the node itself."""
    c = clusters.select(F.col("key").alias("c_node"), F.col("cluster").alias("c_part"))
    return df.join(c, F.col("node") == F.col("c_node"), "left").withColumn("part", F.coalesce("c_part", "node")).drop("c_node", "c_part")


def not_alone(clusters: DataFrame) -> DataFrame:
    """(key, cluster, size) of the rows that share their cluster."""
    sizes = clusters.groupBy(F.col("cluster").alias("c")).agg(F.count("*").alias("size")).where("size > 1").withColumn("rows", F.col("size"))
    clusters = materialize(clusters)
    return join_with_hot_keys(clusters, sizes, [("cluster", "c")], "rows", clusters.count()).select("key", "cluster", "size")
