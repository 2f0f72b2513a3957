"""Near duplicates by the Jaccard similarity of word shingles: SimHash and MinHash bands find candidates, the shingles decide.

Texts with the same set of shingles are one node. SimHash fingerprints of the shingles are linked by ball hashing, and
each node is compared with the smallest of its class. Fingerprints at 4 bits miss most pairs near 0.8, so what they
leave apart is looked for in full: nodes that agree in one of ``BANDS`` bands of ``ROWS`` minima are candidates too; a pair at similarity s agrees in none with probability (1 - s ** ROWS) ** BANDS, 3e-6 at 0.8.
Every link is verified on the two sets. A pair that links already join needs no comparison, so large classes need
no pair of each two: every node meets first its SimHash class, then the node that is smallest in most of its bands, then
the smallest of its other bands, then all nodes of its bands, each time only those that are not yet in its component.
Bands whose nodes are all joined by then are not read again, nor are bands of the same nodes as another. The components are those of all similar candidates.
"""

from __future__ import annotations

from typing import TYPE_CHECKING

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, documents, keyed, map_batches, meet, ship, trim
from .components import connected_components
from .simhash import ball_links, fingerprint_of
from .substring import BASE, powers, rolled, word_hashes

if TYPE_CHECKING:
    import pandas as pd

BANDS, ROWS = 32, 5
#: Odd factors, one a minimum: each orders the hashes of shingles anew.
FACTORS = np.random.default_rng(42).integers(0, 2**63, BANDS * ROWS).astype(np.uint64) * np.uint64(2) + np.uint64(1)
#: Shingles that are multiplied at once.
BLOCK = 2048
#: Edges that one task joins to components, at most; more go through rounds over all tasks.
FEW = 250_000


def shingles_of(text: str, size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; a shorter text is one shingle, one without words none."""
    words = text.encode().lower().split()  # bytes.lower and bytes.split know ASCII only
    if not words:
        return np.empty(0, np.uint64)
    h = word_hashes(words)
    prefix = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * powers(BASE, len(h)), dtype=np.uint64)])
    return np.unique(rolled(prefix, min(size, len(words))))


def bands_of(shingles: np.ndarray) -> np.ndarray:
    """One key for each band; the number of the band goes into the key."""
    low = np.full(BANDS * ROWS, np.uint64(2**64 - 1))
    for at in range(0, len(shingles), BLOCK):
        np.minimum(low, (FACTORS[:, None] * shingles[None, at : at + BLOCK]).min(1), out=low)
    raw = low.astype("<u8").tobytes()
    step = 8 * ROWS
    return np.array([xxhash.xxh3_64_intdigest(raw[i * step : (i + 1) * step], i) for i in range(BANDS)], np.uint64).view(np.int64)


def similar(a: np.ndarray, b: np.ndarray, num: int = 4, den: int = 5) -> bool:
    """Jaccard similarity of two sorted sets of num / den or more, in whole numbers."""
    both = len(a) + len(b) - len(np.unique(np.concatenate([a, b])))
    return den * both >= num * (len(a) + len(b) - both)


def signed(docs: DataFrame, size: int) -> DataFrame:
    """(doc_id, k, node, n, fp, bands): node names the set of n shingles, fp is their SimHash; texts without words have no band."""

    def rows(batch):
        node, n, fp, bands = [], [], [], []
        for text in batch.column("text").to_pylist():
            s = shingles_of(text, size)
            node.append(xxhash.xxh3_64_intdigest(s.tobytes()) - (1 << 63))
            n.append(len(s))
            fp.append(fingerprint_of(text, size))
            bands.append(bands_of(s) if len(s) else np.empty(0, np.int64))
        return [batch.column("doc_id"), batch.column("k"), node, n, np.array(fp, np.uint64).view(np.int64), pa.array(bands, pa.list_(pa.int64()))]

    return map_batches(keyed(documents(docs)), rows, "doc_id long, k long, node long, n long, fp long, bands array<long>")


def verified(pairs: DataFrame, texts: DataFrame, size: int) -> DataFrame:
    """The (u, v) pairs of nodes whose sets are similar; ``texts`` holds (node, text)."""
    ship(pairs.sparkSession)
    u, v = texts.toDF("u", "u_text"), texts.toDF("v", "v_text")
    j = pairs.join(u, "u").join(v, "v").select("u", "v", "u_text", "v_text")

    def run(batches):
        last, held = None, None
        for batch in batches:
            keep = []
            for i, (u, a, b) in enumerate(zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3), strict=True)):
                if u != last or held is None:
                    last, held = u, shingles_of(a.as_py(), size)
                if similar(held, shingles_of(b.as_py(), size)):
                    keep.append(i)
            at = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at)], names=["u", "v"])
        trim()

    return j.mapInArrow(run, "u long, v long")


def near_classes(docs: DataFrame, size: int = 5) -> DataFrame:
    """(doc_id, k, component) for every row; k is the digest of the text that keyed() gives.

    Rows are of one class if a chain of texts of similarity 0.8 or more joins them; texts without words are one class.
    """
    marked = cut(signed(docs, size))
    nodes = marked.groupBy("node").agg(F.min(F.struct("doc_id", "k")).alias("row"), F.first("n").alias("n"), F.min("fp").alias("fp"), F.first("bands").alias("bands"))
    alike = simhash_pairs(nodes)
    banded = nodes.select("node", "n", F.explode("bands").alias("band"))
    shared = banded.groupBy("band").agg(F.min("node").alias("least"), F.max("node").alias("most"), F.min_by("n", "node").alias("least_n")).where("least < most")
    met = cut(banded.join(shared, "band").select("band", "node", "n", "least", "least_n"))
    # the sizes alone rule a pair out if the smaller set is under 4/5 of the larger
    first = met.where("node <> least and 5 * least(n, least_n) >= 4 * greatest(n, least_n)").groupBy(F.col("least").alias("u"), F.col("node").alias("v")).agg(F.count("*").alias("bands"))
    wanted = met.select(F.col("node").alias("w_node")).union(alike.select("u")).union(alike.select("v")).distinct()
    rows = nodes.select("node", F.col("row.doc_id").alias("r_id"), F.col("row.k").alias("r_k")).join(wanted, F.col("node") == F.col("w_node"), "left_semi")
    d = keyed(documents(docs))
    texts = cut(d.join(rows, F.col("doc_id").eqNullSafe(F.col("r_id")) & (F.col("k") == F.col("r_k"))).select("node", "text").dropDuplicates(["node"]))
    most = first.groupBy("v").agg(F.max(F.struct("bands", "u")).alias("m")).select(F.col("m.u").alias("u"), "v")
    first = first.select("u", "v")
    found = _joined(None, alike, texts, size)
    found = _joined(found, _apart(most, found), texts, size)
    found = _joined(found, _apart(first.join(most, ["u", "v"], "left_anti"), found), texts, size)
    parts = cut(_placed(met, found, "node", "comp").select("band", "node", "n", "comp"))
    links = _open(parts).join(texts, "node").groupBy("band").applyInPandas(lambda rows: _across(rows, size), "u long, v long")
    label = connected_components(found.toDF("u", "v").union(links), few=FEW)
    return _placed(marked, label, "node", "component").select("doc_id", "k", "component")


def simhash_pairs(nodes: DataFrame, distance: int = 4) -> DataFrame:
    """(u, v): every node with the smallest node of its SimHash class, where their sizes allow it."""
    own = cut(nodes.where("n > 0").select("node", "n", "fp"))
    fps = cut(own.groupBy("fp").agg(F.count("*").alias("held")))
    label = connected_components(ball_links(fps.select("fp"), distance), few=FEW).toDF("l_fp", "ball")
    fps = fps.join(label, F.col("fp") == F.col("l_fp"), "left").select(F.col("fp").alias("f"), "held", F.coalesce("ball", "fp").alias("ball"))
    own = cut(meet(own, cut(fps), [("fp", "f")], "held", own.count()).select("node", "n", "ball"))
    least = own.groupBy(F.col("ball").alias("b")).agg(F.min("node").alias("u"), F.min_by("n", "node").alias("u_n"), F.count("*").alias("members")).where("members > 1")
    pairs = meet(own, least, [("ball", "b")], "members", own.count()).where("u <> node and 5 * least(n, u_n) >= 4 * greatest(n, u_n)")
    return cut(pairs.select("u", F.col("node").alias("v")))


def _open(parts: DataFrame) -> DataFrame:
    """The rows of bands whose nodes are in unlike components, of several bands with the same nodes those of one."""
    told = [F.bit_xor(F.xxhash64("node", F.lit(i))).alias(f"x{i}") for i in (1, 2)]
    bands = parts.groupBy("band").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("held"), *told).where("lo < hi")
    one = bands.groupBy("held", "x1", "x2").agg(F.min("band").alias("band")).select("band")
    return parts.join(one, "band", "left_semi")


def _across(rows: pd.DataFrame, size: int) -> pd.DataFrame:
    """Links of the nodes of one band that are in unlike components: all such pairs are compared until a link joins them.

    Pairs within the largest component are never made; each other node meets all nodes at once, over the postings
    of its shingles.
    """
    import pandas as pd

    node, comp = rows["node"].to_numpy(), np.unique(rows["comp"], return_inverse=True)[1]
    sets = [shingles_of(t, size) for t in rows["text"]]
    n = np.array([len(x) for x in sets])
    word = np.unique(np.concatenate(sets), return_inverse=True)[1]
    order = np.argsort(word, kind="stable")
    holder, start = np.repeat(np.arange(len(n)), n)[order], np.searchsorted(word[order], np.arange(word.max() + 2))
    stops, links = np.cumsum(n), []
    for i in np.flatnonzero(comp != np.bincount(comp).argmax()).tolist():
        own = word[stops[i] - n[i] : stops[i]]
        both = np.bincount(np.concatenate([holder[start[w] : start[w + 1]] for w in own.tolist()]), minlength=len(n))
        for j in np.flatnonzero((5 * both >= 4 * (n + n[i] - both)) & (comp != comp[i])).tolist():
            if comp[j] != comp[i]:
                links.append((node[i], node[j]))
                comp[comp == comp[j]] = comp[i]
    trim()
    return pd.DataFrame(links, columns=["u", "v"], dtype=np.int64)


def _placed(df: DataFrame, found: DataFrame, node: str, name: str) -> DataFrame:
    """Adds the component of a node, which is the node itself where it has no link."""
    f = found.toDF("f_node", "f_component")
    return df.join(f, F.col(node) == F.col("f_node"), "left").withColumn(name, F.coalesce("f_component", node)).drop("f_node", "f_component")


def _apart(pairs: DataFrame, found: DataFrame) -> DataFrame:
    """The (u, v) pairs that no chain of links joins."""
    return _placed(_placed(pairs, found, "u", "cu"), found, "v", "cv").where("cu <> cv").select("u", "v")


def _joined(found: DataFrame | None, pairs: DataFrame, texts: DataFrame, size: int) -> DataFrame:
    """(node, component) after the similar ones of the pairs are linked too."""
    links = verified(pairs, texts, size)
    return cut(connected_components(links if found is None else found.toDF("u", "v").union(links), few=FEW))
