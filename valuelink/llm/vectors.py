"""Near-duplicate vectors by a subspace pigeonhole join.

Unit vectors at a cosine of at least c stand within a squared distance of 2 - 2c. After a fixed random rotation
the 64 coordinates split into blocks; some block holds at most its proportional share of the squared
distance. In every block a range join over a grid on its first coordinates finds the vectors within that
share, and candidates are verified by their full cosine. A pair is counted in the block where its distance is
the smallest part of that block's share (so once), and links leave the join as counts and stars, never as all pairs of a group.
Cells with many vectors are dealt out as tiles, so no task gets a hot cell whole. Equal vectors take part
once, with their number.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, arrow_schema, cut, meet, partitions, ship
from .components import connected_components, local_stars

BLOCK = 8
TILE = 32_768
STEP = 2048
#: Rows up to which a table is broadcast; a larger one is joined.
SMALL_TABLE = 100_000


@functools.lru_cache(maxsize=8)
def rotation(dims: int) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng(20).standard_normal((dims, dims)))
    return q * np.sign(np.diag(r))


def usable(v):
    """True for vectors with a direction: no null, no NaN, nothing infinite, not all zero, not empty."""
    broken = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return v.isNotNull() & ~F.coalesce(broken, F.lit(True)) & F.exists(v, lambda x: x != 0)


def unit(rows: list[bytes], dims: int, width: int) -> np.ndarray:
    """Rotated unit vectors in double precision from packed ones."""
    x = np.frombuffer(b"".join(rows), np.float32 if width == 4 else np.float64).reshape(-1, dims).astype(float)
    x /= np.abs(x).max(1, keepdims=True)
    return (x / np.linalg.norm(x, axis=1, keepdims=True)) @ rotation(dims)


def spread(vectors: DataFrame, squared: float, grid: int, width: int, with_vector: bool) -> DataFrame:
    """A row for each block and each grid cell that a vector is at home in or visits (cells after its own within reach)."""
    schema = "dims int, block int, c1 int, c2 int, home boolean, id long, times long" + ", v binary" * with_vector
    kind = arrow_schema(vectors.sparkSession, schema)

    def run(batches):
        for batch in batches:
            packed = batch.column(2).to_pylist()
            by_dims: dict[int, list[int]] = {}
            for i, v in enumerate(packed):
                by_dims.setdefault(len(v) // width, []).append(i)
            for dims, at in by_dims.items():
                x = unit([packed[i] for i in at], dims, width)
                ids, times, own = batch.column(0).to_numpy()[at], batch.column(1).to_numpy()[at], batch.column(2).take(pa.array(at))
                for block in range(-(-dims // BLOCK)):
                    part = x[:, block * BLOCK : (block + 1) * BLOCK]
                    reach = np.sqrt(squared * part.shape[1] / dims) + 1e-9
                    axes = min(grid, part.shape[1])
                    cell = np.floor(part[:, :axes] / reach).astype(np.int64)
                    gap = part[:, :axes] - cell * reach
                    for off in np.ndindex(*(3,) * axes):
                        step = np.array(off) - 1
                        if tuple(step) < (0,) * axes:
                            continue
                        near = np.where(step > 0, reach - gap, np.where(step < 0, gap, 0))
                        pick = np.flatnonzero((near**2).sum(1) <= reach**2)
                        n = len(pick)
                        if not n:
                            continue
                        c = np.zeros((n, 2), np.int32)
                        c[:, :axes] = cell[pick] + step
                        columns = [np.full(n, dims, np.int32), np.full(n, block, np.int32), c[:, 0], c[:, 1], np.full(n, not step.any()), ids[pick], times[pick]]
                        yield pa.RecordBatch.from_arrays([*map(pa.array, columns), *([own.take(pa.array(pick))] if with_vector else [])], schema=kind)

    return vectors.select("id", "times", "v").mapInArrow(run, schema)


def link_counts(vectors: DataFrame, least_cosine: float = 0.9, grid: int = 2, width: int = 4) -> DataFrame:
    """(id, links, low): for distinct vectors (id, times, v packed as floats of that width) the number of linked
    vectors, times counted, as partial sums, and stars (id, low) of linked groups; ids must be unique."""
    spark = vectors.sparkSession
    ship(spark)
    squared = 2 - 2 * least_cosine
    key = ["dims", "block", "c1", "c2"]
    dealt = spread(vectors, squared, grid, width, True)
    # tiles: the home vectors of a cell in parts, each met by every part of the cell's visitors and later homes
    sizes = spread(vectors, squared, grid, width, False).groupBy(*key).agg(F.count("*").alias("n")).where(F.col("n") > TILE)
    sizes = cut(sizes.select(*[F.col(k).alias(f"t_{k}") for k in key], F.ceil(F.col("n") / TILE).cast("int").alias("tiles")))
    sizes = F.broadcast(sizes) if sizes.count() <= SMALL_TABLE else sizes
    tiled = dealt.join(sizes, [F.col(k) == F.col(f"t_{k}") for k in key], "left").withColumn("tiles", F.coalesce("tiles", F.lit(1))).withColumn("own", F.pmod(F.xxhash64("id"), F.col("tiles")).cast("int"))
    pairs = F.expr("if(home, transform(sequence(0, tiles - 1), t -> struct(least(own, t) as a, greatest(own, t) as b, own as own)), transform(sequence(0, tiles - 1), t -> struct(t as a, t as b, own as own)))")
    tiled = tiled.withColumn("tile", F.explode(pairs)).select(*key, F.col("tile.a").alias("ta"), F.col("tile.b").alias("tb"), "home", F.col("tile.own").alias("own"), "id", "times", "v")
    whole = [*key, "ta", "tb"]
    ready = tiled.repartition(partitions(spark), *whole).sortWithinPartitions(*whole, F.desc("home"))
    out = arrow_schema(spark, "id long, links long, low long")

    def meet(rows: list[tuple], head: tuple):
        dims, block, _, _, ta, tb = head
        ids, times = (np.concatenate([r[i] for r in rows]) for i in (1, 2))
        x = unit([v for r in rows for v in r[3]], dims, width)
        home, own = (np.concatenate([r[i] for r in rows]) for i in (0, 4))
        first, stop = block * BLOCK, min((block + 1) * BLOCK, dims)
        limit = np.float32(squared * (stop - first) / dims + 1e-5)  # a little wide; every candidate is verified in double precision
        starts = np.arange(0, dims, BLOCK)
        widths = np.diff(starts, append=dims)  # a block's share of the squared distance goes with its width
        links, stars = np.zeros(len(ids), np.int64), []
        left = np.flatnonzero(home & (own == ta))
        right = np.flatnonzero(home & (own == tb)) if ta != tb else np.concatenate([left, np.flatnonzero(~home)])
        part = np.ascontiguousarray(x[:, first:stop], np.float32)
        norm = (part**2).sum(1)
        for i in range(0, len(left), STEP):
            a = left[i : i + STEP]
            for j in range(0, len(right), STEP):
                b = right[j : j + STEP]
                if ta == tb and j + STEP <= i:
                    continue
                near = norm[a][:, None] + norm[b][None, :] - 2 * part[a] @ part[b].T <= limit
                p, q = np.nonzero(near)
                p, q = a[p], b[q]
                if ta == tb:  # homes meet once; visitors are always met
                    once = ~home[q] | (p < q)
                    p, q = p[once], q[once]
                for k in range(0, len(p), 65_536):
                    u, w = p[k : k + 65_536], q[k : k + 65_536]
                    close = np.einsum("ij,ij->i", x[u], x[w]) >= least_cosine
                    u, w = u[close], w[close]
                    if not len(u):
                        continue
                    here = (np.add.reduceat((x[u] - x[w]) ** 2, starts, axis=1) / widths).argmin(1) == block
                    u, w = u[here], w[here]
                    np.add.at(links, u, times[w])
                    np.add.at(links, w, times[u])
                    stars += zip(ids[u].tolist(), ids[w].tolist(), strict=True)
                    if len(stars) > 200_000:
                        stars = local_stars(stars)
        low = dict(local_stars(stars))
        seen = np.flatnonzero(links)
        return pa.RecordBatch.from_arrays([pa.array(ids[seen]), pa.array(links[seen]), pa.array([low.get(i, i) for i in ids[seen].tolist()], pa.int64())], schema=out)

    def run(batches):
        head, held = None, []
        for b in batches:
            keys = np.stack([b.column(n).to_numpy() for n in whole], 1)
            home, own = b.column("home").to_numpy(zero_copy_only=False), b.column("own").to_numpy()
            ids, times = b.column("id").to_numpy(), b.column("times").to_numpy()
            values = b.column("v")
            edge = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(keys)]
            for i, j in zip(edge, edge[1:], strict=False):
                if held and tuple(keys[i].tolist()) != head:
                    yield meet(held, head)
                    held = []
                head = tuple(keys[i].tolist())
                held.append((home[i:j], ids[i:j], times[i:j], values.slice(i, j - i).to_pylist(), own[i:j]))
        if held:
            yield meet(held, head)

    return ready.mapInArrow(run, "id long, links long, low long")


def near_vectors(df: DataFrame, least_cosine: float = 0.9, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row.

    Vectors that are null, empty, zero or hold null or non-finite components link with nothing; vectors of
    other lengths do not link either. Equal vectors link with each other. A null id counts as the smallest and is
    its own component's name only where no other id is there. An empty table gives no rows.
    """
    ship(df.sparkSession)
    kind = "float" if "float" in dict(df.dtypes)[vector_col] else "double"
    e = df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_ID)).alias("vec_id"), F.col(vector_col).cast(f"array<{kind}>").alias("v"))
    e = e.withColumn("v", F.when(usable(F.col("v")), F.transform("v", lambda x: F.when(x == 0, F.lit(0).cast(kind)).otherwise(x))))
    e = cut(e.withColumns({"h1": F.xxhash64("v"), "h2": F.xxhash64(F.lit(1), "v")}))
    good, bad = e.where("v is not null"), e.where("v is null")
    # one node for each distinct vector: a vec_id may stand at several
    distinct = good.groupBy("v", "h1", "h2").agg(F.min("vec_id").alias("least"), F.count("*").alias("times"))
    distinct = cut(distinct.select(F.monotonically_increasing_id().alias("id"), "least", "times", "v", "h1", "h2"))
    width, code = (4, np.float32) if kind == "float" else (8, np.float64)

    def pack(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([np.array(v, code).tobytes() for v in b.column(2).to_pylist()], pa.binary())], names=["id", "times", "v"])

    packed = distinct.select("id", "times", "v").mapInArrow(pack, "id long, times long, v binary")
    found = cut(link_counts(packed, least_cosine, width=width))
    links = found.groupBy("id").agg(F.sum("links").alias("links")).withColumnRenamed("id", "l_id")
    comp = connected_components(found.select("id", "low")).withColumnsRenamed({"node": "c_id"})
    told = distinct.join(links, F.col("id") == F.col("l_id"), "left").join(comp, F.col("id") == F.col("c_id"), "left")
    told = cut(told.select(F.col("h1").alias("t1"), F.col("h2").alias("t2"), (F.coalesce("links", F.lit(0)) + F.col("times") - 1).alias("n_links"), F.coalesce("component", "id").alias("root"), "least", "times"))
    names = told.groupBy(F.col("root").alias("r")).agg(F.min("least").alias("component_id"), F.count("*").alias("members"))
    told = meet(told, names, [("root", "r")], "members", told.count()).select("t1", "t2", "n_links", "component_id", "times")
    # rows of one vector may be many: they meet their verdict by two 64-bit hashes, the hot ones without a shuffle
    joined = meet(good.select("vec_id", "h1", "h2"), told, [("h1", "t1"), ("h2", "t2")], "times", good.count()).select("vec_id", "n_links", "component_id")
    joined = joined.union(bad.select("vec_id", F.lit(0).cast("long"), "vec_id"))
    return joined.select(F.nullif("vec_id", F.lit(NULL_ID)).alias("vec_id"), F.col("n_links").cast("long").alias("n_links"), F.nullif("component_id", F.lit(NULL_ID)).alias("component_id"), (F.col("vec_id") == F.col("component_id")).alias("kept"))
