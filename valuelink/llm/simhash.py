"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two fingerprints at most r bits apart share a variant within r // 2 (+ the rest) bits of both, so every distinct
fingerprint is expanded to all its variants within half the radius and fingerprints that meet in a variant
are compared. Variants are not shuffled one by one: a variant belongs to the bucket named by the XOR-fold of
its bits, the fold of a variant is the fold of the fingerprint XOR that of the flips, and so a task of a
bucket makes the variants of its own bucket from the fingerprints alone. Where fingerprints meet, each is
linked to one of them after its distance is verified, so a group of n needs n - 1 links.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, cut, documents, map_batches, meet, trim
from .components import connected_components, local_stars

SEED = 42
#: Variants that a task holds at once, at most about.
TASK_VARIANTS = 1_000_000


def fingerprint_of(text: str, shingle: int = 4) -> int:
    """64-bit SimHash of the word shingles, repeats counted; 0 without words."""
    words = text.encode().lower().split()  # bytes.lower and bytes.split know ASCII only
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    digest = xxhash.xxh64_intdigest
    n, set_bits = len(words) - shingle + 1, np.zeros(64, np.int64)
    stops = ends[shingle - 1 :].tolist()
    begin = starts[:n].tolist()
    for at in range(0, n, 65_536):
        h = np.array([digest(joined[a:b], SEED) for a, b in zip(begin[at : at + 65_536], stops[at : at + 65_536], strict=True)], "<u8")
        set_bits += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(set_bits * 2 > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """(doc_id, fp) with the fingerprint as a signed long; null text as empty."""

    def rows(batch):
        fp = np.array([fingerprint_of(t, shingle) for t in batch.column("text").to_pylist()], np.uint64)
        return [batch.column("doc_id"), fp.view(np.int64)]

    return map_batches(documents(docs), rows, "doc_id long, fp long")


def flips_within(radius: int, bits: int = 64) -> np.ndarray:
    return np.array([sum(1 << i for i in c) for n in range(radius + 1) for c in combinations(range(bits), n)], np.uint64)


def fold(x: np.ndarray, width: int) -> np.ndarray:
    out = np.zeros_like(x)
    for s in range(0, 64, width):
        out ^= x >> np.uint64(s)
    return out & np.uint64((1 << width) - 1)


def links_in_bucket(fps: np.ndarray, flips: list[np.ndarray], distance: int) -> list[tuple[int, int]]:
    """Star links of the distinct fingerprints that meet in a variant of this bucket.

    flips[i] are the flips that take fps[i] into the bucket. Fingerprints that share a variant stand within
    twice the half radius of each other; where that may exceed the distance, every pair is verified.
    """
    which = np.repeat(np.arange(len(fps)), [len(f) for f in flips])
    variants = fps[which] ^ np.concatenate(flips)
    order = np.argsort(variants)
    variants, which = variants[order], which[order]
    first = np.concatenate([[True], variants[1:] != variants[:-1]])
    head = which[np.maximum.accumulate(np.where(first, np.arange(len(first)), 0))]
    meet = head != which
    pairs = np.unique(head[meet].astype(np.int64) << 32 | which[meet])
    a, b = fps[pairs >> 32], fps[pairs & 0xFFFFFFFF]
    near = np.bitwise_count(a ^ b) <= distance
    return list(zip(a[near].view(np.int64).tolist(), b[near].view(np.int64).tolist(), strict=True))


def ball_links(fps: DataFrame, distance: int = 4) -> DataFrame:
    """(u, v) links over distinct fingerprints whose components are those of all pairs within the distance.

    An odd distance is met by balls of distance // 2 bits on one side and one more on the other; that is not
    needed here and is refused, as a shared variant would not prove nearness.
    """
    if distance % 2:
        raise ValueError("the distance must be even: each side takes half of it")
    masks = flips_within(distance // 2)
    total = fps.count()
    width = 4
    while total * len(masks) >> width > TASK_VARIANTS and width < 32:
        width += 1
    folds = fold(masks, width)
    by_fold = {int(f): masks[folds == f] for f in np.unique(folds)}
    at = F.lit(0).cast("long")
    for s in range(0, 64, width):
        at = at.bitwiseXOR(F.shiftrightunsigned("fp", s) if s else F.col("fp"))
    at = at.bitwiseAND(F.lit((1 << width) - 1))
    dealt = fps.select("fp", F.explode(F.transform(F.array(*[F.lit(f) for f in sorted(by_fold)]), lambda f: f.bitwiseXOR(at))).alias("bucket"))
    dealt = dealt.repartition(1 << min(width, 12), "bucket").sortWithinPartitions("bucket")

    def close(bucket: int, held: list[np.ndarray]):
        fp = np.concatenate(held).view(np.uint64)
        own = fold(fp, width)
        links = links_in_bucket(fp, [by_fold[int(f)] for f in own ^ np.uint64(bucket)], distance)
        stars = local_stars(links)
        return pa.RecordBatch.from_arrays([pa.array([s[0] for s in stars], pa.int64()), pa.array([s[1] for s in stars], pa.int64())], names=["u", "v"])

    def run(batches):
        bucket, held = None, []
        for batch in batches:
            b, fp = batch.column("bucket").to_numpy(zero_copy_only=False), batch.column("fp").to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(b[1:] != b[:-1]) + 1).tolist(), len(b)]
            for i, j in zip(cuts, cuts[1:], strict=False):
                if i == j:
                    continue
                if held and b[i] != bucket:
                    yield close(bucket, held)
                    held = []
                bucket = int(b[i])
                held.append(fp[i:j])
        if held:
            yield close(bucket, held)
        trim()

    return dealt.mapInArrow(run, "u long, v long")


def near_classes(docs: DataFrame, shingle: int = 4, distance: int = 4) -> DataFrame:
    """(doc_id, fp, component_id) for every row: component_id is the smallest doc_id reachable by links.

    Equal fingerprints link, that of a text without words (0) included. A null doc_id counts as the
    smallest; repeated rows come out as often as they came in; an empty table gives no rows.
    """
    marked = cut(fingerprints(docs, shingle))
    own = cut(marked.groupBy("fp").agg(F.min(F.coalesce("doc_id", F.lit(NULL_ID))).alias("least"), F.count("*").alias("n")))
    labels = connected_components(ball_links(own.select("fp"), distance))
    own = cut(own.join(labels, own["fp"] == labels["node"], "left").select(F.col("fp").alias("f"), "least", "n", F.coalesce("component", "fp").alias("comp")))
    comp = own.groupBy(F.col("comp").alias("c")).agg(F.min("least").alias("component_id"), F.count("*").alias("members"))
    label = meet(own, comp, [("comp", "c")], "members", own.count()).select("f", "n", F.nullif("component_id", F.lit(NULL_ID)).alias("component_id"))
    return meet(marked, label, [("fp", "f")], "n", marked.count()).select("doc_id", "fp", "component_id")
