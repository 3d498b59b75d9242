"""SimHash near-duplicates over a forest of vantage-point trees.

Fingerprints within ``radius`` bits of 64 differ in at most ``radius // 2`` bits of one 32-bit
half, so there is one tree for each half, searched with that smaller radius. A tree's node
holds a vantage point and a median distance: near fingerprints go left, far ones right, and a
fingerprint whose ball of that radius crosses the boundary (triangle bound) also visits the
other side. The top of each tree is built from a bounded sample and cuts the fingerprints into
shards; each shard holds its own fingerprints and the visitors whose ball overlaps it, and
continues the same recursion on its own data. Leaves compare all 64 bits, so links are exact.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Forest, components, cut, table

SAMPLE = 262_144  # fingerprints from which the top of the trees is built, at most
SHARD = 16_384  # fingerprints of its own that a shard should hold
PER_SHARD = 64  # fingerprints of the sample for each shard
TASKS = 32  # shards that even a small table has, while they hold SMALL fingerprints
SMALL = 512
LEAF = 256  # below this many, a leaf compares directly


def bits_of(text: bytes, width: int) -> int:
    """The 64-bit fingerprint of a text: bit j is set in over half of the shingle hashes."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    hashed = xxhash.xxh64_intdigest
    if len(words) <= width:
        return hashed(joined, 42)
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(sizes + 1) - 1
    starts = (ends - sizes)[: 1 - width].tolist()
    ends = ends[width - 1 :].tolist()
    h = np.array([hashed(joined[a:b], 42) for a, b in zip(starts, ends)], np.uint64)
    ones = np.zeros(64, np.int64)
    for k in range(0, len(h), 8192):
        raw = h[k : k + 8192].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.add.reduce(np.unpackbits(raw, axis=1, bitorder="little"), axis=0, dtype=np.int64)
    return int((np.uint64(1) << np.nonzero(2 * ones > len(h))[0].astype(np.uint64)).sum(dtype=np.uint64))


def fingerprints(df: DataFrame, id_col: str, text_col: str, width: int = 3) -> DataFrame:
    """``(id_col, fp)``, fp a signed 64-bit long. Null and wordless texts have 0; fewer words
    than ``width`` are one shingle; whole texts, repeats included."""
    plain = df.select(F.col(f"`{id_col}`"), F.encode(F.col(f"`{text_col}`"), "UTF-8").alias("text"))
    kind = plain.schema[0].dataType.simpleString()

    def run(batches):
        for batch in batches:
            fps = [bits_of(t, width) if t else 0 for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.array(fps, np.uint64).view(np.int64))], names=[id_col, "fp"]
            )

    return plain.mapInArrow(run, f"`{id_col}` {kind}, fp bigint")


# ---------------------------------------------------------------- the trees


def half_of(fp: np.ndarray, half: int) -> np.ndarray:
    return (fp >> np.uint64(32 * half)) & np.uint64(0xFFFFFFFF)


def split(values: np.ndarray, vantage: np.uint64) -> tuple[np.ndarray, int]:
    """Distances to the vantage point and the boundary that halves them best."""
    d = np.bitwise_count(values ^ vantage).astype(np.int16)
    return d, int(np.median(d))


def grow(sample: np.ndarray, depth: int, rng: np.random.Generator):
    """A tree over half-fingerprints: (vantage, boundary, near, far), or None for a shard."""
    if depth == 0 or len(sample) < 8:
        return None
    vantage = sample[rng.integers(len(sample))]
    d, m = split(sample, vantage)
    near = d <= m
    if near.all():
        m -= 1
        near = d <= m
        if not near.any():
            return None
    return vantage, m, grow(sample[near], depth - 1, rng), grow(sample[~near], depth - 1, rng)


def route(tree, values: np.ndarray, radius: int):
    """``(rows, shard, home)``: each row's own shard and every other that its ball overlaps."""
    out: list[tuple[np.ndarray, int, np.ndarray]] = []
    shards = 0

    def walk(node, rows: np.ndarray, home: np.ndarray) -> None:
        nonlocal shards
        if node is None:
            out.append((rows, shards, home))
            shards += 1
            return
        vantage, m, near, far = node
        d = np.bitwise_count(values[rows] ^ vantage).astype(np.int16)
        left, right = d - radius <= m, d + radius > m
        walk(near, rows[left], home[left] & (d[left] <= m))
        walk(far, rows[right], home[right] & (d[right] > m))

    walk(tree, np.arange(len(values)), np.ones(len(values), bool))
    return out


def link_shard(own: np.ndarray, every: np.ndarray, half: int, radius: int, forest: Forest) -> None:
    """Join in ``forest`` all pairs of a row of ``own`` (places in ``every``) and any row within
    ``radius`` bits, by the same recursion over this shard's own fingerprints."""
    part = half_of(every, half)
    small = radius // 2
    rng = np.random.default_rng(len(every))

    def leaf(a: np.ndarray, b: np.ndarray) -> None:
        rows = max(1, (1 << 20) // max(1, len(b)))
        for k in range(0, len(a), rows):
            x = a[k : k + rows]
            i, j = np.nonzero(np.bitwise_count(every[x][:, None] ^ every[b][None, :]) <= radius)
            i, j = x[i], b[j]
            differ = i != j
            forest.union(i[differ], j[differ])

    def walk(a: np.ndarray, b: np.ndarray, depth: int) -> None:
        if not len(a) or not len(b):
            return
        if len(a) <= LEAF or depth == 0:
            return leaf(a, b)
        vantage = part[a[rng.integers(len(a))]]
        d, m = split(part[a], vantage)
        if (d <= m).all():
            m -= 1
            if not (d <= m).any():  # all as far from the vantage point: no boundary parts them
                return leaf(a, b)
        e = np.bitwise_count(part[b] ^ vantage).astype(np.int16)
        walk(a[d <= m], b[e - small <= m], depth - 1)
        walk(a[d > m], b[e + small > m], depth - 1)

    walk(own, np.arange(len(every)), 40)


def depth_of(n: int, shard: int) -> int:
    """Levels of the trees' tops: shards of about ``shard``, more and smaller ones where they are few.
    A level sends about a quarter of what passes it to both sides, so it is worth having few."""
    levels = lambda x: max(0, int(np.ceil(np.log2(max(1, x)))))
    return max(levels(n / shard), min(levels(TASKS), levels(n / min(shard, SMALL))))


def links(fps: DataFrame, radius: int = 3, sample: int = SAMPLE, shard: int = SHARD) -> DataFrame:
    """``(u, v)``: links that join all fingerprints within ``radius`` bits of each other.

    fps: distinct ``(fp, rep)``. Every pair in range is compared; of the pairs in a shard only a
    spanning forest is returned, so a dense group of g near copies gives fewer than g links. The
    sample is PER_SHARD fingerprints a shard; at its bound the trees have 4096 shards, which hold
    10^11 fingerprints at 2.5 * 10^7 each (16 bytes a fingerprint)."""
    n = fps.count()
    depth = depth_of(n, shard)
    some = min(sample, PER_SHARD << depth)
    picked = fps.select("fp", F.xxhash64("fp").alias("h")).orderBy("h", "fp").limit(some).collect()
    values = np.array([r["fp"] for r in picked], np.int64).view(np.uint64)
    rng = np.random.default_rng(7)
    trees = [grow(half_of(values, k), depth, rng) for k in (0, 1)]
    small = radius // 2

    def send(batches):
        for batch in batches:
            fp = batch.column(0).to_numpy().view(np.uint64)
            rep = batch.column(1)
            for half, tree in enumerate(trees):
                for rows, to, home in route(tree, half_of(fp, half), small):
                    if len(rows):
                        yield pa.RecordBatch.from_arrays(
                            [
                                pa.array(np.full(len(rows), 2 * to + half, np.int64)),
                                batch.column(0).take(pa.array(rows)),
                                rep.take(pa.array(rows)),
                                pa.array(home),
                            ],
                            names=["shard", "fp", "rep", "home"],
                        )

    def search(key, group):
        fp = group["fp"].to_numpy().view(np.uint64)
        rep = group["rep"].to_numpy()
        order = np.argsort(rep, kind="stable")
        fp, rep = fp[order], rep[order]
        home = group["home"].to_numpy(zero_copy_only=False)[order]
        forest = Forest(len(fp))
        link_shard(np.nonzero(home)[0], fp, int(key[0].as_py()) & 1, radius, forest)
        a, b = forest.stars()
        return pa.table({"u": rep[b], "v": rep[a]})

    sent = fps.select("fp", "rep").mapInArrow(send, "shard bigint, fp bigint, rep bigint, home boolean")
    return sent.groupBy("shard").applyInArrow(search, "u bigint, v bigint")


def near_duplicates(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, radius: int = 3
) -> DataFrame:
    """``(doc_id, fingerprint, component_id)`` of every row.

    component_id is the smallest id reachable over links of at most ``radius`` differing bits.
    Equal fingerprints are one class with the smallest id as representative, so copies are never
    paired. A null id has no place in the order: such a row gets its class's component, or null
    if all ids of the class are null. Extra columns are ignored.
    """
    fps = cut(fingerprints(df, id_col, text_col, width).select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), "fp"))
    classes = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("rep")).where("rep is not null"))
    roots = components(links(classes, radius))
    named = classes.join(roots, F.col("rep") == F.col("node"), "left").select(
        F.col("fp").alias("class_fp"), F.coalesce("root", "rep").alias("component_id")
    )
    return fps.join(named, F.col("fp") == F.col("class_fp"), "left").select(
        "doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id"
    )


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
