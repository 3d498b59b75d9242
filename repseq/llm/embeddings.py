"""Near-duplicate vectors by sorted projection passes.

Each pass draws fresh random hyperplanes, concatenates the signs of a vector's projections into
a key, and sorts vectors by label and key, so that similar ones stand close. Every vector is
compared with the next ``window`` in that order, over the borders of tasks too. The number of
passes follows from the largest label, so that a pair at the threshold is missed with a chance of
``MISSED`` at most. Verified links of all passes join into components, and links are then counted
exactly inside each component, in tiles.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Forest, components, cut, table

SIMILARITY = 0.93
WINDOW = 128
BITS = 48
TILE = 1024
STRETCH = 4096  # places in the sorted order that a task compares, besides the window behind them
LEAST_PASSES = 2
MISSED = 1e-3


def passes_for(rows: int, window: int, similarity: float) -> int:
    """Passes after which a pair of that similarity has met, but for a chance of ``MISSED``: in one
    pass its keys agree on the bits that part ``rows`` vectors into windows with this chance or a
    higher one. A label that fits a window needs one."""
    if rows <= window + 1:
        return 1
    bits = math.ceil(math.log2(rows / window)) + 1
    agree = (1 - math.acos(min(1.0, similarity)) / math.pi) ** bits
    return max(LEAST_PASSES, math.ceil(math.log(MISSED) / math.log1p(-agree))) if agree < 1 else LEAST_PASSES


def classes(df: DataFrame, id_col: str, vec_col: str, label_col: str) -> DataFrame:
    """``(vec_id, vec, label, vec_key)``: rows that can link have ``vec`` (doubles) and a key of their
    class of equal labels and vectors."""
    v = F.col(f"`{vec_col}`").cast("array<double>")
    sound = F.col(f"`{label_col}`").isNotNull() & F.coalesce(
        F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        & F.exists(v, lambda x: x != 0.0),
        F.lit(False),
    )
    rows = df.select(
        F.col(f"`{id_col}`").cast("long").alias("vec_id"),
        F.when(sound, v).alias("vec"),
        F.col(f"`{label_col}`").cast("string").alias("label"),
    )
    return rows.withColumn("vec_key", F.when(F.col("vec").isNotNull(), F.sha2(F.to_json(F.struct("label", "vec")), 256)))


def unit(column: pa.Array) -> np.ndarray:
    """Vectors of one length, scaled to length 1 (without overflow: by their largest component first)."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    x = flat.reshape(len(column), -1)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def keys_of(x: np.ndarray, seed: int) -> np.ndarray:
    """The pass's sort key: signs of BITS random projections, first one highest."""
    planes = np.random.default_rng([seed, x.shape[1]]).standard_normal((x.shape[1], BITS))
    return ((x @ planes > 0) << np.arange(BITS - 1, -1, -1, dtype=np.int64)).sum(axis=1).astype(np.int64)


def chain(vec: pa.Array, group: np.ndarray, own: int, window: int, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Links that join all pairs in range of rows in a pass's order, the first of a pair among the
    first ``own`` rows and the second among the next ``window``; group: rows that may link are alike."""
    forest = Forest(len(vec))
    starts = np.concatenate(([0], np.flatnonzero(group[1:] != group[:-1]) + 1, [len(group)]))
    for a, b in zip(starts[:-1].tolist(), starts[1:].tolist()):
        if b - a < 2 or a >= own:
            continue
        x = unit(vec.slice(a, b - a))
        last = min(own - a, len(x))
        for lo in range(0, last, window):
            hi = min(lo + window, last)
            to = min(hi + window, len(x))
            i, j = np.nonzero(x[lo:hi] @ x[lo:to].T >= least)
            near = (j > i) & (j - i <= window)
            forest.union(a + lo + i[near], a + lo + j[near])
    return forest.stars()


def one_pass(reps: DataFrame, seed: int, window: int, least: float, parts: int) -> DataFrame:
    """``(u, v)`` links of one pass over ``(rep, label, vec)``. Rows get their place in the whole
    order; a task compares a stretch of places with themselves and the window behind it, which are
    sent to both stretches, so no border hides a pair, however many partitions there are."""

    def add_key(batches):
        for batch in batches:
            vec = batch.column(2)
            sizes = np.diff(vec.offsets.to_numpy())
            key = np.zeros(len(vec), np.int64)
            for d in np.unique(sizes):
                at = np.flatnonzero(sizes == d)
                key[at] = keys_of(unit(vec.take(pa.array(at))), seed)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(sizes.astype(np.int32)), pa.array(key)], names=["rep", "label", "vec", "dim", "key"]
            )

    def compare(group):
        group = group.sort_by("place").combine_chunks()
        rep, place = group["rep"].to_numpy(), group["place"].to_numpy()
        own = int(np.searchsorted(place, (group["stretch"][0].as_py() + 1) * STRETCH)) if group.num_rows else 0
        pair = group.group_by(["dim", "label"], use_threads=False).aggregate([])
        number = {(d, x): k for k, (d, x) in enumerate(zip(pair["dim"].to_pylist(), pair["label"].to_pylist()))}
        kinds = np.array([number[d, x] for d, x in zip(group["dim"].to_pylist(), group["label"].to_pylist())], np.int64)
        a, b = chain(group["vec"].chunk(0), kinds, own, window, least) if group.num_rows else (np.empty(0, np.int64),) * 2
        return pa.table({"u": rep[b], "v": rep[a]})

    keyed = reps.select("rep", "label", "vec").mapInArrow(
        add_key, "rep bigint, label string, vec array<double>, dim int, key bigint"
    )
    order = ["dim", "label", "key", "rep"]
    dealt = cut(keyed.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("mark", F.monotonically_increasing_id()))
    # A partition's marks are its number times 2^33 and on: one row a partition tells where it starts.
    part = F.shiftright("mark", 33)
    counts = dealt.groupBy(part.alias("part")).count().collect()
    before, at = {}, 0
    for r in sorted(counts):
        before[r[0]] = at
        at += r[1]
    if not before:
        return dealt.select(F.col("rep").alias("u"), F.col("rep").alias("v"))
    starts = dealt.sparkSession.createDataFrame(sorted(before.items()), "part bigint, start bigint")
    placed = dealt.join(F.broadcast(starts), part == F.col("part")).withColumn("place", F.col("start") + F.col("mark") % F.lit(1 << 33))
    stretch = F.floor(F.col("place") / F.lit(STRETCH)).cast("long")
    halo = (stretch > 0) & (F.col("place") % STRETCH < window)
    sent = placed.withColumn("stretch", F.explode(F.when(halo, F.array(stretch, stretch - 1)).otherwise(F.array(stretch))))
    return sent.select("stretch", "place", "rep", "label", "dim", "vec").groupBy("stretch").applyInArrow(compare, "u bigint, v bigint")


def count_links(members: DataFrame, least: float, parts: int) -> DataFrame:
    """``(rep, n)``: for each class, the vectors of other classes of its component that it links to.

    members: ``(root, rep, vec, copies)``. A component larger than a tile is dealt in pairs of
    tiles, each pair once, by (root, tile, tile) and not by root, so no task holds a component.
    Small components share tasks."""
    sizes = members.groupBy("root").agg(F.count("*").alias("m")).where("m > 1")
    sizes = sizes.select(F.col("root").alias("of"), F.ceil(F.col("m") / TILE).cast("int").alias("t"))
    placed = members.join(sizes, F.col("root") == F.col("of")).withColumn("tile", F.pmod(F.xxhash64("rep"), F.col("t")).cast("int"))
    # A vector of tile k goes to the cells (0, k) to (k, k) and (k, k + 1) on.
    other = F.explode(F.sequence(F.lit(0), F.col("t") - 1))
    cells = placed.withColumn("other", other).select(
        F.when(F.col("t") == 1, F.lit(None)).otherwise(F.col("root")).alias("whole"),
        F.when(F.col("t") == 1, F.pmod(F.xxhash64("root"), F.lit(4 * parts)).cast("int")).otherwise(F.least("tile", "other")).alias("i"),
        F.greatest("tile", "other").alias("j"),
        "root", "tile", "rep", "vec", "copies",
    ).withColumn("j", F.when(F.col("whole").isNull(), F.lit(-1)).otherwise(F.col("j")))

    def links(x, rep, copies, y, rep_y, copies_y):
        """For each row of x, the copies of rows of y that it links to; and the other way round."""
        n, m = np.zeros(len(x), np.int64), np.zeros(len(y), np.int64)
        for lo in range(0, len(x), TILE):
            s = (x[lo : lo + TILE] @ y.T >= least) & (rep[lo : lo + TILE, None] != rep_y[None, :])
            n[lo : lo + TILE] = s @ copies_y
            m += copies[lo : lo + TILE] @ s
        return n, m

    def work(key, group):
        group = group.sort_by([("root", "ascending"), ("rep", "ascending")]).combine_chunks()
        rep, copies, root = (group[c].to_numpy() for c in ("rep", "copies", "root"))
        vec, tile = group["vec"].chunk(0), group["tile"].to_numpy()
        out = np.zeros(len(rep), np.int64)
        if key[0].as_py() is None:
            starts = np.concatenate(([0], np.flatnonzero(root[1:] != root[:-1]) + 1, [len(root)])).tolist()
            for a, b in zip(starts[:-1], starts[1:]):
                x = unit(vec.slice(a, b - a))
                out[a:b], _ = links(x, rep[a:b], copies[a:b], x, rep[a:b], copies[a:b])
        else:
            x = unit(vec)
            i, j = key[1].as_py(), key[2].as_py()
            p, q = np.flatnonzero(tile == i), np.flatnonzero(tile == j)
            n, m = links(x[p], rep[p], copies[p], x[q], rep[q], copies[q])
            out[p] = n
            if i != j:
                out[q] = m
        return pa.table({"rep": rep, "n": out})

    pairs = cells.repartition(parts, "whole", "i", "j").groupBy("whole", "i", "j").applyInArrow(work, "rep bigint, n bigint")
    return pairs.groupBy("rep").agg(F.sum("n").alias("n"))


def near_duplicates(
    df: DataFrame,
    id_col: str = "vec_id",
    vec_col: str = "embedding",
    label_col: str = "label",
    similarity: float = SIMILARITY,
    passes: int | None = None,
    window: int = WINDOW,
) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` for every row.

    Vectors link if their labels are equal and not null and their cosine, in doubles, is at least
    ``similarity``; null, empty, zero, and non-finite vectors, and those with null components, link with
    nothing. Vectors of different lengths never meet. Equal vectors of a label are one class,
    compared once, and count as links of each other. Repeated ids stay rows of their own. A null id is
    null in the result and is not counted as a partner. Extra columns are ignored. An empty table gives
    an empty result. ``passes``: ``passes_for`` the largest label, unless given. What one pass finds
    does not depend on partitions.
    """
    rows = cut(classes(df, id_col, vec_col, label_col))
    reps = (
        rows.where("vec_key is not null and vec_id is not null")
        .groupBy("vec_key")
        .agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"), F.first("label").alias("label"), F.first("vec").alias("vec"))
    )
    # Classes of one vec_id (repeated ids) are told apart by a number of their own: the smallest id is
    # what a component is named by, not what a class is known by.
    reps = cut(reps.withColumn("id", F.col("rep")).withColumn("rep", F.monotonically_increasing_id()))
    sizes = reps.groupBy("label", F.size("vec")).count().agg(F.max("count"), F.sum("count")).first()
    largest, total = sizes[0] or 0, sizes[1] or 0
    passes = passes or passes_for(largest, window, similarity)
    parts = max(16, -(-total // STRETCH))
    links = None
    for seed in range(passes):
        one = cut(one_pass(reps, seed, window, similarity, parts))
        links = one if links is None else links.union(one)
    roots = cut(components(links))
    members = reps.join(roots, F.col("rep") == F.col("node")).select("root", "rep", "vec", "copies")
    counted = count_links(members, similarity, parts).withColumnRenamed("rep", "counted")
    named = cut(
        reps.join(roots, F.col("rep") == F.col("node"), "left")
        .join(counted, F.col("rep") == F.col("counted"), "left")
        .select(
            F.col("vec_key").alias("k"),
            "id",
            F.coalesce("root", "rep").alias("root"),
            (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n"),
        )
    )
    lowest = named.groupBy(F.col("root").alias("of")).agg(F.min("id").alias("component_id"))
    named = named.join(lowest, F.col("root") == F.col("of")).select("k", "n", "component_id")
    out = rows.join(named, F.col("vec_key") == F.col("k"), "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select(
        "vec_id",
        F.coalesce("n", F.lit(0)).cast("long").alias("n_links"),
        component.alias("component_id"),
        F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"),
    )


def op3_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))
