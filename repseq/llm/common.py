"""Helpers of the training-data operators: shared storage, block exchange, components."""

from __future__ import annotations

import atexit
import ctypes
import gc
import math
import re
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The characters that separate words (space, and tab to carriage return).
WORD_PATTERN = r"[^\x20\x09-\x0D]+"

_own_dir: list[str] = []
_tables: list[tuple] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share. Only a local master may do without one (tests): its folder
    is removed when the driver ends."""
    configured = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if configured:
        return configured
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="repseq-"))
        atexit.register(shutil.rmtree, _own_dir[0], ignore_errors=True)
    return _own_dir[0]


def cut(df: DataFrame) -> DataFrame:
    """Run ``df`` and cut its lineage with a reliable checkpoint in the shared folder."""
    spark = df.sparkSession
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(shared_dir(spark))
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """Run ``df`` into a Parquet table of the shared folder and read it back. The table goes when
    ``forget`` is called for it, or when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    if not _tables:
        atexit.register(forget_all)
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    _tables.append((out, where, where.getFileSystem(spark._jsc.hadoopConfiguration())))
    return out


def bucketed(df: DataFrame, column: str, n: int) -> DataFrame:
    """``df`` dealt once by ``column`` into a table of ``n`` buckets in the shared folder: grouping it by
    that column again and again moves no row. The table goes when the driver ends."""
    spark = df.sparkSession
    name = f"dealt_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark).rstrip('/')}/{name}"
    n = min(n, 100_000)  # the most that Spark takes
    df.repartition(n, column).write.bucketBy(n, column).option("path", path).saveAsTable(name)
    out = spark.table(name)
    if not _tables:
        atexit.register(forget_all)
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    _tables.append((out, where, where.getFileSystem(spark._jsc.hadoopConfiguration())))
    return out


def forget(df: DataFrame) -> None:
    """Remove the table behind a frame that ``stored`` returned and that nothing needs any more."""
    for k, (kept, path, files) in enumerate(_tables):
        if kept is df:
            files.delete(path, True)
            del _tables[k]
            return


def forget_all() -> None:
    while _tables:
        _, path, files = _tables.pop()
        try:
            files.delete(path, True)
        except Exception:  # the JVM has gone before
            return


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


BLOCK = 4 << 20  # bytes of text of a block, at least
WIDEST = 256 << 20  # and at most


def text_bytes(df: DataFrame, text_col: str) -> int:
    """Bytes of all texts, as measured (an estimate of the plan may be off by any factor)."""
    return int(df.agg(F.sum(F.octet_length(F.col(f"`{text_col}`")).cast("long"))).first()[0] or 0)


def block_plan(size: int) -> tuple[int, int]:
    """Blocks of documents and ranges of keys for ``size`` bytes of text. Blocks have BLOCK bytes, and
    more only beyond a terabyte, so that blocks times ranges, the packets of an exchange, stay
    bearable; an owner of a range gets the keys of about 128 MB of text, until 2^18 ranges."""
    per = min(WIDEST, max(BLOCK, int(8 * math.sqrt(size))))
    return max(16, -(-size // per)), min(1 << 18, max(64, -(-size // (128 << 20))))


def without(df: DataFrame, *names: str) -> DataFrame:
    """``df`` without columns that an operator is about to add (case-insensitive)."""
    drop = {n.lower() for n in names}
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c.lower() not in drop])


# ---------------------------------------------------------------- numpy helpers


class Forest:
    """Union-find over 0..n-1 with vectorised unions; a root is its tree's smallest node."""

    def __init__(self, n: int):
        self.parent = np.arange(n, dtype=np.int64)

    def roots(self, x: np.ndarray) -> np.ndarray:
        p = self.parent
        r = p[x]
        while True:
            up = p[r]
            if np.array_equal(up, r):
                return r
            r = up

    def union(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            a, b = self.roots(a), self.roots(b)
            apart = a != b
            a, b = a[apart], b[apart]
            if len(a):
                np.minimum.at(self.parent, np.maximum(a, b), np.minimum(a, b))

    def stars(self) -> tuple[np.ndarray, np.ndarray]:
        """Nodes that are not roots, and their roots."""
        every = np.arange(len(self.parent))
        root = self.roots(every)
        low = root != every
        return every[low], root[low]


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted distinct values, by sorting (``np.unique`` hashes integers, which is slower here)."""
    v = np.sort(values)
    return v[np.concatenate(([True], v[1:] != v[:-1]))] if len(v) else v


def distinct_inverse(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values, and the place of each value among them."""
    if not len(values):
        return values, np.empty(0, np.int64)
    order = np.argsort(values)
    v = values[order]
    new = np.concatenate(([True], v[1:] != v[:-1]))
    back = np.empty(len(v), np.int64)
    back[order] = np.cumsum(new) - 1
    return v[new], back


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of unsigned 64-bit values (multiply and xor-shift)."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


_zstd = pa.Codec("zstd", compression_level=1)


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of numbers as bytes: each one's byte planes (high bytes are mostly alike), compressed."""
    out = []
    for x in arrays:
        x = np.ascontiguousarray(x)
        planes = x.view(np.uint8).reshape(len(x), x.itemsize).T.tobytes() if len(x) else b""
        body = _zstd.compress(planes, asbytes=True) if planes else b""
        out += [x.dtype.str.encode().ljust(4), len(x).to_bytes(6, "little"), len(body).to_bytes(6, "little"), body]
    return b"".join(out)


def unpack(data: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(data):
        kind = np.dtype(data[at : at + 4].decode().strip())
        n, size = (int.from_bytes(data[k : k + 6], "little") for k in (at + 4, at + 10))
        at += 16 + size
        if not n:
            out.append(np.empty(0, kind))
            continue
        planes = _zstd.decompress(data[at - size : at], n * kind.itemsize, asbytes=True)
        out.append(np.ascontiguousarray(np.frombuffer(planes, np.uint8).reshape(kind.itemsize, n).T).reshape(-1).view(kind))
    return out


def differences(values: np.ndarray) -> np.ndarray:
    """Of sorted unsigned numbers, each one's distance from the one before; ``np.cumsum`` undoes it."""
    out = values.copy()
    out[1:] -= values[:-1]
    return out


# ---------------------------------------------------------------- worker processes


class Bounded(dict):
    """A cache by text, emptied when its keys, with what they cost beside, reach ``BYTES``."""

    BYTES = 40 << 20
    EACH = 180  # bytes of an entry besides its key

    def __init__(self):
        super().__init__()
        self.held = 0

    def charge(self, key) -> None:
        self.held += len(key) + self.EACH

    @property
    def full(self) -> bool:
        return self.held > self.BYTES

    def clear(self) -> None:
        super().clear()
        self.held = 0


_worker: dict[str, object] = {}


def worker_cache(name: str, make):
    """This worker process's cache of that name. There is one at a time: workers are used again by
    later stages, and the caches of several operators would add up."""
    if name not in _worker:
        _worker.clear()
        gc.collect()
        _worker[name] = make()
    return _worker[name]


def give_back() -> None:
    """Free memory that this process's allocators keep goes back to the system, where they can do that."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def drop_worker_caches() -> None:
    """For stages that need none: their worker processes may hold the cache of an earlier one."""
    if _worker:
        _worker.clear()
        gc.collect()
        give_back()


def text_chunks(batches, column: int, limit: int = BLOCK):
    """Slices of the batches with about ``limit`` bytes of text, one row at least."""
    for batch in batches:
        sizes = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False)
        at, held = 0, 0
        for k, n in enumerate(sizes):
            if held and held + n > limit:
                yield batch.slice(at, k - at)
                at, held = k, 0
            held += int(n)
        if at < batch.num_rows:
            yield batch.slice(at)


# ---------------------------------------------------------------- connected components


NODES = 400_000  # nodes whose smallest neighbours are broadcast at most, 16 bytes each


def components(edges: DataFrame, left: str = "u", right: str = "v") -> DataFrame:
    """``(node, root)`` of every node on an edge; root is the smallest node of its component.

    Alternating star contraction: every round links each node's larger neighbours to its smallest
    one, then does the same downwards. A round is checkpointed, so the plan does not grow and lost
    executors cost one round. Smallest neighbours come from aggregates that combine before the
    shuffle, so a hub is a row a task there. Links meet them in a broadcast while there are at most
    ``NODES`` of them; beyond, in a sort-merge join, whose hot partitions Spark splits. Nothing is
    collected but counts and a checksum a round.
    """

    def smallest(links: DataFrame, key: str, value: str) -> DataFrame:
        low = cut(links.groupBy(F.col(key).alias("x")).agg(F.min(value).alias("m")))
        return F.broadcast(low) if low.count() <= NODES else low.hint("merge")

    e = cut(edges.select(F.greatest(left, right).alias("a"), F.least(left, right).alias("b")).where("a != b").distinct())
    before = None
    while True:
        now = e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if now == before or now[0] == 0:
            return e.select(F.col("a").alias("node"), F.col("b").alias("root")).union(
                e.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
            )
        before = now
        both = e.select("a", "b").union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = smallest(both, "a", "b").withColumn("m", F.least("x", "m"))
        up = both.join(low, both["a"] == low["x"]).where("b > x").select(F.col("b").alias("a"), F.col("m").alias("b"))
        up = cut(up.distinct())
        low = smallest(up, "a", "b")
        joined = up.join(low, up["a"] == low["x"]).where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        e = cut(joined.union(low.select(F.col("x").alias("a"), F.col("m").alias("b"))).distinct())
