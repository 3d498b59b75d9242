"""Block exchange: corpus-wide facts about hashed keys, moved as packed arrays.

A block of documents sends each of its distinct keys once (sorted, as packed differences, cut into
ranges), whatever the number of its occurrences, so a hot key is one entry a block. The task that
owns a range sees all blocks' keys of it and answers each block with one value a key, in the same
order; the block lines the answers up with its keys. Blocks and ranges grow in number with the
input (``common.block_plan``).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bucketed, differences, pack, unpack

SENT = "bucket int, block bigint, data binary"
ANSWER = "level int, bucket int, block bigint, answer binary"


def dealt(id_col: str, text_col: str, n: int):
    """One of ``n`` numbers for a row, from its id; rows without one are spread by their text."""
    i, t = F.col(f"`{id_col}`"), F.col(f"`{text_col}`")
    return F.pmod(F.when(i.isNull(), F.xxhash64(t)).otherwise(F.xxhash64(i)), F.lit(n))


def in_blocks(df: DataFrame, id_col: str, text_col: str, n: int) -> DataFrame:
    """``df`` with ``_block``, one of ``n``, and ``_row``, its order there, dealt into a table by block."""
    marked = df.withColumn("_block", dealt(id_col, text_col, n).cast("long")).withColumn("_row", F.monotonically_increasing_id())
    return bucketed(marked, "_block", n)


def by_range(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Where sorted keys pass from one range to the next: ``ranges + 1`` places."""
    at = ((keys >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)
    return np.searchsorted(at, np.arange(ranges + 1, dtype=np.uint64))


def sent_rows(block: int, keys: np.ndarray, extra: list[np.ndarray], ranges: int) -> pa.Table:
    """Rows of ``SENT`` for a block's sorted distinct keys; extra: arrays beside them."""
    edges = by_range(keys, ranges)
    rows = [(k, a, b) for k, (a, b) in enumerate(zip(edges[:-1], edges[1:])) if b > a]
    return pa.table(
        {
            "bucket": pa.array([k for k, _, _ in rows], pa.int32()),
            "block": pa.array([block] * len(rows), pa.int64()),
            "data": pa.array([pack(differences(keys[a:b]), *[x[a:b] for x in extra]) for _, a, b in rows], pa.binary()),
        }
    )


def received(group: pa.Table) -> tuple[list[int], list[int], list[np.ndarray]]:
    """The blocks of a range's rows, their numbers of keys, and their arrays one behind the other:
    keys first, then the extra ones."""
    data = [unpack(x) for x in group["data"].to_pylist()]
    arrays = [np.concatenate(x) for x in zip(*data)]
    keys = np.concatenate([np.cumsum(x[0], dtype=np.uint64) for x in data])
    return group["block"].to_pylist(), [len(x[0]) for x in data], [keys, *arrays[1:]]


def answer_rows(level: int, bucket: int, blocks: list[int], answers: list[bytes]) -> pa.Table:
    n = len(blocks)
    return pa.table(
        {
            "level": pa.array([level] * n, pa.int32()),
            "bucket": pa.array([bucket] * n, pa.int32()),
            "block": pa.array(blocks, pa.int64()),
            "answer": pa.array(answers, pa.binary()),
        }
    )


def answered(sent: DataFrame, level: int, decide) -> DataFrame:
    """Rows of ``ANSWER``. decide(keys, *extra) gets the arrays of a range and returns one number for
    each entry. Rows of buckets below 0 are notes of a block to itself and pass as they are."""

    def work(key, group):
        bucket = key[0].as_py()
        if bucket < 0:
            return answer_rows(level, bucket, group["block"].to_pylist(), group["data"].to_pylist())
        blocks, sizes, arrays = received(group)
        parts = np.split(decide(*arrays), np.cumsum(sizes)[:-1])
        return answer_rows(level, bucket, blocks, [pack(p) for p in parts])

    return sent.groupBy("bucket").applyInArrow(work, ANSWER)


def answers_of(group: pa.Table, level: int) -> np.ndarray:
    """A block's answers at a level, in the order of its keys."""
    rows = [
        (b, a)
        for x, b, a in zip(group["level"].to_pylist(), group["bucket"].to_pylist(), group["answer"].to_pylist())
        if x == level and b >= 0
    ]
    return np.concatenate([unpack(a)[0] for _, a in sorted(rows)]) if rows else np.empty(0, np.uint8)
