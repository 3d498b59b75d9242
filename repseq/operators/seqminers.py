"""The miners that repetition-aware mining is compared with."""

from __future__ import annotations

import pyarrow as pa
from pyspark.ml.fpm import PrefixSpan
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.sequences import unpacked
from ..sources.storage import cut
from . import kernel
from .mining import TooManyPatterns, checked, closed_from_frequent, decide, first_level

SEQ = "pattern string, len int, n_seqs bigint"


def projection(db: DataFrame, min_sup: int, max_len: int | None = None) -> DataFrame:
    """Sequential patterns by prefix projection: the state is the earliest end of each pattern's
    match in each sequence; growth takes a symbol's first position behind it. All joins."""
    checked(min_sup)
    occ = cut(unpacked(db).select("seq_id", "pos", "symbol"))
    state = occ.groupBy(F.col("symbol").alias("pattern"), "seq_id").agg(F.min("pos").alias("end"))
    out, depth = None, 1
    while True:
        state = cut(state)
        good = state.groupBy("pattern").agg(F.count("*").alias("n_seqs")).where(F.col("n_seqs") >= min_sup)
        good = cut(good)
        if good.isEmpty():
            break
        level = good.select("pattern", F.lit(depth).alias("len"), "n_seqs")
        out = level if out is None else out.union(level)
        if max_len and depth >= max_len:
            break
        kept = state.join(good.select("pattern"), "pattern", "left_semi")
        state = (
            kept.join(occ, "seq_id")
            .where(F.col("pos") > F.col("end"))
            .groupBy(F.concat_ws(">", "pattern", "symbol").alias("pattern"), "seq_id")
            .agg(F.min("pos").alias("end"))
        )
        depth += 1
    return out if out is not None else db.sparkSession.createDataFrame([], SEQ)


def by_counting(
    db: DataFrame, min_sup: int, max_len: int | None, measure: str, column: str, prune: bool = True, max_patterns: int = 200_000
) -> DataFrame:
    """A level-wise miner for any measure: each level's candidates are the kept patterns followed by
    each symbol. prune=False (a measure that may grow with the pattern) keeps all up to max_len."""
    checked(min_sup)
    if not prune and not max_len:
        raise ValueError("a measure without pruning needs max_len")
    alphabet = sorted(p for p, _, _ in first_level(db, 1, max_patterns))
    candidates, out, depth = alphabet, [], 1
    db = db.persist()
    while candidates:
        if len(candidates) > max_patterns:
            db.unpersist()
            raise TooManyPatterns(f"over {max_patterns} candidates at length {depth}")
        shared = db.sparkSession.sparkContext.broadcast([(c, c.split(">")) for c in candidates])

        def run(batches, shared=shared):
            n: dict[str, int] = {}
            count = kernel.MEASURES[measure]
            for batch in batches:
                for symbols in batch.column(0).to_pylist():
                    have = set(symbols)
                    for name, p in shared.value:
                        if have.issuperset(p):
                            n[name] = n.get(name, 0) + count(symbols, p)
            yield pa.RecordBatch.from_arrays([pa.array(list(n), pa.string()), pa.array(list(n.values()), pa.int64())], names=["pattern", "n"])

        found = db.select("symbols").mapInArrow(run, "pattern string, n bigint").groupBy("pattern").agg(F.sum("n").alias("n"))
        rows = [(r[0], depth, r[1]) for r in found.collect()]
        good = [r for r in rows if r[2] >= min_sup]
        out += good
        if max_len and depth >= max_len:
            break
        candidates = [f"{p}>{x}" for p in sorted(r[0] for r in (good if prune else rows)) for x in alphabet]
        depth += 1
    db.unpersist()
    return db.sparkSession.createDataFrame(out, f"pattern string, len int, {column} bigint")


def bitmap(db: DataFrame, min_sup: int, max_len: int | None = None) -> DataFrame:
    """Sequential patterns by vertical bitmaps: shift behind the first set bit, then AND."""
    return by_counting(db, min_sup, max_len, "bitmap", "n_seqs")


def iterative(db: DataFrame, min_sup: int, max_len: int | None = None) -> DataFrame:
    return by_counting(db, min_sup, max_len, "iter", "iter_support")


def episodes(db: DataFrame, min_sup: int, max_len: int | None = None, windows: str = "minwin") -> DataFrame:
    return by_counting(db, min_sup, max_len, windows, "windows")


def span_substrings(db: DataFrame, min_sup: int, max_len: int) -> DataFrame:
    return by_counting(db, min_sup, max_len, "span2", "spans", prune=False)


def closed_store(db: DataFrame, min_sup: int) -> DataFrame:
    """Closed sequential patterns from a kept store of all: drop those a longer one equals."""
    every = projection(db, min_sup).withColumn("rep_support", F.col("n_seqs"))
    return closed_from_frequent(every, "n_seqs").select("pattern", "len", "n_seqs")


def closed_bidirectional(db: DataFrame, min_sup: int, max_patterns: int = 200_000) -> DataFrame:
    """Closed sequential patterns without a store: a pattern is dropped if one extension, before,
    inside or behind, fits each of its supporting sequences."""
    every = [(r["pattern"], 0, r["n_seqs"]) for r in projection(db, min_sup).limit(max_patterns + 1).collect()]
    if len(every) > max_patterns:
        raise TooManyPatterns(f"over {max_patterns} patterns")
    open_, _ = decide(db, every, contains_only=True)
    rows = [(p, p.count(">") + 1, n) for p, _, n in every if p not in open_]
    return db.sparkSession.createDataFrame(rows, SEQ)


def mllib(db: DataFrame, min_sup: int, max_len: int = 10) -> DataFrame:
    """The sequence miner of Spark's own library on single-item sets."""
    n = db.count()
    items = db.select(F.transform("symbols", lambda x: F.array(x)).alias("sequence"))
    span = PrefixSpan(minSupport=max(0.0, (min_sup - 0.5) / max(1, n)), maxPatternLength=max_len)
    found = span.findFrequentSequentialPatterns(items)
    return found.select(
        F.array_join(F.flatten("sequence"), ">").alias("pattern"), F.size("sequence").alias("len"), F.col("freq").alias("n_seqs")
    )


