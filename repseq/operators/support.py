"""Supports of given patterns over a sequence database, in three physical forms."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.sequences import unpacked
from . import kernel


def parse(pattern) -> list[str]:
    return pattern.split(">") if isinstance(pattern, str) else list(pattern)


def measure(db: DataFrame, patterns: list, measures: list[str]) -> DataFrame:
    """``(pattern, measure, value)``: each measure summed over the sequences; zero rows stay.

    One scan: a task returns one partial sum for each pattern and measure."""
    wanted = [(p if isinstance(p, str) else ">".join(p), parse(p)) for p in patterns]

    def run(batches):
        sums = {(name, m): 0 for name, _ in wanted for m in measures}
        for batch in batches:
            for symbols in batch.column(0).to_pylist():
                for name, p in wanted:
                    for m in measures:
                        sums[name, m] += kernel.MEASURES[m](symbols, p)
        keys = list(sums)
        yield pa.RecordBatch.from_arrays(
            [pa.array([k[0] for k in keys]), pa.array([k[1] for k in keys]), pa.array([str(sums[k]) for k in keys])],
            names=["pattern", "measure", "value"],
        )

    parts = db.select("symbols").mapInArrow(run, "pattern string, measure string, value string")
    return parts.groupBy("pattern", "measure").agg(F.sum(F.col("value").cast("decimal(38,0)")).alias("value"))


def compare_supports(db: DataFrame, patterns: list, measures: list[str] | None = None) -> DataFrame:
    return measure(db, patterns, measures or [m for m in kernel.MEASURES if m != "bitmap"])


def support_by_seq(db: DataFrame, patterns: list) -> DataFrame:
    """``(seq_id, pattern, n)`` of supporters only."""
    wanted = [(p if isinstance(p, str) else ">".join(p), parse(p)) for p in patterns]
    kind = db.schema["seq_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            ids, names, n = [], [], []
            for i, symbols in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                occ = kernel.index(symbols)
                for name, p in wanted:
                    k = len(kernel.lasts_of(occ, p))
                    if k:
                        ids.append(i), names.append(name), n.append(k)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, batch.column(0).type), pa.array(names, pa.string()), pa.array(n, pa.int64())],
                names=["seq_id", "pattern", "n"],
            )

    return db.select("seq_id", "symbols").mapInArrow(run, f"seq_id {kind}, pattern string, n bigint")


def support(db: DataFrame, patterns: list) -> DataFrame:
    """``(pattern, len, rep_support, n_seqs)``; patterns without support stay, with zeros."""
    spark = db.sparkSession
    names = [(p if isinstance(p, str) else ">".join(p)) for p in patterns]
    given = spark.createDataFrame([(p, len(parse(p))) for p in names], "pattern string, len int")
    found = support_by_seq(db, names).groupBy("pattern").agg(F.sum("n").alias("rep_support"), F.count("*").alias("n_seqs"))
    return given.join(found, "pattern", "left").select(
        "pattern", "len", F.coalesce("rep_support", F.lit(0)).alias("rep_support"), F.coalesce("n_seqs", F.lit(0)).alias("n_seqs")
    )


def support_set(db: DataFrame, pattern) -> DataFrame:
    """The leftmost set: ``(seq_id, k, landmark, first_pos, last_pos)``, k in right-shift order."""
    p = parse(pattern)
    kind = db.schema["seq_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            ids, ks, vs = [], [], []
            for i, symbols in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                for k, v in enumerate(kernel.leftmost(symbols, p), 1):
                    ids.append(i), ks.append(k), vs.append(v)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, batch.column(0).type), pa.array(ks, pa.int32()), pa.array(vs, pa.list_(pa.int32()))],
                names=["seq_id", "k", "landmark"],
            )

    rows = db.select("seq_id", "symbols").mapInArrow(run, f"seq_id {kind}, k int, landmark array<int>")
    return rows.select("seq_id", "k", "landmark", F.col("landmark")[0].alias("first_pos"), F.element_at("landmark", -1).alias("last_pos"))


def compress(instances: DataFrame) -> DataFrame:
    """An occurrence set in constant space an occurrence: ``(seq_id, k, first_pos, last_pos)``."""
    return instances.select("seq_id", "k", F.col("landmark")[0].alias("first_pos"), F.element_at("landmark", -1).alias("last_pos"))


def expand(db: DataFrame, pattern, compressed: DataFrame) -> DataFrame:
    """Whole position vectors of a compressed leftmost set: the k-th occurrence of a prefix grows into
    the k-th of the pattern, so growing again and matching by k gives the slots between."""
    grown = support_set(db, pattern)
    ends = compressed.select(F.col("seq_id").alias("s"), F.col("k").alias("j"), F.col("first_pos").alias("a"), F.col("last_pos").alias("b"))
    same = (F.col("seq_id") == F.col("s")) & (F.col("k") == F.col("j")) & (F.col("first_pos") == F.col("a")) & (F.col("last_pos") == F.col("b"))
    return grown.join(ends, same, "left_semi")


def support_native(symbols, pattern):
    """Support of a pattern in an array column, as one SQL expression without Python: a counter a slot,
    raised by an event of its symbol while the counter before is ahead."""
    p = parse(pattern)
    zero = F.array(*[F.lit(0).cast("long") for _ in p])

    def step(c, x):
        ahead = lambda j: F.lit(True) if j == 0 else c[j - 1] > c[j]
        return F.array(*[c[j] + F.when((x == F.lit(e)) & ahead(j), F.lit(1)).otherwise(F.lit(0)).cast("long") for j, e in enumerate(p)])

    return F.aggregate(symbols, zero, step)[len(p) - 1]


def gap_support(db: DataFrame, pattern, gmin: int, gmax: int, bound: int = 2000) -> DataFrame:
    """``(pattern, exact, greedy, beyond)``: slot-disjoint occurrences under gap limits, by maximum flow,
    and the greedy lower bound. Sequences with over ``bound`` events get the bound only, and are
    counted in ``beyond``."""
    p = parse(pattern)

    def run(batches):
        exact = greedy = beyond = 0
        for batch in batches:
            for symbols in batch.column(0).to_pylist():
                low = kernel.gap_disjoint(symbols, p, gmin, gmax)
                greedy += low
                if len(symbols) > bound:
                    exact, beyond = exact + low, beyond + 1
                else:
                    exact += kernel.gap_exact(symbols, p, gmin, gmax)
        yield pa.RecordBatch.from_arrays([pa.array([x]) for x in (exact, greedy, beyond)], names=["exact", "greedy", "beyond"])

    parts = db.select("symbols").mapInArrow(run, "exact bigint, greedy bigint, beyond bigint")
    return parts.agg(F.lit(">".join(p)).alias("pattern"), *[F.sum(c).alias(c) for c in ("exact", "greedy", "beyond")])


def strict_support(db: DataFrame, pattern, bound: int = 12) -> DataFrame:
    """``(seq_id, strict, rep, exact)``: occurrences that share no position at all, against the slot-wise
    support. Exact up to ``bound`` events (the problem is hard); a greedy lower bound beyond."""
    p = parse(pattern)
    kind = db.schema["seq_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            rows = [
                (kernel.strict(x, p, 10**6) if len(x) <= bound else kernel.strict_greedy(x, p), kernel.rep(x, p), len(x) <= bound)
                for x in batch.column(1).to_pylist()
            ]
            cols = list(zip(*rows)) if rows else [[]] * 3
            kinds = (pa.int64(), pa.int64(), pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["seq_id", "strict", "rep", "exact"])

    return db.select("seq_id", "symbols").mapInArrow(run, f"seq_id {kind}, strict bigint, rep bigint, exact boolean")


def ranked(db: DataFrame) -> DataFrame:
    w = W.partitionBy("seq_id", "symbol").orderBy("pos")
    return unpacked(db).select("seq_id", "symbol", "pos", F.row_number().over(w).alias("rk"))


def grow_relational(instances: DataFrame, occ: DataFrame) -> DataFrame:
    """One growth step by joins and windows (form B), for every symbol: ``(pattern, seq_id, k,
    last)`` becomes the same for each pattern followed by a symbol. Spills like any sort and join,
    so one very long sequence need not fit a Python worker."""
    # Rank of the first occurrence behind each last position: occurrences up to it, plus one. Marks and
    # occurrences of a symbol are put in one order and counted as they pass, so the work is in
    # proportion to marks times different symbols, plus occurrences.
    marks = instances.select("seq_id", F.col("last").alias("pos"), "pattern", "k")
    marks = marks.join(occ.select("seq_id", "symbol").distinct(), "seq_id").select("seq_id", "symbol", "pos", "pattern", "k")
    every = occ.select("seq_id", "symbol", "pos", F.lit(None).cast("string").alias("pattern"), F.lit(None).cast("int").alias("k")).unionByName(
        marks.select("seq_id", "symbol", "pos", "pattern", F.col("k").cast("int"))
    )
    passing = W.partitionBy("seq_id", "symbol").orderBy("pos", F.col("k").isNotNull()).rowsBetween(W.unboundedPreceding, W.currentRow)
    both = every.withColumn("upto", F.sum(F.col("k").isNull().cast("int")).over(passing)).where("k is not null")
    run = W.partitionBy("pattern", "seq_id", "symbol").orderBy("k").rowsBetween(W.unboundedPreceding, W.currentRow)
    used = both.select(
        "pattern", "seq_id", "k", "symbol", (F.col("k") + F.max(F.col("upto") + 1 - F.col("k")).over(run)).alias("rk")
    )
    return used.join(occ, ["seq_id", "symbol", "rk"]).select(
        F.concat_ws(">", "pattern", "symbol").alias("pattern"), "seq_id", "k", F.col("pos").alias("last")
    )


def support_relational(db: DataFrame, pattern) -> DataFrame:
    """Support of one pattern in form B: ``(pattern, rep_support, n_seqs)``."""
    p = parse(pattern)
    occ = ranked(db.where(F.array_contains("symbols", p[0]))).where(F.col("symbol").isin(p))
    state = occ.where(F.col("symbol") == p[0]).select(
        F.col("symbol").alias("pattern"), "seq_id", F.col("rk").alias("k"), F.col("pos").alias("last")
    )
    for s in p[1:]:
        state = grow_relational(state, occ.where(F.col("symbol") == s))
    return state.agg(
        F.lit(">".join(p)).alias("pattern"), F.count("*").alias("rep_support"), F.countDistinct("seq_id").alias("n_seqs")
    )


def landmarks(db: DataFrame, pattern) -> DataFrame:
    """All position vectors, by chained range joins inside each sequence: ``(seq_id, landmark)``."""
    p = parse(pattern)
    long = unpacked(db)
    out = long.where(F.col("symbol") == p[0]).select("seq_id", F.array("pos").alias("landmark"))
    for s in p[1:]:
        nxt = long.where(F.col("symbol") == s).select("seq_id", F.col("pos").alias("p"))
        out = out.join(nxt, "seq_id").where(F.col("p") > F.element_at("landmark", -1)).select(
            "seq_id", F.concat("landmark", F.array("p")).alias("landmark")
        )
    return out


def slot_collision(a, b):
    """Whether two position vectors (columns) of the same sequence share a position in a slot."""
    return F.exists(F.zip_with(a, b, lambda x, y: x == y), lambda x: x)


def is_slot_disjoint(instances: DataFrame) -> bool:
    """Whether no two rows of ``(seq_id, landmark)`` collide: no slot position occurs twice."""
    slots = instances.select("seq_id", F.posexplode("landmark").alias("slot", "pos"))
    return slots.groupBy("seq_id", "slot", "pos").count().where("count > 1").isEmpty()


def is_maximal(db: DataFrame, pattern, instances: DataFrame) -> bool:
    """Whether no further occurrence fits a slot-disjoint set (which need not be the largest)."""
    mine = instances.select(F.col("seq_id").alias("s"), F.col("landmark").alias("l"))
    rest = landmarks(db, pattern).join(mine, (F.col("seq_id") == F.col("s")) & slot_collision("landmark", "l"), "left_anti")
    return rest.isEmpty()


def is_leftmost(db: DataFrame, pattern, instances: DataFrame) -> bool:
    """Whether a set, in right-shift order, is slot by slot not right of the leftmost set."""
    best = support_set(db, pattern).select(F.col("seq_id").alias("s"), F.col("k").alias("j"), F.col("landmark").alias("l"))
    mine = instances.withColumn(
        "k", F.row_number().over(W.partitionBy("seq_id").orderBy(F.element_at("landmark", -1)))
    )
    both = mine.join(best, (F.col("seq_id") == F.col("s")) & (F.col("k") == F.col("j")), "full")
    same = F.coalesce(F.forall(F.zip_with("landmark", "l", lambda x, y: x <= y), lambda x: x), F.lit(False))
    return both.where(~same).isEmpty()


def corresponds(db: DataFrame, pattern, longer) -> bool:
    """Whether deleting slots from the leftmost set of an equal-support super-pattern leaves a
    largest set of the pattern: the one-to-one correspondence of the two."""
    p, q = parse(pattern), parse(longer)
    keep, j = [], 0
    for k, s in enumerate(q):
        if j < len(p) and p[j] == s:
            keep.append(k + 1)
            j += 1
    if j < len(p):
        return False
    cut = support_set(db, q).select("seq_id", F.array(*[F.element_at("landmark", k) for k in keep]).alias("landmark"))
    n = support(db, [p]).first()["rep_support"]
    return cut.count() == n and is_slot_disjoint(cut)
