"""What is done with mined patterns: density, maximality, ranking, blocks, features, selection."""

from __future__ import annotations

from functools import reduce
from operator import mul

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .support import support_by_seq



def symbols():
    return F.split("pattern", ">")


def is_subpattern(a, b):
    """Whether the symbols of column ``a`` occur in order in column ``b`` (arrays)."""
    step = F.aggregate(b, F.lit(0), lambda k, x: F.when(F.get(a, k) == x, k + 1).otherwise(k))
    return step == F.size(a)


def density(patterns: DataFrame, least: float = 0.40) -> DataFrame:
    """Patterns whose different symbols are strictly more than ``least`` of their length."""
    d = F.size(F.array_distinct(symbols())) / F.col("len")
    return patterns.withColumn("density", d).where(F.col("density") > least)


def maximal(patterns: DataFrame, over: DataFrame | None = None) -> DataFrame:
    """Patterns that no longer one (of ``over``, the survivors by default) contains. Candidates meet
    by their rarest symbol, then by symbol sets, before the order is tested."""
    over = patterns if over is None else over
    inside = over.select(F.col("pattern").alias("big"), F.col("len").alias("big_len"), F.array_distinct(symbols()).alias("big_set"))
    often = over.select(F.explode(F.array_distinct(symbols())).alias("s")).groupBy("s").count()
    mine = patterns.select("pattern", "len", F.explode(F.array_distinct(symbols())).alias("s")).join(often, "s", "left")
    rare = mine.groupBy("pattern", "len").agg(F.min_by("s", F.struct(F.coalesce("count", F.lit(0)), "s")).alias("rare"))
    big = inside.withColumn("rare", F.explode("big_set"))
    hit = rare.join(big, "rare").where(
        (F.col("len") < F.col("big_len"))
        & (F.size(F.array_except(F.array_distinct(symbols()), F.col("big_set"))) == 0)
        & is_subpattern(symbols(), F.split("big", ">"))
    )
    return patterns.join(hit.select("pattern").distinct(), "pattern", "left_anti").select(*patterns.columns)


def rank_by_length(patterns: DataFrame, support: str = "rep_support") -> DataFrame:
    w = W.orderBy(F.col("len").desc(), F.col(support).desc(), "pattern")
    return patterns.withColumn("rank", F.row_number().over(w).cast("long"))


def longest(patterns: DataFrame) -> DataFrame:
    return patterns.orderBy(F.col("len").desc(), F.col("rep_support").desc(), "pattern").limit(1)


def top_k(patterns: DataFrame, k: int, length: int | None = None) -> DataFrame:
    some = patterns.where(F.col("len") == length) if length else patterns
    return some.orderBy(F.col("rep_support").desc(), "pattern").limit(k)


def blocks(patterns: DataFrame, groups: DataFrame) -> DataFrame:
    """Runs of a pattern's slots whose symbols belong to one group: ``(pattern, block, grp, start,
    length)``. groups: ``(symbol, grp)``."""
    slots = patterns.select("pattern", F.posexplode(symbols()).alias("p", "symbol")).join(groups, "symbol", "left")
    w = W.partitionBy("pattern").orderBy("p")
    marked = slots.withColumn("new", (~F.col("grp").eqNullSafe(F.lag("grp").over(w)) | (F.col("p") == 0)).cast("int"))
    numbered = marked.withColumn("block", F.sum("new").over(w.rowsBetween(W.unboundedPreceding, 0)))
    return numbered.groupBy("pattern", "block", "grp").agg(
        (F.min("p") + 1).cast("long").alias("start"), F.count("*").alias("length")
    )


def contained(patterns: DataFrame, others: DataFrame) -> DataFrame:
    """``(pattern, container)``: which patterns of one result lie inside patterns of another. They meet
    by the pattern's symbol that is rarest in the containers, then by symbol sets, then in order."""
    big = others.select(F.col("pattern").alias("container"), F.array_distinct(symbols()).alias("big_set"))
    often = big.select(F.explode("big_set").alias("s")).groupBy("s").count()
    mine = patterns.select("pattern", F.explode(F.array_distinct(symbols())).alias("s")).join(often, "s", "left")
    rare = mine.groupBy("pattern").agg(F.min_by("s", F.struct(F.coalesce("count", F.lit(0)), "s")).alias("rare"))
    met = rare.join(big.withColumn("rare", F.explode("big_set")), "rare")
    return met.where(
        (F.length("pattern") < F.length("container"))
        & (F.size(F.array_except(F.array_distinct(symbols()), F.col("big_set"))) == 0)
        & is_subpattern(symbols(), F.split("container", ">"))
    ).select("pattern", "container")


def feature_matrix(db: DataFrame, patterns: list[str], wide: bool = False) -> DataFrame:
    """Per-sequence supports as features: long ``(seq_id, pattern, n)``, or one column a pattern."""
    long = support_by_seq(db, patterns)
    if not wide:
        return long
    rows = db.select("seq_id").join(long, "seq_id", "left").groupBy("seq_id").pivot("pattern", patterns).agg(F.sum("n"))
    return rows.na.fill(0)


def information_gain(a, b, n1, n0):
    """Bits that a pattern's presence tells of the class; a and b: supporters in the classes."""

    def h(x, y):
        part = lambda v: F.when(v > 0, -(v / (x + y)) * F.log2(v / (x + y))).otherwise(F.lit(0.0))
        return F.when(x + y == 0, 0.0).otherwise(part(x) + part(y))

    n = n1 + n0
    return h(n1, n0) - (a + b) / n * h(a, b) - (n - a - b) / n * h(n1 - a, n0 - b)


def product(*factors):
    """A product of whole numbers as a double: rounded once while 38 digits hold it, as in SQL, else at
    every step. It never overflows."""
    whole = reduce(F.try_multiply, [f.cast("decimal(38,0)") for f in factors])
    return F.coalesce(whole.cast("double"), reduce(mul, [f.cast("double") for f in factors]))


def mean(total, n):
    """A mean over a class; that of an empty class is not a number."""
    return F.when(n == 0, F.lit(float("nan"))).otherwise(total / n)


def discriminative(features: DataFrame, labels: DataFrame, k: int, by: str = "difference") -> DataFrame:
    """The ``k`` patterns whose mean support differs most between two classes, with the chi-square
    of presence; or, by "gain", those whose presence has the most information gain. labels: ``(seq_id, cls)`` with cls 0 or 1; sequences without a row in
    ``features`` have support 0."""
    size = labels.agg(F.sum((F.col("cls") == 1).cast("long")).alias("n1"), F.sum((F.col("cls") == 0).cast("long")).alias("n0"))
    met = features.join(labels, "seq_id").groupBy("pattern").agg(
        F.sum(F.when(F.col("cls") == 1, F.col("n")).otherwise(0)).alias("s1"),
        F.sum(F.when(F.col("cls") == 0, F.col("n")).otherwise(0)).alias("s0"),
        F.sum((F.col("cls") == 1).cast("long")).alias("a"),
        F.sum((F.col("cls") == 0).cast("long")).alias("b"),
    )
    x = met.join(F.broadcast(size))  # one row
    n, a, b = F.col("n1") + F.col("n0"), F.col("a"), F.col("b")
    c, d = F.col("n1") - a, F.col("n0") - b
    below = product(a + b, c + d, F.col("n1"), F.col("n0"))
    whole = lambda v: v.cast("decimal(19,0)")
    cross = whole(a) * whole(d) - whole(b) * whole(c)
    chi = F.when(below == 0, 0.0).otherwise(product(n, cross, cross) / below)
    if by == "gain":
        return x.select("pattern", F.round(information_gain(a, b, F.col("n1"), F.col("n0")), 9).alias("gain")).orderBy(F.col("gain").desc(), "pattern").limit(k)
    if by == "gain":
        gain = F.round(information_gain(a, b, F.col("n1"), F.col("n0")).cast("double"), 9)
        return x.select("pattern", gain.alias("gain")).orderBy(F.col("gain").desc(), "pattern").limit(k)
    scored = x.select(
        "pattern", (mean(F.col("s1"), F.col("n1")) - mean(F.col("s0"), F.col("n0"))).alias("mean_diff"), chi.alias("chi2")
    )
    return scored.orderBy(F.abs("mean_diff").desc(), "pattern").limit(k)
