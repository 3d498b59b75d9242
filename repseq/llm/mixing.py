"""Mixing sources to target weights: copies of each document at its source's repetition rate."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD_PATTERN, cut, table, without

#: Fixed values of the registered query: weights repeat over the sources in order.
WEIGHTS = (3, 1, 2)
BUDGET = 1.5
MOST = 2.0
BROADCAST_SOURCES = 100_000  # rows of rates, one a source, that are broadcast at most


def word_count(text: Column) -> Column:
    """Words of a text; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def uniform(key: Column, seed: str) -> Column:
    """A number in [0, 1) from the MD5 of seed and key: the same in every run and engine."""
    md5 = F.md5(F.concat(F.lit(seed), F.coalesce(key.cast("string"), F.lit(""))))
    return F.conv(F.substring(md5, 1, 12), 16, 10).cast("double") / F.lit(float(1 << 48))


def targets(sizes: DataFrame, weights=WEIGHTS, budget: float = BUDGET, most: float = MOST) -> DataFrame:
    """``(source, source_size, target)`` from one row a source.

    The budget is shared by weight. A target stops at ``most`` times its source's size and the
    excess goes to the others by weight: sources sorted by ceiling per weight fill up first, so
    running sums give the level at which the budget is spent, without iteration. Works on one
    row a source, never on documents.
    """
    by_name = W.orderBy(F.col("source").isNull(), "source")
    given = F.array(*[F.lit(float(w)) for w in weights])
    s = sizes.withColumn("rank", F.row_number().over(by_name)).withColumn(
        "weight", F.element_at(given, (F.pmod(F.col("rank") - 1, F.lit(len(weights))) + 1).cast("int"))
    )
    s = s.withColumn("ceiling", F.lit(most) * F.col("source_size"))
    by_level = W.orderBy(F.col("ceiling") / F.col("weight"), "rank")
    upto = by_level.rowsBetween(W.unboundedPreceding, -1)
    rest = by_level.rowsBetween(W.currentRow, W.unboundedFollowing)
    whole = by_level.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    s = s.withColumn("all_size", F.sum("source_size").over(whole))
    s = s.withColumn(
        "level",
        (F.lit(budget) * F.col("all_size") - F.coalesce(F.sum("ceiling").over(upto), F.lit(0.0)))
        / F.sum("weight").over(rest),
    )
    s = s.withColumn("open", F.col("level") * F.col("weight") < F.col("ceiling"))
    # The first source that stays under its ceiling fixes the level of all that follow.
    s = s.withColumn(
        "spent",
        F.first(F.when(F.col("open"), F.col("level")), ignorenulls=True).over(
            by_level.rowsBetween(W.unboundedPreceding, W.currentRow)
        ),
    )
    return s.select(
        "source",
        "source_size",
        F.when(F.col("spent").isNull(), F.col("ceiling"))
        .otherwise(F.least("ceiling", F.col("spent") * F.col("weight")))
        .alias("target"),
    )


def mix(
    df: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights=WEIGHTS,
    budget: float = BUDGET,
    most: float = MOST,
    seed: str = "mix:",
) -> DataFrame:
    """``df`` with ``size, source_size, target, copies, taken``, one row a document.

    copies is floor(rate) plus one with the probability of the rate's fraction, drawn from a
    hash of the id; rate = target / source size. Null and empty texts have size 0 and take no
    words; a null source is a source of its own; repeated ids draw alike; columns of the added
    names are replaced. Documents are read twice and never shuffled: only per-source sums move.
    Sums come with map-side partial aggregation, so a hot source is one row a task. The rates are
    one row a source; they are broadcast up to BROADCAST_SOURCES of them.
    """
    base = without(df, "size", "source_size", "target", "copies", "taken")
    sized = base.withColumn("size", word_count(F.col(f"`{text_col}`")))
    sizes = sized.groupBy(F.col(f"`{source_col}`").alias("source")).agg(F.sum("size").alias("source_size"))
    rates = targets(sizes, weights, budget, most).withColumn(
        "rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    )
    rates = cut(rates.withColumnRenamed("source", "mix_source"))
    if rates.count() <= BROADCAST_SOURCES:  # else a join that AQE splits where a source is hot
        rates = F.broadcast(rates)
    joined = sized.join(rates, F.col(f"`{source_col}`").eqNullSafe(F.col("mix_source")), "inner")
    extra = uniform(F.col(f"`{id_col}`"), seed) < F.col("rate") - F.floor("rate")
    copies = (F.floor("rate") + extra.cast("long")).cast("long")
    return joined.withColumn("copies", copies).select(
        *[f"`{c}`" for c in sized.columns],
        "source_size",
        "target",
        "copies",
        (F.col("copies") * F.col("size")).alias("taken"),
    )


def emit(mixed: DataFrame, columns: list[str]) -> DataFrame:
    """Each document ``copies`` times, the given columns only."""
    return mixed.where("copies > 0").withColumn("copy_no", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select(
        *[f"`{c}`" for c in columns]
    )


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


def op10_sql() -> str:
    return r"""
WITH sized AS (
  SELECT doc_id, source,
    coalesce(length(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents),
sources AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (
  SELECT *, [3.0::DOUBLE, 1, 2][(row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1] AS weight,
    2.0::DOUBLE * source_size AS ceiling,
    row_number() OVER (ORDER BY source IS NULL, source) AS rk,
    1.5::DOUBLE * sum(source_size) OVER () AS budget FROM sources),
leveled AS (
  SELECT a.*, (a.budget - coalesce((SELECT sum(b.ceiling) FROM ranked b
      WHERE (b.ceiling / b.weight, b.rk) < (a.ceiling / a.weight, a.rk)), 0))
    / (SELECT sum(b.weight) FROM ranked b
      WHERE (b.ceiling / b.weight, b.rk) >= (a.ceiling / a.weight, a.rk)) AS level FROM ranked a),
spent AS (
  SELECT arg_min(level, (ceiling / weight, rk)) AS l, min((ceiling / weight, rk)) AS first_open
  FROM leveled WHERE level * weight < ceiling),
targets AS (
  SELECT source, source_size,
    CASE WHEN l IS NULL OR (ceiling / weight, rk) < first_open THEN ceiling ELSE least(ceiling, l * weight) END AS target
  FROM leveled LEFT JOIN spent ON true),
rates AS (
  SELECT *, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate FROM targets)
SELECT d.doc_id, d.size, r.source_size, r.target,
  ((floor(rate)::BIGINT + CASE WHEN ('0x' || substr(md5('mix:' || coalesce(d.doc_id::VARCHAR, '')), 1, 12))::BIGINT
      / 281474976710656.0::DOUBLE < rate - floor(rate) THEN 1 ELSE 0 END) * d.size)::BIGINT AS taken
FROM sized d JOIN rates r ON d.source IS NOT DISTINCT FROM r.source"""
