"""A generator of sequence databases: sequences are spliced from a pool of longer patterns."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def unit(*parts):
    """A number in [0, 1) from a hash, the same whatever the partitioning."""
    return F.pmod(F.xxhash64(*parts), F.lit(1 << 40)) / F.lit(float(1 << 40))


def poisson(mean, *parts):
    """A whole number of about that mean and variance, at least 1, from hashes (a rounded normal)."""
    mean = F.lit(float(mean)) if isinstance(mean, (int, float)) else mean
    u, v = unit(*parts, F.lit("radius")), unit(*parts, F.lit("angle"))
    z = F.sqrt(-2 * F.log(F.greatest(u, F.lit(1e-12)))) * F.cos(2 * math.pi * v)
    return F.greatest(F.lit(1), F.round(mean + F.sqrt(mean) * z)).cast("int")


def sequences(
    spark: SparkSession, d: float, c: int, n: int, s: int, seed: int = 1, pool: int = 500, noise: float = 0.1, like: DataFrame | None = None
) -> DataFrame:
    """``d`` thousand sequences over ``n`` thousand symbols, of Poisson lengths with mean ``c``. They are
    spliced from a pool of longer patterns of Poisson lengths with mean ``s``: each stretch of ``s``
    positions shows a member, rare ones less often, and noise where it ends or is corrupted.

    like: a database ``(seq_id, symbols)`` of whole-number keys. Each of its sequences then gets one of
    that key, with its own length as the mean and its own symbols, drawn by hash, as the noise; ``d``
    and ``c`` have no part."""
    if like is None:
        rows = spark.range(int(d * 1000)).select(F.col("id").alias("seq_id"), F.lit(float(c)).alias("mean"), F.lit(None).cast("array<string>").alias("own"))
    else:
        rows = like.where(F.size("symbols") > 0).select("seq_id", F.size("symbols").cast("double").alias("mean"), F.col("symbols").alias("own"))
    rows = rows.withColumn("size", poisson(F.col("mean"), F.lit(seed), "seq_id", F.lit("size")))
    slots = rows.select("seq_id", "own", F.posexplode(F.sequence(F.lit(1), "size")).alias("p0", "pos"))
    piece = F.floor(F.col("p0") / F.lit(max(2, s)))
    member = (unit(F.lit(seed), "seq_id", piece, F.lit("member")) ** 2 * pool).cast("int")
    within = F.pmod(F.col("p0"), F.lit(max(2, s)))
    shown = within < poisson(s, F.lit(seed), member, F.lit("length"))
    planned = F.floor(unit(F.lit(seed), member, within, F.lit("symbol")) ** 2 * n * 1000)
    drawn = unit(F.lit(seed), "seq_id", "pos", F.lit("noise"))
    named = lambda k: F.concat(F.lit("e"), k.cast("string"))
    random = named(F.floor(drawn * n * 1000)) if like is None else F.get("own", F.floor(drawn * F.size("own")).cast("int"))
    sym = F.when(shown & (unit(F.lit(seed), "seq_id", "pos", F.lit("corrupt")) >= noise), named(planned)).otherwise(random)
    long = slots.select("seq_id", "pos", sym.alias("symbol"))
    packed = long.groupBy("seq_id").agg(F.sort_array(F.collect_list(F.struct("pos", "symbol"))).alias("r"))
    return packed.select("seq_id", F.col("r.symbol").alias("symbols"))
