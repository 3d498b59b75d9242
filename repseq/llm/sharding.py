"""Placement by a permutation-filled lookup table.

Every shard walks the slots of a prime-sized table in its own order (offset and skip from a
hash of its name); shards take turns and each claims the first slot of its walk that is still
free. A key's slot is its hash modulo the table size; the broadcast table gives its shard. The
table's size is a setting (``slots``), not a function of the data.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: Fixed values of the registered query.
SLOTS = 4099
SHARDS = 40


def key_hash(text: Column, seed: str = "") -> Column:
    """60 bits of the MD5 of ``seed`` and the key; a null key hashes as the empty string."""
    md5 = F.md5(F.concat(F.lit(seed), F.coalesce(text.cast("string"), F.lit(""))))
    return F.conv(F.substring(md5, 1, 15), 16, 10).cast("long")


def lookup_table(spark: SparkSession, shards: DataFrame, slots: int = SLOTS) -> DataFrame:
    """``(slot, shard)`` for every slot of the table.

    shards: one column ``shard`` of distinct names; names are taken in order, nulls and repeats
    are ignored, and without a name the table is empty. slots: a prime, well above the number
    of shards. The fill is one expression over one row: state is the owner of each slot and each
    turn scans its shard's walk for the first free one.
    """
    if slots < 2 or any(slots % k == 0 for k in range(2, int(slots**0.5) + 1)):
        raise ValueError("slots must be a prime")
    names = shards.select(F.col("shard").cast("string").alias("shard")).where("shard is not null").distinct()
    walk = names.select(
        "shard",
        F.pmod(key_hash(F.col("shard"), "offset:"), F.lit(slots)).cast("int").alias("o"),
        (F.pmod(key_hash(F.col("shard"), "skip:"), F.lit(slots - 1)) + 1).cast("int").alias("k"),
    )
    one = walk.agg(F.sort_array(F.collect_list(F.struct("shard", "o", "k"))).alias("w")).where("size(w) > 0")
    at = f"cast((w[i].o + cast(j as bigint) * w[i].k) % {slots} as int)"

    def free(last) -> str:
        """The first step of shard i's walk, up to ``last``, that meets a free slot."""
        return f"get(filter(sequence(s.next[i], {last}), j -> s.owner[{at}] < 0), 0)"

    filled = one.select(
        "w",
        F.expr(
            f"""aggregate(
                sequence(0, {slots - 1}),
                named_struct('owner', array_repeat(-1, {slots}), 'next', transform(w, x -> 0)),
                (s, t) -> transform(array(t % size(w)), i ->
                    transform(array(coalesce({free("least(s.next[i] + 63, %d)" % (slots - 1))}, {free(slots - 1)})), j ->
                        named_struct(
                            'owner', transform(array({at}), p ->
                                concat(slice(s.owner, 1, p), array(i), slice(s.owner, p + 2, {slots})))[0],
                            'next', transform(s.next, (x, p) -> if(p = i, j + 1, x)))
                    )[0])[0]
            ).owner"""
        ).alias("owner"),
    )
    return filled.select(F.posexplode("owner").alias("slot", "i"), "w").select(
        F.col("slot").cast("int").alias("slot"), F.expr("w[i].shard").alias("shard")
    )


def named_shards(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.format_string("shard-%03d", F.col("id")).alias("shard"))


def place(df: DataFrame, lookup: DataFrame, key: str, slots: int = SLOTS) -> DataFrame:
    """``df`` with ``slot`` and ``shard``. Columns of these names are replaced; a null key goes
    where the empty string goes; equal keys go together. The lookup table has ``slots`` rows, so
    its broadcast is bounded by that setting, and no row of ``df`` moves."""
    kept = [c for c in df.columns if c.lower() not in ("slot", "shard")]
    slotted = df.withColumn("slot", F.pmod(key_hash(F.col(f"`{key}`")), F.lit(slots)).cast("int"))
    return slotted.select(*[f"`{c}`" for c in kept], "slot").join(F.broadcast(lookup), "slot", "left").select(
        *[f"`{c}`" for c in kept], "slot", "shard"
    )


def moved_share(before: DataFrame, after: DataFrame) -> DataFrame:
    """Share of slots whose shard differs between two tables of the same size."""
    return before.join(after.withColumnRenamed("shard", "shard_after"), "slot").agg(
        F.avg((F.col("shard") != F.col("shard_after")).cast("double")).alias("moved_share")
    )


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, slot, shard of every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id")
    return place(docs, lookup_table(spark, named_shards(spark, SHARDS), SLOTS), "doc_id", SLOTS)


def op4_sql() -> str:
    h = "('0x' || substr(md5('{0}' || {1}), 1, 15))::BIGINT"
    off, skip = h.format("offset:", "name"), h.format("skip:", "name")
    return f"""
WITH RECURSIVE shards AS (
  SELECT i, printf('shard-%03d', i) AS name FROM range({SHARDS}) r(i)),
walks AS (
  SELECT list(list_transform(range({SLOTS}), lambda j: (o + j * k) % {SLOTS}) ORDER BY i) AS w
  FROM (SELECT i, {off} % {SLOTS} AS o, {skip} % {SLOTS - 1} + 1 AS k FROM shards)),
fill(t, slot, taken) AS (
  SELECT 0, w[1][1], list_transform(range({SLOTS}), lambda s: s = w[1][1]) FROM walks
  UNION ALL
  SELECT t + 1, c, list_transform(taken, lambda x, p: x OR p - 1 = c)
  FROM (SELECT t, taken, list_filter(w[(t + 1) % {SHARDS} + 1], lambda s: NOT taken[s + 1])[1] AS c
        FROM fill, walks WHERE t < {SLOTS - 1})),
owner AS (SELECT slot, printf('shard-%03d', t % {SHARDS}) AS shard FROM fill)
SELECT d.doc_id, owner.slot::INTEGER AS slot, owner.shard
FROM documents d JOIN owner
  ON owner.slot = ('0x' || substr(md5(coalesce(d.doc_id::VARCHAR, '')), 1, 15))::BIGINT % {SLOTS}"""
