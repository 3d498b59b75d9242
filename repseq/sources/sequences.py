"""Sequence databases from tables.

A database is one row a sequence: ``seq_id`` and ``symbols``, the ordered array. The only shuffle
is the one that brings a key's rows together; key, order and symbol are the only columns scanned.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


SEPARATOR = ">"  # stands between the symbols of a pattern that is written as text


def as_symbol(symbol: Column | str) -> Column:
    """A symbol as text. One that holds the separator would fall apart in patterns: it is an error."""
    s = (F.col(symbol) if isinstance(symbol, str) else symbol).cast("string")
    return F.when(F.contains(s, F.lit(SEPARATOR)), F.raise_error(F.concat(F.lit("a symbol holds '>': "), s))).otherwise(s)


def check_order(df: DataFrame, key: str, order_by: list[str]) -> None:
    """Raises ValueError if rows of a key tie in ``order_by``: their order, and so every answer, would
    not be defined."""
    tied = df.where(F.col(key).isNotNull()).groupBy(key, *order_by).count().where("count > 1").limit(1).collect()
    if tied:
        raise ValueError(f"rows of a key tie in {order_by}: {tied[0].asDict()}")


def positions(df: DataFrame, key: str, order_by: list[str], symbol: Column | str) -> DataFrame:
    """Long form ``(seq_id, pos, symbol)``, pos from 1. Null keys, symbols and first order keys are
    left out; ``order_by`` must end in a unique tie-breaker for a defined result (``check_order``)."""
    sym = as_symbol(symbol)
    rows = df.select(F.col(key).alias("seq_id"), *[F.col(c).alias(f"_o{k}") for k, c in enumerate(order_by)], sym.alias("symbol"))
    rows = rows.where("seq_id is not null and symbol is not null and _o0 is not null")
    w = W.partitionBy("seq_id").orderBy(*[f"_o{k}" for k in range(len(order_by))])
    return rows.select("seq_id", F.row_number().over(w).alias("pos"), "symbol")


def build(df: DataFrame, key: str, order_by: list[str], symbol: Column | str) -> DataFrame:
    """Packed form ``(seq_id, symbols)``; the sort happens inside the aggregate."""
    sym = as_symbol(symbol)
    rows = df.select(F.col(key).alias("seq_id"), F.struct(*order_by, sym.alias("_s")).alias("r"))
    rows = rows.where(F.col("seq_id").isNotNull() & F.col("r._s").isNotNull() & F.col(f"r.{order_by[0]}").isNotNull())
    packed = rows.groupBy("seq_id").agg(F.sort_array(F.collect_list("r")).alias("r"))
    return packed.select("seq_id", F.transform("r", lambda x: x["_s"]).alias("symbols"))


def packed(positions_df: DataFrame) -> DataFrame:
    rows = positions_df.groupBy("seq_id").agg(F.sort_array(F.collect_list(F.struct("pos", "symbol"))).alias("r"))
    return rows.select("seq_id", F.col("r.symbol").alias("symbols"))


def unpacked(db: DataFrame) -> DataFrame:
    return db.select("seq_id", F.posexplode("symbols").alias("p", "symbol")).select(
        "seq_id", (F.col("p") + 1).alias("pos"), "symbol"
    )


def occurrences(db: DataFrame) -> DataFrame:
    """The occurrence index: ``(seq_id, symbol, poss)``, positions in order."""
    return unpacked(db).groupBy("seq_id", "symbol").agg(F.sort_array(F.collect_list("pos")).alias("poss"))


# ---------------------------------------------------------------- databases on the given tables


def seq_user5(spark, d):
    return build(table(spark, d, "events"), "user_id", ["ts", "event_id"], "event_type")


def seq_user50(spark, d):
    k = F.get_json_object("props", "$.k").cast("int")
    sym = F.concat_ws(":", "event_type", F.floor(k / 10).cast("string"))
    return build(table(spark, d, "events"), "user_id", ["ts", "event_id"], sym)


def seq_order5(spark, d):
    return build(table(spark, d, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderpriority")


def purchases(spark, d):
    line = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate", "l_returnflag")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    part = table(spark, d, "part").select("p_partkey", "p_brand", "p_type")
    return line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))


LINE_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]


def seq_cust25(spark, d):
    return build(purchases(spark, d), "o_custkey", LINE_ORDER, "p_brand")


def seq_cust6(spark, d):
    return build(purchases(spark, d), "o_custkey", LINE_ORDER, "p_type")


def seq_cust75(spark, d):
    return build(purchases(spark, d), "o_custkey", LINE_ORDER, F.concat_ws("/", "p_brand", "l_returnflag"))


def seq_role3(spark, d):
    return build(table(spark, d, "conversations"), "conv_id", ["turn"], "role")


TAG = r"<([a-zA-Z][a-zA-Z0-9]*)"


def seq_tag18(spark, d):
    pages = table(spark, d, "pages").where("page_id is not null and html is not null")
    tags = F.transform(F.regexp_extract_all("html", F.lit(TAG), 1), lambda x: F.lower(x))
    return pages.select(F.col("page_id").alias("seq_id"), tags.alias("symbols")).where("size(symbols) > 0")


def seq_user_window(spark, d, days: int):
    """A user's events cut into sequences of ``days`` days: the key is user and period."""
    e = table(spark, d, "events").withColumn("period", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(86_400_000_000 * days)))
    return build(e.withColumn("key", F.concat_ws("/", "user_id", "period")), "key", ["ts", "event_id"], "event_type")


def seq_word(spark, d, lang: str = "en", top: int = 50):
    """Words of one language's documents over its most frequent words; the rest is left out. The
    dictionary has ``top`` rows, which bounds its broadcast."""
    docs = table(spark, d, "documents").where((F.col("lang") == lang) & F.col("text").isNotNull())
    words = docs.select("doc_id", F.posexplode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), 0)).alias("p", "w"))
    best = words.groupBy("w").count().orderBy(F.col("count").desc(), "w").limit(top).select("w")
    return build(words.join(F.broadcast(best), "w"), "doc_id", ["p"], "w")


DATABASES = {
    "user5": seq_user5, "user50": seq_user50, "order5": seq_order5, "cust25": seq_cust25, "cust6": seq_cust6,
    "cust75": seq_cust75, "role3": seq_role3, "tag18": seq_tag18, "word": seq_word,
}
