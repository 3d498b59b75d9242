"""Streaming queries over the events table, run to completion."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import mining
from ..plans import oracles as O
from ..sources import sequences as S
from ..sources.storage import scratch
from . import counters

PATTERNS = ["click>purchase", "view>click>purchase"]


def events(s, d) -> DataFrame:
    schema = S.table(s, d, "events").schema
    stream = s.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def finished(df: DataFrame, mode: str, schema=None) -> DataFrame:
    """Runs a stream over what is there, into a Parquet table for append mode, or through
    foreachBatch for update mode; each batch is one append."""
    spark = df.sparkSession
    path, marks = scratch(spark, "stream"), scratch(spark, "marks")
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True)
    if mode == "append":
        query = writer.format("parquet").option("path", path).start()
    else:
        query = writer.foreachBatch(lambda b, n: b.withColumn("batch", F.lit(n)).write.mode("append").parquet(path)).start()
    query.awaitTermination()
    out = spark.read.schema(schema or df.schema).parquet(path)
    return out


def with_conf(s, key, value, run):
    before = s.conf.get(key, None)
    s.conf.set(key, value)
    try:
        return run()
    finally:
        s.conf.unset(key) if before is None else s.conf.set(key, before)


def layer_counters(s, d):
    """Batch supports from the streamed counters: each key's latest row."""
    made = counters.layer_counters(events(s, d), PATTERNS)
    rows = with_conf(s, "spark.sql.streaming.stateStore.providerClass", counters.STATE_STORE,
                     lambda: finished(made, "update", counters.OUT + ", batch bigint"))
    last = rows.groupBy("user_id", "pattern").agg(F.max_by("rep_support", "batch").alias("n"))
    return last.groupBy("pattern").agg(F.sum("n").alias("rep_support"))


def window_counts(s, d):
    e = events(s, d).withWatermark("ts", "2 days")
    counted = e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    rows = finished(counted.select(F.unix_micros("w.start").alias("start_us"), "event_type", "n"), "update", "start_us bigint, event_type string, n bigint, batch bigint")
    return rows.groupBy("start_us", "event_type").agg(F.max_by("n", "batch").alias("n"))


def sliding_counts(s, d):
    e = events(s, d).withWatermark("ts", "2 days")
    counted = e.groupBy(F.window("ts", "2 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    rows = finished(counted.select(F.unix_micros("w.start").alias("start_us"), "event_type", "n"), "update", "start_us bigint, event_type string, n bigint, batch bigint")
    return rows.groupBy("start_us", "event_type").agg(F.max_by("n", "batch").alias("n"))


LATE = "2024-01-20"


def late_data(s, d):
    """Rows that a watermark lets through, duplicates within it dropped. The later events come first, in
    a micro-batch of their own; of the earlier ones, in the last batch, only those within a day of the
    latest event would not be too late, and there are none."""
    e = S.table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path, border = scratch(s, "late"), F.lit(LATE).cast("timestamp")
    # The filter of late rows uses the watermark of the batch before, so a batch with a repeated row
    # stands between.
    for rows in (e.where(F.col("ts") >= border), e.orderBy(F.col("ts").desc(), "event_id").limit(1), e.where(F.col("ts") < border)):
        rows.coalesce(1).write.mode("append").parquet(path)
    stream = s.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    kept = stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")
    return finished(kept, "append").groupBy("event_type").agg(F.count("*").alias("n"))


def static_join(s, d):
    """Events with the dictionary of event types, five rows, as a static side."""
    names = S.table(s, d, "events").groupBy("event_type").agg(F.count("*").alias("total"))
    joined = events(s, d).join(names, "event_type").select("event_id", "event_type", "total")
    return finished(joined, "append")


def interval_join(s, d):
    """Clicks followed by the same user's purchase within an hour, stream against stream."""
    a = events(s, d).where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("a")).withWatermark("a", "1 day")
    b = events(s, d).where("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("event_id").alias("purchase"), F.col("ts").alias("b")).withWatermark("b", "1 day")
    near = F.expr("user_id = u AND b > a AND b <= a + INTERVAL 1 HOUR")
    return finished(a.join(b, near).select("user_id", "click", "purchase"), "append")


def foreach_batch(s, d):
    """Frequent symbols mined anew from each micro-batch."""
    out: list = []

    def act(batch, n):
        db = S.build(batch, "user_id", ["ts", "event_id"], "event_type")
        out.extend((n, r["pattern"], r["rep_support"]) for r in mining.mine_frequent(db, max(1, batch.count() // 10), 1).collect())

    marks = scratch(s, "marks")
    events(s, d).writeStream.foreachBatch(act).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return s.createDataFrame(out, "batch bigint, pattern string, rep_support bigint")


QUERIES = {
    "st_counters": layer_counters,
    "st_window_counts": window_counts,
    "st_sliding_counts": sliding_counts,
    "st_late_data": late_data,
    "st_stream_static_join": static_join,
    "st_stream_stream_interval": interval_join,
    "st_foreach_batch": foreach_batch,
}

ORACLES = {
    "st_counters": f"SELECT pattern, rep_support FROM ({O.support('user5', PATTERNS)})",
    "st_window_counts": "SELECT epoch_us(date_trunc('day', ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "st_sliding_counts": "SELECT epoch_us(date_trunc('day', ts)) - k * 86400000000 AS start_us, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2",
    "st_late_data": f"SELECT event_type, count(*) AS n FROM events WHERE ts >= TIMESTAMP '{LATE}' GROUP BY 1",
    "st_stream_static_join": "SELECT event_id, event_type, count(*) OVER (PARTITION BY event_type) AS total FROM events",
    "st_stream_stream_interval": "SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
}
