"""Exact supports of given patterns over an event stream.

State of a key: for each pattern, one counter for each slot, for the events that the watermark has
passed; and the events that it has not, kept in order of (ts, event_id). A counter j takes an event
of its symbol if the counter before it is ahead. A row tells the support of all events so far: the
waiting ones are counted on a copy, so an event that comes late, but within the watermark, takes
its place in the order and changes the answer as if it had come in time. Rows behind the watermark
are dropped by Spark.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

STATE_STORE = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
OUT = "user_id bigint, pattern string, rep_support bigint"
WAITING = "e array<struct<us: bigint, id: bigint, x: string>>"


class LayerCounters(StatefulProcessor):
    def __init__(self, patterns: list[str]):
        self.patterns = [(p, p.split(">")) for p in patterns]

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("counters", "c array<array<bigint>>")
        self.waiting = handle.getValueState("waiting", WAITING)

    def count(self, c: list[list[int]], events) -> None:
        for _, _, x in events:
            for (_, p), k in zip(self.patterns, c):
                for j in range(len(p) - 1, -1, -1):
                    if p[j] == x and (j == 0 or k[j - 1] > k[j]):
                        k[j] += 1

    def handleInputRows(self, key, rows, timers):
        c = [list(x) for x in self.state.get()[0]] if self.state.exists() else [[0] * len(p) for _, p in self.patterns]
        events = [tuple(x) for x in self.waiting.get()[0]] if self.waiting.exists() else []
        new = pd.concat(list(rows))
        events = sorted([*events, *zip(new["ts"].astype("int64").tolist() if new["ts"].dtype == "int64" else (new["ts"].astype("datetime64[us]").astype("int64")).tolist(), new["event_id"].tolist(), new["event_type"].tolist())])
        passed = timers.getCurrentWatermarkInMs() * 1000
        done = [e for e in events if e[0] < passed]
        events = events[len(done) :]
        self.count(c, done)
        self.state.update((c,))
        self.waiting.update((events,))
        now = [list(x) for x in c]
        self.count(now, events)
        yield pd.DataFrame({"user_id": key[0], "pattern": [n for n, _ in self.patterns], "rep_support": [k[-1] for k in now]})

    def close(self) -> None:
        pass


def layer_counters(events: DataFrame, patterns: list[str], delay: str = "3 days") -> DataFrame:
    """Running supports: ``(user_id, pattern, rep_support)`` of every key that a micro-batch met. Events
    may come up to ``delay`` behind the latest one."""
    return events.withWatermark("ts", delay).groupBy("user_id").transformWithStateInPandas(
        statefulProcessor=LayerCounters(patterns), outputStructType=OUT, outputMode="Update", timeMode="EventTime"
    )
