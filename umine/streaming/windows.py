"""Event streams: expected supports and decisions by window, distributions kept up to date, and mining of closed windows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import bounds, pmf
from ..model import UncertainDB
from ..operators import miners
from ..params import MiningParams

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
#: A table of items that a stream is joined with is broadcast up to this many rows.
DICTIONARY_ROWS = 200_000


def read_events(spark: SparkSession, path: str, **options) -> DataFrame:
    return spark.readStream.schema(EVENTS).options(**options).parquet(path)


def _deduplicated(events: DataFrame, late: str) -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events


def window_esup(events: DataFrame, length: str = "7 days", slide: str | None = None, session: str | None = None, lam: int = 10, tau: float = 0.1, late: str = "1 day") -> DataFrame:
    """(start, event_type, sup, esup, lb, ub, decision) by tumbling, sliding or (gap ``session``) session windows; works on streams and tables.

    Each event is a transaction of its own with probability value / (value + 50).
    """
    events = _deduplicated(events, late)
    w = F.session_window("ts", session) if session else F.window("ts", length, slide) if slide else F.window("ts", length)
    p = F.col("value") / (F.col("value") + 50)
    got = events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("sup"), F.sum(p).alias("esup"))
    return got.select(F.col("w.start").alias("start"), "event_type", "sup", "esup", bounds.lower("esup", tau).alias("lb"), bounds.upper("esup", tau).alias("ub"), bounds.decide("sup", "esup", lam, tau).alias("decision"))


def with_items(events: DataFrame, dictionary: DataFrame, key: str = "event_type") -> DataFrame:
    """A stream (or table) joined with a static table of items; broadcast only up to a counted size. Events of other items are dropped."""
    small = dictionary.limit(DICTIONARY_ROWS + 1).count() <= DICTIONARY_ROWS
    return events.join(F.broadcast(dictionary) if small else dictionary, key)


def running_support(events: DataFrame, lam: int, tau: float = 0.1, key: str = "event_type", late: str = "1 day", eps: float = 1e-12) -> DataFrame:
    """(item, n, esup, tail, psup, certain) of each item after every micro-batch that adds events of it (update mode).

    Each event is an independent transaction of probability value / (value + 50). The state of an item is a window of its distribution, which
    a batch's own distribution is convolved with; ``certain`` says that the mass which windows dropped can change neither the decision nor psup.
    """

    def step(item: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, esup, offset, lost, window = state.get if state.exists else (0, 0.0, 0, 0.0, [1.0])
        whole = int(offset), np.asarray(window, float), float(lost)
        for frame in frames:
            ps = np.sort(frame["p"].to_numpy())
            n, esup = n + len(ps), esup + float(ps.sum())
            whole = pmf.merge(whole, pmf.windowed(ps, eps), eps)
        state.update((int(n), float(esup), int(whole[0]), float(whole[2]), whole[1].tolist()))
        tail, psup, certain = pmf.ends(whole[1], whole[0], lam, tau, whole[2] + 1e-12)
        yield pd.DataFrame({"item": [item[0]], "n": [n], "esup": [esup], "tail": [tail], "psup": [psup], "certain": [certain]})

    rows = _deduplicated(events, late).where("value > 0").select(F.col(key).alias("item"), (F.col("value") / (F.col("value") + 50)).alias("p"))
    out, held = "item string, n long, esup double, tail double, psup long, certain boolean", "n long, esup double, offset long, lost double, window array<double>"
    return rows.groupBy("item").applyInPandasWithState(step, out, held, "update", GroupStateTimeout.NoTimeout)


def closed_windows(events: DataFrame, length: str = "1 day", late: str = "1 day") -> DataFrame:
    """(start, tid, item, p) of users' transactions by window. On a stream a window is emitted whole, once the watermark has passed its end,
    however many micro-batches its events came in; later events of it are dropped and counted (``late_rows``)."""
    got = _deduplicated(events, late).groupBy(F.window("ts", length).alias("w"), F.col("user_id").alias("tid"), F.col("event_type").alias("item")).agg(F.max("value").alias("v"))
    return got.select(F.col("w.start").alias("start"), "tid", "item", (F.col("v") / (F.col("v") + 50)).alias("p")).where("p > 0")


def mine_windows(events: DataFrame, params: MiningParams, sink: Callable[[DataFrame, int], None], checkpoint: str, length: str = "1 day", late: str = "1 day"):
    """A query that mines each closed window and hands (itemset, size, start) to ``sink``, with the number of the micro-batch that closed it."""

    def step(batch: DataFrame, epoch: int) -> None:
        batch = batch.persist()
        try:
            for row in batch.select("start").distinct().orderBy("start").collect():  # windows that one trigger closed
                udb = UncertainDB(batch.where(F.col("start") == F.lit(row["start"])))
                sink(miners.mine(udb, params).mpfi.withColumn("start", F.lit(row["start"])), epoch)
        finally:
            batch.unpersist()

    return closed_windows(events, length, late).writeStream.foreachBatch(step).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def late_rows(query) -> int:
    """Rows that a query has dropped because they came after the watermark, over its recorded progress."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for progress in query.recentProgress for op in progress["stateOperators"])
