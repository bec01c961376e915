"""Matching over streams: repeated cycles over what is free, and online matching row by row."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.merge import merge_match
from ..plans.inputs import micros
from ..plans.predicate import MatchPredicate


def event_stream(spark: SparkSession, path: str, schema, ts: str = "ts", lateness: str = "1 hour") -> DataFrame:
    """A file stream with a watermark, which needs times with a zone: those without one are taken as UTC, whatever zone the session has."""
    raw = spark.readStream.schema(schema).parquet(path)
    return raw.withColumn(ts, F.timestamp_micros(micros(F.col(ts), raw.schema[ts].dataType))).withWatermark(ts, lateness)


def cycle_match(stream: DataFrame, is_r: str, is_s: str, on: str | MatchPredicate, r_id: str, s_id: str, folder: str, trigger: dict | None = None):
    """Start matching in cycles: each batch adds to the free rows, a maximum matching of them goes out, the rest stays free.

    Results and free rows are written under ``folder`` by batch number, so that a batch that runs again overwrites its own.
    Returns the streaming query; ``pairs(spark, folder)`` reads what it has found.
    """

    def one(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        pool = batch
        if number > 0:
            pool = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{folder}/free/{number - 1}"))
        r, s = pool.filter(is_r), pool.filter(is_s)
        merge_match(r, s, on, r_id, s_id).write.mode("overwrite").parquet(f"{folder}/pairs/batch={number}")
        m = spark.read.parquet(f"{folder}/pairs/batch={number}")
        free = r.join(m.select(F.col("rid").alias(r_id)), r_id, "left_anti").unionByName(s.join(m.select(F.col("sid").alias(s_id)), s_id, "left_anti"))
        free.write.mode("overwrite").parquet(f"{folder}/free/{number}")

    writer = stream.writeStream.foreachBatch(one).option("checkpointLocation", f"{folder}/checkpoint")
    return writer.trigger(**(trigger or {"availableNow": True})).start()


def pairs(spark: SparkSession, folder: str) -> DataFrame:
    """(rid, sid, batch) of all cycles so far."""
    return spark.read.parquet(f"{folder}/pairs")


def online_greedy(stream: DataFrame, key: str, ts: str, id_col: str, side: str, horizon_seconds: int = 3600) -> DataFrame:
    """(key, rid, sid): within a key, each arriving S row takes the longest waiting R row of an earlier time, at once.

    ``side`` is 0 for R. An R row that has waited ``horizon_seconds`` of event time goes out with a null partner, when a
    later row of its key or the watermark shows it. Rows of a batch are taken in the order of their times; rows without
    a key's value, a time or an id are left out.
    """
    kind, horizon = dict(stream.dtypes)[key], horizon_seconds * 1_000_000

    def step(k, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        waiting = list(zip(*state.get, strict=True)) if state.exists else []
        out: list[tuple] = []

        def expire(now: int) -> None:
            while waiting and waiting[0][0] + horizon <= now:
                out.append((k[0], waiting.pop(0)[1], None))

        if state.hasTimedOut:
            expire(1000 * state.getCurrentWatermarkMs())
        else:
            rows = pd.concat(list(batches)).sort_values(["at", "side", "id"])
            for at, sd, i in zip(rows["at"].tolist(), rows["side"].tolist(), rows["id"].tolist(), strict=True):
                expire(at)
                if sd == 0:
                    waiting.append((at, i))
                elif waiting and waiting[0][0] < at:
                    out.append((k[0], waiting.pop(0)[1], i))
            waiting.sort()  # a batch may bring rows earlier than those that wait
        if waiting:
            state.update(([w[0] for w in waiting], [w[1] for w in waiting]))
            state.setTimeoutTimestamp(max((waiting[0][0] + horizon) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        if out:
            yield pd.DataFrame(out, columns=["key", "rid", "sid"]).astype({"rid": "Int64", "sid": "Int64"})

    rows = stream.select(F.col(key).alias("key"), F.col(ts).alias("ts"), F.unix_micros(ts).alias("at"), F.col(id_col).cast("long").alias("id"), F.col(side).alias("side")).dropna()
    return rows.groupBy("key").applyInPandasWithState(step, f"key {kind}, rid long, sid long", "at array<long>, id array<long>", "append", GroupStateTimeout.EventTimeTimeout)


def keep_state_on_disk(spark: SparkSession) -> None:
    """State of streaming queries that start from now on lives in RocksDB on the executors' disks, not in their heaps: for many waiting rows."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")


def late_rows(query) -> int:
    """Rows that a streaming query has dropped so far because they came after the watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def windowed_match(df: DataFrame, is_r: str, is_s: str, on: str, r_id: str, s_id: str, ts: str, length: str, slide: str | None = None, session_key: str | None = None) -> DataFrame:
    """(rid, sid): a match within each tumbling or sliding window; the window is one more equality, and rows are used once a window.

    With ``session_key`` windows are sessions: runs of a key's rows, R and S alike, with no gap of ``length`` or more.
    """
    if session_key:
        rows = df.filter(f"({is_r}) OR ({is_s})")
        w = Window.partitionBy(session_key).orderBy(ts)
        at = micros(F.col(ts), df.schema[ts].dataType)
        length_us = df.sparkSession.sql(f"SELECT unix_micros(TIMESTAMP'1970-01-01 00:00:00Z' + INTERVAL {length}) u").first()["u"]
        cut = F.when(at - F.lag(at).over(w) < length_us, 0).otherwise(1)
        w_rows = rows.withColumn("__cut", cut).withColumn("__w", F.sum("__cut").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("__cut")
    else:
        w_rows = df.withColumn("__w", (F.window(F.col(ts), length, slide) if slide else F.window(F.col(ts), length))["start"])
    return merge_match(w_rows.filter(is_r), w_rows.filter(is_s), f"r.__w = s.__w AND {on}", r_id, s_id)


def interval_stream_join(views: DataFrame, buys: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """All (view, purchase) pairs of a key within an interval: the many-to-many join that a stream engine gives, for contrast."""
    a = views.select(*(F.col(c).alias(f"r_{c}") for c in views.columns))
    b = buys.select(*(F.col(c).alias(f"s_{c}") for c in buys.columns))
    return a.join(b, F.expr(f"r_{key} = s_{key} AND s_{ts} > r_{ts} AND s_{ts} <= r_{ts} + INTERVAL {seconds} SECONDS"))


def once(stream: DataFrame, ids: list[str]) -> DataFrame:
    """The stream without rows delivered twice within the watermark."""
    return stream.dropDuplicatesWithinWatermark(ids)
