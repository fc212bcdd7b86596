"""Streams of documents and events."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from docrel.load.shred import rejected, relation_frame, shred
from docrel.mapping.base import Mapping


def ingest(docs: DataFrame, mapping: Mapping, folder: str, checkpoint: str, once: bool = True) -> StreamingQuery:
    """Shred arriving (doc_id, xml) and fan out to the relation tables.

    A batch writes to folders named by its id and overwrites them on replay, so
    retries leave no doubles; keys are deterministic.  Documents that do not fit
    go to the folder ``rejected`` with their errors.
    """

    def fan_out(batch: DataFrame, batch_id: int) -> None:
        tagged = shred(batch, mapping).persist()
        rejected(tagged).write.mode("overwrite").parquet(f"{folder}/rejected/batch={batch_id}")
        for i, name in enumerate(mapping.relations):
            relation_frame(tagged, mapping, name).write.mode("overwrite").parquet(f"{folder}/{i}/batch={batch_id}")
        tagged.unpersist()

    w = docs.writeStream.foreachBatch(fan_out).option("checkpointLocation", checkpoint)
    return (w.trigger(availableNow=True) if once else w).start()


def ingested(spark: SparkSession, mapping: Mapping, folder: str, relation: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{list(mapping.relations).index(relation)}").drop("batch")


def rejects(spark: SparkSession, folder: str) -> DataFrame:
    """doc_id, error of the documents that were set aside."""
    return spark.read.parquet(f"{folder}/rejected").drop("batch")


def _marked(df: DataFrame, late: str) -> DataFrame:
    """Watermark on ts; streams need an instant where files hold a timestamp without zone."""
    if df.isStreaming and dict(df.dtypes)["ts"] == "timestamp_ntz":
        df = df.withColumn("ts", F.col("ts").cast("timestamp"))
    return df.withWatermark("ts", late)


def windowed(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Tumbling or sliding counts and sums per event type; rows later than the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return _marked(events, late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).cast("double").alias("total")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """One row per user and visit."""
    return _marked(events, late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(docs: DataFrame, key: str = "doc_id", late: str = "2 hours") -> DataFrame:
    return _marked(docs, late).dropDuplicatesWithinWatermark([key])


def late_split(events: DataFrame, late_minutes: int) -> DataFrame:
    """Batch counterpart of the watermark: arrival is event order, a row is late when its time is below the greatest time so far less the bound."""
    from pyspark.sql import Window as W

    w = W.partitionBy("user_id").orderBy("event_id").rowsBetween(W.unboundedPreceding, 0)
    return events.withColumn("seen", F.max("ts").over(w)).groupBy("user_id").agg(F.count_if(F.expr(f"ts < seen - INTERVAL {late_minutes} MINUTES")).alias("late"), F.count("*").alias("n"))


def enriched(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream joined to a static table."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_name"), "user_id", "left")


def follow_ups(views: DataFrame, purchases: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Stream-stream interval join: purchases at most ``within`` after a view of the same user."""
    v = _marked(views, late).select(F.col("user_id").alias("u"), F.col("ts").alias("view_ts"), F.col("event_id").alias("view_id"))
    p = _marked(purchases, late)
    return p.join(v, F.expr(f"user_id = u AND ts >= view_ts AND ts <= view_ts + INTERVAL {within}")).select("event_id", "view_id")


ASSEMBLED = "conv_id long, turns int, xml string"


def assemble(turns: DataFrame, length: str = "n_turns", wait_s: int | None = None) -> DataFrame:
    """Conversation documents from turns that arrive in any order, complete when ``length`` turns are there.

    With ``wait_s`` a conversation to which nothing came for so many seconds is
    dropped with its state.  That needs a trigger that keeps running: a query
    with timeouts always has another batch, so 'available now' would never end.
    Without it, state is held until the conversation is complete.
    """
    from docrel.load.shred import escape

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = dict(zip(*state.get)) if state.exists else {}
        want = 0
        for f in frames:
            for turn, role, text, n in zip(f["turn"], f["role"], f["text"], f[length]):
                held[int(turn)] = f"<message><role>{escape(role)}</role><text>{escape(text)}</text>"
                want = max(want, int(n))
        if len(held) >= want > 0:
            body = "<reply>".join(held[k] for k in sorted(held)) + "</message>" + "</reply></message>" * (len(held) - 1)
            yield pd.DataFrame({"conv_id": [key[0]], "turns": [len(held)], "xml": [f"<conversation>{body}</conversation>"]})
            if state.exists:
                state.remove()
        else:
            state.update((list(held), list(held.values())))
            if wait_s is not None:
                state.setTimeoutDuration(wait_s * 1000)

    return turns.groupBy("conv_id").applyInPandasWithState(step, ASSEMBLED, "k array<int>, v array<string>", "append", GroupStateTimeout.NoTimeout if wait_s is None else GroupStateTimeout.ProcessingTimeTimeout)


class LatestTurn(StatefulProcessor):
    """transformWithState counterpart: keeps a conversation's greatest turn and reports it per batch."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.top = handle.getValueState("top", "turn long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803 - interface
        most = max(int(f["turn"].max()) for f in rows)
        if self.top.exists():
            most = max(most, int(self.top.get()[0]))
        self.top.update((most,))
        yield pd.DataFrame({"conv_id": [key[0]], "last_turn": [most]})

    def close(self) -> None:
        pass
