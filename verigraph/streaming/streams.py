"""Online cleaning fed by streams: changed nodes, validated fields, windows over events."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from verigraph.operators.chase import OnlineSession

CHANGED = "nid string, ts timestamp"
VALIDATED = "nid string, attr string, value string, ts timestamp"


def file_stream(spark: SparkSession, path: str, schema: str, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def clean_changed(stream: DataFrame, session: OnlineSession, sink: str, checkpoint: str):
    """Each micro-batch of changed nodes is a focus set; its fixes are written under the batch's number, so a restart repeats nothing."""

    def batch(df: DataFrame, number: int) -> None:
        out = session.pick(df.select("nid").distinct())
        out.fixes.filter("round > 0").write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def truth_log(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """Validated fields without repeats; late ones are safe as truth only grows."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["nid", "attr", "value"])


def tumbling(events: DataFrame, length: str = "1 day", watermark: str | None = "1 day") -> DataFrame:
    events = events.withWatermark("ts", watermark) if watermark else events
    return events.groupBy(F.window("ts", length), "user_id").agg(F.count("*").alias("n"))


def sliding(events: DataFrame, length: str = "1 day", slide: str = "12 hours", watermark: str | None = "1 day") -> DataFrame:
    events = events.withWatermark("ts", watermark) if watermark else events
    return events.groupBy(F.window("ts", length, slide), "user_id").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "1 hour", watermark: str | None = "1 day") -> DataFrame:
    events = events.withWatermark("ts", watermark) if watermark else events
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def with_truth(events: DataFrame, truth: DataFrame, within: str = "1 hour") -> DataFrame:
    """Events and the fields validated for their node up to an hour before: an interval join of two streams."""
    e = events.withWatermark("ts", "1 day").alias("e")
    t = truth.withWatermark("ts", "1 day").alias("t")
    return e.join(t, F.expr(f"e.nid = t.nid and t.ts between e.ts - interval {within} and e.ts")).select("e.nid", "e.ts", "t.attr", "t.value")


def with_nodes(events: DataFrame, nodes: DataFrame) -> DataFrame:
    """A stream of changed nodes with what a table says of them (nid, label)."""
    return events.join(nodes, "nid").select("nid", "label", "ts")


#: A violation seen at a node: opened, and either closed by a repair or given up after a day of event time.
PENDING = "nid string, opened timestamp, closed timestamp, outcome string"
_HELD = "opened timestamp"


def pending_violations(changes: DataFrame, patience: str = "1 day") -> DataFrame:
    """Violations that wait for a repair, from a stream (nid, kind "open" or "close", ts).

    The first open row of a node starts its wait and later ones join it; a close row ends it
    as fixed; one that waits longer than `patience` of event time is given up. A close row
    without a wait says nothing. State is one timestamp a node, whatever the rows.
    """
    import pandas as pd

    limit = pd.Timedelta(patience)

    def step(key, batches, state):
        if state.hasTimedOut:
            (opened,) = state.get
            state.remove()
            yield pd.DataFrame([(key[0], opened, None, "given up")], columns=["nid", "opened", "closed", "outcome"])
            return
        rows = sorted((ts, kind != "open") for b in batches for ts, kind in zip(b["ts"], b["kind"], strict=True))
        opened, out = (pd.Timestamp(state.get[0]) if state.exists else None), []
        for ts, closes in rows:
            if opened is not None and ts - opened > limit:
                out.append((key[0], opened, None, "given up"))
                opened = None
            if closes and opened is not None:
                out.append((key[0], opened, ts, "fixed"))
                opened = None
            elif not closes and opened is None:
                opened = ts
        if opened is None:
            if state.exists:
                state.remove()
        else:
            state.update((opened.to_pydatetime(),))
            now = state.getCurrentWatermarkMs()
            state.setTimeoutTimestamp(max(now + 1, int((opened + limit).tz_localize("UTC").timestamp() * 1000) if opened.tzinfo is None else int((opened + limit).timestamp() * 1000)))
        yield pd.DataFrame(out, columns=["nid", "opened", "closed", "outcome"])

    return changes.withWatermark("ts", "0 seconds").groupBy("nid").applyInPandasWithState(step, PENDING, _HELD, "append", "EventTimeTimeout")


def drain(stream: DataFrame, path: str) -> DataFrame:
    """All that a stream has to say now, written under the path and read back; a restart resumes from its checkpoint."""
    run = stream.writeStream.format("parquet").option("path", f"{path}/rows").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{path}/rows")
