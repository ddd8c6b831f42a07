"""Usage counts, selection sessions and completions on streams of events.

Timestamps without a zone are cast to UTC timestamps first, since watermarks need those.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinery.functions.storage import fresh


def events(df: DataFrame) -> DataFrame:
    """event_id, at, user_id, event_type, k of raw events, batch or stream."""
    return df.select("event_id", F.col("ts").cast("timestamp").alias("at"), "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))


def source(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    return events(spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path))


def usage(stream: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """(window_start, event_type, n) in tumbling or sliding windows."""
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return stream.withWatermark("at", late).groupBy(w.alias("w"), "event_type").count().select(F.col("w.start").alias("window_start"), "event_type", F.col("count").alias("n"))


def sessions(stream: DataFrame, gap: str = "1 hour", late: str | None = None) -> DataFrame:
    """(user_id, session_start, n): runs of a user's events without a gap, which begins at its whole length.

    Session windows leave out what comes behind the watermark in every output mode, and the files of a backlog have no order in
    time. So there is a watermark only for those who name one; without it the mode must be complete.
    """
    w = F.session_window("at", f"{gap} -1 microseconds")  # Spark's own windows still join where they touch
    return (stream.withWatermark("at", late) if late else stream).groupBy(w.alias("w"), "user_id").count().select("user_id", F.col("w.start").alias("session_start"), F.col("count").alias("n"))


def once(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event id once within the watermark."""
    return stream.withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def picks(stream: DataFrame, n_components: int) -> DataFrame:
    """(session_id, component_id, at): what a user's events select."""
    return stream.where("k IS NOT NULL").select(F.col("user_id").alias("session_id"), ((37 * F.col("user_id") + F.col("k")) % n_components).alias("component_id"), "at")


def adopted_within(selected: DataFrame, adopted: DataFrame, minutes: int = 30) -> DataFrame:
    """Selections followed by an adoption of the same session within some minutes; both sides are streams or tables."""
    a = selected.withWatermark("at", "1 day").alias("a")
    b = adopted.withWatermark("at", "1 day").alias("b")
    return a.join(b, F.expr(f"a.session_id = b.session_id AND b.at >= a.at AND b.at <= a.at + INTERVAL {minutes} MINUTES")).select(F.col("a.session_id"), F.col("a.component_id"), F.col("a.at").alias("selected_at"), F.col("b.at").alias("adopted_at"))


def drain(stream: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """All that a stream has now: micro-batches are written to the shared folder, in complete mode each over the one before."""
    spark, path = stream.sparkSession, fresh(stream.sparkSession, name)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={0 if mode == 'complete' else number}")

    keep(spark.createDataFrame([], stream.schema), 0)
    writer = stream.writeStream.foreachBatch(keep).queryName(name).outputMode(mode).trigger(availableNow=True)
    query = (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path).select(*stream.columns)


def completions(stream: DataFrame, complete: Callable[[DataFrame], DataFrame], path: str, checkpoint: str) -> None:
    """Answers each micro-batch's sessions from all that they have picked so far; latest() reads the answers.

    Picks and answers are written under the batch number, so a repeated batch replaces itself, and a batch reads only
    the picks up to its own number.
    """

    def answer(batch: DataFrame, number: int) -> None:
        spark, fresh = batch.sparkSession, batch.select("session_id", "component_id").distinct()
        fresh.write.mode("overwrite").parquet(f"{path}/picks/batch={number}")
        picked = spark.read.schema(f"{fresh._jdf.schema().toDDL()}, batch long").parquet(f"{path}/picks").where(F.col("batch") <= number)
        touched = picked.where(F.col("batch") == number).select("session_id").distinct()
        grown = picked.join(touched, "session_id", "left_semi").select("session_id", "component_id").distinct()
        complete(grown).write.mode("overwrite").parquet(f"{path}/answers/batch={number}")

    stream.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def latest(spark: SparkSession, path: str) -> DataFrame:
    """The answer to each session's whole selection: that of the last batch with a pick of it."""
    last = spark.read.parquet(f"{path}/picks").groupBy("session_id").agg(F.max("batch").alias("batch"))
    return spark.read.parquet(f"{path}/answers").join(last, ["session_id", "batch"]).drop("batch")


def canvases(stream: DataFrame) -> DataFrame:
    """(session_id, n_selected): distinct components on each session's canvas, kept in state across micro-batches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def update(key, groups, state):
        seen = set(state.get[0].split(",")) - {""} if state.exists else set()
        for g in groups:
            seen |= set(map(str, g.component_id))
        state.update((",".join(sorted(seen)),))
        yield pd.DataFrame({"session_id": [key[0]], "n_selected": [len(seen)]})

    return stream.groupBy("session_id").applyInPandasWithState(update, "session_id long, n_selected long", "seen string", "update", GroupStateTimeout.NoTimeout)
