"""Edge streams from events: windows, sessions, dedup, running degrees, late rows, refresh of touched vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import COLUMNS, table
from .staging import folder_for

DELAY = "10 minutes"


#: Files that each piece of staged events is written in, and that make a batch of the stream.
FILES = 4


def event_stream(spark: SparkSession, folder: str, *, files: int = FILES) -> DataFrame:
    """Events as a file stream in event-time order of the files."""
    return spark.readStream.schema(COLUMNS["events"]).option("maxFilesPerTrigger", files).parquet(folder)


def staged(spark: SparkSession, sf_dir: str, *, pieces: int = 3, late: bool = False) -> str:
    """Events written piece by piece in order of time; with ``late``, some of the first rows come again in the last piece, long past."""
    folder = folder_for(spark)
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    low, high = events.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    piece = F.least(F.floor((F.unix_micros("ts") - low) * pieces / (high - low + 1)), F.lit(pieces - 1))
    for k in range(pieces):
        part = events.where(piece == k)
        if late and k == pieces - 1:
            part = part.union(events.where((piece == 0) & (F.col("event_id") % 10 == 0)).withColumn("event_id", -F.col("event_id") - 1))
        part.repartition(FILES).write.mode("append").parquet(folder)
    return folder


def _run(writer, folder: str) -> None:
    q = writer.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()


def finish(stream: DataFrame, *, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now, and gives its rows: those of all batches, or with complete output of the last one.

    Batches are written to the shared folder; a batch that is run again writes over its first try.
    """
    folder, numbers = folder_for(stream.sparkSession), []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")
        numbers.append(number)

    _run(stream.writeStream.foreachBatch(keep).outputMode(mode), folder)
    wanted = sorted(set(numbers))[-1:] if mode == "complete" else sorted(set(numbers))
    return stream.sparkSession.read.schema(stream.schema).parquet(*[f"{folder}/rows/batch={n}" for n in wanted])


def tumbling(events: DataFrame, size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, event_type, n, users) by window."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(window.alias("win"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("user_id").alias("users")).select(F.col("win.start").alias("start"), "event_type", "n", "users")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(start, user_id, n) by session."""
    return events.groupBy(F.session_window("ts", gap).alias("win"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("win.start").alias("start"), "user_id", "n")


def watermarked(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", DELAY)


def running_degree(events: DataFrame) -> DataFrame:
    """(user_id, degree): users' event counts in keyed state, given anew after every batch."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState

    def count(key, frames, state: GroupState):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "degree": [n]})

    return events.groupBy("user_id").applyInPandasWithState(count, "user_id long, degree long", "n long", "update", "NoTimeout")


def interval_join(left: DataFrame, right: DataFrame, *, within: str = "10 minutes") -> DataFrame:
    """(left_id, right_id) of a user's events in the right stream at most ``within`` after one in the left; state older than that goes."""
    a = left.select(F.col("event_id").alias("left_id"), F.col("user_id").alias("left_user"), F.col("ts").alias("left_ts")).withWatermark("left_ts", DELAY)
    b = right.select(F.col("event_id").alias("right_id"), F.col("user_id").alias("right_user"), F.col("ts").alias("right_ts")).withWatermark("right_ts", DELAY)
    near = (F.col("right_ts") >= F.col("left_ts")) & (F.col("right_ts") <= F.col("left_ts") + F.expr(f"interval {within}"))
    return a.join(b, (F.col("left_user") == F.col("right_user")) & near).select("left_id", "right_id")


def refresh(events: DataFrame) -> DataFrame:
    """(batch, edges, touched, total): after each batch, the distinct user-to-type edges, and a sparse product of ones at the users that
    have a new edge, whose neighbours alone are read again.

    The graph is a table in the shared folder: a batch adds the edges that are new.
    """
    spark, folder, rows = events.sparkSession, folder_for(events.sparkSession), []
    schema = "src long, dst long, w double"

    def merge(batch: DataFrame, number: int) -> None:
        before = [f"{folder}/edges/batch={n}" for n in range(number)]
        known = spark.read.schema(schema).parquet(*before) if before else spark.createDataFrame([], schema)
        fresh = batch.distinct().join(known.select("src", "dst"), ["src", "dst"], "left_anti").withColumn("w", F.lit(1.0))
        fresh.write.mode("overwrite").parquet(f"{folder}/edges/batch={number}")
        graph = spark.read.schema(schema).parquet(*before, f"{folder}/edges/batch={number}")
        touched = spark.read.schema(schema).parquet(f"{folder}/edges/batch={number}").select("src").distinct()
        out = graph.join(touched, "src", "left_semi").groupBy("src").agg(F.sum("w").alias("value"))
        n, total = out.agg(F.count(F.lit(1)), F.coalesce(F.sum("value"), F.lit(0.0))).first()
        rows.append((int(number), graph.count(), n, float(total)))

    edges = events.select(F.col("user_id").alias("src"), F.xxhash64("event_type").alias("dst"))
    _run(edges.writeStream.foreachBatch(merge), folder)
    return spark.createDataFrame(rows, "batch int, edges long, touched long, total double")
