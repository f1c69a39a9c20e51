"""Pattern counts over streams of trees and events; every query has an end when its input ends (``available now``)."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.functions.registry import matched_codes
from grove.storage import delete, shared_root


def read(spark: SparkSession, path: str, schema=None) -> DataFrame:
    """A file stream with the schema of the files that are there now; ``path`` may be a folder or a pattern of files.

    A ``ts`` column without time zone is taken as UTC, since event time needs an instant.
    """
    schema = schema or spark.read.parquet(path).schema
    stream = spark.readStream.schema(schema).parquet(path)
    if dict(stream.dtypes).get("ts") == "timestamp_ntz":
        stream = stream.withColumn("ts", F.expr("timestamp_micros(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts))"))
    return stream


def event_windows(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events of each type in tumbling or sliding windows; rows later than ``late`` are dropped by the watermark."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.unix_seconds("w.start").alias("start_s"), "event_type", "n")


def distinct_events(events: DataFrame, late: str = "1 hour", keys: tuple[str, ...] = ("event_id",)) -> DataFrame:
    """Each event id, or each combination of ``keys``, once within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(keys))


def session_trees(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """``(doc_id, user_id, start, depths, labels)``: a tree for each session, its events in time order."""
    key = F.coalesce(F.json_object_keys("props")[0], F.lit("none"))
    row = F.struct("ts", "event_id", F.array("event_type", key).alias("pair"))
    by = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id")
    found = by.agg(F.min("event_id").alias("doc_id"), F.sort_array(F.collect_list(row)).alias("rows"))
    labels = F.concat(F.array(F.lit("session")), F.flatten(F.transform("rows", lambda r: r["pair"])))
    depths = F.concat(F.array(F.lit(0)), F.flatten(F.transform("rows", lambda r: F.array(F.lit(1), F.lit(2)))))
    return found.select("doc_id", "user_id", F.col("w.start").alias("start"), depths.alias("depths"), labels.alias("labels"))


def document_counts(trees: DataFrame, codes: list[str], *by) -> DataFrame:
    """Trees that hold each of a fixed set of patterns; exact, since one row is one tree.

    Equal trees of a table are counted first and matched once; a stream has room for one aggregation only. ``by`` names columns.
    """
    if trees.isStreaming:
        trees = trees.withColumn("n", F.lit(1).cast("long"))
    else:
        trees = trees.groupBy(*by, "depths", "labels").agg(F.count(F.lit(1)).alias("n"))
    hit = trees.withColumn("code", F.explode(matched_codes(codes)("depths", "labels")))
    return hit.groupBy(*by, "code").agg(F.sum("n").alias("doc_count"))


def label_weights(events: DataFrame, frequent: DataFrame) -> DataFrame:
    """Events of frequent types with their type's static count: a stream against a small table."""
    return events.join(F.broadcast(frequent), "event_type")


RUNNING = "user_id long, events long, repeats long"


def running_counts(events: DataFrame) -> DataFrame:
    """For each user all events so far, and how often an event has the type of the one before it."""

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, repeats, last = state.get if state.exists else (0, 0, "")
        rows = pd.concat(frames).sort_values(["ts", "event_id"])
        for kind in rows["event_type"]:
            repeats += kind == last
            n, last = n + 1, kind
        state.update((n, repeats, last))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "repeats": [repeats]})

    slim = events.select("user_id", "ts", "event_id", "event_type")
    return slim.groupBy("user_id").applyInPandasWithState(step, RUNNING, "n long, repeats long, last string", "update", "NoTimeout")


def run(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Process all that is there and return the result: for tests and for counts, which are small."""
    spark = stream.sparkSession
    name = f"grove_{uuid.uuid4().hex}"
    where = f"{shared_root(spark)}/grove/stream-{name}"
    query = stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", where).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def run_stored(stream: DataFrame) -> DataFrame:
    """Append all that is there to Parquet files in the shared folder and return them: for results that grow with the input.

    No row goes to the driver. The state is deleted at the end of the input, the files are the caller's.
    """
    spark = stream.sparkSession
    where = f"{shared_root(spark)}/grove/stream-{uuid.uuid4().hex}"
    run_to_files(stream, f"{where}/rows", f"{where}/state")
    delete(spark, f"{where}/state")
    return spark.read.schema(stream.schema).parquet(f"{where}/rows")


#: Later than any event; moves the watermark past all windows.
END = "9999-12-31 00:00:00"


def run_closed(events: DataFrame, build: Callable[[DataFrame], DataFrame], time: str = "ts") -> DataFrame:
    """``build(events)`` appended to Parquet files in the shared folder, windows still open at the end of the input included.

    Append mode gives out a window once the watermark has passed it. When the input is done, a second source gives one row
    with the time ``END`` and nulls, and the same query goes on from its state; that row's own window is never given out.
    """
    spark = events.sparkSession
    where = f"{shared_root(spark)}/grove/stream-{uuid.uuid4().hex}"
    end = spark.range(1).select(*[(F.lit(END) if f.name == time else F.lit(None)).cast(f.dataType).alias(f.name) for f in events.schema])
    end.limit(0).write.parquet(f"{where}/end")
    stream = build(events.unionByName(spark.readStream.schema(events.schema).parquet(f"{where}/end")))
    run_to_files(stream, f"{where}/rows", f"{where}/state")
    end.write.mode("append").parquet(f"{where}/end")
    run_to_files(stream, f"{where}/rows", f"{where}/state")
    delete(spark, f"{where}/state")
    return spark.read.schema(stream.schema).parquet(f"{where}/rows")


def run_to_files(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Append a stream to Parquet files with exactly-once output; ends when the input that is there is done."""
    stream.writeStream.outputMode("append").format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
