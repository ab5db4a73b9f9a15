"""Streams: detection of new root-paths and windowed counts over events, each with a batch twin of the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.window import Window

from treecorr.functions.store import shared_dir, until_exit
from treecorr.plans import builder


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """A table as a file stream, whether it is one file or a folder of files."""
    batch = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    reader = spark.readStream.schema(batch.schema)
    if any(f.rstrip("/").endswith(f"/{name}.parquet") for f in batch.inputFiles()):
        return reader.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def run_to_end(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Processes all that is there and returns what came out, which executors write to the shared folder batch by batch.

    A batch that is repeated replaces itself.  With ``complete`` the last batch holds everything.
    """
    spark, name = stream.sparkSession, f"out_{uuid.uuid4().hex}"
    path, done = f"{shared_dir(spark)}/{name}", []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch-{number}")
        done[:] = [n for n in done if n != number and mode != "complete"] + [number]

    q = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{shared_dir(spark)}/stream-{name}").foreachBatch(each or keep).start()
    q.awaitTermination()
    if each:
        return spark.range(0).drop("id")
    until_exit(spark, path)
    return spark.read.schema(stream.schema).parquet(*[f"{path}/batch-{n}" for n in done]) if done else spark.createDataFrame([], stream.schema)


def _windowed(rows: DataFrame, window: Column) -> DataFrame:
    return rows.groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("v"))


def _shown(rows: DataFrame) -> DataFrame:
    return rows.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), F.date_format("w.end", "yyyy-MM-dd HH:mm:ss").alias("window_end"), "event_type", "n", "v")


def tumbling(rows: DataFrame, size: str = "1 hour") -> DataFrame:
    return _windowed(rows, F.window("ts", size))


def sliding(rows: DataFrame, size: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    return _windowed(rows, F.window("ts", size, step))


def sessions(rows: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def _timed(rows: DataFrame) -> DataFrame:
    """Watermarks need a time with a zone; plain times are taken in the session's."""
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def with_watermark(rows: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Rows that come later than this behind the newest are dropped from windows."""
    return _timed(rows).withWatermark("ts", late)


def new_paths(leaf_stream: DataFrame, known: list[str]) -> DataFrame:
    """Root-paths that are not known yet, each once; the state holds one key for each path, so it is schema-sized."""
    return leaf_stream.select("path").filter(~F.col("path").isin(*known)).dropDuplicates(["path"])


def refresh_affinity(leaf_stream: DataFrame, folder: str, affinity: DataFrame | None = None, **options) -> DataFrame:
    """Takes in a stream of leaves and keeps an affinity table up with new structure; returns the last table.

    Each micro-batch stores its leaves under its own number, so one that is repeated replaces itself.  Only a batch that
    brings root-paths without an entry costs a build, and that joins only the patterns that touch them; all other scores
    stay as they were stored, as changed values are left to the next full build.
    """
    spark = leaf_stream.sparkSession
    state = {"table": affinity}

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/leaves/batch={number}")
        known = {r["path"] for r in _single_paths(state["table"]).collect()} if state["table"] is not None else set()
        new = {r["path"] for r in batch.select("path").distinct().collect()} - known
        if new:
            leaves = spark.read.schema(batch.schema).parquet(f"{folder}/leaves").select(*batch.columns)
            held = state["table"] if state["table"] is not None else spark.createDataFrame([], builder.AFFINITY)
            made = builder.extend_affinity(spark, held, leaves, new, **options)
            builder.save_affinity(made, f"{folder}/affinity-{number}")
            state["table"] = builder.load_affinity(spark, f"{folder}/affinity-{number}")

    run_to_end(leaf_stream, each=step)
    return state["table"] if state["table"] is not None else spark.createDataFrame([], builder.AFFINITY)


def _single_paths(affinity: DataFrame) -> DataFrame:
    """Root-paths that have an entry of size 1."""
    return affinity.filter("size = 1").select(F.regexp_replace(F.regexp_replace("pattern", "( -1)+$", ""), " ", "/").alias("path"))


def deduplicated(rows: DataFrame, keys: list[str], late: str = "10 minutes") -> DataFrame:
    return _timed(rows).withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def dictionary_join(rows: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Stream rows with what a small static table says about their type."""
    return rows.join(F.broadcast(dictionary), "event_type", "left")


def click_then_purchase(rows: DataFrame, first: str, second: str, within: str = "1 hour") -> DataFrame:
    """Pairs of events of one user, the second within an interval after the first.  Works on streams and on tables."""
    rows = _timed(rows)
    a = rows.filter(F.col("event_type") == first).select(F.col("user_id"), F.col("ts").alias("t1"), F.col("event_id").alias("e1")).withWatermark("t1", "2 hours")
    b = rows.filter(F.col("event_type") == second).select(F.col("user_id").alias("user_2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2")).withWatermark("t2", "2 hours")
    return a.join(b, (F.col("user_id") == F.col("user_2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}"))).select("user_id", "e1", "e2")


def as_of(events: DataFrame, before: str) -> DataFrame:
    """For each event of a type the last earlier event of its user: one window over the user, no range join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return events.withColumn("prior_id", F.last("event_id").over(w)).filter(F.col("event_type") == before).select("event_id", "user_id", "prior_id")


def path_counts(leaf_stream: DataFrame) -> DataFrame:
    """Running number of leaves of each root-path, kept as state: a path is reported whenever its number changes."""

    def count(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"path": [key[0]], "n_leaves": [n]})

    return leaf_stream.groupBy("path").applyInPandasWithState(count, "path string, n_leaves long", "n long", "update", GroupStateTimeout.NoTimeout)


def pair_count_updates(new_counts: DataFrame, stored: DataFrame) -> DataFrame:
    """Adds the term-pair counts of a micro-batch to the stored ones (pattern, w1, w2, c_12)."""
    return stored.unionByName(new_counts).groupBy("pattern", "w1", "w2").agg(F.sum("c_12").alias("c_12"))
