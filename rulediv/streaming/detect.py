"""Rules over streams: stateless unary rules, pair rules within a time band, dependencies with keyed state, windows of violation rates."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def events_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of a parquet table, one file or a folder of them, with its schema read once from the table."""
    table = spark.read.parquet(path)
    folder, _, name = path.rpartition("/")
    stream = spark.readStream.schema(table.schema).option("maxFilesPerTrigger", files_per_trigger)
    alone = [f.rpartition("/")[2] for f in table.inputFiles()] == [name]
    rows = stream.option("pathGlobFilter", name).parquet(folder) if alone else stream.parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there (availableNow) and return all it wrote.

    In append mode executors write the rows to the shared folder, spark.checkpoint.dir, and no row reaches the driver. Complete mode, which Spark's files do not have, keeps its rows on the driver: it is for few groups, such as windows."""
    spark, name = stream.sparkSession, f"rulediv_{uuid.uuid4().hex}"
    shared = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not shared:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        shared = tempfile.mkdtemp(prefix="rulediv-stream-")
    place = f"{shared.rstrip('/')}/{name}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", place).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{place}-rows").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{place}-rows")
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def unary_violations(stream: DataFrame, body: str, head: str) -> DataFrame:
    """Rows on which the body holds and the head does not; no state."""
    return stream.where(f"({body}) AND NOT coalesce({head}, false)")


def violation_rate(stream: DataFrame, body: str, head: str, window: str, slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Rows under a rule and its violations by tumbling or sliding window."""
    width = F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.withWatermark("ts", late).where(body).groupBy(width.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.count_if(~F.coalesce(F.expr(head), F.lit(False))).alias("bad")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "bad")


def sessions(stream: DataFrame, gap: str, late: str = "10 minutes") -> DataFrame:
    """Events of a user's sessions."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def pair_violations(left: DataFrame, right: DataFrame, minutes: int, late: str = "10 minutes") -> DataFrame:
    """Errors within so many minutes after a purchase of the same user: a stream-stream join whose state the watermarks bound."""
    a = left.where("event_type = 'purchase'").select(F.col("event_id").alias("tid_t"), "user_id", F.col("ts").alias("t_ts")).withWatermark("t_ts", late)
    b = right.where("event_type = 'error'").select(F.col("event_id").alias("tid_s"), F.col("user_id").alias("other"), F.col("ts").alias("s_ts")).withWatermark("s_ts", late)
    return a.join(b, F.expr(f"user_id = other AND s_ts >= t_ts AND s_ts <= t_ts + interval {minutes} minutes")).select("tid_t", "tid_s")


def dependency_violations(stream: DataFrame, key: str, head: str) -> DataFrame:
    """(key, first, found, n): rows whose head value differs from the first one seen of their key. State is one value a key."""

    def run(k, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        first = state.get[0] if state.exists else int(rows[head].iloc[0])
        state.update((first,))
        bad = rows[rows[head] != first]
        counts = bad.groupby(head).size()
        yield pd.DataFrame({"key": [k[0]] * len(counts), "first": [first] * len(counts), "found": counts.index.astype("int64"), "n": counts.to_numpy("int64")})

    return stream.groupBy(key).applyInPandasWithState(run, "key long, first long, found long, n long", "first long", "append", GroupStateTimeout.NoTimeout)
