"""Streams of events and of edge changes."""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.incremental import MatchState
from ..plans.lineage import shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, late: str = "10 minutes") -> DataFrame:
    """A file stream of events with a watermark (``path``: a folder, or a glob of files)."""
    rows = spark.readStream.schema(EVENTS).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start_us"), "event_type", "n")


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size, step).alias("w")).agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start_us"), "n")


def sessions(events: DataFrame, gap: str = "10 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run what is there to the end (append mode: windows that the watermark has closed) and read the sink back."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/hopmatch/stream-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{where}/out").option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start()
    else:

        def sink(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{where}/out")  # complete mode: each batch replaces the table

        query = stream.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{where}/out")


def deduplicated(events: DataFrame, key: str = "event_id") -> DataFrame:
    """Each event once, as long as copies come within the watermark."""
    return events.dropDuplicatesWithinWatermark([key])


def late_rows(query: StreamingQuery) -> int:
    """Rows that a query's stateful operators dropped as later than the watermark, over its recorded progress."""
    return sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in json.loads(p.json if isinstance(p.json, str) else p.json())["stateOperators"])


def maintain_matches(deltas: DataFrame, start: MatchState, where: str | None = None, on_batch: Callable[[MatchState, int], None] | None = None) -> MatchState:
    """Apply a stream of edge changes (seq, op, src, dst) batch by batch. Each batch's state is written as a folder of its own
    under ``where`` beside the stream's log, and read back from there: a batch that is replayed starts from the state before it
    and ends in the same one, and a restart with the same ``where`` goes on from the last batch that was finished."""
    spark = start.graph.spark
    where = where or f"{shared_dir(spark)}/hopmatch/stream-{uuid.uuid4().hex}"
    files = spark.sparkContext._jvm.org.apache.hadoop.fs
    folder = files.Path(f"{where}/states")
    system = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def done() -> list[int]:
        names = [x.getPath().getName() for x in system.listStatus(folder)] if system.exists(folder) else []
        return sorted(int(n) for n in names if n.isdigit() and system.exists(files.Path(f"{where}/states/{n}/done")))

    def load(number: int) -> MatchState:
        at = f"{where}/states/{number}"
        edges, index, raw = (spark.read.parquet(f"{at}/{part}") for part in ("edges", "index", "raw"))
        return replace(start, graph=start.graph.with_edges(edges), index=index, raw=raw, layers=0)

    def apply(batch: DataFrame, number: int) -> None:
        before = max((k for k in done() if k < number), default=None)
        state = (start if before is None else load(before)).apply(batch.select("seq", "op", "src", "dst")).after
        at = f"{where}/states/{number}"
        for part, df in (("edges", state.graph.plain_edges()), ("index", state.index), ("raw", state.raw)):
            df.write.mode("overwrite").parquet(f"{at}/{part}")
        system.create(files.Path(f"{at}/done"), True).close()
        for old in done()[:-2]:
            system.delete(files.Path(f"{where}/states/{old}"), True)
        if on_batch:
            on_batch(load(number), number)

    query = deltas.writeStream.foreachBatch(apply).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    finished = done()
    return load(finished[-1]) if finished else start
