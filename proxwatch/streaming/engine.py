"""The monitor over a stream: every micro-batch is an epoch, and a replayed batch is no work."""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from ..plans.monitor import SharedMonitor
from ..sources import tables
from . import sinks


def update_stream(spark: SparkSession, folder: str, kind: str, max_files: int = 1) -> DataFrame:
    """(oid, x, y, ts, seq) from a folder of Parquet files of a table of events."""
    name, key, x, y, ts, seq, _ = tables.STREAMS[kind]
    raw = spark.readStream.schema(spark.read.parquet(folder).schema).option("maxFilesPerTrigger", max_files).parquet(folder)
    parts = [F.expr(tables.spark_sql(e)).cast("long").alias(n) for e, n in ((key, "oid"), (x, "x"), (y, "y"))]
    return raw.select(*parts, F.expr(ts).cast("timestamp").alias("ts"), F.expr(tables.spark_sql(seq)).cast("long").alias("seq"))


def with_lateness(updates: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return updates.withWatermark("ts", delay)


def dedupe(updates: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Drops repeated deliveries of one update within the watermark."""
    return updates.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["oid", "seq"])


def tumbling(updates: DataFrame, length: str = "1 hour", delay: str = "10 minutes") -> DataFrame:
    """Updates per window, with late data up to the watermark."""
    return updates.withWatermark("ts", delay).groupBy(F.window("ts", length)).agg(F.count(F.lit(1)).alias("n_updates"), F.approx_count_distinct("oid").alias("n_objects"))


def merged(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """One stream of both sides: (side, oid, x, y, ts, seq), side 'o' or 'q'; a query's qid stands in oid."""
    rows = lambda df, side: df.select(F.lit(side).alias("side"), "oid", "x", "y", "ts", "seq")
    return rows(objects, "o").union(rows(queries, "q"))


class Engine:
    """Feeds a monitor from a stream with foreachBatch: a micro-batch is an epoch, committed with all that belongs to it.

    Rows are (oid, x, y, ts, seq) of objects, or :func:`merged` ones of both sides. Each id's last (ts, seq) and the
    counts of late and of unusable rows are committed with the monitor's state under the batch's id. So a batch
    that failed is run again from the state before it, and one that was committed is no work, also
    after a restart over :meth:`SharedMonitor.restore`. sink, if given, gets (answers of the re-evaluated queries, epoch)
    before the commit and may get the same epoch again: sinks replace what they have of it.
    """

    def __init__(self, monitor: SharedMonitor, sink: str | Callable[[DataFrame, int], None] | None = None):
        self.monitor, self.sink = monitor, sinks.parquet(sink) if isinstance(sink, str) else sink

    @property
    def done(self) -> int:
        return self.monitor.epoch

    @property
    def late(self) -> int:
        return self.monitor.meta.get("late", 0)

    @property
    def unusable(self) -> int:
        return self.monitor.meta.get("unusable", 0)

    def batch(self, rows: DataFrame, epoch: int) -> None:
        if epoch <= self.done:
            return
        both = "side" in rows.columns
        rows = rows if both else rows.withColumn("side", F.lit("o"))
        whole, broken = tables.quarantine(rows, "oid", "x", "y", "ts")
        key, order = ["side", "oid"], F.struct("ts", "seq")
        last = whole.groupBy(*key).agg(F.max_by(F.struct("x", "y", "ts", "seq"), order).alias("u")).select(*key, "u.*")
        seen = self.monitor.extra.get("versions")
        if seen is not None:
            last = last.join(seen, key, "left").withColumn("late", F.coalesce(order <= F.struct(F.col("ver_ts").alias("ts"), F.col("ver_seq").alias("seq")), F.lit(False))).select(*key, "x", "y", "ts", "seq", "late")
        else:
            last = last.withColumn("late", F.lit(False))
        last = last.persist()
        try:
            n = last.groupBy("late").count().collect()
            late, bad = sum(r["count"] for r in n if r["late"]), broken.count()
            new = last.filter("not late")
            versions = new.select(*key, F.col("ts").alias("ver_ts"), F.col("seq").alias("ver_seq"))
            if seen is not None:
                versions = seen.join(versions.select(*key), key, "left_anti").unionByName(versions)
            objects = new.filter("side = 'o'").select("oid", "x", "y")
            queries = new.filter("side = 'q'").select(F.col("oid").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy")) if both else None
            publish = (lambda answers: self.sink(answers, epoch)) if self.sink else None
            self.monitor.step(objects, queries, epoch=epoch, extra={"versions": versions}, meta={"late": self.late + late, "unusable": self.unusable + bad}, publish=publish)
        finally:
            last.unpersist()

    def start(self, updates: DataFrame, checkpoint: str, **trigger) -> StreamingQuery:
        """trigger: availableNow=True or processingTime='30 seconds'."""
        return updates.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


class LastPosition(StatefulProcessor):
    """Keeps an object's latest (ts, seq) and position; late updates change nothing."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("last", "ts timestamp, seq long, x long, y long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        best = self.state.get() if self.state.exists() else None
        for pdf in rows:
            for r in pdf.sort_values(["ts", "seq"]).itertuples():
                if best is None or (r.ts.to_pydatetime(), r.seq) > (best[0], best[1]):
                    best = (r.ts.to_pydatetime(), int(r.seq), int(r.x), int(r.y))
        self.state.update(best)
        yield pd.DataFrame({"oid": [key[0]], "x": [best[2]], "y": [best[3]]})

    def close(self) -> None:
        pass


def last_position(updates: DataFrame) -> DataFrame:
    """(oid, x, y) per object and micro-batch, from keyed state."""
    return updates.groupBy("oid").transformWithStateInPandas(statefulProcessor=LastPosition(), outputStructType="oid long, x long, y long", outputMode="Update", timeMode="None")


class _Slice(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _ReplayReader(DataSourceStreamReader):
    def __init__(self, options: dict):
        self.rows, self.per, self.at = json.loads(options["rows"]), int(options.get("per_batch", 100)), 0

    def initialOffset(self) -> dict:
        return {"at": 0}

    def latestOffset(self) -> dict:
        self.at = min(len(self.rows), self.at + self.per)
        return {"at": self.at}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        return [_Slice(start["at"], end["at"])]

    def read(self, partition: _Slice) -> Iterator[tuple]:
        for r in self.rows[partition.first : partition.last]:
            yield tuple(r)

    def commit(self, end: dict) -> None:
        pass


class ReplaySource(DataSource):
    """A stream that replays a short list of (oid, x, y, seq) rows, per_batch a trigger: for soak tests and demonstrations."""

    @classmethod
    def name(cls) -> str:
        return "replay_updates"

    def schema(self) -> str:
        return "oid long, x long, y long, seq long"

    def streamReader(self, schema) -> _ReplayReader:
        return _ReplayReader(self.options)


def stream_name(prefix: str = "updates") -> str:
    return f"{prefix}_{uuid.uuid4().hex[:8]}"
