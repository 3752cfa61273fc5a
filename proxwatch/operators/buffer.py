"""Buffering: which updates make an epoch."""

from __future__ import annotations

from datetime import datetime, timedelta

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..world import Grid


def by_interval(updates: DataFrame, seconds: int) -> DataFrame:
    """Epoch numbers by a fixed timer."""
    return updates.withColumn("epoch", F.floor(F.unix_seconds("ts") / seconds).cast("long"))


def by_capacity(objects: DataFrame, queries: DataFrame | None, seconds: int, capacity: int) -> list[tuple[datetime, datetime]]:
    """Epochs (start, end] that end at the timer or when either buffer is full, whichever is first; then the timer restarts.

    Raw entries are counted, before collapsing. Each flush depends on the one before: the sorted entries stream through the
    driver once, a partition at a time, and only the boundaries stay. Without updates for a while the timer still flushes.
    """
    sides = [s.select("ts", "seq", F.lit(i).alias("side")) for i, s in enumerate((objects, queries)) if s is not None]
    every = sides[0] if len(sides) == 1 else sides[0].union(sides[1])
    step = timedelta(seconds=seconds)
    start, last, held, out = None, None, [0, 0], []
    for r in every.filter("ts is not null").orderBy("ts", "seq").select("ts", "side").toLocalIterator():
        ts = r["ts"]
        if start is None:
            start = ts - timedelta(microseconds=1)
        if ts <= start:  # the same instant as the flush before: its entries went with that one
            continue
        while ts > start + step:
            out.append((start, start + step))
            start, held = start + step, [0, 0]
        held[r["side"]] += 1
        last = ts
        if held[r["side"]] == capacity:
            out.append((start, ts))
            start, held = ts, [0, 0]
    if last is not None and start < last:
        out.append((start, start + step))
    return out


def by_interval_then_split(updates: DataFrame, seconds: int, capacity: int) -> DataFrame:
    """Fixed windows cut into chunks of capacity: not the same as by_capacity (the timer does not restart)."""
    w = Window.partitionBy("epoch").orderBy("ts", "seq")
    return by_interval(updates, seconds).withColumn("part", F.floor((F.row_number().over(w) - 1) / capacity).cast("long"))


def cluster(updates: DataFrame, grid: Grid, tiles: int, how: str = "round_robin") -> DataFrame:
    """Updates laid out so that all of a cell land together."""
    placed = updates.withColumn("cell", grid.cell(F.col("x"), F.col("y"))).withColumn("tile", grid.tile(F.col("cell"), tiles, how))
    return placed.repartition("tile").sortWithinPartitions("tile", "cell")


def tumbling(updates: DataFrame, length: str) -> DataFrame:
    w = updates.groupBy(F.window("ts", length)).agg(F.count(F.lit(1)).alias("n_updates"), F.count_distinct("oid").alias("n_objects"))
    return w.select(F.unix_seconds("window.start").alias("start"), "n_updates", "n_objects")


def sliding(updates: DataFrame, length: str, step: str) -> DataFrame:
    w = updates.groupBy(F.window("ts", length, step)).agg(F.count(F.lit(1)).alias("n_updates"), F.count_distinct("oid").alias("n_objects"))
    return w.select(F.unix_seconds("window.start").alias("start"), "n_updates", "n_objects")


def sessions(updates: DataFrame, gap: str) -> DataFrame:
    """Runs of activity of each object, parted by idle gaps."""
    w = updates.groupBy("oid", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n_updates"))
    return w.select("oid", F.unix_seconds("session_window.start").alias("start"), F.unix_seconds("session_window.end").alias("end"), "n_updates")


def trade_off(updates: DataFrame, intervals: tuple[int, ...]) -> DataFrame:
    """(seconds, epochs, updates, collapsed, mean_buffer) of each interval: one pass over the updates for all of them."""
    every = updates.select("oid", "ts", F.explode(F.array(*[F.lit(i).cast("long") for i in intervals])).alias("seconds"))
    held = every.groupBy("seconds", F.floor(F.unix_micros("ts") / (F.col("seconds") * 1_000_000)).alias("epoch"), "oid").agg(F.count(F.lit(1)).alias("n"))
    per = held.groupBy("seconds", "epoch").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("kept"))
    out = per.groupBy("seconds").agg(F.count(F.lit(1)).alias("epochs"), F.sum("n").alias("updates"), F.sum("kept").alias("collapsed"))
    return out.withColumn("mean_buffer", F.round(F.col("collapsed") / F.col("epochs"), 6))


def distinct(updates: DataFrame, grid: Grid) -> DataFrame:
    """(epoch, n_objects, n_cells): exact distinct counts per epoch."""
    return updates.groupBy("epoch").agg(F.count_distinct("oid").alias("n_objects"), F.count_distinct(grid.cell(F.col("x"), F.col("y"))).alias("n_cells"))


def activity(updates: DataFrame, rows: int, seconds: int) -> DataFrame:
    """(oid, seq, last_<rows>, last_day): updates of the object among its last rows, and within the last seconds, itself included."""
    one = Window.partitionBy("oid")
    in_rows = one.orderBy("ts", "seq").rowsBetween(1 - rows, Window.currentRow)
    in_time = one.orderBy(F.unix_micros("ts")).rangeBetween(-seconds * 1_000_000, Window.currentRow)
    return updates.select("oid", "seq", F.count(F.lit(1)).over(in_rows).alias(f"last_{rows}"), F.count(F.lit(1)).over(in_time).alias("last_day"))
