"""Flushing buffered updates: one last update per id, paired with the stored row."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..world import EVERYWHERE, Grid


def collapse(updates: DataFrame, *more: str) -> DataFrame:
    """The last update of each object by (ts, seq): one aggregation with map-side combine."""
    own = [c for c in ("x", "y", "ts", "seq", *more) if c in updates.columns]
    return updates.groupBy("oid").agg(F.max_by(F.struct(*own), F.struct("ts", "seq")).alias("u")).select("oid", "u.*")


def one_each(updates: DataFrame, key: str, point: tuple[str, str]) -> DataFrame:
    """(key, *point): one row an id. The last by (ts, seq), or the largest point where updates carry no time; rows without an id or a coordinate are no update."""
    order = F.struct(*[c for c in ("ts", "seq") if c in updates.columns], *point)
    whole = updates.filter(" and ".join(f"{c} is not null" for c in (key, *point)))
    return whole.groupBy(key).agg(F.max_by(F.struct(*point), order).alias("u")).select(key, "u.*")


def newer(updates: DataFrame, versions: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(updates later than the stored (ver_ts, ver_seq) of their object, late ones)."""
    both = updates.join(versions.select("oid", "ver_ts", "ver_seq"), "oid", "left")
    late = F.coalesce(F.struct("ts", "seq") <= F.struct(F.col("ver_ts").alias("ts"), F.col("ver_seq").alias("seq")), F.lit(False)) & F.col("ver_ts").isNotNull()
    return both.filter(~late).select(*updates.columns), both.filter(late).select(*updates.columns)


def pair(objects: DataFrame, updates: DataFrame, grid: Grid, gone: DataFrame | None = None) -> DataFrame:
    """(oid, x0, y0, x1, y1, cell0, cell1, crossed): old null for new objects, new null for deleted ones.

    The stored side is looked up by id, an equality join; an update without motion is no pair.
    """
    new = updates.select("oid", F.col("x").alias("x1"), F.col("y").alias("y1"))
    if gone is not None:
        new = new.join(gone.select("oid"), "oid", "left_anti").unionByName(gone.select("oid", F.lit(None).cast("long").alias("x1"), F.lit(None).cast("long").alias("y1")))
    both = new.join(objects.select("oid", F.col("x").alias("x0"), F.col("y").alias("y0")).hint("merge"), "oid", "left")
    both = both.filter(~(F.col("x0").eqNullSafe(F.col("x1")) & F.col("y0").eqNullSafe(F.col("y1"))))
    both = both.withColumns({"cell0": F.when(F.col("x0").isNotNull(), grid.cell(F.col("x0"), F.col("y0"))), "cell1": F.when(F.col("x1").isNotNull(), grid.cell(F.col("x1"), F.col("y1")))})
    return both.withColumn("crossed", F.coalesce(F.col("cell0") != F.col("cell1"), F.lit(False)))


def candidates(pairs: DataFrame, region: DataFrame, distinct: bool = False) -> DataFrame:
    """(qid, oid, x0, y0, x1, y1): each pair with the queries registered in its old or new cell, and the underfull ones."""
    cells = F.explode(F.array_distinct(F.array_compact(F.array("cell0", "cell1", F.lit(EVERYWHERE))))).alias("cell")
    found = pairs.select("oid", "x0", "y0", "x1", "y1", cells).join(region, "cell").select("qid", "oid", "x0", "y0", "x1", "y1")
    return found.distinct() if distinct else found


def objects(stored: DataFrame, pairs: DataFrame) -> DataFrame:
    """(oid, x, y) after the flush."""
    new = pairs.filter("x1 is not null").select("oid", F.col("x1").alias("x"), F.col("y1").alias("y"))
    return stored.select("oid", "x", "y").join(pairs.select("oid"), "oid", "left_anti").unionByName(new)
