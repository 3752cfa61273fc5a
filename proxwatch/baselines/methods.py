"""Whole-epoch baselines and ablations: what the shared monitor is compared with."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import L2
from ..operators import shared_join, snapshot, topk
from ..plans.monitor import SharedMonitor
from ..world import Grid
from . import rtree


class UpdatableRTree:
    """The comparison method: objects' updates go into the tree, and every query searches it.

    Where no object moved, the answers of queries that stand still are kept, and only the moved ones search.
    """

    def __init__(self, objects: DataFrame, queries: DataFrame, fanout: int = rtree.FANOUT):
        self.tree, self.queries = rtree.bulk_load(objects, fanout), queries
        self.searched = queries
        self.answers: DataFrame | None = None

    def step(self, object_updates: DataFrame | None = None, query_updates: DataFrame | None = None) -> DataFrame:
        self.tree.trace.clear()
        if object_updates is not None:
            rows = object_updates.select("oid", "x", "y").orderBy("oid").toPandas()  # at most the tree's own size
            self.tree.update(*(rows[c].to_numpy(np.int64) for c in ("oid", "x", "y")))
        before, self.queries = self.answers, moved(self.queries, query_updates)
        self.searched = self.queries
        if object_updates is None and before is not None and query_updates is not None:
            self.searched = self.queries.join(query_updates.select("qid"), "qid", "left_semi")
        found = rtree.knn(self.tree, self.searched)
        if self.searched is not self.queries:
            found = before.join(query_updates.select("qid"), "qid", "left_anti").unionByName(found)
        self.answers = found
        return found

    def io(self) -> dict[str, int]:
        """Page accesses of the last step, updates and searches, after the resident levels and the LRU buffer."""
        return rtree.buffered(self.tree, rtree.traces(self.tree, self.searched)).first().asDict()


def moved(queries: DataFrame, updates: DataFrame | None) -> DataFrame:
    if updates is None:
        return queries
    new = updates.select("qid", F.col("qx").alias("nx"), F.col("qy").alias("ny"))
    return queries.join(new, "qid", "left").select("qid", F.coalesce("nx", "qx").alias("qx"), F.coalesce("ny", "qy").alias("qy"), "k")


def unshared(objects: DataFrame, queries: DataFrame, most_queries: int) -> DataFrame:
    """A plan of its own for every query: each scans the objects, filters and takes its k. The number of queries is bounded."""
    rows = queries.limit(most_queries + 1).collect()
    if len(rows) > most_queries:
        raise ValueError(f"one plan a query is meant for at most {most_queries} queries")
    out = None
    for r in rows:
        d2 = L2.key(F.col("x"), F.col("y"), F.lit(r["qx"]), F.lit(r["qy"]))
        one = topk.one(objects.select(F.lit(r["qid"]).cast("long").alias("qid"), "oid", d2.alias("d2")), r["k"])
        out = one if out is None else out.unionByName(one)
    return out


def numbered(unranked: DataFrame, most: int) -> DataFrame:
    """(qid, rk, oid, d2) of answers that carry no rank."""
    return topk.rank(unranked.withColumn("k", F.lit(most)), most)


def lateral(objects: DataFrame, queries: DataFrame, k: int, grid: Grid = Grid()) -> DataFrame:
    """Per-query top-k as a correlated subquery over each cell within the query's own safe radius; nothing is shared between queries.

    Queries of more neighbours than there are objects have no such radius, and their subquery is over all of them.
    """
    n = objects.count()
    grids = shared_join.ladder(grid, n)
    asked = queries.select("qid", "qx", "qy").withColumn("k", F.lit(k))
    d2 = L2.key(F.col("x"), F.col("y"), F.col("qx").outer(), F.col("qy").outer()).alias("d2")
    if n < k:
        return numbered(asked.lateralJoin(objects.select("oid", d2).orderBy("d2", "oid").limit(k)).select("qid", "oid", "d2"), k)
    out = None
    for g, own in shared_join.bands(snapshot.safe_radius(objects, asked, grids[0]), F.col("reach"), grids):
        held = objects.select("oid", "x", "y", g.cell(F.col("x"), F.col("y")).alias("at"))
        # of bare equal columns Spark takes one for the other, and then pairs every object with every (qx, qy)
        near = held.filter(F.col("at") + 1 == F.col("cell").outer() + 1).select("oid", d2).orderBy("d2", "oid").limit(k)
        found = shared_join.query_cells(own, g).lateralJoin(near).select("qid", "oid", "d2")
        out = found if out is None else out.unionByName(found)
    return numbered(out, k)


def full_shared(objects: DataFrame, queries: DataFrame, grid: Grid, most: int) -> DataFrame:
    """Sharing without increments: all queries anew through the grid."""
    return snapshot.knn_grid(objects, queries, grid, most)


def incremental_unshared(monitor: SharedMonitor, object_updates: DataFrame | None, query_updates: DataFrame | None) -> DataFrame:
    """Increments without sharing: the affected queries' reaches, each answered from the cells under it, which are read for that query alone.

    A query that starts anew has no reach and reads the whole world.
    """
    epoch = monitor.step(object_updates, query_updates)
    world = F.lit(2.0 * monitor.grid.size)
    active = epoch.active.withColumn("reach", F.when(F.col("fresh") == 1, world).otherwise(F.col("reach")))
    grids = shared_join.ladder(monitor.grid, monitor.objects.count())
    return topk.rank(shared_join.near(monitor.objects, active, grids), monitor.most)


def brute(objects: DataFrame, queries: DataFrame, most: int) -> DataFrame:
    return snapshot.knn_brute(objects, queries, most)


def unbuffered(monitor: SharedMonitor, object_updates: DataFrame, most_updates: int = 100) -> DataFrame:
    """No buffer: every update is an epoch of its own, in the order of (ts, seq) where there is time, else of oid. The number of updates is bounded."""
    order = [c for c in ("ts", "seq", "oid") if c in object_updates.columns]
    rows = object_updates.orderBy(*order).limit(most_updates + 1).collect()
    if len(rows) > most_updates:
        raise ValueError(f"one epoch an update is meant for at most {most_updates} updates")
    spark = object_updates.sparkSession
    for r in rows:
        monitor.step(spark.createDataFrame([(r["oid"], r["x"], r["y"])], "oid long, x long, y long"))
    return monitor.answers
