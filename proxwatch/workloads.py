"""The experiment sweeps on the given tables: one row per sweep point and method."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines import methods
from .cost import counters
from .cost.clock import Meter
from .plans.monitor import SharedMonitor
from .sources import tables
from .sources.motion import Motion, as_queries
from .world import Grid

SCHEMA = "workload string, method string, value double, seconds double, cpu double, io long, evaluated long, differing long, read long, written long, shuffled long"
#: The default numbers of objects and queries: what the experiments to compare with use, where the tables have as many.
OBJECTS, QUERIES = 100_000, 10_000


def setting(spark: SparkSession, sf_dir: str, k: int = 10, objects: float = 1.0, queries: float = 1.0, obj_pct: int = 10, qry_pct: int = 10, speed: int = 786, side: int = 36, most_objects: int = OBJECTS, most_queries: int = QUERIES):
    """Monitor inputs of one sweep point: objects, queries, their updates of one step, and the grid.

    Of orders and customers the first by key, up to the default numbers; objects and queries are the shares of those.
    """

    def first(kind: str, most: int, part: float) -> DataFrame:
        every = tables.objects(spark, sf_dir, kind)
        n = round(min(every.count(), most) * part)
        bound = every.select("oid").orderBy("oid").limit(n).agg(F.max("oid")).first()[0]
        return every.filter(F.col("oid") <= F.lit(-1 if bound is None else bound))

    obj, qry = first("orders", most_objects, objects), first("customer", most_queries, queries)
    moved = Motion(obj_pct, speed, 1).updates(obj, 1) if obj_pct else None
    turned = as_queries(Motion(qry_pct, speed, 2).updates(qry, 1)) if qry_pct else None
    return obj, as_queries(qry).withColumn("k", F.lit(k)), moved, turned, Grid(side)


def point(spark: SparkSession, workload: str, value: float, methods_wanted: Iterable[str] = ("shared", "rtree", "full_shared"), check: bool = False, **over) -> list[tuple]:
    """Rows of SCHEMA for one sweep point.

    Every method starts from written tables and from its own structures for the state before the epoch; seconds and cpu are those
    of the epoch, with all of its answers written. io: modelled pages of the flush and the join, or of tree updates and
    searches after the tree's buffer, for all queries; read, written and shuffled are Spark's own bytes. check counts
    the rows that differ from all pairs of positions.
    """
    sf_dir = over.pop("sf_dir")
    obj, qry, moved, turned, grid = setting(spark, sf_dir, **over)
    obj, qry, moved, turned = (df.persist() if df is not None else None for df in (obj, qry, moved, turned))
    for df in (obj, qry, moved, turned):
        if df is not None:
            df.count()
    most = over.get("k", 10)
    new = obj if moved is None else obj.join(moved.select("oid"), "oid", "left_anti").unionByName(moved)
    now = methods.moved(qry, turned)
    rows = []
    for method in methods_wanted:
        if method == "shared":
            monitor = SharedMonitor(obj, qry, grid, most=most)
            with Meter(spark) as took:
                epoch = monitor.step(moved, turned)  # writes the answers and commits
            answers = monitor.answers
            io = evaluated = 0
            if epoch is not None:
                evaluated = epoch.active.count()
                io = counters.join_io(epoch.active, counters.cell_counts(monitor.objects, grid), grid).first()["io"]
                if epoch.pairs is not None:
                    io += counters.flush_io(epoch.pairs, counters.cell_counts(obj, grid)).first()["io"]
        elif method == "rtree":
            base = methods.UpdatableRTree(obj, qry)
            base.answers = base.step().persist()
            base.answers.count()
            with Meter(spark) as took:
                answers = base.step(moved, turned)
                answers.write.format("noop").mode("overwrite").save()
            evaluated, io = base.searched.count(), base.io()["misses"]
        else:
            with Meter(spark) as took:
                answers = methods.full_shared(new, now, grid, most)
                answers.write.format("noop").mode("overwrite").save()
            evaluated, io = qry.count(), counters.pages(counters.cell_counts(new, grid)).agg(F.sum("pages")).first()[0]
        differing = -1
        if check:
            e = counters.exactness(answers, methods.brute(new, now, most)).first()
            differing = e["missing"] + e["extra"]
        if method == "shared":
            monitor.close()
        rows.append((workload, method, float(value), took.seconds, took.cpu, int(io), int(evaluated), int(differing), took.read, took.written, took.shuffled))
    for df in (obj, qry, moved, turned):
        if df is not None:
            df.unpersist()
    return rows


SWEEPS = {
    "object_count": [("objects", v) for v in (0.2, 0.4, 0.6, 0.8, 1.0)],
    "query_count": [("queries", v) for v in (0.2, 0.4, 0.6, 0.8, 1.0)],
    "static_queries": [("obj_pct", v) for v in (0, 5, 10, 15, 20)],
    "static_objects": [("qry_pct", v) for v in (0, 5, 10, 15, 20)],
    "both_fix_objects": [("qry_pct", v) for v in (0, 5, 10, 15, 20)],
    "both_fix_queries": [("obj_pct", v) for v in (0, 5, 10, 15, 20)],
    "k_sweep": [("k", v) for v in (1, 5, 10, 15, 20, 25, 30)],
    "velocity": [("speed", v) for v in (315, 629, 786, 944, 1258, 1573)],
}
FIXED = {"static_queries": {"qry_pct": 0}, "static_objects": {"obj_pct": 0}}


def sweep(spark: SparkSession, sf_dir: str, name: str, values: Iterable | None = None, **over) -> DataFrame:
    """All points of a named sweep as a table of SCHEMA."""
    rows = []
    for key, v in SWEEPS[name]:
        if values is None or v in values:
            rows += point(spark, name, v, sf_dir=sf_dir, **(FIXED.get(name, {}) | {key: v} | over))
    return spark.createDataFrame(rows, SCHEMA)
