"""One join for all queries: the cells under every reach, against the objects of those cells."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import L2, Metric
from ..world import EVERYWHERE, Grid

#: Objects of an average cell of the finest grid of a search, the factor between its grids, and the cells that a reach may span on all but the coarsest.
FILL, FACTOR, SPAN = 4, 6, 3
#: Points of a block of a band join, and its strips at most.
BAND, STRIPS = 1 << 14, 4096
#: Cells of the finest grid along a block of a search, the objects of a part of a block, and the candidates that a task compares at once.
EDGE, PART, CHUNK = 32, 1 << 14, 1 << 20


def query_cells(active: DataFrame, grid: Grid, metric: Metric = L2, radius: str = "reach") -> DataFrame:
    """active exploded to the cells within its radius."""
    return grid.spread(active, "qx", "qy", F.col(radius), metric)


def candidates(objects: DataFrame, active: DataFrame, grid: Grid, metric: Metric = L2) -> DataFrame:
    """(qid, k, oid, d2) of the objects within each active query's reach; objects carry their cell.

    Each object is read once, whatever the number of queries. The join is an equality on the cell, so
    Spark broadcasts the query cells or deals both sides by cell (and splits hot cells), as their sizes suggest.
    """
    return within(objects, query_cells(active.select("qid", "qx", "qy", "k", "reach"), grid, metric), metric)


def within(objects: DataFrame, cells: DataFrame, metric: Metric = L2) -> DataFrame:
    """(qid, k, oid, d2) from the cells under the reaches, of the objects that are within them."""
    d2 = metric.key(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"))
    return objects.join(cells, "cell").withColumn("d2", d2).filter(F.col("d2") <= metric.bound(F.col("reach"))).select("qid", "k", "oid", "d2")


def ladder(grid: Grid, n: int) -> list[Grid]:
    """The grids of a search among n objects, finest first, down to the given one: cells of a fixed grid hold ever more objects as tables grow."""
    side, out = min(4096, grid.size, math.isqrt(n // FILL)), []
    while side >= 2 * grid.side:
        out.append(Grid(side, grid.size))
        side //= FACTOR
    return [*out, grid]


def bands(rows: DataFrame, radius: Column, grids: list[Grid]) -> list[tuple[Grid, DataFrame]]:
    """Each row once, beside the finest grid on which its radius spans few cells. Rows without a radius are left out."""
    out, low = [], F.lit(-1.0)
    for g in grids[:-1]:
        high = F.lit(float(SPAN * g.width))
        out.append((g, rows.filter((radius > low) & (radius <= high))))
        low = high
    return [*out, (grids[-1], rows.filter(radius > low))]


def near(objects: DataFrame, active: DataFrame, grids: list[Grid], metric: Metric = L2) -> DataFrame:
    """(qid, k, oid, d2) of objects within each active query's reach: its k nearest of every block that the reach touches, among which are the nearest of all.

    Blocks are EDGE x EDGE cells of the finest grid, and those of more than PART objects are dealt in parts. A task sees a part's objects, which it
    holds in columns and these in the order of y, and then its queries in batches, so it holds no more than a part and CHUNK candidates.
    """
    name, wide, chunk = metric.name, grids[0].width, CHUNK
    schema = pa.schema([(c, pa.int64()) for c in ("qid", "k", "oid", "d2")])

    def indexed(pieces: list[tuple]) -> tuple:
        oid, void, x, y = (np.concatenate(c) for c in zip(*pieces))
        col, low = x // wide, int(y.min())
        first, last, stride = int(col.min()), int(col.max()), int(y.max()) - low + 2
        at = (col - first) * stride + (y - low)
        order = np.argsort(at, kind="stable")
        return oid[order], void[order], x[order], y[order], at[order], first, last, low, stride

    def search(index: tuple, qid, qx, qy, k, reach, bound) -> Iterator[pa.RecordBatch]:
        oid, void, x, y, at, first, last, low, stride = index
        r = np.minimum(reach, 3e9).astype(np.int64) + 1
        c0, c1 = np.maximum((qx - r) // wide, first), np.minimum((qx + r) // wide, last)
        wants = np.where(k > 0, np.maximum(c1 - c0 + 1, 0), 0)
        q = np.repeat(np.arange(len(qid)), wants)
        col = np.arange(len(q)) - np.repeat(np.cumsum(wants) - wants - c0, wants)
        gap = np.maximum(np.maximum(col * wide - qx[q], qx[q] - (col * wide + wide - 1)), 0)
        high = np.sqrt(np.maximum(r[q] * r[q] - gap * gap, 0)).astype(np.int64) + 1 if name == "l2" else r[q]
        end = lambda v: np.searchsorted(at, (col - first) * stride + np.clip(v - low, 0, stride - 1))
        lo = end(qy[q] - high)
        n = end(qy[q] + high + 1) - lo
        seen = np.cumsum(np.bincount(q, n, len(qid)).astype(np.int64))
        start = 0
        while start < len(qid):
            stop = max(start + 1, int(np.searchsorted(seen, (seen[start - 1] if start else 0) + chunk, "right")))
            p0, p1 = np.searchsorted(q, (start, stop))
            m = n[p0:p1]
            who = np.repeat(q[p0:p1], m)
            i = np.arange(len(who)) + np.repeat(lo[p0:p1] - np.cumsum(m) + m, m)
            dx, dy = np.abs(x[i] - qx[who]), np.abs(y[i] - qy[who])
            d2 = dx * dx + dy * dy if name == "l2" else dx + dy if name == "l1" else np.maximum(dx, dy)
            own = np.flatnonzero(d2 <= bound[who])
            who, i, d2 = who[own], i[own], d2[own]
            bits = int(d2.max()).bit_length() if len(d2) else 0
            if bits + (stop - start).bit_length() < 63:  # what is beyond the k-th distance goes before ids are compared
                packed = (who - start << bits) | d2
                begin = np.searchsorted(who, np.arange(start, stop + 1))
                some = np.diff(begin) > 0
                most = np.zeros(stop - start, np.int64)
                most[some] = np.sort(packed)[(begin[:-1] + np.minimum(k[start:stop], np.diff(begin)) - 1)[some]]
                own = np.flatnonzero(packed <= most[who - start])
                who, i, d2 = who[own], i[own], d2[own]
            order = np.lexsort((oid[i], ~void[i], d2, who))
            who, i, d2 = who[order], i[order], d2[order]
            own = np.flatnonzero(np.arange(len(who)) - np.searchsorted(who, who) < k[who])
            who, i, d2 = who[own], i[own], d2[own]
            if len(who):
                yield pa.RecordBatch.from_arrays([pa.array(qid[who]), pa.array(k[who]), pa.array(oid[i], mask=void[i]), pa.array(d2)], schema=schema)
            start = stop

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, pieces, index = None, [], None
        for batch in batches:
            at, asks, x, y, k, bound = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("at", "asks", "x", "y", "k", "bound"))
            reach, void = batch.column("reach").to_numpy(zero_copy_only=False), batch.column("id").is_null().to_numpy(zero_copy_only=False)
            ids = batch.column("id").fill_null(0).to_numpy(zero_copy_only=False)
            cuts = (np.flatnonzero((at[1:] != at[:-1]) | (asks[1:] != asks[:-1])) + 1).tolist()
            for lo, hi in zip([0, *cuts], [*cuts, len(at)]):
                if hi > lo and not asks[lo]:
                    if at[lo] != now:
                        now, pieces = at[lo], []
                    pieces.append((ids[lo:hi], void[lo:hi], x[lo:hi], y[lo:hi]))
                    index = None
                elif hi > lo and at[lo] == now:
                    index = index or indexed(pieces)
                    yield from search(index, *(c[lo:hi] for c in (ids, x, y, k, reach, bound)))

    blocks = Grid(max(1, grids[0].side // EDGE), grids[0].size)
    held = objects.select(F.col("oid").alias("id"), "x", "y").dropna(subset=["x", "y"]).withColumn("cell", blocks.cell(F.col("x"), F.col("y")))
    parts = F.broadcast(held.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / PART).cast("long").alias("parts")))
    place = lambda part: (F.shiftleft(F.col("cell").cast("long"), 32) + part).alias("at")
    held = held.join(parts, "cell").select(place(F.pmod(F.xxhash64("id"), F.col("parts"))), F.lit(False).alias("asks"), "id", "x", "y", F.lit(0).cast("long").alias("k"), F.lit(0.0).alias("reach"), F.lit(0).cast("long").alias("bound"))
    asked = query_cells(active.select("qid", "qx", "qy", "k", "reach").dropna(), blocks, metric).join(parts, "cell")
    asked = asked.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    asked = asked.select(place(F.col("part")), F.lit(True).alias("asks"), F.col("qid").alias("id"), F.col("qx").alias("x"), F.col("qy").alias("y"), F.col("k").cast("long").alias("k"), "reach", metric.bound(F.col("reach")).alias("bound"))
    return held.unionByName(asked).repartition("at").sortWithinPartitions("at", "asks").mapInArrow(work, "qid long, k long, oid long, d2 long")


def range_join(points: DataFrame, discs: DataFrame, grid: Grid, metric: Metric = L2, rewrite: bool = True) -> DataFrame:
    """(qid, oid, d2) of the points within each disc's ``radius`` (long); rewrite=False takes no grid: :func:`band_join`."""
    if not rewrite:
        return band_join(points, discs, grid.size, metric)
    d2 = metric.key(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"))
    limit = metric.key(F.col("radius"), F.lit(0), F.lit(0), F.lit(0))
    both = points.withColumn("cell", grid.cell(F.col("x"), F.col("y"))).join(query_cells(discs, grid, metric, "radius"), "cell")
    return both.withColumn("d2", d2).filter(F.col("d2") <= limit).select("qid", "oid", "d2")


def band_join(points: DataFrame, discs: DataFrame, size: int, metric: Metric = L2) -> DataFrame:
    """The theta join by inequalities: strips of x, points of a strip in the order of y, and of those the ones between a disc's ends compared.

    Strips are half the largest radius wide. A strip's points are dealt into blocks of at most about BAND, which each meet all discs that
    reach the strip, so no task holds more than a block's points, however many lie on one x.
    """
    name = metric.name
    most = discs.agg(F.max(F.abs("radius"))).first()[0] or 0
    width = max(int(most) // 2, size // STRIPS, 1)
    strip = lambda c: F.floor(c / F.lit(width))

    def work(held: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        by_y = np.argsort(held["y"].to_numpy(), kind="stable")
        x, y, oid = (held[c].to_numpy()[by_y] for c in ("x", "y", "oid"))
        qid, qx, qy, radius = (asked[c].to_numpy() for c in ("qid", "qx", "qy", "radius"))
        first, last = np.searchsorted(y, qy - radius), np.searchsorted(y, qy + radius, "right")
        found, keys = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for lo, hi, ax, ay, r in zip(first.tolist(), last.tolist(), qx.tolist(), qy.tolist(), radius.tolist()):
            dx, dy = np.abs(x[lo:hi] - ax), np.abs(y[lo:hi] - ay)
            d = dx * dx + dy * dy if name == "l2" else dx + dy if name == "l1" else np.maximum(dx, dy)
            own = np.flatnonzero(d <= (r * r if name == "l2" else r))
            found.append(own + lo)
            keys.append(d[own])
        asking = np.repeat(qid, [len(f) for f in found[1:]])
        return pd.DataFrame({"qid": asking, "oid": oid[np.concatenate(found)], "d2": np.concatenate(keys)})

    held = points.select("oid", "x", "y").dropna().withColumn("strip", strip(F.col("x")))
    blocks = F.broadcast(held.groupBy("strip").agg(F.ceil(F.count(F.lit(1)) / BAND).alias("blocks")))
    held = held.join(blocks, "strip").withColumn("block", F.pmod(F.xxhash64("oid"), F.col("blocks"))).drop("blocks")
    asked = discs.select("qid", "qx", "qy", F.abs("radius").alias("radius")).dropna()
    reached = asked.withColumn("strip", F.explode(F.sequence(strip(F.col("qx") - F.col("radius")), strip(F.col("qx") + F.col("radius")))))
    reached = reached.join(blocks, "strip").withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))).drop("blocks")
    return held.groupBy("strip", "block").cogroup(reached.groupBy("strip", "block")).applyInPandas(work, "qid long, oid long, d2 long")


def window_query(points: DataFrame, windows: DataFrame, grid: Grid) -> DataFrame:
    """(qid, oid) of the points inside each rectangle (x0, y0, x1, y1), borders included."""
    span = lambda lo, hi: F.sequence(grid.index(F.col(lo)), grid.index(F.col(hi)))
    cells = windows.withColumn("cx", F.explode(span("x0", "x1"))).withColumn("cell", F.explode(F.transform(span("y0", "y1"), lambda cy: (F.col("cx") * grid.side + cy).cast("int")))).drop("cx")
    inside = F.col("x").between(F.col("x0"), F.col("x1")) & F.col("y").between(F.col("y0"), F.col("y1"))
    return points.withColumn("cell", grid.cell(F.col("x"), F.col("y"))).join(cells, "cell").filter(inside).select("qid", "oid")


def region_grid(queries: DataFrame, grid: Grid, metric: Metric = L2) -> DataFrame:
    """(cell, qid) of the cells under each query's answer disc; underfull queries stand in the wildcard cell."""
    radius = F.when(F.col("ar2").isNotNull(), metric.length(F.col("ar2")))
    return grid.spread(queries.select("qid", "qx", "qy", "ar2"), "qx", "qy", radius, metric, F.col("ar2")).select("cell", "qid")


def grid_lists(region: DataFrame) -> DataFrame:
    """(cell, qids): the region grid as a sorted list per cell."""
    return region.filter(F.col("cell") != EVERYWHERE).groupBy("cell").agg(F.sort_array(F.collect_list("qid")).alias("qids"))
