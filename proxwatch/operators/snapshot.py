"""Answers from nothing: all pairs, or a grid with a radius that provably holds k objects."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import L2, Metric
from ..world import Grid
from . import shared_join, topk

BLOCK = 1 << 18  # objects that one task holds


def knn_brute(objects: DataFrame, queries: DataFrame, most: int, metric: Metric = L2) -> DataFrame:
    """Every query against every block of objects, by no grid and no reach: the oracle.

    In a block the objects stand in the order of x, and those whose x alone is farther than the k-th distance of
    some of the block are not looked at, as they can't be among its k nearest.
    """
    name = metric.name
    blocks = max(1, -(-objects.count() // BLOCK))

    def work(held: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        by_x = np.argsort(held["x"].to_numpy(), kind="stable")
        x, y, oid = (held[c].to_numpy()[by_x] for c in ("x", "y", "oid"))
        n, out = len(x), []

        def keys(lo: int, hi: int, qx: int, qy: int) -> np.ndarray:
            dx, dy = np.abs(x[lo:hi] - qx), np.abs(y[lo:hi] - qy)
            return dx * dx + dy * dy if name == "l2" else dx + dy if name == "l1" else np.maximum(dx, dy)

        for qid, qx, qy, wanted in zip(*(asked[c].tolist() for c in ("qid", "qx", "qy", "k"))):
            k, lo, hi = min(wanted, most, n), 0, n
            if k < 1:
                continue
            at, some = int(np.searchsorted(x, qx)), max(k, 2 * math.isqrt(n * k))
            d2 = keys(max(0, at - some), at + some, qx, qy)
            if len(d2) >= k:
                cut = int(np.partition(d2, k - 1)[k - 1])
                far = math.isqrt(cut) if name == "l2" else cut
                lo, hi = int(np.searchsorted(x, qx - far)), int(np.searchsorted(x, qx + far, "right"))
            d2 = keys(lo, hi, qx, qy)
            own = np.flatnonzero(d2 <= np.partition(d2, k - 1)[k - 1])
            own = own[np.lexsort((oid[lo:hi][own], d2[own]))[:k]]
            out.append(pd.DataFrame({"qid": qid, "k": wanted, "oid": oid[lo:hi][own], "d2": d2[own]}))
        return pd.concat(out) if out else pd.DataFrame({c: np.empty(0, np.int64) for c in ("qid", "k", "oid", "d2")})

    held = objects.select("oid", "x", "y").dropna().withColumn("block", F.pmod(F.xxhash64("oid"), F.lit(blocks)).cast("int"))
    asked = queries.select("qid", "qx", "qy", F.col("k").cast("long").alias("k")).dropna().withColumn("block", F.explode(F.array(*map(F.lit, range(blocks)))))
    return topk.rank(held.groupBy("block").cogroup(asked.groupBy("block")).applyInPandas(work, "qid long, k long, oid long, d2 long"), most)


def ties(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, n_tied): as :func:`topk.ties` of all pairs, by sorting each query's squared distances to all objects."""
    parts = max(1, min(32, objects.count() * queries.count() >> 26))

    def work(held: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        x, y = held["x"].to_numpy(), held["y"].to_numpy()
        out = []
        for qid, qx, qy in zip(*(asked[c].tolist() for c in ("qid", "qx", "qy"))):
            d2 = np.sort((x - qx) ** 2 + (y - qy) ** 2)
            same = d2[1:] == d2[:-1]
            if len(d2):
                out.append((qid, int(np.count_nonzero(np.append(same, False) | np.append(False, same)))))
        return pd.DataFrame(out, columns=["qid", "n_tied"], dtype="int64")

    held = objects.select("x", "y", F.explode(F.array(*map(F.lit, range(parts)))).alias("part"))
    asked = queries.select("qid", "qx", "qy", F.pmod(F.xxhash64("qid"), F.lit(parts)).cast("int").alias("part"))
    return held.groupBy("part").cogroup(asked.groupBy("part")).applyInPandas(work, "qid long, n_tied long")


def histogram(objects: DataFrame, grid: Grid) -> DataFrame:
    """(cx, cy, n) of the cells that hold objects."""
    return objects.groupBy(grid.index(F.col("x")).alias("cx"), grid.index(F.col("y")).alias("cy")).agg(F.count(F.lit(1)).alias("n"))


def safe_radius(objects: DataFrame, queries: DataFrame, grid: Grid, metric: Metric = L2) -> DataFrame:
    """queries + reach: the distance to the far corner of the least block round the query with k objects; null if there are fewer in all.

    A block is 2 x 2 cells, of which the query is nearest to the common corner, and cells double from level to level until one
    holds the world. The counts of all blocks are one aggregation over the cells that hold objects.
    """
    w, side = grid.width, grid.side
    top = (side - 1).bit_length()
    levels = F.explode(F.array(*map(F.lit, range(top + 1)))).alias("level")
    up = histogram(objects, grid).select("cx", "cy", "n", levels).groupBy("level", F.expr("shiftright(cx, level)").alias("cx"), F.expr("shiftright(cy, level)").alias("cy")).agg(F.sum("n").alias("n"))
    block = F.explode(F.array(*[F.struct((F.col("cx") - i).alias("bx"), (F.col("cy") - j).alias("by")) for i in (0, 1) for j in (0, 1)])).alias("b")
    counts = up.select("level", block, "n").groupBy("level", "b.bx", "b.by").agg(F.sum("n").alias("n"))
    wide = F.expr(f"shiftleft({w}, level)")
    first = lambda c: F.least(F.greatest(F.floor((F.col(c) - wide / 2) / wide), F.lit(-1)), F.expr(f"shiftright({side - 1}, level)")).cast("int")
    asked = queries.select("qid", "qx", "qy", "k", levels).withColumns({"bx": first("qx"), "by": first("qy")})
    held = asked.join(counts.hint("merge"), ["level", "bx", "by"]).filter(F.col("n") >= F.col("k"))
    low = lambda c: F.greatest(F.col(c), F.lit(0)) * wide
    end = lambda c: F.least((F.col(c) + 2) * wide, F.lit(side * w)) - 1
    reach = metric.length(metric.farthest(F.col("qx"), F.col("qy"), low("bx"), low("by"), end("bx"), end("by")))
    found = held.groupBy("qid").agg(F.min_by(reach, F.col("level")).alias("reach"))
    return queries.join(found.hint("merge"), "qid", "left")


def knn_grid(objects: DataFrame, queries: DataFrame, grid: Grid, most: int, metric: Metric = L2) -> DataFrame:
    """The same answers as knn_brute from the objects within a safe radius; queries of more neighbours than there are objects read them all."""
    return topk.rank(fresh(objects, queries, grid, most, metric), most)


def fresh(held: DataFrame, queries: DataFrame, grid: Grid, most: int, metric: Metric = L2, n: int | None = None, reaching: DataFrame | None = None) -> DataFrame:
    """Candidates (qid, k, oid, d2) from nothing. most bounds k; n is the number of objects, counted if not given. reaching: queries that have a reach, for the same join."""
    n = held.count() if n is None else n
    grids = shared_join.ladder(grid, n)
    reached = safe_radius(held, queries, grids[0], metric)
    every = reached if reaching is None else reaching.select(*reached.columns).unionByName(reached)
    near = shared_join.near(held, every, grids, metric)
    if n >= most:  # no query wants more objects than there are
        return near
    d2 = metric.key(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"))
    lacking = reached.filter("reach is null").select("qid", "qx", "qy", "k")
    return near.unionByName(lacking.crossJoin(F.broadcast(held.select("oid", "x", "y"))).select("qid", "k", "oid", d2.alias("d2")))  # fewer than most objects


def radii(answers: DataFrame, queries: DataFrame) -> DataFrame:
    """queries + ar2: the k-th distance's key, null where there are fewer than k objects."""
    last = answers.groupBy("qid").agg(F.max("d2").alias("_d2"), F.count(F.lit(1)).alias("_n"))
    kept = [c for c in queries.columns if c != "ar2"]
    return queries.select(*kept).join(last, "qid", "left").withColumn("ar2", F.when(F.col("_n") >= F.col("k"), F.col("_d2"))).select(*kept, "ar2")


def knn_vectors(vectors: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(qid, rk, oid, d2) over float vectors (vec_id, embedding) for a stated query set; d2 in millionths."""
    from ..functions.metrics import vector_l2

    asked = queries.select(F.col("vec_id").alias("qid"), F.col("embedding").alias("q"))
    d2 = F.round(vector_l2(F.col("embedding"), F.col("q")) * 1_000_000).cast("long")
    pairs = asked.crossJoin(vectors.select(F.col("vec_id").alias("oid"), "embedding")).select("qid", F.lit(k).alias("k"), "oid", d2.alias("d2"))
    return topk.rank(pairs, k)
