"""One query, one epoch: the incremental method without sharing."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import L2
from ..world import Grid
from . import topk


@dataclass(frozen=True)
class Query:
    qid: int
    x: int
    y: int
    k: int
    ar2: int | None


@dataclass(frozen=True)
class Step:
    query: Query
    reach: float | None  # None: nothing disturbed the query
    answer: DataFrame | None


def step(objects_now: DataFrame, pairs: DataFrame | None, query: Query, moved_to: tuple[int, int] | None = None, grid: Grid = Grid()) -> Step:
    """pairs: (x0, y0, x1, y1) of moved objects; objects_now carry their cell. A quiet query launches no probe."""
    ar = math.sqrt(query.ar2) if query.ar2 is not None else None
    wants, hit = 0.0, query.ar2 is None
    if pairs is not None and ar is not None:
        d0, d1 = (L2.key(F.col(x), F.col(y), F.lit(query.x), F.lit(query.y)) for x, y in (("x0", "y0"), ("x1", "y1")))
        here, there = F.coalesce(d1 <= query.ar2, F.lit(False)), F.coalesce(d0 <= query.ar2, F.lit(False))
        row = pairs.filter(here | there).agg(F.max(F.when(here, F.lit(query.ar2)).otherwise(d1)).alias("m"), F.max(F.col("x1").isNull()).alias("gone")).first()
        if row["gone"]:  # a member was deleted: no reach from the past covers the new answer
            ar, hit = None, True
        elif row["m"] is not None:
            wants, hit = math.sqrt(row["m"]), True
    x, y = moved_to or (query.x, query.y)
    move = math.hypot(x - query.x, y - query.y)
    if move and ar is not None:
        wants, hit = max(wants, ar) + move, True
    if not hit:
        return Step(query, None, None)
    d2 = L2.key(F.col("x"), F.col("y"), F.lit(x), F.lit(y))
    near = objects_now
    if ar is not None:
        lo_x, hi_x, lo_y, hi_y = (min(grid.side - 1, max(0, math.floor(v / grid.width))) for v in (x - wants - 1, x + wants + 1, y - wants - 1, y + wants + 1))
        cells = [cx * grid.side + cy for cx in range(lo_x, hi_x + 1) for cy in range(lo_y, hi_y + 1)]
        near = near.filter(F.col("cell").isin(cells))  # literals: partitions and row groups are pruned
        near = near.filter(d2 <= math.floor(wants * wants * (1 + 1e-9)))
    answer = topk.one(near.select(F.lit(query.qid).cast("long").alias("qid"), "oid", d2.alias("d2")), query.k)
    return Step(Query(query.qid, x, y, query.k, None), wants if ar is not None else None, answer)
