"""Deterministic motion in closed form, equal in Spark and DuckDB.

An id moves in a step iff its hash says so, in one of 16 directions; positions wrap at the world's edge.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..world import SIZE

#: 16 directions of about 1024 units, counter-clockwise from east.
VECTORS = ((1024, 0), (946, 392), (724, 724), (392, 946), (0, 1024), (-392, 946), (-724, 724), (-946, 392), (-1024, 0), (-946, -392), (-724, -724), (-392, -946), (0, -1024), (392, -946), (724, -724), (946, -392))


@dataclass(frozen=True)
class Motion:
    """pct percent of the ids move speed units in each step."""

    pct: int = 10
    speed: int = 786
    salt: int = 1

    def hash(self, key: str, step: str) -> str:
        return f"(({key} * 7919 + {step} * 104729 + {self.salt} * 1299709) % 1000003)"

    def moved(self, key: str, step: str) -> str:
        return f"({self.hash(key, step)} % 100 < {self.pct})"

    def shift(self, key: str, step: str, axis: int) -> str:
        """Displacement in a step, 0 for ids that stay; // is integer division."""
        way = f"({self.hash(key, step)} // 100 % 16)"
        cases = " ".join(f"WHEN {i} THEN {(self.speed * v[axis] + SIZE * 1024) // 1024 - SIZE}" for i, v in enumerate(VECTORS))
        return f"(CASE WHEN {self.moved(key, step)} THEN CASE {way} {cases} END ELSE 0 END)"

    def place(self, key: str, value: str, axis: int, step: int) -> str:
        """The coordinate after a number of steps."""
        total = " + ".join([value, *(self.shift(key, str(i), axis) for i in range(1, step + 1)), str(step * SIZE)])
        return f"CAST(({total}) % {SIZE} AS BIGINT)"

    def sql(self, points: str, step: int) -> str:
        """DuckDB: (oid, x, y, moved) after a number of steps."""
        moved = self.moved("oid", str(step)) if step else "false"
        return f"SELECT oid, {self.place('oid', 'x', 0, step)} AS x, {self.place('oid', 'y', 1, step)} AS y, {moved} AS moved FROM ({points})"

    def at(self, points: DataFrame, step: int) -> DataFrame:
        """(oid, x, y, moved) after a number of steps, moved in the last of them; no shuffle."""
        expr = lambda text: F.expr(text.replace("//", "div"))
        moved = expr(self.moved("oid", str(step))) if step else F.lit(False)
        return points.select("oid", expr(self.place("oid", "x", 0, step)).alias("x"), expr(self.place("oid", "y", 1, step)).alias("y"), moved.alias("moved"))

    def updates(self, points: DataFrame, step: int) -> DataFrame:
        """(oid, x, y) of the ids that move in a step."""
        return self.at(points, step).filter("moved").drop("moved")

    def positions(self, points: DataFrame, steps: int) -> DataFrame:
        """(oid, step, x, y, moved) of steps 0..steps, by running sums."""
        rows = points.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(steps).cast("long"))).alias("step"))
        expr = lambda axis: F.when(F.col("step") > 0, F.expr(self.shift("oid", "step", axis).replace("//", "div"))).otherwise(0)
        w = Window.partitionBy("oid").orderBy("step")
        there = lambda c, axis: ((F.col(c) + F.sum(expr(axis)).over(w) + F.col("step") * SIZE) % SIZE).alias(c)
        moved = (F.col("step") > 0) & F.expr(self.moved("oid", "step"))
        return rows.select("oid", "step", there("x", 0), there("y", 1), moved.alias("moved"))


def as_queries(points: DataFrame) -> DataFrame:
    return points.withColumnsRenamed({"oid": "qid", "x": "qx", "y": "qy"})
