"""SQL surface: views of a monitor, scalar functions and the cells of a disc as a table function."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .plans.monitor import SharedMonitor
from .world import SIZE


class DiscCells:
    """disc_cells(x, y, radius, side): the cells whose rectangle comes within the radius."""

    def eval(self, x: int, y: int, radius: float, side: int) -> Iterator[tuple[int]]:
        w = -(-SIZE // side)
        for cx in range(side):
            dx = max(cx * w - x, x - ((cx + 1) * w - 1), 0)
            for cy in range(side):
                dy = max(cy * w - y, y - ((cy + 1) * w - 1), 0)
                if dx * dx + dy * dy <= radius * radius:
                    yield (cx * side + cy,)


def register(spark: SparkSession, side: int = 36) -> None:
    """Temporary functions pw_dist2(ax, ay, bx, by), pw_cell(x, y) and the table function disc_cells."""
    w = -(-SIZE // side)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pw_dist2(ax BIGINT, ay BIGINT, bx BIGINT, by BIGINT) RETURNS BIGINT RETURN (ax - bx) * (ax - bx) + (ay - by) * (ay - by)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pw_cell(x BIGINT, y BIGINT) RETURNS INT RETURN CAST(LEAST(x DIV {w}, {side - 1}) * {side} + LEAST(y DIV {w}, {side - 1}) AS INT)")
    spark.udtf.register("disc_cells", F.udtf(DiscCells, returnType="cell int"))


def views(monitor: SharedMonitor, prefix: str = "pw") -> None:
    """Views of the monitor's current state: objects, queries, region grid and answers."""
    for name, df in (("objects", monitor.objects), ("queries", monitor.queries), ("region_grid", monitor.region), ("answers", monitor.answers)):
        df.createOrReplaceTempView(f"{prefix}_{name}")
