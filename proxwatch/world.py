"""The square world and its grids: cells, tiles and the cells under a disc."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .functions.metrics import L2, Metric

SIZE = 1 << 20
EVERYWHERE = -1  # the cell of region-grid rows that any update concerns


@dataclass(frozen=True)
class Grid:
    """side x side cells over a world of size x size units; cells count the x index first."""

    side: int = 36
    size: int = SIZE

    @property
    def width(self) -> int:
        return -(-self.size // self.side)

    def index(self, v: Column) -> Column:
        """The cell index of a coordinate along one axis."""
        at = F.floor(v / F.lit(self.width)).cast("int")
        return F.least(F.greatest(at, F.lit(0)), F.lit(self.side - 1))

    def cell(self, x: Column, y: Column) -> Column:
        return (self.index(x) * self.side + self.index(y)).cast("int")

    def tile(self, cell: Column, tiles: int, how: str = "round_robin") -> Column:
        """Tile of a cell: neighbours apart by turns or by hash, or blocks of neighbours together."""
        if how == "round_robin":
            return F.pmod(cell, F.lit(tiles)).cast("int")
        if how == "hash":
            return F.pmod(F.xxhash64(cell), F.lit(tiles)).cast("int")
        if how == "block":
            per = max(1, round((self.side * self.side / tiles) ** 0.5))
            across = -(-self.side // per)
            return (F.floor(F.floor(cell / self.side) / per) * across + F.floor(cell % self.side / per)).cast("int")
        raise ValueError(how)

    def _span(self, v: Column, radius: Column) -> tuple[Column, Column]:
        """First and last cell index that a disc may reach along an axis."""
        far = self.side * self.width - 1
        return self.index(F.greatest(v - radius - 1, F.lit(0))), self.index(F.least(v + radius + 1, F.lit(far)))

    def _gap(self, cx: Column, cy: Column, x: Column, y: Column, metric: Metric) -> Column:
        """The least key from (x, y) to a cell."""
        w, far = self.width, self.side * self.width - 1
        end = lambda c: F.when(c == self.side - 1, far).otherwise((c + 1) * w - 1)
        return metric.rectangle(x, y, cx * w, cy * w, end(cx), end(cy))

    def cover(self, x: Column, y: Column, radius: Column, metric: Metric = L2, limit: Column | None = None) -> Column:
        """Sorted cells whose rectangle comes within radius of (x, y); the wildcard cell where radius is null.

        limit: the exact key of the radius, where it is known. As an expression, for SQL; :meth:`spread` is the faster form for tables.
        """
        limit = metric.bound(radius) if limit is None else limit
        near = lambda c: self._gap(F.floor(c / self.side), c % self.side, x, y, metric) <= limit
        block = F.flatten(F.transform(F.sequence(*self._span(x, radius)), lambda cx: F.transform(F.sequence(*self._span(y, radius)), lambda cy: (cx * self.side + cy).cast("int"))))
        return F.when(radius.isNull(), F.array(F.lit(EVERYWHERE))).otherwise(F.filter(block, near))

    def spread(self, rows: DataFrame, x: str, y: str, radius: Column, metric: Metric = L2, limit: Column | None = None) -> DataFrame:
        """rows + cell, a row for each cell of the cover: two generators and a filter, all within code generation."""
        own = rows.columns
        rows = rows.withColumn("cover_r", radius)
        r = F.col("cover_r")
        rows = rows.withColumn("cover_most", metric.bound(r) if limit is None else limit)
        line = lambda v: F.when(r.isNull(), F.array(F.lit(0))).otherwise(F.sequence(*self._span(F.col(v), r)))
        rows = rows.withColumn("cover_x", F.explode(line(x))).withColumn("cover_y", F.explode(line(y)))
        cx, cy = F.col("cover_x"), F.col("cover_y")
        near = r.isNull() | (self._gap(cx, cy, F.col(x), F.col(y), metric) <= F.col("cover_most"))
        return rows.filter(near).select(*own, F.when(r.isNull(), F.lit(EVERYWHERE)).otherwise(cx * self.side + cy).cast("int").alias("cell"))
