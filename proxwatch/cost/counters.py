"""Measured counterparts of the cost model, from an epoch's own tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.metrics import L2, Metric
from ..operators import shared_join
from ..plans.monitor import Epoch
from ..world import EVERYWHERE, Grid

PER_PAGE = 256


def cell_counts(objects: DataFrame, grid: Grid) -> DataFrame:
    return objects.groupBy(grid.cell(F.col("x"), F.col("y")).alias("cell")).agg(F.count(F.lit(1)).alias("n"))


def pages(counts: DataFrame, per_page: int = PER_PAGE) -> DataFrame:
    return counts.withColumn("pages", F.ceil(F.col("n") / per_page))


def grid_pages(objects: DataFrame, sides: tuple[int, ...], per_page: int = PER_PAGE, empty: bool = False) -> DataFrame:
    """(side, pages, cells, mean_pages) for each grid size: one pass, one aggregation for all sizes.

    Of the cells that hold objects; empty=True counts a page for every other cell as well, as the cost model does.
    """
    every = objects.select("x", "y", F.explode(F.array(*map(F.lit, sides))).alias("side"))
    grids = {s: Grid(s) for s in sides}
    cell = F.coalesce(*[F.when(F.col("side") == s, g.cell(F.col("x"), F.col("y"))) for s, g in grids.items()])
    per = every.groupBy("side", cell.alias("cell")).agg(F.count(F.lit(1)).alias("n")).withColumn("pages", F.ceil(F.col("n") / per_page))
    out = per.groupBy(F.col("side").cast("long").alias("side")).agg(F.sum("pages").alias("pages"), F.count(F.lit(1)).alias("cells"))
    if empty:
        out = out.select("side", (F.col("pages") + F.col("side") * F.col("side") - F.col("cells")).alias("pages"), (F.col("side") * F.col("side")).alias("cells"))
    return out.withColumn("mean_pages", F.round(F.col("pages") / F.col("cells"), 6))


def best_side(sweep: DataFrame, tolerance: float = 0.05) -> DataFrame:
    """The least side whose non-empty cells fill about one page."""
    return sweep.filter(F.col("mean_pages") <= 1 + tolerance).agg(F.min("side").alias("side"))


def flush_io(pairs: DataFrame, counts: DataFrame, per_page: int = PER_PAGE, once: bool = False) -> DataFrame:
    """(cells, crossers, io): read and write every cell with an update, and a crosser's old cell (once: each old cell once)."""
    paged = pages(counts, per_page)
    touched = pairs.select(F.col("cell1").alias("cell")).filter("cell is not null").distinct().join(paged, "cell", "left").agg(F.count(F.lit(1)).alias("cells"), F.sum(F.coalesce("pages", F.lit(1))).alias("p"))
    old = pairs.filter("crossed").select(F.col("cell0").alias("cell"))
    crossers = (old.distinct() if once else old).join(paged, "cell", "left").agg(F.count(F.lit(1)).alias("crossers"), F.coalesce(F.sum("pages"), F.lit(0)).alias("q"))
    return touched.crossJoin(crossers).select("cells", "crossers", (2 * F.coalesce("p", F.lit(0)) + 2 * F.col("q")).cast("long").alias("io"))  # one row each


def join_io(active: DataFrame, counts: DataFrame, grid: Grid, per_page: int = PER_PAGE, metric: Metric = L2) -> DataFrame:
    """(cells, io): pages of the distinct cells under any active reach, each read once."""
    cells = shared_join.query_cells(active.filter("reach is not null"), grid, metric).select("cell").distinct()
    return cells.join(pages(counts, per_page), "cell").agg(F.count(F.lit(1)).alias("cells"), F.coalesce(F.sum("pages"), F.lit(0)).cast("long").alias("io"))


def unshared_io(active: DataFrame, counts: DataFrame, grid: Grid, per_page: int = PER_PAGE, metric: Metric = L2) -> DataFrame:
    """(cells, io): the same cells read once for every query."""
    cells = shared_join.query_cells(active.filter("reach is not null"), grid, metric).select("qid", "cell")
    return cells.join(pages(counts, per_page), "cell").agg(F.count(F.lit(1)).alias("cells"), F.coalesce(F.sum("pages"), F.lit(0)).cast("long").alias("io"))


def parameters(epoch: Epoch, region: DataFrame, grid: Grid, metric: Metric = L2) -> DataFrame:
    """(n_updates, crossing share, cells updated, mean cells of reaches and of answers) of an epoch, each rounded to 6 places."""
    moved = epoch.pairs.agg(F.count(F.lit(1)).alias("n_updates"), F.round(F.avg(F.col("crossed").cast("int")), 6).alias("crossing"), F.count_distinct("cell1").alias("cells_updated"))
    reach = shared_join.query_cells(epoch.active.filter("reach is not null"), grid, metric).groupBy("qid").count().agg(F.round(F.avg("count"), 6).alias("reach_cells"))
    answer = region.filter(F.col("cell") != EVERYWHERE).groupBy("qid").count().agg(F.round(F.avg("count"), 6).alias("answer_cells"))
    return moved.crossJoin(reach).crossJoin(answer)  # one row each


def work(epoch: Epoch, n_queries: DataFrame) -> DataFrame:
    """(queries, evaluated, skipped) of an epoch."""
    every, active = n_queries.agg(F.count(F.lit(1)).alias("queries")), epoch.active.agg(F.count(F.lit(1)).alias("evaluated"))
    return every.crossJoin(active).select("queries", "evaluated", (F.col("queries") - F.col("evaluated")).alias("skipped"))


def pairs(epoch: Epoch, region: DataFrame, objects: DataFrame, grid: Grid, metric: Metric = L2) -> DataFrame:
    """(flush_pairs, probed_pairs, candidates) of an epoch: moved objects with the queries registered in their cells, objects with the queries whose
    reach covers their cell, and those of them within the reach. region is the one before the epoch, objects those after it.
    """
    from ..operators import flush

    held = objects.withColumn("cell", grid.cell(F.col("x"), F.col("y")))
    near = epoch.active.filter("reach is not null")
    under = shared_join.query_cells(near, grid, metric).groupBy("cell").agg(F.count(F.lit(1)).alias("queries"))
    seen = flush.candidates(epoch.pairs, region).agg(F.count(F.lit(1)).alias("flush_pairs"))
    probed = cell_counts(objects, grid).join(under, "cell").agg(F.coalesce(F.sum(F.col("n") * F.col("queries")), F.lit(0)).cast("long").alias("probed_pairs"))
    found = shared_join.candidates(held, near, grid, metric).agg(F.count(F.lit(1)).alias("candidates"))
    return seen.crossJoin(probed).crossJoin(found)  # one row each


def exactness(a: DataFrame, b: DataFrame) -> DataFrame:
    """(missing, extra): rows of b that a lacks and rows of a that b lacks."""
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(b.exceptAll(a), "missing").crossJoin(count(a.exceptAll(b), "extra"))


def velocity(moves: DataFrame, grid: Grid) -> DataFrame:
    """(oid, n_moves, path2, crossings) per object: squared steps and changes of cell between successive updates."""
    w = Window.partitionBy("oid").orderBy("ts", "seq")
    rows = moves.withColumns({"x0": F.lag("x").over(w), "y0": F.lag("y").over(w)}).filter("x0 is not null")
    crossed = (grid.cell(F.col("x"), F.col("y")) != grid.cell(F.col("x0"), F.col("y0"))).cast("long")
    return rows.groupBy("oid").agg(F.count(F.lit(1)).alias("n_moves"), F.sum(L2.key(F.col("x"), F.col("y"), F.col("x0"), F.col("y0"))).alias("path2"), F.sum(crossed).alias("crossings"))


def occupancy(objects: DataFrame, grid: Grid) -> DataFrame:
    """Median, 90th and 99th percentile and maximum of objects per non-empty cell."""
    p = lambda q: F.round(F.percentile("n", F.lit(q)), 6)
    return cell_counts(objects, grid).agg(p(0.5).alias("p50"), p(0.9).alias("p90"), p(0.99).alias("p99"), F.max("n").alias("most"))


def tile_load(objects: DataFrame, grid: Grid, tiles: int, how: str) -> DataFrame:
    """Objects per tile: how evenly a mapping of cells spreads skewed data."""
    return cell_counts(objects, grid).groupBy(grid.tile(F.col("cell"), tiles, how).cast("long").alias("tile")).agg(F.sum("n").alias("n"))


def report(metrics: DataFrame, by: tuple[str, ...], how: str = "rollup") -> DataFrame:
    """Sums of ``io`` over a rollup or cube of the given columns, or ('sets') over each of them alone and all together."""
    if how == "sets":
        grouped = metrics.groupingSets([[F.col(c)] for c in by] + [[]], *[F.col(c) for c in by])
    else:
        grouped = metrics.rollup(*by) if how == "rollup" else metrics.cube(*by)
    return grouped.agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("n"), F.sum("io").alias("io"))
