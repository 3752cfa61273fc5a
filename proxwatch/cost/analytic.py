"""The analytic cost model under uniform data, as column expressions so that sweeps are tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PAGE, ENTRY = 4096, 16


def _c(v) -> Column:
    return v if isinstance(v, Column) else F.lit(v)


def pages_per_cell(n, cells, page=PAGE, entry=ENTRY) -> Column:
    """Pages that the objects of an average cell fill."""
    return F.ceil(F.ceil(_c(n) / _c(cells)) / F.floor(_c(page) / _c(entry)))


def total_pages(n, cells, page=PAGE, entry=ENTRY) -> Column:
    return _c(cells) * pages_per_cell(n, cells, page, entry)


def cells_updated(cells, updates) -> Column:
    """Expected cells that receive an update of an epoch."""
    g, u = _c(cells).cast("double"), _c(updates).cast("double")
    return F.when(u == 0, 0.0).when(g <= 1, 1.0).otherwise(g * -F.expm1(u * F.log1p(-1.0 / g)))


def crossing(velocity, interval, side) -> Column:
    """Share of updates that change their cell, for random headings."""
    return F.least(F.lit(1.0), _c(velocity) * _c(interval) * (4 / 3.141592653589793) * _c(side))


def io_flush(n, cells, updates, delta, page=PAGE, entry=ENTRY) -> Column:
    """Read and write each updated cell, and the old cells of crossers."""
    per = pages_per_cell(n, cells, page, entry)
    return 2 * F.least(total_pages(n, cells, page, entry), cells_updated(cells, updates) * per) + 2 * _c(delta) * _c(updates) * per


def io_join(n, cells, covered, active=1, form: str = "union", page=PAGE, entry=ENTRY) -> Column:
    """Pages under the reaches: 'published' takes one query's cells, 'union' those of all active ones."""
    g = _c(cells).cast("double")
    reached = _c(covered).cast("double")
    if form == "union":
        reached = g * (1 - F.pow(1 - F.least(reached, g) / g, _c(active).cast("double")))
    return F.least(total_pages(n, cells, page, entry).cast("double"), reached * pages_per_cell(n, cells, page, entry))


def io_epoch(n, cells, updates, delta, covered, active=1, form: str = "union", page=PAGE, entry=ENTRY) -> Column:
    return io_flush(n, cells, updates, delta, page, entry) + io_join(n, cells, covered, active, form, page, entry)


def io_bound(n, cells, updates, delta, page=PAGE, entry=ENTRY) -> Column:
    """Two pages a page for the flush, one for the join, and the crossers."""
    return 3 * total_pages(n, cells, page, entry) + 2 * _c(delta) * _c(updates) * pages_per_cell(n, cells, page, entry)


def memory(queries, query_entry, answer_cells, grid_entry, object_updates, object_entry, query_updates) -> Column:
    """Query table, region grid and the two buffers, in bytes."""
    return _c(queries) * (_c(query_entry) + _c(answer_cells) * _c(grid_entry)) + _c(object_updates) * _c(object_entry) + _c(query_updates) * _c(query_entry)


def max_queries(budget, query_entry, answer_cells, grid_entry, object_updates, object_entry, query_updates) -> Column:
    left = _c(budget) - _c(object_updates) * _c(object_entry) - _c(query_updates) * _c(query_entry)
    return F.floor(F.greatest(left, F.lit(0)) / (_c(query_entry) + _c(answer_cells) * _c(grid_entry)))


def io_period(per_epoch, period, interval) -> Column:
    return _c(per_epoch) * F.floor(_c(period) / _c(interval))


def interval_sweep(spark: SparkSession, intervals=(15, 30, 60, 120, 300), n=100_000, side=36, rate=10_000 / 30, velocity=0.000025, covered=9.0, queries=10_000, period=3600, given: DataFrame | None = None) -> DataFrame:
    """Cost per epoch and over a period: the shorter the interval, the cheaper an epoch and the dearer the hour.

    given: a row (n, u, q) of objects, updates in 30 seconds and queries, in place of n, rate and queries.
    """
    each = F.explode(F.array(*[F.lit(int(i)).cast("long") for i in intervals])).alias("interval")
    if given is None:
        given = spark.range(1).select(F.lit(float(n)).alias("n"), F.lit(rate * 30).alias("u"), F.lit(float(queries)).alias("q"))
    df = given.select("n", "u", "q", each)
    updates = F.col("interval") * F.col("u") / 30
    active = F.least(F.col("q"), updates)
    per = io_epoch(F.col("n"), side * side, updates, crossing(velocity, F.col("interval"), side), covered, active)
    return df.select("interval", F.round(per, 6).alias("per_epoch"), F.round(io_period(per, period, F.col("interval")), 6).alias("in_all"))
