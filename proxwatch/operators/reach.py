"""The reach: a radius that provably covers a query's new answer, from old answers and motion alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import L2, Metric
from ..world import Grid
from . import shared_join

INT = "int"


def object_effect(pairs: DataFrame, queries: DataFrame, metric: Metric = L2) -> DataFrame:
    """(qid, reach_obj, touched, fresh, n_in, n_out) of the queries that moved objects affect.

    pairs: (qid, oid, x0, y0, x1, y1), the same pair at most once if the counts matter. An object now within
    the answer disc asks for the answer radius, one that left it for its new distance; a deleted
    member, and any change under a query of fewer than k objects, asks for a fresh answer. All are maxima: order-free,
    and seeing a pair twice is harmless.
    """
    both = pairs.join(queries.select("qid", "qx", "qy", "ar2"), "qid")
    key = lambda x, y: metric.key(F.col(x), F.col(y), F.col("qx"), F.col("qy"))
    here, there = F.coalesce(key("x1", "y1") <= F.col("ar2"), F.lit(False)), F.coalesce(key("x0", "y0") <= F.col("ar2"), F.lit(False))
    fresh = F.col("ar2").isNull() | (there & F.col("x1").isNull())
    wants = F.when(here, metric.length(F.col("ar2"))).when(there, metric.length(key("x1", "y1")))
    flag = lambda c: F.max(c.cast(INT))
    found = both.groupBy("qid").agg(
        F.max(wants).alias("reach_obj"),
        flag(here | there | fresh).alias("touched"),
        flag(fresh).alias("fresh"),
        F.sum((here & ~there).cast("long")).alias("n_in"),
        F.sum((there & ~here).cast("long")).alias("n_out"),
    )
    return found.filter("touched = 1")


def pairs_effect(pairs: DataFrame, queries: DataFrame, grids: list[Grid], metric: Metric = L2) -> DataFrame:
    """As :func:`object_effect`, from moved objects (oid, x0, y0, x1, y1) themselves.

    Each end of a pair meets the answer discs over its cell and is tested in that join, so only what lies in a disc is dealt by query.
    Entries are counted at the new end and leavers at the old one: once each. Any pair concerns the underfull queries.
    """
    key = lambda x, y: metric.key(F.col(x), F.col(y), F.col("qx"), F.col("qy"))
    here, there = F.coalesce(key("x1", "y1") <= F.col("ar2"), F.lit(False)), F.coalesce(key("x0", "y0") <= F.col("ar2"), F.lit(False))
    ar = metric.length(F.col("ar2"))
    asked = queries.select("qid", "qx", "qy", "ar2")
    found = None
    for g, own in shared_join.bands(asked, ar, grids):
        old, new = (F.when(F.col(x).isNotNull(), g.cell(F.col(x), F.col(y))) for x, y in (("x0", "y0"), ("x1", "y1")))
        end = lambda cell, was, now: F.when(cell.isNotNull(), F.struct(cell.alias("cell"), was.alias("was"), now.alias("now")))
        same = old.eqNullSafe(new)
        ends = F.explode(F.array_compact(F.array(end(old, F.lit(True), same), F.when(~same, end(new, F.lit(False), F.lit(True)))))).alias("e")
        cells = g.spread(own, "qx", "qy", ar, metric, F.col("ar2"))
        both = pairs.select("x0", "y0", "x1", "y1", ends).select("x0", "y0", "x1", "y1", "e.*").join(cells.hint("merge"), "cell").filter(here | there)
        rows = both.select(
            "qid",
            F.when(here, ar).otherwise(metric.length(key("x1", "y1"))).alias("wants"),
            (there & F.col("x1").isNull()).cast(INT).alias("fresh"),
            (here & ~there & F.col("now")).cast("long").alias("n_in"),
            (there & ~here & F.col("was")).cast("long").alias("n_out"),
        )
        found = rows if found is None else found.unionByName(rows)
    out = found.groupBy("qid").agg(F.max("wants").alias("reach_obj"), F.lit(1).alias("touched"), F.max("fresh").alias("fresh"), F.sum("n_in").alias("n_in"), F.sum("n_out").alias("n_out"))
    zero = F.lit(0).cast("long")
    any_pair = F.broadcast(pairs.limit(1).select(F.lit(1).alias("touched")))
    under = asked.filter("ar2 is null").select("qid", F.lit(None).cast("double").alias("reach_obj")).crossJoin(any_pair).select("qid", "reach_obj", "touched", F.lit(1).alias("fresh"), zero.alias("n_in"), zero.alias("n_out"))
    return out.unionByName(under)


def no_effect(queries: DataFrame) -> DataFrame:
    """The effect of objects at rest: no rows."""
    zero = F.lit(0).cast("long")
    return queries.select("qid", F.lit(0.0).alias("reach_obj"), F.lit(0).alias("touched"), F.lit(0).alias("fresh"), zero.alias("n_in"), zero.alias("n_out")).limit(0)


def query_effect(queries: DataFrame, effect: DataFrame, moves: DataFrame | None, metric: Metric = L2, rule: str = "prose", tighten: bool = False) -> DataFrame:
    """queries with their new point, reach, affected and fresh (0/1).

    A moved query's reach is at least its answer radius, plus the move. rule='added_only' adds the move to whatever
    the objects asked for, even nothing: wrong, kept to show that the tests can tell. tighten: if at
    least as many objects entered the disc as left it, it still holds k, and the answer radius is enough.
    """
    base = queries.select("qid", "qx", "qy", "k", "ar2").join(effect, "qid", "left")
    if moves is None:
        base = base.withColumns({"nx": F.col("qx"), "ny": F.col("qy")})
    else:
        base = base.join(moves.select("qid", F.col("qx").alias("nx"), F.col("qy").alias("ny")), "qid", "left").withColumns({"nx": F.coalesce("nx", "qx"), "ny": F.coalesce("ny", "qy")})
    ar = metric.length(F.col("ar2"))
    step = metric.length(metric.key(F.col("nx"), F.col("ny"), F.col("qx"), F.col("qy")))
    asked = F.coalesce(F.col("reach_obj"), F.lit(0.0))
    if tighten:
        asked = F.when(F.col("n_in") >= F.col("n_out"), F.least(asked, ar)).otherwise(asked)
    least = asked if rule == "added_only" else F.greatest(asked, ar)
    moved = step > 0
    reach = F.when(moved, least + step).otherwise(asked)
    affected = moved.cast(INT) if rule != "added_only" else (moved & (reach > 0)).cast(INT)
    fresh = F.greatest(F.coalesce("fresh", F.lit(0)), (moved & F.col("ar2").isNull()).cast(INT))
    return base.select("qid", F.col("nx").alias("qx"), F.col("ny").alias("qy"), "k", "ar2", reach.alias("reach"), F.greatest(F.coalesce("touched", F.lit(0)), affected).alias("affected"), fresh.alias("fresh"))


def active(queries: DataFrame) -> DataFrame:
    """The queries that need work; the others' answers stand."""
    return queries.filter("affected = 1")


def touched(queries: DataFrame, effect: DataFrame) -> DataFrame:
    return queries.join(effect.select("qid"), "qid", "left_semi")


def quiet(queries: DataFrame, effect: DataFrame) -> DataFrame:
    return queries.join(effect.select("qid"), "qid", "left_anti")
