"""The engine's registered queries, each beside its DuckDB oracle.

Answers are integers in total order, so values compare exactly. The oracles know nothing of reaches or grids:
positions in closed form, all pairs, and the k nearest.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sql as surface
from .baselines import methods, paged, rtree
from .cost import analytic, counters
from .functions import metrics
from .operators import buffer, flush, reach, shared_join, single, snapshot, topk
from .plans import monitor as mon
from .plans.monitor import SharedMonitor
from .sources import tables
from .sources.motion import Motion, as_queries
from .state import ObjectStore, shared_dir
from .streaming import engine
from .world import SIZE, Grid

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

GRID = Grid(36)
OBJ, QRY = Motion(10, 786, 1), Motion(10, 786, 2)
#: How positions and reaches are carried in results: thousandths, as integers.
MILLI = "CAST(ROUND({} * 1000) AS BIGINT)"


def query(oracle: str | None = None, name: str | None = None):
    """Register a query, with its oracle if SQL has one."""

    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if oracle:
            ORACLES[key] = oracle
        return f

    return add


# oracle building blocks -------------------------------------------------------------------------------------


def asked(kind: str, k: str = "10", step: int = 0, motion: Motion = QRY) -> str:
    points = motion.sql(tables.points_sql(kind), step)
    return f"SELECT oid AS qid, x AS qx, y AS qy, {k.replace('qid', 'oid')} AS k FROM ({points})"


def held(kind: str, step: int = 0, motion: Motion = OBJ) -> str:
    return f"SELECT oid, x, y FROM ({motion.sql(tables.points_sql(kind), step)})"


KEYS = {"l2": "(x - qx) * (x - qx) + (y - qy) * (y - qy)", "l1": "abs(x - qx) + abs(y - qy)", "linf": "greatest(abs(x - qx), abs(y - qy))"}


def nearest(objects: str, queries: str, metric: str = "l2") -> str:
    """(qid, rk, oid, d2) by all pairs."""
    return f"""SELECT qid, rk, oid, d2 FROM (SELECT qid, k, oid, d2, row_number() OVER (PARTITION BY qid ORDER BY d2, oid) AS rk
FROM (SELECT qid, k, oid, {KEYS[metric]} AS d2 FROM ({objects}), ({queries}))) WHERE rk <= k"""


def radius(objects: str, queries: str) -> str:
    """(qid, qx, qy, k, ar2): ar2 null where there are fewer than k objects."""
    return f"SELECT q.*, CASE WHEN n >= k THEN m END AS ar2 FROM ({queries}) q JOIN (SELECT qid, max(d2) AS m, count(*) AS n FROM ({nearest(objects, queries)}) GROUP BY qid) a USING (qid)"


def pairs_sql(kind: str = "orders", motion: Motion = OBJ) -> str:
    return f"SELECT a.oid, a.x AS x0, a.y AS y0, b.x AS x1, b.y AS y1 FROM ({held(kind)}) a JOIN ({motion.sql(tables.points_sql(kind), 1)}) b USING (oid) WHERE b.moved AND (a.x <> b.x OR a.y <> b.y)"


def effect_sql(q: str = "supplier", o: str = "orders") -> str:
    d = lambda i: f"(x{i} - qx) * (x{i} - qx) + (y{i} - qy) * (y{i} - qy)"
    return f"""SELECT qid, max(CASE WHEN d1 <= ar2 THEN sqrt(ar2) ELSE sqrt(d1) END) AS reach_obj, count(*) FILTER (d1 <= ar2 AND d0 > ar2) AS n_in, count(*) FILTER (d1 > ar2 AND d0 <= ar2) AS n_out
FROM (SELECT qid, ar2, {d(0)} AS d0, {d(1)} AS d1 FROM ({radius(held(o), asked(q))}), ({pairs_sql(o)})) WHERE d0 <= ar2 OR d1 <= ar2 GROUP BY qid"""


def reach_sql(q: str = "supplier", o: str = "orders") -> str:
    """(qid, qx, qy, k, reach, affected) with both sides in motion."""
    return f"""SELECT qid, b.qx, b.qy, a.k, CASE WHEN step > 0 THEN greatest(coalesce(reach_obj, 0), sqrt(ar2)) + step ELSE coalesce(reach_obj, 0) END AS reach,
CASE WHEN step > 0 OR reach_obj IS NOT NULL THEN 1 ELSE 0 END AS affected
FROM (SELECT a.*, sqrt((a.qx - b.qx) * (a.qx - b.qx) + (a.qy - b.qy) * (a.qy - b.qy)) AS step FROM ({radius(held(o), asked(q))}) a JOIN ({asked(q, step=1)}) b USING (qid)) a
JOIN ({asked(q, step=1)}) b USING (qid) LEFT JOIN ({effect_sql(q, o)}) e USING (qid)"""


_BOUND = "CAST(floor(reach * reach * (1 + 1e-9)) AS BIGINT)"
CELL = f"(CAST(LEAST(x // {GRID.width}, {GRID.side - 1}) * {GRID.side} + LEAST(y // {GRID.width}, {GRID.side - 1}) AS BIGINT))"


def cell_of(x: str, y: str) -> str:
    return CELL.replace("(x ", f"({x} ").replace("(y ", f"({y} ")


def covered(rows: str, limit: str) -> str:
    """(qid, cell) of the cells whose squared distance from (qx, qy) is within limit (an expression)."""
    w, s = GRID.width, GRID.side
    far = s * w - 1
    gap = lambda v, c: f"greatest({c} * {w} - {v}, {v} - (CASE WHEN {c} = {s - 1} THEN {far} ELSE ({c} + 1) * {w} - 1 END), 0)"
    dx, dy = gap("qx", "cx"), gap("qy", "cy")
    return f"SELECT qid, CAST(cx * {s} + cy AS BIGINT) AS cell FROM ({rows}), (SELECT unnest(range({s})) AS cx), (SELECT unnest(range({s})) AS cy) WHERE {dx} * {dx} + {dy} * {dy} <= {limit}"


# inputs -----------------------------------------------------------------------------------------------------


def points(spark: SparkSession, sf: str, kind: str) -> DataFrame:
    return tables.objects(spark, sf, kind)


def moves(spark: SparkSession, sf: str, kind: str = "orders", motion: Motion = OBJ, step: int = 1) -> DataFrame:
    return motion.updates(points(spark, sf, kind), step)


def turns(spark: SparkSession, sf: str, kind: str = "supplier", motion: Motion = QRY, step: int = 1) -> DataFrame:
    return as_queries(motion.updates(points(spark, sf, kind), step))


def build(spark: SparkSession, sf: str, q: str = "supplier", o: str = "orders", k: int | str = 10, most: int = 10, **how) -> SharedMonitor:
    return SharedMonitor(points(spark, sf, o), tables.queries(spark, sf, q, k), GRID, most=most, **how)


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """One epoch of the shared monitor with both sides in motion: all current answers."""
    m = build(spark, sf, "customer")
    m.step(moves(spark, sf), turns(spark, sf, "customer"))
    return m.answers


# sources ----------------------------------------------------------------------------------------------------

for _kind in tables.POINTS:
    query(tables.points_sql(_kind), f"objects_from_{_kind}")(lambda spark, sf, kind=_kind: points(spark, sf, kind))
for _kind in tables.STREAMS:
    query(f"SELECT oid, x, y, seq, epoch FROM ({tables.stream_sql(_kind)})", f"updates_from_{_kind}")(lambda spark, sf, kind=_kind: tables.updates(spark, sf, kind).drop("ts"))
query(asked("customer"), "queries_from_customer")(lambda spark, sf: tables.queries(spark, sf, "customer").withColumn("k", F.col("k").cast("int")))

_LAST = "SELECT oid, x, y FROM (SELECT *, row_number() OVER (PARTITION BY oid ORDER BY ts DESC, seq DESC) AS n FROM ({}) WHERE {}) WHERE n = 1"


@query(_LAST.format(tables.stream_sql("lineitem"), "epoch <= 150"))
def as_of_positions(spark, sf):
    return tables.as_of(tables.updates(spark, sf, "lineitem"), 150)


@query(_LAST.format(tables.stream_sql("lineitem"), "epoch = 150"))
def collapse_updates(spark, sf):
    return flush.collapse(tables.updates(spark, sf, "lineitem").filter("epoch = 150")).select("oid", "x", "y")


@query(" UNION ALL ".join(f"SELECT oid, CAST({i} AS BIGINT) AS step, x, y, moved FROM ({OBJ.sql(tables.points_sql('orders'), i)})" for i in range(4)))
def motion_positions(spark, sf):
    return OBJ.positions(points(spark, sf, "orders"), 3)


# grid -------------------------------------------------------------------------------------------------------


@query(f"SELECT oid, {CELL} AS cell FROM ({held('orders')})")
def cell_assignment(spark, sf):
    return points(spark, sf, "orders").select("oid", GRID.cell(F.col("x"), F.col("y")).cast("long").alias("cell"))


@query(f"SELECT oid, {CELL} % 16 AS tile FROM ({held('orders')})")
def tile_round_robin(spark, sf):
    return points(spark, sf, "orders").select("oid", GRID.tile(GRID.cell(F.col("x"), F.col("y")), 16).cast("long").alias("tile"))


@query(f"SELECT oid, CAST(({CELL} // {GRID.side}) // 9 * 4 + ({CELL} % {GRID.side}) // 9 AS BIGINT) AS tile FROM ({held('orders')})")
def tile_block(spark, sf):
    return points(spark, sf, "orders").select("oid", GRID.tile(GRID.cell(F.col("x"), F.col("y")), 16, "block").cast("long").alias("tile"))


_SKEWED = {"events": _LAST.format(tables.stream_sql("events"), "true"), "lineitem": _LAST.format(tables.stream_sql("lineitem"), "true")}


def _last(spark, sf, kind: str) -> DataFrame:
    return tables.as_of(tables.updates(spark, sf, kind), 1 << 40)


@query()
def tile_hash(spark, sf):
    return counters.tile_load(_last(spark, sf, "events"), GRID, 16, "hash")


_TILES = {"round_robin": f"{CELL} % 16", "block": f"CAST(({CELL} // {GRID.side}) // 9 * 4 + ({CELL} % {GRID.side}) // 9 AS BIGINT)"}
for _kind, _rows in _SKEWED.items():
    for _how, _tile in _TILES.items():
        query(f"SELECT {_tile} AS tile, count(*) AS n FROM ({_rows}) GROUP BY 1", f"tile_load_{_kind}_{_how}")(lambda spark, sf, kind=_kind, how=_how: counters.tile_load(_last(spark, sf, kind), GRID, 16, how))


@query(f"SELECT {CELL} AS cell, count(*) AS n FROM ({held('orders')}) GROUP BY 1")
def cell_histogram(spark, sf):
    return counters.cell_counts(points(spark, sf, "orders"), GRID).select(F.col("cell").cast("long").alias("cell"), "n")


SIDES = (5, 10, 15, 20, 25, 30, 36, 40, 50, 60, 70)
_PAGES = " UNION ALL ".join(
    f"SELECT CAST({s} AS BIGINT) AS side, CAST(sum(ceil(n / 256.0)) AS BIGINT) AS pages, count(*) AS cells, round(sum(ceil(n / 256.0)) / count(*), 6) AS mean_pages FROM (SELECT count(*) AS n FROM ({held('orders')}) GROUP BY LEAST(x // {Grid(s).width}, {s - 1}), LEAST(y // {Grid(s).width}, {s - 1}))" for s in SIDES
)


def _pages_sql(rows: str, per_page: int, empty: bool = False) -> str:
    """(side, pages, cells, mean_pages) for each grid size; empty: a cell without objects takes a page as well."""
    more = lambda s: f" + {s * s} - count(*)" if empty else ""
    return " UNION ALL ".join(
        f"SELECT CAST({s} AS BIGINT) AS side, CAST(sum(ceil(n / {per_page}.0)){more(s)} AS BIGINT) AS pages, {f'CAST({s * s} AS BIGINT)' if empty else 'count(*)'} AS cells, round((sum(ceil(n / {per_page}.0)){more(s)}) / {s * s if empty else 'count(*)'}, 6) AS mean_pages FROM (SELECT count(*) AS n FROM ({rows}) GROUP BY LEAST(x // {Grid(s).width}, {s - 1}), LEAST(y // {Grid(s).width}, {s - 1}))"
        for s in SIDES
    )


for _kind, _rows in (_SKEWED | {"orders": held("orders")}).items():
    for _per in (256, 81):
        for _empty in (False, True):
            query(_pages_sql(_rows, _per, _empty), f"grid_pages_{_kind}_{_per}{'_model' if _empty else ''}")(
                lambda spark, sf, kind=_kind, per=_per, empty=_empty: counters.grid_pages(points(spark, sf, "orders") if kind == "orders" else _last(spark, sf, kind), SIDES, per, empty)
            )


@query(_PAGES)
def grid_pages_sweep(spark, sf):
    return counters.grid_pages(points(spark, sf, "orders"), SIDES)


@query(f"SELECT min(side) AS side FROM ({_PAGES}) WHERE mean_pages <= 1.05")
def best_side(spark, sf):
    return counters.best_side(grid_pages_sweep(spark, sf))


_REGION = covered(radius(held("orders"), asked("supplier")), "ar2")


@query(f"SELECT cell, qid FROM ({_REGION})")
def region_grid_cells(spark, sf):
    return build(spark, sf).region.select(F.col("cell").cast("long").alias("cell"), "qid")


@query(f"SELECT cell, string_agg(CAST(qid AS VARCHAR), ',' ORDER BY qid) AS qids FROM ({_REGION}) GROUP BY cell")
def region_grid_lists(spark, sf):
    return shared_join.grid_lists(build(spark, sf).region).select(F.col("cell").cast("long").alias("cell"), F.array_join(F.transform("qids", lambda q: q.cast("string")), ",").alias("qids"))


# snapshots --------------------------------------------------------------------------------------------------


@query(nearest(held("orders"), asked("supplier")))
def snapshot_brute(spark, sf):
    return methods.brute(points(spark, sf, "orders"), tables.queries(spark, sf, "supplier"), 10)


@query(nearest(held("orders"), asked("customer")))
def snapshot_grid(spark, sf):
    return snapshot.knn_grid(points(spark, sf, "orders"), tables.queries(spark, sf, "customer"), GRID, 10)


@query(nearest(held("orders"), asked("customer")))
def snapshot_rtree(spark, sf):
    obj = points(spark, sf, "orders")
    return rtree.knn(rtree.bulk_load(obj), tables.queries(spark, sf, "customer"))


for _m in ("l1", "linf"):
    query(nearest(held("orders"), asked("supplier"), _m), f"snapshot_{_m}")(lambda spark, sf, m=_m: snapshot.knn_grid(points(spark, sf, "orders"), tables.queries(spark, sf, "supplier"), GRID, 10, metrics.get(m)))


@query(
    "SELECT qid, rk, oid, d2 FROM (SELECT qid, oid, d2, row_number() OVER (PARTITION BY qid ORDER BY d2, oid) AS rk FROM (SELECT q.vec_id AS qid, o.vec_id AS oid, CAST(round(list_reduce(list_transform(list_zip(o.embedding, q.embedding), lambda p: (CAST(p[1] AS DOUBLE) - CAST(p[2] AS DOUBLE)) * (CAST(p[1] AS DOUBLE) - CAST(p[2] AS DOUBLE))), lambda s, v: s + v) * 1000000) AS BIGINT) AS d2 FROM embeddings o, embeddings q WHERE q.vec_id % 100 = 0)) WHERE rk <= 10"
)
def snapshot_vector(spark, sf):
    v = tables.table(spark, sf, "embeddings")
    return snapshot.knn_vectors(v, v.filter("vec_id % 100 = 0"), 10)


@query(nearest(held("supplier"), asked("customer", "200")))
def underfull(spark, sf):
    """More neighbours wanted than there may be objects."""
    m = SharedMonitor(points(spark, sf, "supplier"), tables.queries(spark, sf, "customer", 200), GRID, most=200)
    return m.answers


# one epoch, by parts ----------------------------------------------------------------------------------------


def _pairs(spark, sf):
    return flush.pair(points(spark, sf, "orders"), moves(spark, sf), GRID)


@query(f"SELECT oid, x0, y0, x1, y1, {cell_of('x0', 'y0')} <> {cell_of('x1', 'y1')} AS crossed FROM ({pairs_sql()})")
def object_pairs(spark, sf):
    return _pairs(spark, sf).select("oid", "x0", "y0", "x1", "y1", "crossed")


@query(f"SELECT c0 AS cell0, c1 AS cell1, count(*) AS n FROM (SELECT {cell_of('x0', 'y0')} AS c0, {cell_of('x1', 'y1')} AS c1 FROM ({pairs_sql()})) WHERE c0 <> c1 GROUP BY 1, 2")
def crossed_cells(spark, sf):
    crossed = _pairs(spark, sf).filter("crossed")
    return crossed.groupBy(F.col("cell0").cast("long").alias("cell0"), F.col("cell1").cast("long").alias("cell1")).agg(F.count(F.lit(1)).alias("n"))


def _effect(spark, sf):
    m = build(spark, sf)
    return m, reach.object_effect(flush.candidates(_pairs(spark, sf), m.region, distinct=True), m.queries)


@query(f"SELECT qid, {MILLI.format('reach_obj')} AS reach, n_in, n_out FROM ({effect_sql()})")
def object_effects(spark, sf):
    _, effect = _effect(spark, sf)
    return effect.select("qid", F.expr(MILLI.format("reach_obj")).alias("reach"), "n_in", "n_out")


@query(f"SELECT qid FROM ({effect_sql()}) WHERE n_out > 0")
def queries_with_leavers(spark, sf):
    return _effect(spark, sf)[1].filter("n_out > 0").select("qid")


def _reach(spark, sf, **how):
    m, effect = _effect(spark, sf)
    return reach.query_effect(m.queries, effect, turns(spark, sf), **how)


@query(f"SELECT qid, {MILLI.format('reach')} AS reach, CAST(affected AS BIGINT) AS affected FROM ({reach_sql()})")
def reach_all(spark, sf):
    return _reach(spark, sf).select("qid", F.expr(MILLI.format("reach")).alias("reach"), F.col("affected").cast("long").alias("affected"))


@query(f"SELECT qid FROM ({reach_sql()}) WHERE affected = 1")
def affected_queries(spark, sf):
    return reach.active(_reach(spark, sf)).select("qid")


@query(f"SELECT qid FROM ({asked('supplier')}) WHERE qid NOT IN (SELECT qid FROM ({effect_sql()}))")
def quiet_queries(spark, sf):
    m, effect = _effect(spark, sf)
    return reach.quiet(m.queries, effect).select("qid")


@query(f"SELECT qid FROM ({effect_sql()})")
def touched_queries(spark, sf):
    m, effect = _effect(spark, sf)
    return reach.touched(m.queries, effect).select("qid")


def _epoch(spark, sf, q="supplier", **how):
    m = build(spark, sf, q, **how)
    return m, m.step(moves(spark, sf), turns(spark, sf, q))




@query(f"SELECT qid, oid, d2 FROM (SELECT qid, oid, reach, {KEYS['l2']} AS d2 FROM ({held('orders', 1)}), ({reach_sql()}) WHERE affected = 1) WHERE d2 <= {_BOUND}")
def shared_candidates(spark, sf):
    m, e = _epoch(spark, sf)
    objects = m.objects.withColumn("cell", GRID.cell(F.col("x"), F.col("y")))
    return shared_join.candidates(objects, e.active, GRID).drop("k")


_NOW = nearest(held("orders", 1), asked("supplier", step=1))


@query(f"SELECT * FROM ({_NOW}) WHERE qid IN (SELECT qid FROM ({reach_sql()}) WHERE affected = 1)")
def shared_topk(spark, sf):
    return _epoch(spark, sf)[1].answers


@query(f"SELECT qid, string_agg(oid || ':' || d2, ',' ORDER BY rk) AS neighbours FROM ({_NOW}) GROUP BY qid")
def answers_nested(spark, sf):
    nested = topk.nest(_epoch(spark, sf)[0].answers)
    return nested.select("qid", F.array_join(F.transform("neighbours", lambda n: F.concat_ws(":", n["oid"].cast("string"), n["d2"].cast("string"))), ",").alias("neighbours"))


@query(f"SELECT qid, rk, oid, d2 FROM ({nearest(held('orders', 1), asked('supplier', step=1))}) WHERE qid = 7")
def single_step(spark, sf):
    """The method for one query; a quiet query keeps its answer."""
    obj, now = points(spark, sf, "orders"), OBJ.at(points(spark, sf, "orders"), 1)
    q = tables.queries(spark, sf, "supplier").filter("qid = 7")
    old = snapshot.knn_grid(obj, q, GRID, 10)
    row = snapshot.radii(old, q).first()
    turned = turns(spark, sf).filter("qid = 7").first()
    held_now = now.withColumn("cell", GRID.cell(F.col("x"), F.col("y")))
    done = single.step(held_now, _pairs(spark, sf), single.Query(7, row["qx"], row["qy"], row["k"], row["ar2"]), turned and (turned["qx"], turned["qy"]), GRID)
    return old if done.answer is None else topk.rank(done.answer.withColumn("k", F.lit(10)), 10)


# whole epochs -----------------------------------------------------------------------------------------------


@query(nearest(held("orders", 1), asked("customer")))
def epoch_static_q_moving_o(spark, sf):
    m = build(spark, sf, "customer")
    m.step(moves(spark, sf))
    return m.answers


@query(nearest(held("orders"), asked("customer", step=1)))
def epoch_moving_q_static_o(spark, sf):
    m = build(spark, sf, "customer")
    m.step(None, turns(spark, sf, "customer"))
    return m.answers


@query(nearest(held("orders", 1), asked("customer", step=1)))
def epoch_both(spark, sf):
    return flagship(spark, sf)


@query(nearest(held("orders"), asked("supplier")))
def epoch_none(spark, sf):
    m = build(spark, sf)
    m.step()
    return m.answers


def _sweep(parts: list[tuple[int, str]]) -> str:
    return " UNION ALL ".join(f"SELECT CAST({v} AS BIGINT) AS value, * FROM ({s})" for v, s in parts)


def _union(parts: list[tuple[int, DataFrame]]) -> DataFrame:
    out = None
    for v, df in parts:
        one = df.select(F.lit(v).cast("long").alias("value"), "qid", "rk", "oid", "d2")
        out = one if out is None else out.unionByName(one)
    return out


PERCENTS = (0, 5, 10, 15, 20)


@query(_sweep([(p, nearest(held("orders", 1), asked("customer", step=1, motion=Motion(p, 786, 2)))) for p in PERCENTS]))
def epoch_both_objfix(spark, sf):
    """Objects fixed at 10 % movers, queries from 0 to 20 %."""
    out = []
    for p in PERCENTS:
        m = build(spark, sf, "customer")
        m.step(moves(spark, sf), turns(spark, sf, "customer", Motion(p, 786, 2)) if p else None)
        out.append((p, m.answers))
    return _union(out)


@query(_sweep([(p, nearest(held("orders", 1, Motion(p, 786, 1)), asked("customer", step=1))) for p in PERCENTS]))
def epoch_both_qryfix(spark, sf):
    """Queries fixed at 10 % movers, objects from 0 to 20 %."""
    out = []
    for p in PERCENTS:
        m = build(spark, sf, "customer")
        m.step(moves(spark, sf, motion=Motion(p, 786, 1)) if p else None, turns(spark, sf, "customer"))
        out.append((p, m.answers))
    return _union(out)


@query(_sweep([(p, nearest(held("orders", 1, Motion(p, 786, 1)), asked("customer"))) for p in PERCENTS]))
def static_queries_sweep(spark, sf):
    """Stationary queries, objects from 0 to 20 %."""
    out = []
    for p in PERCENTS:
        m = build(spark, sf, "customer")
        m.step(moves(spark, sf, motion=Motion(p, 786, 1)) if p else None)
        out.append((p, m.answers))
    return _union(out)


@query(_sweep([(p, nearest(held("orders"), asked("customer", step=1, motion=Motion(p, 786, 2)))) for p in PERCENTS]))
def static_objects_sweep(spark, sf):
    """Stationary objects, queries from 0 to 20 %."""
    out = []
    for p in PERCENTS:
        m = build(spark, sf, "customer")
        m.step(None, turns(spark, sf, "customer", Motion(p, 786, 2)) if p else None)
        out.append((p, m.answers))
    return _union(out)


KS = (1, 5, 10, 15, 20, 25, 30)


@query(_sweep([(k, nearest(held("orders", 1), asked("customer", str(k), 1))) for k in KS]))
def k_sweep(spark, sf):
    out = []
    for k in KS:
        m = build(spark, sf, "customer", k=k, most=k)
        m.step(moves(spark, sf), turns(spark, sf, "customer"))
        out.append((k, m.answers))
    return _union(out)


SPEEDS = (315, 629, 786, 944, 1258, 1573)


@query(_sweep([(v, nearest(held("orders", 1, Motion(10, v, 1)), asked("customer", step=1, motion=Motion(10, v, 2)))) for v in SPEEDS]))
def velocity_sweep(spark, sf):
    out = []
    for v in SPEEDS:
        m = build(spark, sf, "customer")
        m.step(moves(spark, sf, motion=Motion(10, v, 1)), turns(spark, sf, "customer", Motion(10, v, 2)))
        out.append((v, m.answers))
    return _union(out)


PARTS = (20, 40, 60, 80, 100)


def _share(percent: int, key: str = "oid") -> str:
    return f"{key} * 7919 % 100 < {percent}"


@query(_sweep([(p, nearest(f"SELECT * FROM ({held('orders', 1)}) WHERE {_share(p)}", asked("customer", step=1))) for p in PARTS]))
def object_scale(spark, sf):
    """The sweep over the number of objects."""
    out = []
    for p in PARTS:
        m = SharedMonitor(points(spark, sf, "orders").filter(_share(p)), tables.queries(spark, sf, "customer"), GRID)
        m.step(moves(spark, sf).filter(_share(p)), turns(spark, sf, "customer"))
        out.append((p, m.answers))
    return _union(out)


@query(_sweep([(p, nearest(held("orders", 1), f"SELECT * FROM ({asked('customer', step=1)}) WHERE {_share(p, 'qid')}")) for p in PARTS]))
def query_scale(spark, sf):
    """The sweep over the number of queries."""
    out = []
    for p in PARTS:
        m = SharedMonitor(points(spark, sf, "orders"), tables.queries(spark, sf, "customer").filter(_share(p, "qid")), GRID)
        m.step(moves(spark, sf), turns(spark, sf, "customer").filter(_share(p, "qid")))
        out.append((p, m.answers))
    return _union(out)


@query(nearest(held("orders", 5), asked("customer", step=5)))
def multi_epoch_5(spark, sf):
    """Five epochs in a row, each committed, with the monitor opened anew from its folder in between."""
    m = build(spark, sf, "customer")
    for step in range(1, 6):
        m.step(moves(spark, sf, step=step), turns(spark, sf, "customer", step=step))
        m = SharedMonitor.restore(spark, m.path)
    return m.answers


@query(held("orders", 3))
def store_epochs(spark, sf):
    """The object store after three commits by tile, one of them tried twice."""
    store = ObjectStore(spark, f"{shared_dir(spark)}/store-{uuid.uuid4().hex}", GRID, tiles=16, compact_every=2)
    store.create(points(spark, sf, "orders"))
    for step in (1, 2, 3):
        pairs = flush.pair(store.read(), moves(spark, sf, step=step), GRID)
        store.commit(step, pairs)
        store.commit(step, pairs)
    return store.read().select("oid", "x", "y")


@query(nearest(_LAST.format(tables.stream_sql("events"), "true"), asked("supplier")))
def stream_epochs(spark, sf):
    """The events as a stream, a file at a time, into a monitor that starts empty; then a restart that finds nothing new."""
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    tables.table(spark, sf, "events").withColumn("turn", F.pmod("event_id", F.lit(3))).write.partitionBy("turn").parquet(f"{at}/in")
    m = SharedMonitor(spark.createDataFrame([], "oid long, x long, y long"), tables.queries(spark, sf, "supplier"), GRID)
    for _ in range(2):
        updates = engine.update_stream(spark, f"{at}/in", "events")
        engine.Engine(m).start(updates, f"{at}/checkpoint", availableNow=True).awaitTermination()
        m = SharedMonitor.restore(spark, m.path)
    return m.answers


@query(nearest(held("orders", 1), asked("customer", "1 + qid % 20", 1)))
def mixed_k(spark, sf):
    m = build(spark, sf, "customer", k="1 + qid % 20", most=20)
    m.step(moves(spark, sf), turns(spark, sf, "customer"))
    return m.answers


def _lattice(points_rows: str, shift: int) -> str:
    step = SIZE // 6
    return f"SELECT oid, CAST((oid + {shift} * (oid % 3)) % 6 * {step} AS BIGINT) AS x, CAST(oid // 6 % 6 * {step} AS BIGINT) AS y FROM ({points_rows})"


@query(nearest(_lattice(tables.points_sql("part"), 1), f"SELECT oid AS qid, x AS qx, y AS qy, 10 AS k FROM ({_lattice(tables.points_sql('supplier'), 0)})"))
def ties_lattice(spark, sf):
    """Many objects on few points: ties everywhere, answer radius zero, jumps."""
    step = SIZE // 6
    on = lambda df, shift: df.select("oid", F.expr(f"(oid + {shift} * (oid % 3)) % 6 * {step}").cast("long").alias("x"), F.expr(f"oid div 6 % 6 * {step}").cast("long").alias("y"))
    before, after = on(points(spark, sf, "part"), 0), on(points(spark, sf, "part"), 1)
    m = SharedMonitor(before, as_queries(on(points(spark, sf, "supplier"), 0)).withColumn("k", F.lit(10)), GRID)
    m.step(after)
    return m.answers


@query(_NOW)
def tightened(spark, sf):
    return _epoch(spark, sf, tighten=True)[0].answers


@query(_NOW)
def capped_reach(spark, sf):
    """Reaches of more than 4 cells go through a fresh safe radius."""
    return _epoch(spark, sf, cap=4)[0].answers


@query(nearest(f"SELECT oid, x, y FROM ({held('orders')}) WHERE oid % 10 <> 3 UNION ALL SELECT -1 - oid, x, y FROM ({held('part')})", asked("supplier")))
def insert_delete(spark, sf):
    m = build(spark, sf)
    m.delete(points(spark, sf, "orders").filter("oid % 10 = 3"))
    m.insert(points(spark, sf, "part").withColumn("oid", -1 - F.col("oid")))
    return m.answers


@query(nearest(held("orders"), f"SELECT -1 - qid AS qid, qx, qy, 5 AS k FROM ({asked('customer')}) UNION ALL SELECT * FROM ({asked('supplier')}) WHERE qid % 2 = 0"))
def register_remove(spark, sf):
    m = build(spark, sf)
    m.register(tables.queries(spark, sf, "customer", 5).withColumn("qid", -1 - F.col("qid")))
    m.remove(tables.queries(spark, sf, "supplier").filter("qid % 2 = 1"))
    return m.answers


@query(nearest(held("orders"), asked("supplier", "3 + qid % 5")))
def changed_k(spark, sf):
    m = build(spark, sf)
    m.set_k(tables.queries(spark, sf, "supplier").select("qid", F.expr("CAST(3 + qid % 5 AS INT)").alias("k")))
    return m.answers


_OLD = nearest(held("orders"), asked("supplier"))


@query(f"SELECT qid, oid, CAST(CASE WHEN a.d2 IS NULL THEN 1 ELSE -1 END AS BIGINT) AS sign FROM ({_OLD}) a FULL JOIN ({_NOW}) b USING (qid, oid) WHERE a.d2 IS NULL OR b.d2 IS NULL")
def delta_answers(spark, sf):
    return mon.delta(build(spark, sf).answers, _epoch(spark, sf)[0].answers)


@query(f"SELECT qid, oid FROM ({_OLD}) INTERSECT SELECT qid, oid FROM ({_NOW})")
def stable_members(spark, sf):
    return mon.stable(build(spark, sf).answers, _epoch(spark, sf)[0].answers)


@query(f"SELECT qid, oid FROM ({_OLD}) EXCEPT SELECT qid, oid FROM ({_NOW})")
def stale_members(spark, sf):
    return mon.left_out(build(spark, sf).answers, _epoch(spark, sf)[0].answers)


@query(f"SELECT * FROM ({_NOW}) WHERE qid IN (SELECT qid FROM (SELECT qid, string_agg(oid, ',' ORDER BY rk) AS s FROM ({_NOW}) GROUP BY qid) JOIN (SELECT qid, string_agg(oid, ',' ORDER BY rk) AS t FROM ({_OLD}) GROUP BY qid) USING (qid) WHERE s <> t)")
def changed_answers(spark, sf):
    return mon.changed(build(spark, sf).answers, _epoch(spark, sf)[0].answers)


# natural motion ---------------------------------------------------------------------------------------------


def _state_sql(kind: str, epoch: str) -> str:
    return _LAST.format(tables.stream_sql(kind), f"epoch <= {epoch}")


def _natural(spark, sf, stream: str, epoch: int, queries: DataFrame) -> DataFrame:
    """Stationary queries over the last positions of a stream, one epoch on."""
    ups = tables.updates(spark, sf, stream)
    m = SharedMonitor(tables.as_of(ups, epoch), queries, GRID)
    m.step(flush.collapse(ups.filter(F.col("epoch") == epoch + 1)).select("oid", "x", "y"))
    return m.answers


@query(nearest(_state_sql("lineitem", "151"), asked("supplier")))
def suppliers_over_lineitem(spark, sf):
    return _natural(spark, sf, "lineitem", 150, tables.queries(spark, sf, "supplier"))


#: The hour in whose place each user's last event stands: the median event of the table.
_HOUR = f"(SELECT min(epoch) + 24 FROM ({tables.stream_sql('events')}))"


def _users(spark, sf):
    ups = tables.updates(spark, sf, "events")
    hour = ups.agg(F.min("epoch")).first()[0] + 23
    before = as_queries(tables.as_of(ups, hour)).withColumn("k", F.lit(10))
    after = flush.collapse(ups.filter(F.col("epoch") == hour + 1)).select("oid", "x", "y")
    known = as_queries(after.join(before.select(F.col("qid").alias("oid")), "oid", "left_semi"))
    return before, known


_USERS = f"SELECT oid AS qid, x AS qx, y AS qy, 10 AS k FROM ({_LAST.format(tables.stream_sql('events'), f'epoch <= {_HOUR}')}) WHERE oid IN (SELECT oid FROM ({tables.stream_sql('events')}) WHERE epoch < {_HOUR})"


@query(nearest(held("part"), _USERS))
def events_users_over_parts(spark, sf):
    before, known = _users(spark, sf)
    m = SharedMonitor(points(spark, sf, "part"), before, GRID)
    m.step(None, known)
    return m.answers


@query(nearest(_state_sql("lineitem", "151"), _USERS))
def events_over_lineitem(spark, sf):
    before, known = _users(spark, sf)
    ups = tables.updates(spark, sf, "lineitem")
    m = SharedMonitor(tables.as_of(ups, 150), before, GRID)
    m.step(flush.collapse(ups.filter("epoch = 151")).select("oid", "x", "y"), known)
    return m.answers


@query(nearest(held("orders"), _USERS))
def events_over_orders(spark, sf):
    """Users' events as moving queries over stationary orders."""
    before, known = _users(spark, sf)
    m = SharedMonitor(points(spark, sf, "orders"), before, GRID)
    m.step(None, known)
    return m.answers


# baselines --------------------------------------------------------------------------------------------------


@query(nearest(held("orders", 1), asked("customer", step=1)))
def updatable_rtree_step(spark, sf):
    base = methods.UpdatableRTree(points(spark, sf, "orders"), tables.queries(spark, sf, "customer"))
    return base.step(moves(spark, sf), turns(spark, sf, "customer"))


@query(nearest(held("orders", 1), asked("customer", step=1)))
def full_shared_step(spark, sf):
    now = OBJ.at(points(spark, sf, "orders"), 1).drop("moved")
    return methods.full_shared(now, methods.moved(tables.queries(spark, sf, "customer"), turns(spark, sf, "customer")), GRID, 10)


@query(f"SELECT * FROM ({_NOW}) WHERE qid IN (SELECT qid FROM ({reach_sql()}) WHERE affected = 1)")
def incremental_unshared_step(spark, sf):
    return methods.incremental_unshared(build(spark, sf), moves(spark, sf), turns(spark, sf))


@query(_NOW)
def unshared_lateral_step(spark, sf):
    now = OBJ.at(points(spark, sf, "orders"), 1).drop("moved")
    return methods.lateral(now, methods.moved(tables.queries(spark, sf, "supplier"), turns(spark, sf)), 10)


_FEW = "oid < 60"


@query(nearest(f"SELECT b.oid, CASE WHEN b.{_FEW} THEN b.x ELSE a.x END AS x, CASE WHEN b.{_FEW} THEN b.y ELSE a.y END AS y FROM ({held('orders')}) a JOIN ({held('orders', 1)}) b USING (oid)", asked("supplier")))
def unbuffered_step(spark, sf):
    """The baseline without a buffer: each of the first movers is an epoch of its own."""
    return methods.unbuffered(build(spark, sf), moves(spark, sf).filter(_FEW))


@query()
def rtree_buffered(spark, sf):
    """Page accesses of the comparison method's epoch behind its LRU buffer: all updates, then all searches."""
    tree = paged.PagedTree(points(spark, sf, "orders"))
    tree.apply(moves(spark, sf))
    return rtree.buffered(tree, tree.traces(methods.moved(tables.queries(spark, sf, "customer"), turns(spark, sf, "customer"))))


@query(nearest(held("orders"), asked("customer", step=1)))
def updatable_rtree_static_objects(spark, sf):
    """The comparison method where objects rest: only moved queries search."""
    base = methods.UpdatableRTree(points(spark, sf, "orders"), tables.queries(spark, sf, "customer"))
    base.step()
    return base.step(None, turns(spark, sf, "customer"))


@query(nearest(held("orders"), asked("supplier")))
def snapshot_rtree_depth_first(spark, sf):
    return rtree.knn(rtree.bulk_load(points(spark, sf, "orders")), tables.queries(spark, sf, "supplier"), depth_first=True)


@query()
def rtree_io(spark, sf):
    """Nodes and leaves that each query's search reads in the comparison method's tree."""
    return rtree.accesses(paged.PagedTree(points(spark, sf, "orders")).traces(tables.queries(spark, sf, "customer")))


# cost model -------------------------------------------------------------------------------------------------

#: What the model is fed with, from the tables: objects, the updates of an epoch, and queries.
_MODEL = f"(SELECT CAST(count(*) AS DOUBLE) AS n, CAST(count(*) FILTER ({OBJ.moved('o_orderkey', '1')}) AS DOUBLE) AS u FROM orders), (SELECT CAST(count(*) AS DOUBLE) AS q, CAST(count(*) FILTER ({QRY.moved('c_custkey', '1')}) AS DOUBLE) AS v FROM customer)"
_PLACED = "({}), ({})".format(*[
    f"SELECT CAST(count(*) AS DOUBLE) AS {n}, CAST(count(*) FILTER (moved) AS DOUBLE) AS {u} FROM ({motion.sql(tables.points_sql(kind), 1)}) WHERE x IS NOT NULL AND y IS NOT NULL"
    for kind, motion, n, u in (("orders", OBJ, "n", "u"), ("customer", QRY, "q", "v"))
])
_SIDES = (10, 20, 30, 36, 50, 60)
_VALUES = f"SELECT CAST(s AS BIGINT) AS side, CAST(s * s AS DOUBLE) AS g, n, u, q, v FROM (SELECT unnest([10, 20, 30, 36, 50, 60]) AS s), {_MODEL}"
_P = "ceil(ceil(n / g) / 256)"
_CU = "g * (1 - pow(1 - 1 / g, u))"
_DELTA = "least(1.0, 0.000025 * 30 * 4 / pi() * side)"
_FLUSH = f"(2 * least(g * {_P}, {_CU} * {_P}) + 2 * {_DELTA} * u * {_P})"
_JOIN = f"least(g * {_P}, g * (1 - pow(1 - 9.0 / g, v)) * {_P})"


def _model(spark, sf, placed: bool = False) -> DataFrame:
    """(n, u, q, v), one row: objects and their updates in an epoch, queries and theirs; placed: of objects and queries with a position."""
    count = lambda kind, motion: motion.at(points(spark, sf, kind).filter("x is not null and y is not null" if placed else "true"), 1).agg(F.count(F.lit(1)).cast("double").alias("a"), F.count(F.when(F.col("moved"), 1)).cast("double").alias("b"))
    return count("orders", OBJ).toDF("n", "u").crossJoin(count("customer", QRY).toDF("q", "v"))


def _sides(spark, sf, placed: bool = False) -> DataFrame:
    side = F.explode(F.array(*[F.lit(s).cast("long") for s in _SIDES])).alias("side")
    return _model(spark, sf, placed).select("*", side).withColumn("cells", F.col("side") * F.col("side"))


def _analytic(name: str, formula: str, column: Callable, placed: bool = False) -> None:
    values = _VALUES.replace(_MODEL, _PLACED) if placed else _VALUES
    query(f"SELECT side, round({formula}, 3) AS value FROM ({values})", name)(lambda spark, sf: _sides(spark, sf, placed).select("side", F.round(column(*map(F.col, ("cells", "side", "n", "u", "q", "v"))).cast("double"), 3).alias("value")))


def _crossing(side):
    return analytic.crossing(0.000025, 30, side)


_analytic("analytic_pages", f"CAST(g * {_P} AS DOUBLE)", lambda g, s, n, u, q, v: analytic.total_pages(n, g), placed=True)  # what has no position fills no page
_analytic("analytic_cells_updated", _CU, lambda g, s, n, u, q, v: analytic.cells_updated(g, u))
_analytic("analytic_flush", _FLUSH, lambda g, s, n, u, q, v: analytic.io_flush(n, g, u, _crossing(s)))
_analytic("analytic_join", _JOIN, lambda g, s, n, u, q, v: analytic.io_join(n, g, 9.0, v))
_analytic("analytic_total", f"{_FLUSH} + {_JOIN}", lambda g, s, n, u, q, v: analytic.io_epoch(n, g, u, _crossing(s), 9.0, v))
_analytic("analytic_bound", f"3 * g * {_P} + 2 * {_DELTA} * u * {_P}", lambda g, s, n, u, q, v: analytic.io_bound(n, g, u, _crossing(s)))
_analytic("analytic_period", f"({_FLUSH} + {_JOIN}) * floor(3600.0 / 30)", lambda g, s, n, u, q, v: analytic.io_period(analytic.io_epoch(n, g, u, _crossing(s), 9.0, v), 3600, 30))
_analytic("analytic_memory", "CAST(q * (40 + side * 0.25 * 8) + u * 16 + v * 40 AS DOUBLE)", lambda g, s, n, u, q, v: analytic.memory(q, 40, s * 0.25, 8, u, 16, v))
_analytic("analytic_max_queries", "CAST(floor(greatest(1048576 - u * 16 - v * 40, 0) / (40 + side * 0.25 * 8)) AS DOUBLE)", lambda g, s, n, u, q, v: analytic.max_queries(1_048_576, 40, s * 0.25, 8, u, 16, v))


def _interval_sql() -> str:
    g, p, u = "1296.0", "ceil(ceil(n / 1296.0) / 256)", "(i * u / 30.0)"
    cells = f"({g} * (1 - pow(1 - 1 / {g}, {u})))"
    crossing = "least(1.0, 0.000025 * i * 4 / pi() * 36)"
    per = f"(2 * least({g} * {p}, {cells} * {p}) + 2 * {crossing} * {u} * {p} + least({g} * {p}, {g} * (1 - pow(1 - 9.0 / {g}, least(q, {u}))) * {p}))"
    return f"SELECT CAST(i AS BIGINT) AS interval, round({per}, 3) AS per_epoch, round({per} * floor(3600.0 / i), 3) AS in_all FROM (SELECT unnest([15, 30, 60, 120, 300]) AS i), {_MODEL}"


@query(_interval_sql())
def interval_sweep(spark, sf):
    """An epoch of 30 seconds has the updates of one step; all rates follow from that."""
    found = analytic.interval_sweep(spark, given=_model(spark, sf))
    return found.select("interval", F.round("per_epoch", 3).alias("per_epoch"), F.round("in_all", 3).alias("in_all"))


INTERVALS = (3600, 6 * 3600, 24 * 3600, 72 * 3600)


@query(
    " UNION ALL ".join(
        f"SELECT CAST({i} AS BIGINT) AS seconds, count(DISTINCT e) AS epochs, CAST(sum(n) AS BIGINT) AS updates, count(*) AS collapsed, round(count(*) / count(DISTINCT e), 6) AS mean_buffer FROM (SELECT CAST(floor(epoch(ts) / {i}) AS BIGINT) AS e, oid, count(*) AS n FROM ({tables.stream_sql('events')}) GROUP BY 1, 2)" for i in INTERVALS
    )
)
def interval_on_events(spark, sf):
    """What the evaluation interval trades: epochs to run against updates that collapse in the buffer."""
    return buffer.trade_off(tables.updates(spark, sf, "events"), INTERVALS)


BUDGETS = (1 << 18, 1 << 19, 1 << 20, 1 << 22)


@query(f"SELECT CAST(b AS BIGINT) AS budget, CAST(i AS BIGINT) AS interval, CAST(floor(greatest(b - i * u / 30 * 16 - i * v / 30 * 40, 0) / (40 + 9.0 * 8)) AS DOUBLE) AS queries FROM (SELECT unnest([262144, 524288, 1048576, 4194304]) AS b), (SELECT unnest([5, 15, 30, 60]) AS i), {_MODEL}")
def memory_sweep(spark, sf):
    """How many queries a memory budget holds beside the buffers that fill in an interval."""
    each = lambda values: F.explode(F.array(*[F.lit(v).cast("long") for v in values]))
    both = _model(spark, sf).withColumn("budget", each(BUDGETS)).withColumn("interval", each((5, 15, 30, 60)))
    room = analytic.max_queries(F.col("budget"), 40, 9.0, 8, F.col("interval") * F.col("u") / 30, 16, F.col("interval") * F.col("v") / 30)
    return both.select("budget", "interval", room.cast("double").alias("queries"))


_COUNTS = f"SELECT {CELL} AS cell, ceil(count(*) / 256.0) AS p FROM ({held('orders')}) GROUP BY 1"
_COUNTS1 = f"SELECT {CELL} AS cell, ceil(count(*) / 256.0) AS p FROM ({held('orders', 1)}) GROUP BY 1"


@query(
    f"WITH p AS (SELECT {cell_of('x0', 'y0')} AS c0, {cell_of('x1', 'y1')} AS c1 FROM ({pairs_sql()})), n AS ({_COUNTS}), t AS (SELECT DISTINCT c1 FROM p) "
    "SELECT (SELECT count(*) FROM t) AS cells, (SELECT count(*) FROM p WHERE c0 <> c1) AS crossers, CAST(2 * (SELECT sum(coalesce(n.p, 1)) FROM t LEFT JOIN n ON cell = c1) + 2 * (SELECT coalesce(sum(n.p), 0) FROM p JOIN n ON cell = c0 WHERE c0 <> c1) AS BIGINT) AS io"
)
def measured_flush_io(spark, sf):
    return counters.flush_io(_pairs(spark, sf), counters.cell_counts(points(spark, sf, "orders"), GRID))


_UNDER = covered(f"SELECT * FROM ({reach_sql()}) WHERE affected = 1", _BOUND)


@query(f"SELECT count(*) AS cells, CAST(coalesce(sum(p), 0) AS BIGINT) AS io FROM (SELECT DISTINCT cell FROM ({_UNDER})) JOIN ({_COUNTS1}) USING (cell)")
def measured_join_io(spark, sf):
    m, e = _epoch(spark, sf)
    return counters.join_io(e.active, counters.cell_counts(m.objects, GRID), GRID)


@query(f"SELECT count(*) AS cells, CAST(coalesce(sum(p), 0) AS BIGINT) AS io FROM ({_UNDER}) JOIN ({_COUNTS1}) USING (cell)")
def measured_unshared_io(spark, sf):
    m, e = _epoch(spark, sf)
    return counters.unshared_io(e.active, counters.cell_counts(m.objects, GRID), GRID)


@query(f"SELECT count(*) AS n_updates, round(avg(CAST(c0 <> c1 AS INT)), 6) AS crossing, count(DISTINCT c1) AS cells_updated FROM (SELECT {cell_of('x0', 'y0')} AS c0, {cell_of('x1', 'y1')} AS c1 FROM ({pairs_sql()}))")
def measured_delta(spark, sf):
    m, e = _epoch(spark, sf)
    return counters.parameters(e, m.region, GRID).select("n_updates", "crossing", "cells_updated")


@query(f"SELECT (SELECT round(avg(n), 6) FROM (SELECT count(*) AS n FROM ({_UNDER}) GROUP BY qid)) AS reach_cells, (SELECT round(avg(n), 6) FROM (SELECT count(*) AS n FROM ({covered(radius(held('orders', 1), asked('supplier', step=1)), 'ar2')}) GROUP BY qid)) AS answer_cells")
def measured_cover(spark, sf):
    m, e = _epoch(spark, sf)
    return counters.parameters(e, m.region, GRID).select("reach_cells", "answer_cells")


@query(f"SELECT count(*) AS queries, CAST(sum(affected) AS BIGINT) AS evaluated, CAST(sum(1 - affected) AS BIGINT) AS skipped FROM ({reach_sql()})")
def work_counters(spark, sf):
    m, e = _epoch(spark, sf)
    return counters.work(e, m.queries)


@query(
    f"WITH p AS (SELECT oid, {cell_of('x0', 'y0')} AS c0, {cell_of('x1', 'y1')} AS c1 FROM ({pairs_sql()})), r AS ({_REGION}), o AS (SELECT {CELL} AS cell, count(*) AS n FROM ({held('orders', 1)}) GROUP BY 1) "
    f"SELECT (SELECT count(*) FROM p JOIN r ON cell = c0) + (SELECT count(*) FROM p JOIN r ON cell = c1 WHERE c0 <> c1) AS flush_pairs, (SELECT CAST(sum(n) AS BIGINT) FROM ({_UNDER}) JOIN o USING (cell)) AS probed_pairs, "
    f"(SELECT count(*) FROM ({held('orders', 1)}), ({reach_sql()}) WHERE affected = 1 AND {KEYS['l2']} <= {_BOUND}) AS candidates"
)
def pair_counters(spark, sf):
    """Object-query pairs that an epoch looks at: in the flush, under the reaches' cells, and within the reaches."""
    before = build(spark, sf)
    m, e = _epoch(spark, sf)
    return counters.pairs(e, before.region, m.objects, GRID)


@query("SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra")
def exactness_zero(spark, sf):
    now = OBJ.at(points(spark, sf, "orders"), 1).drop("moved")
    truth = methods.brute(now, methods.moved(tables.queries(spark, sf, "supplier"), turns(spark, sf)), 10)
    return counters.exactness(_epoch(spark, sf)[0].answers, truth)


_LOAD = f"SELECT cell % 4 AS tile, cell // {GRID.side} % 3 AS band, p AS io FROM ({_COUNTS})"


def _loads(spark, sf):
    c = counters.pages(counters.cell_counts(points(spark, sf, "orders"), GRID))
    return c.select((F.col("cell") % 4).cast("long").alias("tile"), (F.floor(F.col("cell") / GRID.side) % 3).cast("long").alias("band"), F.col("pages").alias("io"))


for _how in ("rollup", "cube"):
    query(f"SELECT tile, band, CAST(grouping(tile) * 2 + grouping(band) AS BIGINT) AS level, count(*) AS n, CAST(sum(io) AS BIGINT) AS io FROM ({_LOAD}) GROUP BY {_how}(tile, band)", f"io_{_how}")(
        lambda spark, sf, how=_how: counters.report(_loads(spark, sf), ("tile", "band"), how)
    )


query(f"SELECT tile, band, CAST(grouping(tile) * 2 + grouping(band) AS BIGINT) AS level, count(*) AS n, CAST(sum(io) AS BIGINT) AS io FROM ({_LOAD}) GROUP BY GROUPING SETS ((tile), (band), ())", "io_grouping_sets")(
    lambda spark, sf: counters.report(_loads(spark, sf), ("tile", "band"), "sets")
)


@query(f"SELECT epoch, count(DISTINCT oid) AS n_objects, count(DISTINCT {CELL}) AS n_cells FROM ({tables.stream_sql('lineitem')}) GROUP BY epoch")
def distinct_counts(spark, sf):
    return buffer.distinct(tables.updates(spark, sf, "lineitem"), GRID)


@query(
    f"SELECT oid, seq, count(*) OVER (PARTITION BY oid ORDER BY ts, seq ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS last_5, count(*) OVER (PARTITION BY oid ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS last_day FROM ({tables.stream_sql('events')})"
)
def sliding_activity(spark, sf):
    """Each update beside its object's activity: by rows and by time."""
    return buffer.activity(tables.updates(spark, sf, "events"), 5, 86400)


# surrounding operators --------------------------------------------------------------------------------------


@query(f"SELECT qid, oid FROM ({held('orders')}), ({asked('supplier')}) WHERE x BETWEEN qx - 20000 AND qx + 20000 AND y BETWEEN qy - 20000 AND qy + 20000")
def window_query(spark, sf):
    around = tables.queries(spark, sf, "supplier").select("qid", *[(F.col(c) + d).alias(n) for c, d, n in (("qx", -20000, "x0"), ("qx", 20000, "x1"), ("qy", -20000, "y0"), ("qy", 20000, "y1"))])
    return shared_join.window_query(points(spark, sf, "orders"), around, GRID)


_DISCS = f"SELECT qid, oid, d2 FROM (SELECT qid, oid, {KEYS['l2']} AS d2 FROM ({held('orders')}), ({asked('supplier')})) WHERE d2 <= 900000000"
for _rewrite, _name in ((True, "range_join"), (False, "theta_join")):
    query(_DISCS, _name)(lambda spark, sf, rewrite=_rewrite: shared_join.range_join(points(spark, sf, "orders"), tables.queries(spark, sf, "supplier").withColumn("radius", F.lit(30000).cast("long")), GRID, rewrite=rewrite))


@query(f"SELECT CAST(floor(epoch(ts) / 21600) * 21600 AS BIGINT) AS start, count(*) AS n_updates, count(DISTINCT oid) AS n_objects FROM ({tables.stream_sql('events')}) GROUP BY 1")
def tumbling_epochs(spark, sf):
    return buffer.tumbling(tables.updates(spark, sf, "events"), "6 hours")


@query(f"SELECT CAST(floor(epoch(ts) / 3600) * 3600 - 3600 * i AS BIGINT) AS start, count(*) AS n_updates, count(DISTINCT oid) AS n_objects FROM ({tables.stream_sql('events')}), (SELECT unnest(range(2)) AS i) GROUP BY 1")
def sliding_epochs(spark, sf):
    return buffer.sliding(tables.updates(spark, sf, "events"), "2 hours", "1 hour")


@query(
    f"SELECT oid, CAST(floor(min(s)) AS BIGINT) AS start, CAST(floor(max(s) + 43200) AS BIGINT) AS \"end\", count(*) AS n_updates FROM (SELECT *, sum(CASE WHEN p IS NULL OR s - p > 43200 THEN 1 ELSE 0 END) OVER (PARTITION BY oid ORDER BY s, seq) AS g FROM (SELECT oid, seq, epoch(ts) AS s, lag(epoch(ts)) OVER (PARTITION BY oid ORDER BY ts, seq) AS p FROM ({tables.stream_sql('events')}))) GROUP BY oid, g"
)
def idle_sessions(spark, sf):
    return buffer.sessions(tables.updates(spark, sf, "events"), "12 hours")


@query(
    f"""WITH RECURSIVE e AS (SELECT epoch_us(ts) AS t, row_number() OVER (ORDER BY ts, seq) AS rn FROM ({tables.stream_sql('events')}) WHERE ts IS NOT NULL),
f(start, stop) AS (SELECT (SELECT min(t) - 1 FROM e), least((SELECT min(t) - 1 FROM e) + 21600000000, coalesce((SELECT t FROM e WHERE rn = 50), 9223372036854775807))
UNION ALL SELECT f.stop, least(f.stop + 21600000000, coalesce(n.t, 9223372036854775807)) FROM f JOIN (SELECT max(t) AS last FROM e) m ON f.stop < m.last
LEFT JOIN LATERAL (SELECT count(*) AS c FROM e WHERE e.t <= f.stop) k ON TRUE LEFT JOIN e n ON n.rn = k.c + 50)
SELECT start, stop FROM f"""
)
def capacity_epochs(spark, sf):
    """Epochs (start, stop] in microseconds: every 6 hours, or when 50 updates are in the buffer."""
    ups = tables.updates(spark, sf, "events")
    found = buffer.by_capacity(ups, None, 6 * 3600, 50)
    return spark.createDataFrame(found, "start timestamp, stop timestamp").select(F.unix_micros("start").alias("start"), F.unix_micros("stop").alias("stop"))


@query(f"SELECT CAST(sum(CASE WHEN epoch < 151 THEN 1 ELSE 0 END) AS BIGINT) AS late, CAST(sum(CASE WHEN epoch >= 151 THEN 1 ELSE 0 END) AS BIGINT) AS used FROM ({tables.stream_sql('lineitem')}) u JOIN (SELECT oid, max(epoch) AS last FROM ({tables.stream_sql('lineitem')}) WHERE epoch < 151 GROUP BY oid) v USING (oid)")
def late_updates_dropped(spark, sf):
    """A stream that starts over: what the stored versions have seen is late."""
    ups = tables.updates(spark, sf, "lineitem")
    seen = ups.filter("epoch < 151").groupBy("oid").agg(F.max(F.struct("ts", "seq")).alias("v")).select("oid", F.col("v.ts").alias("ver_ts"), F.col("v.seq").alias("ver_seq"))
    used, late = flush.newer(ups.join(seen.select("oid"), "oid", "left_semi"), seen)
    return late.agg(F.count(F.lit(1)).alias("late")).crossJoin(used.agg(F.count(F.lit(1)).alias("used")))


@query(
    f"SELECT oid, count(*) AS n_moves, CAST(sum((x - x0) * (x - x0) + (y - y0) * (y - y0)) AS BIGINT) AS path2, CAST(sum(CASE WHEN {CELL} <> {cell_of('x0', 'y0')} THEN 1 ELSE 0 END) AS BIGINT) AS crossings FROM (SELECT oid, x, y, lag(x) OVER w AS x0, lag(y) OVER w AS y0 FROM ({tables.stream_sql('events')}) WINDOW w AS (PARTITION BY oid ORDER BY ts, seq)) WHERE x0 IS NOT NULL GROUP BY oid"
)
def velocity_lag(spark, sf):
    return counters.velocity(tables.updates(spark, sf, "events"), GRID)


@query(f"SELECT round(quantile_cont(n, 0.5), 6) AS p50, round(quantile_cont(n, 0.9), 6) AS p90, round(quantile_cont(n, 0.99), 6) AS p99, max(n) AS most FROM (SELECT count(*) AS n FROM ({held('orders')}) GROUP BY {CELL})")
def occupancy_percentiles(spark, sf):
    return counters.occupancy(points(spark, sf, "orders"), GRID)


@query(f"SELECT qid, CAST(coalesce(sum(n) FILTER (n > 1), 0) AS BIGINT) AS n_tied FROM (SELECT qid, d2, count(*) AS n FROM (SELECT qid, {KEYS['l2']} AS d2 FROM ({held('part')}), ({asked('supplier')})) GROUP BY 1, 2) GROUP BY qid")
def tie_audit(spark, sf):
    return snapshot.ties(points(spark, sf, "part"), tables.queries(spark, sf, "supplier"))


@query(f"SELECT oid, {CELL} AS cell, x * x + y * y AS d2 FROM ({held('part')})")
def sql_functions(spark, sf):
    surface.register(spark, GRID.side)
    points(spark, sf, "part").createOrReplaceTempView("pw_part")
    return spark.sql("SELECT oid, CAST(pw_cell(x, y) AS BIGINT) AS cell, pw_dist2(x, y, 0, 0) AS d2 FROM pw_part")
