"""What an epoch looks at stays small as tables grow over the same grid, and the answers stay exact."""

import random

import pytest
from pyspark.sql import functions as F

from proxwatch import queries as queries_module
from proxwatch.baselines import methods
from proxwatch.functions import metrics
from proxwatch.operators import shared_join, snapshot
from proxwatch.plans.monitor import SharedMonitor
from proxwatch.world import Grid

OBJECTS, QUERIES = "oid long, x long, y long", "qid long, qx long, qy long, k int"


def nearest(objects, queries):
    return {(q, n, o, d) for q, qx, qy, k in queries for n, (d, o) in enumerate(sorted(((x - qx) ** 2 + (y - qy) ** 2, o) for o, x, y in objects)[:k], 1)}


def test_candidates_do_not_grow_with_cells(spark):
    rng = random.Random(3)
    objects = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(3000)]
    queries = [(i, rng.randrange(1000), rng.randrange(1000), 5) for i in range(40)]
    o, q = spark.createDataFrame(objects, OBJECTS), spark.createDataFrame(queries, QUERIES)
    assert snapshot.fresh(o, q, Grid(2, 1000), 5).count() < 40 * 100  # of 3,000 objects a query
    assert set(map(tuple, snapshot.knn_grid(o, q, Grid(2, 1000), 5).collect())) == nearest(objects, queries)


@pytest.mark.parametrize("tighten", [False, True])
def test_epochs_on_finer_grids(spark, tighten):
    rng = random.Random(4)
    spot = lambda: (rng.randrange(1000), rng.randrange(1000)) if rng.random() < 0.5 else (rng.randrange(100), rng.randrange(1000) // 300 * 300)
    objects, queries = {i: spot() for i in range(500)}, {i: (*spot(), 1 + i % 6) for i in range(40)}
    assert len(shared_join.ladder(Grid(2, 1000), 500)) > 1
    queries[40] = (500, 500, 600)  # more than there are objects
    frame = lambda rows, schema: spark.createDataFrame([(i, *r) for i, r in rows.items()], schema)
    m = SharedMonitor(frame(objects, OBJECTS), frame(queries, QUERIES), Grid(2, 1000), most=600, tighten=tighten)
    moved = {i: spot() for i in rng.sample(range(500), 60)} | {500: spot()}
    turned = {i: spot() for i in rng.sample(range(40), 8)}
    gone = [i for i in range(0, 500, 50)]
    m.step(frame(moved, OBJECTS), frame(turned, "qid long, qx long, qy long"), gone=spark.createDataFrame([(i,) for i in gone], "oid long"))
    now = {i: p for i, p in (objects | moved).items() if i not in gone}
    asked = [(i, *turned.get(i, (x, y)), k) for i, (x, y, k) in queries.items()]
    assert set(map(tuple, m.answers.collect())) == nearest([(i, *p) for i, p in now.items()], asked)


def test_cost_model_reads_tables(spark, sf_dir):
    for name, q in queries_module.QUERIES.items():
        if name.startswith("analytic_") or name in ("interval_sweep", "memory_sweep"):
            assert {f.rsplit("/", 1)[1] for f in q(spark, sf_dir).inputFiles()} == {"orders.parquet", "customer.parquet"}, name


def test_modelled_pages_read_positions(spark, sf_dir, tmp_path):
    """Rows without a position fill no page, so the columns are read and not only the number of rows."""
    for name, c in (("orders", "o_totalprice"), ("customer", "c_acctbal")):
        rows = spark.read.parquet(f"{sf_dir}/{name}.parquet")
        bare = rows.withColumn(c, F.lit(None).cast(rows.schema[c].dataType)).crossJoin(spark.range(20)).drop("id")
        rows.unionByName(bare).write.parquet(f"{tmp_path}/{name}.parquet")
    pages = queries_module.QUERIES["analytic_pages"]
    assert sorted(map(tuple, pages(spark, str(tmp_path)).collect())) == sorted(map(tuple, pages(spark, sf_dir).collect()))


@pytest.mark.parametrize("metric", ["l2", "l1", "linf"])
def test_brute_force_by_blocks(spark, monkeypatch, metric):
    """Several blocks, ties on few points and more neighbours than objects; no plan pairs all rows."""
    monkeypatch.setattr(snapshot, "BLOCK", 100)
    rng = random.Random(5)
    objects = [(i, rng.randrange(12), rng.randrange(12)) for i in range(300)]
    queries = [(i, rng.randrange(12), rng.randrange(12), k) for i, k in enumerate((1, 7, 250, 400))]
    key = {"l2": lambda a, b: a * a + b * b, "l1": lambda a, b: a + b, "linf": max}[metric]
    far = lambda q, o: key(abs(q[1] - o[1]), abs(q[2] - o[2]))
    o, q = spark.createDataFrame(objects, OBJECTS), spark.createDataFrame(queries, QUERIES)
    found = snapshot.knn_brute(o, q, 300, metrics.get(metric))
    assert "CartesianProduct" not in (plan := found._jdf.queryExecution().toString()) and "NestedLoop" not in plan
    assert set(map(tuple, found.collect())) == {(r[0], n, i, d) for r in queries for n, (d, i) in enumerate(sorted((far(r, x), x[0]) for x in objects)[: r[3]], 1)}
    if metric == "l2":
        counts = {r[0]: [far(r, x) for x in objects] for r in queries}
        assert set(map(tuple, snapshot.ties(o, q).collect())) == {(i, sum(d.count(v) > 1 for v in d)) for i, d in counts.items()}


def test_unshared_increments_read_their_own_cells(spark):
    rng = random.Random(6)
    objects, queries = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(200)], [(i, rng.randrange(1000), rng.randrange(1000), 3) for i in range(10)]
    moved = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(0, 200, 4)]
    m = SharedMonitor(spark.createDataFrame(objects, OBJECTS), spark.createDataFrame(queries, QUERIES), Grid(2, 1000), most=3)
    found = methods.incremental_unshared(m, spark.createDataFrame(moved, OBJECTS), None)
    plan = found._jdf.queryExecution().toString()  # the one row that stands for any pair is a cross join, and the only one
    assert not any(how in plan for how in ("BuildLeft, Inner", "BuildRight, Inner, (", "CartesianProduct"))
    now = dict((i, (x, y)) for i, x, y in objects) | {i: (x, y) for i, x, y in moved}
    got = set(map(tuple, found.collect()))
    assert got and got <= nearest([(i, *p) for i, p in now.items()], queries)


@pytest.mark.parametrize("metric", ["l2", "l1", "linf"])
def test_theta_join_by_bands(spark, monkeypatch, metric):
    """Many points on one x, discs of unequal radius and over the world's edge; no plan pairs all rows."""
    monkeypatch.setattr(shared_join, "BAND", 50)
    rng = random.Random(7)
    points = [(i, rng.choice((500, rng.randrange(1000))), rng.randrange(1000)) for i in range(400)] + [(400, None, 3)]
    discs = [(i, rng.randrange(1000), rng.randrange(1000), rng.choice((0, 7, 90, 300))) for i in range(30)] + [(30, 1, None, 5)]
    key = {"l2": lambda a, b: a * a + b * b, "l1": lambda a, b: a + b, "linf": max}[metric]
    found = shared_join.range_join(spark.createDataFrame(points, OBJECTS), spark.createDataFrame(discs, "qid long, qx long, qy long, radius long"), Grid(2, 1000), metrics.get(metric), rewrite=False)
    assert "CartesianProduct" not in (plan := found._jdf.queryExecution().toString()) and "NestedLoop" not in plan
    near = [(q, o, key(abs(x - qx), abs(y - qy)), key(r, 0)) for q, qx, qy, r in discs[:-1] for o, x, y in points[:-1]]
    assert sorted(map(tuple, found.collect())) == sorted((q, o, d) for q, o, d, most in near if d <= most)


def test_lateral_reads_own_cells(spark):
    rng = random.Random(8)
    objects, queries = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(400)], [(i, rng.randrange(1000), rng.randrange(1000), 3) for i in range(30)]
    o, q = spark.createDataFrame(objects, OBJECTS), spark.createDataFrame(queries, QUERIES)
    found = methods.lateral(o, q, 3, Grid(2, 1000))
    assert "CartesianProduct" not in (plan := found._jdf.queryExecution().toString()) and "NestedLoop" not in plan
    assert set(map(tuple, found.collect())) == nearest(objects, queries)
    assert set(map(tuple, methods.lateral(o.filter("oid < 2"), q, 3, Grid(2, 1000)).collect())) == nearest(objects[:2], queries)


@pytest.mark.parametrize("metric", ["l2", "l1", "linf"])
def test_search_by_blocks(spark, monkeypatch, metric):
    """Blocks in parts, small chunks, ties and rows without an id or a position: k rows a query and part at most, and the nearest among them."""
    monkeypatch.setattr(shared_join, "PART", 100)
    monkeypatch.setattr(shared_join, "CHUNK", 64)
    rng = random.Random(9)
    objects = [(i, rng.choice((500, rng.randrange(1000))), rng.randrange(1000) // 40 * 40) for i in range(400)] + [(None, 500, 480), (400, None, 3)]
    queries = [(i, rng.randrange(1000), rng.randrange(1000), k, r) for i, (k, r) in enumerate((k, r) for k in (1, 7, 300) for r in (0.0, 90.5, 2000.0, None))]
    key = {"l2": lambda a, b: a * a + b * b, "l1": lambda a, b: a + b, "linf": max}[metric]
    o, q = spark.createDataFrame(objects, OBJECTS), spark.createDataFrame(queries, "qid long, qx long, qy long, k int, reach double")
    found = shared_join.near(o, q, shared_join.ladder(Grid(2, 1000), 400), metrics.get(metric))
    first = {}
    for qid, k, oid, d in map(tuple, found.collect()):
        first.setdefault((qid, k), []).append((d, -1 if oid is None else oid))
    parts = -(-401 // 100)
    assert all(len(rows) <= k * parts for (_, k), rows in first.items())
    for qid, qx, qy, k, r in queries:
        near = sorted((d, -1 if o is None else o) for o, x, y in objects if x is not None and r is not None and (d := key(abs(x - qx), abs(y - qy))) <= key(r, 0))
        assert sorted(first.get((qid, k), []))[:k] == near[:k]


def test_jumps_over_dense_objects_start_anew(spark, monkeypatch):
    """A jump of a few cells of the grid, which hold many objects each, takes a safe radius instead of a reach over them all."""
    rng = random.Random(10)
    objects, queries = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(3000)], [(i, rng.randrange(1000), 400, 3) for i in range(20)]
    m = SharedMonitor(spark.createDataFrame(objects, OBJECTS), spark.createDataFrame(queries, QUERIES), Grid(4, 1000), most=3)
    seen, search = [], shared_join.near

    def near(objects, active, grids, metric):
        seen.append(active.agg(F.max("reach")).first()[0])
        return search(objects, active, grids, metric)

    monkeypatch.setattr(shared_join, "near", near)
    turned = [(i, qx, qy + (300 if i % 2 else 5)) for i, qx, qy, _ in queries]
    m.step(None, spark.createDataFrame(turned, "qid long, qx long, qy long"))
    assert 0 < max(seen) < 250
    assert set(map(tuple, m.answers.collect())) == nearest(objects, [(*t, 3) for t in turned])
