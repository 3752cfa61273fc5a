"""Baselines, cost model, stores, streams and plans."""

import random

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from proxwatch.baselines import methods, paged, rtree
from proxwatch.cost import analytic, lru
from proxwatch.operators import buffer, snapshot
from proxwatch.plans import checks
from proxwatch.plans.monitor import SharedMonitor
from proxwatch.sources import tables
from proxwatch.state import ObjectStore
from proxwatch.streaming import engine, sinks
from proxwatch.world import Grid


def test_rtree_search_and_updates():
    rng = np.random.default_rng(3)
    x, y = rng.integers(0, 1000, 700), rng.integers(0, 1000, 700)
    tree = rtree.RTree(np.arange(700), x.copy(), y.copy(), fanout=16)
    moved = rng.choice(700, 200, replace=False)
    nx, ny = rng.integers(0, 1000, 200), rng.integers(0, 1000, 200)
    ways = tree.update(moved, nx, ny, slack=20)
    assert ways["inside"] + ways["enlarged"] + ways["sibling"] + ways["reinserted"] == 200 and ways["io"] >= 400
    x[moved], y[moved] = nx, ny
    more = rng.integers(0, 1000, (90, 2))
    assert tree.update(np.arange(700, 790), more[:, 0].copy(), more[:, 1].copy())["inserted"] == 90
    x, y = np.concatenate([x, more[:, 0]]), np.concatenate([y, more[:, 1]])
    sizes = np.bincount(tree.leaf)
    assert sizes.max() <= 16 and sizes.sum() == 790
    for qx, qy in rng.integers(0, 1000, (20, 2)):
        found, trace = tree.search(int(qx), int(qy), 7)
        assert found == sorted(((int(a) - int(qx)) ** 2 + (int(b) - int(qy)) ** 2, i) for i, (a, b) in enumerate(zip(x, y)))[:7]
        assert trace and tree.depth_first(int(qx), int(qy), 7)[0] == found


def test_paged_tree_reads_the_same_pages(spark, monkeypatch):
    """With its leaves in a table the tree takes more objects than one machine's arrays may hold, and reads the same pages before and after updates."""
    monkeypatch.setattr(rtree, "MOST", 100)
    monkeypatch.setattr(paged, "PIECE", 300)
    monkeypatch.setattr(paged, "SENT", 100)
    rng = np.random.default_rng(5)
    x, y = rng.integers(0, 300, 900) // 20 * 20, rng.integers(0, 1000, 900)
    frame = lambda rows, schema: spark.createDataFrame([tuple(map(int, r)) for r in rows], schema)
    objects, schema = frame(zip(range(900), x, y), "oid long, x long, y long"), "oid long, x long, y long"
    queries = frame([(i, *rng.integers(0, 1000, 2), 1 + i % 9) for i in range(60)] + [(60, 5, 5, 1200)], "qid long, qx long, qy long, k int")
    with pytest.raises(ValueError):
        rtree.bulk_load(objects, 8)
    one, tree = rtree.RTree(np.arange(900), x.copy(), y.copy(), fanout=8), paged.PagedTree(objects.unionByName(frame([], schema)), 8)
    assert len(one.levels) > 3
    rows = lambda df: {r["qid"]: r["pages"] for r in df.collect()}
    assert rows(tree.traces(queries)) == rows(rtree.traces(one, queries))
    ids = np.append(rng.choice(900, 250, replace=False), np.arange(900, 960))
    ids.sort()
    nx, ny = rng.integers(0, 300, 310) // 20 * 20, rng.integers(0, 1000, 310)
    assert tree.apply(frame(zip(ids, nx, ny), schema), 20) == one.update(ids, nx, ny, 20)
    assert list(tree.trace) == list(one.trace)
    assert sorted(map(tuple, tree.rows.collect())) == sorted(zip(*(v.tolist() for v in (one.oid, one.x, one.y, one.leaf))))
    assert rows(tree.traces(queries)) == rows(rtree.traces(one, queries))
    assert rtree.buffered(tree, tree.traces(queries)).collect() == rtree.buffered(one, rtree.traces(one, queries)).collect()
    tree.close()


def test_baselines_agree(spark, sf_dir):
    o, q = tables.objects(spark, sf_dir, "orders"), tables.queries(spark, sf_dir, "supplier")
    rows = lambda df: sorted(map(tuple, df.select("qid", "rk", "oid", "d2").collect()))
    truth = rows(snapshot.knn_brute(o, q, 10))
    assert rows(methods.full_shared(o, q, Grid(36), 10)) == truth
    assert rows(methods.UpdatableRTree(o, q).step()) == truth
    assert rows(methods.numbered(methods.unshared(o, q, 20), 10)) == truth
    assert rows(methods.lateral(o, q, 10)) == truth


def test_cost_table(spark):
    df = spark.createDataFrame([(10,), (20,), (36,), (60,)], "side long").withColumn("g", F.col("side") * F.col("side"))
    got = {r["side"]: (r["p"], round(r["c"], 1), round(r["b"])) for r in df.select("side", analytic.total_pages(100_000, F.col("g")).alias("p"), analytic.cells_updated(F.col("g"), 10_000).alias("c"), analytic.io_bound(100_000, F.col("g"), 10_000, analytic.crossing(0.000025, 30, F.col("side"))).alias("b")).collect()}
    assert got == {10: (400, 100.0, 1964), 20: (400, 400.0, 1582), 36: (1296, 1295.4, 4576), 60: (3600, 3376.3, 11946)}


def test_lru():
    trace = [(1, 0), (2, 0), (1, 0), (3, 0), (2, 0), (9, 2)]
    assert lru.simulate(trace, pages=2, resident_levels=1, height=3) == {"accesses": 5, "hits": 1, "misses": 4}


def test_object_store_modes(spark, sf_dir, tmp_path):
    o = tables.objects(spark, sf_dir, "part").limit(50)
    for mode in ("delta", "rewrite"):
        store = ObjectStore(spark, f"{tmp_path}/{mode}", Grid(6), tiles=4, mode=mode, compact_every=2)
        store.create(o)
        now = {r["oid"]: (r["x"], r["y"]) for r in o.collect()}
        for epoch in range(3):
            rng = random.Random(epoch)
            pairs = [(i, *now[i], rng.randrange(1 << 20), rng.randrange(1 << 20)) for i in sorted(now)[epoch : epoch + 9]]
            now |= {p[0]: p[3:] for p in pairs}
            df = spark.createDataFrame(pairs, "oid long, x0 long, y0 long, x1 long, y1 long")
            assert store.commit(epoch, df) and not store.commit(epoch, df)
            assert {r["oid"]: (r["x"], r["y"]) for r in store.read().collect()} == now


def test_stream_equals_batch(spark, sf_dir, tmp_path):
    events = pd.read_parquet(f"{sf_dir}/events.parquet").sort_values("ts")
    for i in range(3):
        events.iloc[i * 100 : (i + 1) * 100].to_parquet(f"{tmp_path}/{i}.parquet", coerce_timestamps="us")
    folder = str(tmp_path)
    q = tables.queries(spark, sf_dir, "supplier", 3)
    run = engine.Engine(SharedMonitor(spark.createDataFrame([], "oid long, x long, y long"), q, Grid(6)))
    run.start(engine.update_stream(spark, folder, "events"), f"{tmp_path}/checkpoint", availableNow=True).awaitTermination()
    first = events.iloc[:300]
    kept = spark.createDataFrame(first[["event_id"]]).withColumnRenamed("event_id", "seq")
    state = tables.as_of(tables.updates(spark, sf_dir, "events").join(kept, "seq", "left_semi"), 1 << 40)
    rows = lambda df: sorted(map(tuple, df.select("qid", "rk", "oid", "d2").collect()))
    assert rows(run.monitor.answers) == rows(snapshot.knn_brute(state, q, 3))


def test_shared_join_plan(spark, sf_dir):
    m = SharedMonitor(tables.objects(spark, sf_dir, "orders"), tables.queries(spark, sf_dir, "supplier"), Grid(36), durable=False)
    checks.assert_has(m.answers, "WindowGroupLimit")
    checks.assert_lacks(m.answers, "CartesianProduct")


def test_capacity_epochs_do_not_stop(spark):
    """A small fixed buffer over a long stream: every update is in exactly one epoch, far beyond 1000 flushes."""
    ups = spark.range(6000).select("id", F.timestamp_seconds(F.col("id") * 7).alias("ts"), F.col("id").alias("seq"))
    found = buffer.by_capacity(ups, None, 3600, 4)
    assert len(found) == 1500 and all(a[1] == b[0] for a, b in zip(found, found[1:]))
    at = [r["ts"] for r in ups.orderBy("seq").collect()]
    assert all(sum(s < t <= e for t in at[4 * i : 4 * i + 4]) == 4 for i, (s, e) in enumerate(found))
    assert len(buffer.by_capacity(ups, ups.filter("id % 2 = 0"), 14, 3)) == len(buffer.by_capacity(ups, None, 14, 3))


def test_stream_restart_and_both_sides(spark, tmp_path):
    """A monitor that is opened again after some batches goes on where it was; query updates stream too; a failed sink repeats its epoch."""
    rng = random.Random(2)
    q = [(i, rng.randrange(1000), rng.randrange(1000), 3) for i in range(6)]
    schema = "side string, oid long, x long, y long, ts timestamp, seq long"
    stamp = pd.Timestamp("2024-01-01")
    batches, objects, queries = [], {}, {i: (x, y) for i, x, y, _ in q}
    for b in range(4):
        rows = [("o", i, rng.randrange(1000), rng.randrange(1000), stamp + pd.Timedelta(hours=b, seconds=i), i) for i in rng.sample(range(40), 15)]
        rows += [("q", i, rng.randrange(1000), rng.randrange(1000), stamp + pd.Timedelta(hours=b), i) for i in rng.sample(range(6), 2)]
        for side, i, x, y, _, _ in rows:
            (objects if side == "o" else queries)[i] = (x, y)
        late = [("o", rows[0][1], 1, 1, stamp - pd.Timedelta(hours=1), 0)] if b else []
        batches.append(spark.createDataFrame([*rows, *late, ("o", 99, None, 3, stamp, 1)], schema))
    m = SharedMonitor(spark.createDataFrame([], "oid long, x long, y long"), spark.createDataFrame(q, "qid long, qx long, qy long, k int"), Grid(5, 1000), path=str(tmp_path / "state"))
    failed = []

    def sink(answers, epoch):
        if epoch == 2 and not failed:
            failed.append(epoch)
            raise OSError("no room")
        sinks.each(sinks.parquet(str(tmp_path / "out")), sinks.nested_json(str(tmp_path / "json")))(answers, epoch)

    for b, rows in enumerate(batches):
        run = engine.Engine(SharedMonitor.restore(spark, m.path), sink)
        try:
            run.batch(rows, b)
        except OSError:
            run = engine.Engine(SharedMonitor.restore(spark, m.path), sink)
            assert run.done == b - 1
            run.batch(rows, b)
        run.batch(rows, b)  # delivered twice
    assert failed and run.unusable == 4 and run.done == 3
    now = spark.createDataFrame([(i, *p) for i, p in objects.items()], "oid long, x long, y long")
    asked = spark.createDataFrame([(i, *p, 3) for i, p in queries.items()], "qid long, qx long, qy long, k int")
    rows = lambda df: sorted(map(tuple, df.select("qid", "rk", "oid", "d2").collect()))
    assert rows(run.monitor.answers) == rows(snapshot.knn_brute(now, asked, 3))
    assert sorted(r["epoch"] for r in spark.read.parquet(str(tmp_path / "out")).select("epoch").distinct().collect()) == [0, 1, 2, 3]
