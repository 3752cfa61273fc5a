"""Worked examples, exactness, and rules that must fail."""

import random

import pytest
from pyspark.sql import functions as F

from proxwatch.operators import flush, reach, shared_join, snapshot
from proxwatch.plans.monitor import SharedMonitor
from proxwatch.world import Grid

OBJECTS, QUERIES = "oid long, x long, y long", "qid long, qx long, qy long, k int"


def brute(objects, queries):
    out = {}
    for q, qx, qy, k in queries:
        ranked = sorted(((x - qx) ** 2 + (y - qy) ** 2, o) for o, x, y in objects)[:k]
        out[q] = [o for _, o in ranked]
    return out


def answers(df):
    out = {}
    for r in df.orderBy("qid", "rk").collect():
        out.setdefault(r["qid"], []).append(r["oid"])
    return out


def test_small_example(spark):
    o = [(1, 14, 20), (2, 52, 50), (3, 24, 20), (4, 56, 50), (5, 20, 27), (6, 20, 40), (7, 31, 20), (8, 50, 46)]
    q = [(1, 20, 20, 3), (2, 50, 50, 2)]
    m = SharedMonitor(spark.createDataFrame(o, OBJECTS), spark.createDataFrame(q, QUERIES), Grid(6, 60))
    assert answers(m.answers) == {1: [3, 1, 5], 2: [2, 8]}
    e = m.step(spark.createDataFrame([(5, 22, 24), (8, 50, 41)], OBJECTS), spark.createDataFrame([(1, 26, 20)], "qid long, qx long, qy long"))
    assert {r["qid"]: r["reach"] for r in e.active.collect()} == {1: 13.0, 2: 9.0}
    assert answers(m.answers) == {1: [3, 7, 5], 2: [2, 4]}


def test_grid_example(spark):
    o = [(1, 18, 50), (2, 14, 38), (3, 55, 5), (4, 36, 29), (5, 25, 21), (6, 22, 22), (7, 22, 31), (8, 28, 24), (9, 5, 58), (10, 55, 55), (11, 36, 34), (12, 14, 43), (13, 29, 29)]
    q = [(1, 14, 46, 1), (2, 36, 31, 2), (3, 25, 24, 3)]
    grid = Grid(6, 60)
    m = SharedMonitor(spark.createDataFrame(o, OBJECTS), spark.createDataFrame(q, QUERIES), grid)
    assert answers(m.answers) == {1: [12], 2: [4, 11], 3: [5, 8, 6]}
    cells = lambda df: {(r["qid"], divmod(r["cell"], 6)) for r in df.collect()}
    assert cells(m.region) == {(1, (1, 4)), (2, (3, 2)), (2, (3, 3)), (3, (2, 2))}
    e = m.step(spark.createDataFrame([(4, 37, 32), (5, 25, 19), (9, 11, 53), (12, 5, 46)], OBJECTS), spark.createDataFrame([(3, 27, 26)], "qid long, qx long, qy long"))
    got = {r["qid"]: r["reach"] for r in e.active.collect()}
    assert got[1] == 9 and got[2] == 3 and abs(got[3] - (5 + 8**0.5)) < 1e-9
    under = cells(shared_join.query_cells(e.active, grid).select("qid", "cell"))
    # objects stand on whole units, so a cell ends at its last unit: (1, 2) is 8 away, beyond the reach
    assert {c for q, c in under if q == 3} == {(2, 1), (2, 2), (2, 3), (3, 1), (3, 2), (3, 3)}
    assert answers(m.answers) == {1: [1], 2: [4, 11], 3: [8, 13, 6]}


@pytest.mark.parametrize("seed", [1, 2])
@pytest.mark.parametrize("how", [{}, {"tighten": True}, {"cap": 1}])
def test_epochs_equal_brute_force(spark, seed, how):
    rng = random.Random(seed)
    size = 6 if seed == 2 else 1000  # a lattice of few points: ties and zero radii
    spot = lambda: (rng.randrange(size), rng.randrange(size))
    o = {i: spot() for i in range(60)}
    q = {i: (*spot(), rng.choice((1, 3, 10))) for i in range(15)}
    frame = lambda: (spark.createDataFrame([(i, *p) for i, p in o.items()], OBJECTS), spark.createDataFrame([(i, *p) for i, p in q.items()], QUERIES))
    m = SharedMonitor(*frame(), Grid(5, 1000), **how)
    for _ in range(3):
        moved = {i: spot() for i in rng.sample(sorted(o), 6)}
        turned = {i: spot() for i in rng.sample(sorted(q), 2)}
        o |= moved
        q |= {i: (*p, q[i][2]) for i, p in turned.items()}
        m.step(spark.createDataFrame([(i, *p) for i, p in moved.items()], OBJECTS), spark.createDataFrame([(i, *p) for i, p in turned.items()], "qid long, qx long, qy long"))
        assert answers(m.answers) == brute([(i, *p) for i, p in o.items()], [(i, *p) for i, p in q.items()])


def test_added_only_rule_loses_a_moved_quiet_query(spark):
    o = spark.createDataFrame([(1, 0, 0), (2, 100, 0), (3, 300, 0)], OBJECTS)
    q = spark.createDataFrame([(1, 0, 0, 1)], QUERIES)
    turn = spark.createDataFrame([(1, 90, 0)], "qid long, qx long, qy long")
    right = SharedMonitor(o, q, Grid(4, 400))
    right.step(None, turn)
    assert answers(right.answers) == {1: [2]}
    state = reach.query_effect(right.queries.withColumn("qx", F.lit(0).cast("long")).withColumn("ar2", F.lit(400).cast("long")), right.queries.select("qid", F.lit(0.0).alias("reach_obj"), F.lit(0).alias("touched"), F.lit(0).alias("fresh"), F.lit(0).alias("n_in"), F.lit(0).alias("n_out")).limit(0), turn, rule="added_only").first()
    assert state["reach"] == 90.0  # the prose form asks for 20 more


def test_nothing_moves(spark):
    o, q = spark.createDataFrame([(1, 0, 0)], OBJECTS), spark.createDataFrame([(1, 5, 5, 2)], QUERIES)
    m = SharedMonitor(o, q, Grid(4, 400))
    assert m.step() is None and answers(m.answers) == {1: [1]}
    m.insert(spark.createDataFrame([(2, 9, 9)], OBJECTS))
    assert answers(m.answers) == {1: [2, 1]}
    m.delete(spark.createDataFrame([(1,)], "oid long"))
    assert answers(m.answers) == {1: [2]}


def test_collapse_takes_the_last_update(spark):
    rows = spark.sql("SELECT * FROM VALUES (1L, 5L, 5L, timestamp'2024-01-01 00:00:02', 1L), (1L, 7L, 7L, timestamp'2024-01-01 00:00:01', 2L) AS t(oid, x, y, ts, seq)")
    assert tuple(flush.collapse(rows).select("oid", "x", "y").first()) == (1, 5, 5)


def test_empty_tables(spark):
    o, q = spark.createDataFrame([], OBJECTS), spark.createDataFrame([(1, 5, 5, 2)], QUERIES)
    assert snapshot.knn_grid(o, q, Grid(4, 400), 2).count() == 0
    assert snapshot.knn_grid(spark.createDataFrame([(1, 1, 1)], OBJECTS), q.limit(0), Grid(4, 400), 2).count() == 0


def test_failed_epoch_leaves_no_trace(spark, monkeypatch):
    """An epoch that fails before its commit changes nothing, and the same updates tried again give the right answers."""
    rng = random.Random(4)
    o = {i: (rng.randrange(1000), rng.randrange(1000)) for i in range(60)}
    q = [(i, rng.randrange(1000), rng.randrange(1000), 3) for i in range(8)]
    m = SharedMonitor(spark.createDataFrame([(i, *p) for i, p in o.items()], OBJECTS), spark.createDataFrame(q, QUERIES), Grid(5, 1000))
    moved = {i: (rng.randrange(1000), rng.randrange(1000)) for i in range(0, 60, 3)}
    updates = spark.createDataFrame([(i, *p) for i, p in moved.items()], OBJECTS)
    old = answers(m.answers)
    real = m._folder.commit
    monkeypatch.setattr(m._folder, "commit", lambda manifest: (_ for _ in ()).throw(OSError("the disk is gone")))
    with pytest.raises(OSError):
        m.step(updates, epoch=0)
    assert m.epoch == -1 and answers(m.answers) == old
    monkeypatch.setattr(m._folder, "commit", real)
    assert m.step(updates, epoch=0) and m.step(updates, epoch=0) is None
    want = brute([(i, *p) for i, p in (o | moved).items()], q)
    assert answers(m.answers) == want
    again = SharedMonitor.restore(spark, m.path)
    assert again.epoch == 0 and answers(again.answers) == want
    for epoch in range(1, 4):
        again.step(spark.createDataFrame([(epoch, 5, 5)], OBJECTS), epoch=epoch)
    assert len(again._folder.versions()) == 2 and len([p for p in again._folder.names("parts") if "queries" in p]) == 2
    again.close()
    assert not again._folder.names()


def test_updates_without_a_single_position(spark):
    """Two updates of an id count as one, and rows without an id or a coordinate as none."""
    m = SharedMonitor(spark.createDataFrame([(1, 10, 10), (2, 50, 50)], OBJECTS), spark.createDataFrame([(1, 0, 0, 2)], QUERIES), Grid(4, 400))
    m.step(spark.createDataFrame([(1, 20, 20), (1, 90, 90), (2, None, 5), (None, 1, 1)], OBJECTS))
    assert answers(m.answers) == {1: [2, 1]} and m.objects.count() == 2
    late = spark.createDataFrame([(1, 7, 7, 2, 1), (1, 60, 60, 1, 9)], "oid long, x long, y long, ts long, seq long")
    m.step(late)
    assert answers(m.answers) == {1: [1, 2]}


def test_only_tiles_under_reaches_are_read(spark):
    """A local epoch opens the files of few tiles, rewrites fewer, and holds no nested-loop join."""
    from proxwatch.plans import checks

    objects = [(i * 40 + j, i * 25, j * 25) for i in range(40) for j in range(40)]
    m = SharedMonitor(spark.createDataFrame(objects, OBJECTS), spark.createDataFrame([(1, 60, 60, 4), (2, 900, 900, 4)], QUERIES), Grid(20, 1000), tiles=25)
    before = dict(m._manifest["tiles"])
    e = m.step(spark.createDataFrame([(0, 61, 61)], OBJECTS))
    assert [r["qid"] for r in e.active.collect()] == [1] and len(e.tiles) <= 4 < len(before)
    changed = [t for t in before if m._manifest["tiles"][t] != before[t]]
    assert 1 <= len(changed) <= 2
    files = m._store.read(m._manifest, e.tiles).inputFiles()
    assert files and len({f.split("tile=")[1].split("/")[0] for f in files}) == len(e.tiles)
    checks.assert_lacks(e.answers, "NestedLoopJoin", "CartesianProduct")
    found = shared_join.within(m._store.read(m._manifest, e.tiles), shared_join.query_cells(e.active, m.grid))
    checks.assert_lacks(found, "NestedLoopJoin", "CartesianProduct")
    assert answers(m.answers) == brute([(o, *((61, 61) if o == 0 else (x, y))) for o, x, y in objects], [(1, 60, 60, 4), (2, 900, 900, 4)])


def test_trends(spark, sf_dir):
    """Shared pages hardly grow with k and the queries; where objects rest both methods evaluate the moved queries only; all answers are exact."""
    from proxwatch import workloads

    at = lambda **over: {r[1]: r for r in workloads.point(spark, "t", 0, ("shared", "rtree"), check=True, sf_dir=sf_dir.replace("0.001", "0.01"), **over)}
    small, large, still = at(k=1, queries=0.2), at(k=10), at(obj_pct=0, qry_pct=10)
    assert all(r[7] == 0 for rows in (small, large, still) for r in rows.values())
    assert large["shared"][5] < 3 * small["shared"][5]
    assert still["shared"][6] <= still["rtree"][6] < large["rtree"][6]
