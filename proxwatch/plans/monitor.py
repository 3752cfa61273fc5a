"""The shared monitor: all continuous queries refreshed together, epoch by epoch."""

from __future__ import annotations

import json
import math
import uuid
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions import metrics
from ..functions.metrics import L2, Metric
from ..operators import flush, reach, shared_join, snapshot, topk
from ..state import Folder, ObjectStore, shared_dir
from ..world import Grid

TABLE = "qid long, qx long, qy long, k int, ar2 long, near array<struct<oid:long,d2:long>>"


@dataclass
class Epoch:
    """What one epoch did. answers: of the re-evaluated queries; pairs, effect and active are the counters' input; tiles: those whose objects were read.

    All are plans over the versions before and after the epoch, which last until the next epoch but one.
    """

    answers: DataFrame
    active: DataFrame
    pairs: DataFrame | None
    effect: DataFrame | None
    before: DataFrame
    tiles: list[int] | None = None


class SharedMonitor:
    """State: objects by tile, and one row a query with its point, k, answer radius and answer. The region grid follows from the latter.

    An epoch works on local plans and written parts; one manifest then names the new version of everything, so
    an epoch is either there or not, and one that failed can be tried again. Only the tiles that updates touch are
    rewritten and only those under a reach are read. path: where the state lives; :meth:`restore` opens it again.
    most bounds k. cap: a reach whose bounding square has more cells than that is replaced by a fresh safe radius
    (a far leaver or a jump would make one query read the world); None: never. Those cells hold most objects on average, and
    are the grid's own at most: cells of a fixed grid hold ever more objects as tables grow. durable=False leaves state as plans:
    an epoch then recomputes what it reads, and plans grow.
    """

    def __init__(self, objects: DataFrame, queries: DataFrame, grid: Grid = Grid(), metric: Metric = L2, most: int = 10, rule: str = "prose", tighten: bool = False, cap: int | None = 256, durable: bool = True, path: str | None = None, tiles: int = 32, how: str = "block"):
        self._open(objects.sparkSession, dict(side=grid.side, size=grid.size, metric=metric.name, most=most, rule=rule, tighten=tighten, cap=cap, tiles=tiles, how=how), durable, path)
        objects = objects.select("oid", "x", "y")
        first = {"epoch": -1, "how": self.how, "extra": {}, "meta": {}}
        if durable:
            first["tiles"] = self._store.stage(objects, -1)
            objects = self._store.read(first)
        found = snapshot.knn_grid(objects, queries, grid, most, metric)
        self._publish(first, objects, self._rows(found, queries))

    def _open(self, spark: SparkSession, how: dict, durable: bool, path: str | None) -> None:
        self.spark, self.how, self.durable = spark, how, durable
        self.grid, self.metric = Grid(how["side"], how["size"]), metrics.get(how["metric"])
        self.most, self.rule, self.tighten, self.cap = how["most"], how["rule"], how["tighten"], how["cap"]
        self._cached: list[DataFrame] = []
        self._extra: dict[str, DataFrame] = {}
        if durable:
            self._folder = Folder(spark, path or f"{shared_dir(spark)}/monitor-{uuid.uuid4().hex}")
            self._store = ObjectStore(spark, "", self.grid, how["tiles"], how["how"], "rewrite", folder=self._folder)

    @classmethod
    def restore(cls, spark: SparkSession, path: str) -> SharedMonitor:
        """The monitor of a state folder as its last committed epoch left it."""
        self = cls.__new__(cls)
        m = Folder(spark, path).manifest()
        if m is None:
            raise FileNotFoundError(f"no committed version in {path}")
        self._open(spark, m["how"], True, path)
        self._show(m)
        return self

    # state --------------------------------------------------------------------------------------------------

    @property
    def epoch(self) -> int:
        """The last committed epoch; -1 before the first."""
        return self._manifest["epoch"]

    @property
    def meta(self) -> dict:
        return self._manifest["meta"]

    @property
    def extra(self) -> dict[str, DataFrame]:
        """Tables that were committed together with the state."""
        return self._extra

    @property
    def path(self) -> str | None:
        return self._folder.path if self.durable else None

    @property
    def queries(self) -> DataFrame:
        """(qid, qx, qy, k, ar2)."""
        return self._table.drop("near")

    @property
    def answers(self) -> DataFrame:
        """(qid, rk, oid, d2) of every query."""
        return topk.unnest(self._table.select("qid", F.col("near").alias("neighbours")))

    @property
    def region(self) -> DataFrame:
        """(cell, qid): the region grid."""
        return shared_join.region_grid(self.queries, self.grid, self.metric)

    def _rows(self, found: DataFrame, queries: DataFrame) -> DataFrame:
        """Rows of the query table from answers; a query that nothing answers has an empty one."""
        nested = topk.nest(found).withColumnRenamed("neighbours", "near")
        near = F.coalesce("near", F.array().cast("array<struct<oid:bigint,d2:bigint>>"))
        at = queries.select("qid", "qx", "qy", F.col("k").cast("int").alias("k")).join(nested, "qid", "left")
        return at.select("qid", "qx", "qy", "k", F.when(F.size(near) >= F.col("k"), F.get(near, F.col("k") - 1)["d2"]).alias("ar2"), near.alias("near"))

    def _publish(self, manifest: dict, objects: DataFrame, table: DataFrame, extra: dict[str, DataFrame] | None = None, publish: Callable | None = None) -> None:
        """Write what is new, commit it under one manifest, and only then show it."""
        if not self.durable:
            self._manifest, self._extra = manifest, self._extra | (extra or {})
            self.objects, self._table = objects, table
            return
        part = self._folder.put(table, "queries")
        tables = dict(manifest["extra"])
        for name, df in (extra or {}).items():
            tables[name] = [self._folder.put(df, name), df.schema.json()]
        if publish:
            publish(self._folder.get(part, TABLE))
        parts = sorted({part, *(p for t in manifest["tiles"].values() for p in t), *(p for p, _ in tables.values())})
        self._show(self._folder.commit(manifest | {"queries": part, "extra": tables, "parts": parts}))

    def _show(self, manifest: dict) -> None:
        self._manifest = manifest
        self.objects = self._store.read(manifest).select("oid", "x", "y")
        self._table = self._folder.get(manifest["queries"], TABLE)
        self._extra = {n: self._folder.get(p, StructType.fromJson(json.loads(s))) for n, (p, s) in manifest["extra"].items()}

    def close(self) -> None:
        """Delete the state."""
        self._release([])
        if self.durable:
            self._folder.delete()

    def _release(self, kept: list[DataFrame]) -> None:
        for df in self._cached:
            df.unpersist()
        self._cached = kept

    # epochs -------------------------------------------------------------------------------------------------

    def step(self, object_updates: DataFrame | None = None, query_updates: DataFrame | None = None, gone: DataFrame | None = None, epoch: int | None = None, extra: dict[str, DataFrame] | None = None, meta: dict | None = None, publish: Callable | None = None) -> Epoch | None:
        """One epoch; None: nothing moved, or the epoch is committed already, and nothing runs.

        Updates are (oid, x, y) and (qid, qx, qy); of several for one id the last by (ts, seq) counts, or the largest point where
        there is no time. A null id or coordinate is no position: such rows are left out. gone: deleted oids.
        extra and meta are committed with the state; publish gets the new query table just before the commit.
        """
        if object_updates is None and query_updates is None and gone is None:
            return None
        number = self.epoch + 1 if epoch is None else epoch
        if number <= self.epoch:
            return None
        cached: list[DataFrame] = []
        keep = lambda df: (cached.append(df.persist()), cached[-1])[1] if self.durable else df
        try:
            done, manifest, objects, table = self._advance(number, object_updates, query_updates, gone, keep)
            self._publish(manifest | {"meta": self.meta | (meta or {})}, objects, table, extra, publish and (lambda t: publish(topk.unnest(t.join(done.active.select("qid"), "qid", "left_semi").select("qid", F.col("near").alias("neighbours"))))))
        except BaseException:
            for df in cached:
                df.unpersist()
            raise
        self._release(cached)
        done.answers = self.answers.join(done.active.select("qid"), "qid", "left_semi")
        return done

    def _advance(self, number: int, object_updates, query_updates, gone, keep) -> tuple[Epoch, dict, DataFrame, DataFrame]:
        manifest, held, before, pairs, effect = self._manifest | {"epoch": number}, self.objects, self.queries, None, None
        if object_updates is not None or gone is not None:
            new = flush.one_each(object_updates, "oid", ("x", "y")) if object_updates is not None else held.limit(0)
            pairs = keep(flush.pair(held, new, self.grid, gone))
            effect = reach.pairs_effect(pairs, before, shared_join.ladder(self.grid, held.count()), self.metric)
            if self.durable:
                manifest["tiles"] = self._store.advance(manifest["tiles"], number, pairs)
            else:
                held = flush.objects(held, pairs)
        turned = flush.one_each(query_updates, "qid", ("qx", "qy")) if query_updates is not None else None
        if effect is None:
            effect = reach.no_effect(before)
        state = reach.query_effect(before, effect, turned, self.metric, self.rule, self.tighten)
        active = keep(reach.active(state))
        n = self._store.read(manifest).count() if self.durable else held.count()
        near, anew = active.filter(~self._fresh(n)), active.filter(self._fresh(n))
        tiles, some = None, True
        if self.durable:
            cells = shared_join.query_cells(near.select("qid", "qx", "qy", "reach"), self.grid, self.metric)
            # the tiles under any reach (as many rows as the store has tiles, at most), and -1 if any query starts anew
            tile = self.grid.tile(F.col("cell"), self._store.tiles, self._store.how)
            tiles = sorted(r[0] for r in cells.select(tile.alias("t")).union(anew.select(F.lit(-1))).distinct().collect())
            some = -1 in tiles
            tiles = [t for t in tiles if t >= 0]
            every, held = self._store.read(manifest), self._store.read(manifest, tiles)
        else:
            every = held
        if some:
            found = snapshot.fresh(every, anew.select("qid", "qx", "qy", "k"), self.grid, self.most, self.metric, n, near)
        else:
            found = shared_join.near(held, near, shared_join.ladder(self.grid, n), self.metric)
        quiet = self._table.join(active.select("qid"), "qid", "left_anti").select(*self._table.columns)
        table = quiet.unionByName(self._rows(topk.rank(found, self.most), active))
        objects = held if not self.durable else None
        if not self.durable:
            objects = held.select("oid", "x", "y")
        return Epoch(None, active, pairs, effect, before, tiles), manifest, objects, table

    def _fresh(self, n: int) -> Column:
        fresh = F.col("fresh") == 1
        if self.cap is None:
            return fresh
        width = min(self.grid.width, math.ceil(self.grid.size * math.sqrt(max(self.most, shared_join.FILL) / max(n, 1))))
        return fresh | (F.pow(2 * F.col("reach") / width + 2, F.lit(2)) > self.cap)

    def run(self, epochs: Iterable[tuple[DataFrame | None, DataFrame | None]]) -> DataFrame:
        """All (object updates, query updates) in turn; the answers at the end."""
        for moved, queries in epochs:
            self.step(moved, queries)
        return self.answers

    # registration -------------------------------------------------------------------------------------------

    def register(self, queries: DataFrame) -> DataFrame:
        """Add queries with fresh answers; one that is registered already is replaced."""
        found = self._rows(snapshot.knn_grid(self.objects, queries, self.grid, self.most, self.metric), queries)
        kept = self._table.join(queries.select("qid"), "qid", "left_anti")
        self._publish(dict(self._manifest), self.objects, kept.select(*self._table.columns).unionByName(found))
        return self.answers.join(queries.select("qid"), "qid", "left_semi")

    def remove(self, ids: DataFrame) -> None:
        """Drop the queries of the given qids."""
        self._publish(dict(self._manifest), self.objects, self._table.join(ids.select("qid"), "qid", "left_anti").select(*self._table.columns))

    def set_k(self, wanted: DataFrame) -> DataFrame:
        """New k for some queries (qid, k): they are registered anew where they are."""
        return self.register(self.queries.drop("k", "ar2").join(wanted.select("qid", "k"), "qid"))

    def insert(self, objects: DataFrame) -> Epoch:
        return self.step(objects)

    def delete(self, ids: DataFrame) -> Epoch:
        return self.step(gone=ids)

    def explain(self, epoch: Epoch, mode: str = "formatted") -> str:
        """The plan of an epoch's answers."""
        return epoch.answers._sc._jvm.PythonSQLUtils.explainString(epoch.answers._jdf.queryExecution(), mode)


def changed(old: DataFrame, new: DataFrame) -> DataFrame:
    """The new answers of the queries whose ordered objects differ."""
    ids = lambda a, n: a.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("rk", "oid"))).alias(n))
    differ = ids(new, "n").join(ids(old, "o"), "qid", "left").filter(~F.col("n").eqNullSafe(F.col("o"))).select("qid")
    return new.join(differ, "qid", "left_semi")


def delta(old: DataFrame, new: DataFrame) -> DataFrame:
    """(qid, oid, sign): 1 for objects that joined an answer, -1 for those that left it."""
    a, b = old.select("qid", "oid", F.lit(1).alias("was")), new.select("qid", "oid", F.lit(1).alias("now"))
    both = a.join(b, ["qid", "oid"], "full_outer").filter("was is null or now is null")
    return both.select("qid", "oid", F.when(F.col("was").isNull(), 1).otherwise(-1).cast("long").alias("sign"))


def stable(old: DataFrame, new: DataFrame) -> DataFrame:
    return old.select("qid", "oid").intersect(new.select("qid", "oid"))


def left_out(old: DataFrame, new: DataFrame) -> DataFrame:
    return old.select("qid", "oid").exceptAll(new.select("qid", "oid"))


def merged(old: DataFrame, new: DataFrame) -> DataFrame:
    """Old answers with the re-evaluated queries' replaced."""
    return old.join(new.select("qid").distinct(), "qid", "left_anti").unionByName(new)
