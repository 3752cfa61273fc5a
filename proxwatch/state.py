"""Durable state: tables in the shared folder, versions of them, and the tiled object store."""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .world import Grid


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a local one where none is set and the master is local."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return sc.getCheckpointDir()


class Folder:
    """A folder of a file system that Spark reaches, with manifests that name the current version of what it holds.

    A manifest is written whole under another name and then renamed to ``manifest-<version>``, a name that never existed: the
    rename is the commit, and a crash before it leaves the version before. Readers take the newest. Parts that neither
    of the last two manifests names are deleted after a commit, and so are those of attempts that failed.
    """

    def __init__(self, spark: SparkSession, path: str, keep: int = 2):
        self.spark, self.path, self.keep = spark, path.rstrip("/"), keep

    def _at(self, name: str = ""):
        return self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)

    def _fs(self):
        return self._at().getFileSystem(self.spark._jsc.hadoopConfiguration())

    def names(self, below: str = "") -> list[str]:
        """The names in a folder; none if it is not there."""
        where, fs = self._at(below), self._fs()
        return sorted(s.getPath().getName() for s in fs.listStatus(where)) if fs.exists(where) else []

    def delete(self, name: str = "") -> None:
        self._fs().delete(self._at(name), True)

    def versions(self) -> list[int]:
        return sorted(int(n.removeprefix("manifest-")) for n in self.names() if n.startswith("manifest-"))

    def manifest(self, version: int | None = None) -> dict | None:
        """The newest manifest, or that of a version."""
        every = self.versions()
        if not every:
            return None
        name = f"{self.path}/manifest-{every[-1] if version is None else version:012d}"
        return json.loads(self.spark.read.text(name, wholetext=True).first()[0])

    def commit(self, manifest: dict) -> dict:
        """Publish a manifest as the next version; manifest['parts'] are the part folders that it needs."""
        every = self.versions()
        version = every[-1] + 1 if every else 0
        manifest = manifest | {"version": version}
        fs, new = self._fs(), self._at(f"new-{uuid.uuid4().hex}")
        out = fs.create(new, True)
        out.write(bytearray(json.dumps(manifest).encode()))
        out.close()
        if not fs.rename(new, self._at(f"manifest-{version:012d}")):
            raise RuntimeError(f"version {version} was committed by another writer")
        self._tidy([*every, version], manifest)
        return manifest

    def _tidy(self, every: list[int], newest: dict) -> None:
        kept = every[-self.keep :]
        named = set(newest["parts"])
        for v in kept[:-1]:
            named |= set(self.manifest(v)["parts"])
        for v in every[: -self.keep]:
            self.delete(f"manifest-{v:012d}")
        for part in self.names("parts"):
            if part not in named:
                self.delete(f"parts/{part}")

    def put(self, rows: DataFrame, name: str) -> str:
        """Write rows as a part of its own; returns the part's name."""
        part = f"part={name}-{uuid.uuid4().hex}"
        rows.write.parquet(f"{self.path}/parts/{part}")
        return part

    def get(self, part: str, schema) -> DataFrame:
        return self.spark.read.schema(schema).parquet(f"{self.path}/parts/{part}")


OBJECT = "oid long, x long, y long, cell int, epoch long, gone int, part string, tile int"


class ObjectStore:
    """Objects as Parquet by tile, sorted by cell. A manifest maps each tile to the parts that hold it.

    A commit writes the tiles that its pairs touch and no other: mode 'rewrite' writes their whole new contents, mode 'delta' the
    changed rows and tombstones, whose latest wins on reading; a tile with compact_every deltas is
    written whole. A commit of an epoch that the store has already is no work.
    """

    def __init__(self, spark: SparkSession, path: str, grid: Grid, tiles: int = 64, how: str = "round_robin", mode: str = "delta", compact_every: int = 8, folder: Folder | None = None):
        self.spark, self.grid, self.tiles, self.how, self.mode, self.compact_every = spark, grid, tiles, how, mode, compact_every
        self.folder = folder or Folder(spark, path)

    def manifest(self) -> dict:
        return self.folder.manifest() or {"epoch": None, "tiles": {}, "parts": []}

    def placed(self, objects: DataFrame) -> DataFrame:
        cell = self.grid.cell(F.col("x"), F.col("y"))
        return objects.withColumn("cell", cell).withColumn("tile", self.grid.tile(F.col("cell"), self.tiles, self.how))

    def tile_of(self, x: str, y: str):
        return self.grid.tile(self.grid.cell(F.col(x), F.col(y)), self.tiles, self.how)

    def _write(self, rows: DataFrame, epoch: int) -> dict[str, str]:
        """tile -> part of the tiles that have rows. Large tiles are dealt over several tasks."""
        part = f"part=objects-{epoch}-{uuid.uuid4().hex}"
        where = f"{self.folder.path}/parts/{part}"
        rows.hint("rebalance", F.col("tile")).sortWithinPartitions("tile", "cell").write.partitionBy("tile").parquet(where)
        return {n.removeprefix("tile="): part for n in self.folder.names(f"parts/{part}") if n.startswith("tile=")}

    def stage(self, rows: DataFrame, epoch: int) -> dict:
        """The first version's tiles: tile -> its parts."""
        rows = self.placed(rows.select("oid", "x", "y")).withColumns({"epoch": F.lit(epoch).cast("long"), "gone": F.lit(0)})
        return {t: [p] for t, p in self._write(rows, epoch).items()}

    def create(self, objects: DataFrame) -> None:
        tiles = self.stage(objects, -1)
        self.folder.commit({"epoch": -1, "tiles": tiles, "parts": _parts(tiles)})

    def read(self, manifest: dict | None = None, only: list[int] | None = None) -> DataFrame:
        """(oid, x, y, cell, tile) of a version, or of some of its tiles: no other tile's files are listed or opened."""
        tiles = (manifest or self.manifest())["tiles"]
        wanted = [t for t in tiles if only is None or int(t) in only]
        paths = [f"{self.folder.path}/parts/{p}/tile={t}" for t in wanted for p in tiles[t]]
        columns = ("oid", "x", "y", "cell", "tile")
        if not paths:
            return self.spark.createDataFrame([], OBJECT).select(*columns)
        every = self.spark.read.schema(OBJECT).option("basePath", f"{self.folder.path}/parts").parquet(*paths)
        if all(len(tiles[t]) == 1 for t in wanted):
            return every.filter("gone = 0").select(*columns)
        # the latest row of an object within its tile; a tombstone ends it there
        last = every.groupBy("tile", "oid").agg(F.max_by(F.struct("x", "y", "cell", "gone"), F.struct("epoch", -F.col("gone"))).alias("r"))
        return last.select("oid", "r.x", "r.y", "r.cell", "tile", "r.gone").filter("gone = 0").drop("gone")

    def touched(self, pairs: DataFrame) -> list[int]:
        """The tiles that pairs leave or enter: at most as many as the store has."""
        tiles = F.explode(F.array_distinct(F.array_compact(F.array(F.when(F.col("x0").isNotNull(), self.tile_of("x0", "y0")), F.when(F.col("x1").isNotNull(), self.tile_of("x1", "y1"))))))
        return sorted(r[0] for r in pairs.select(tiles.alias("t")).distinct().collect())

    def advance(self, tiles: dict, epoch: int, pairs: DataFrame) -> dict:
        """The tiles after an epoch's (old, new) pairs, written but not yet committed."""
        touched = self.touched(pairs)
        new = self.placed(pairs.filter("x1 is not null").select("oid", F.col("x1").alias("x"), F.col("y1").alias("y")))
        full = [t for t in touched if self.mode == "rewrite" or len(tiles.get(str(t), [])) >= self.compact_every]
        rows = None
        if full:
            kept = self.read({"tiles": tiles}, full).join(pairs.select("oid"), "oid", "left_anti")
            rows = kept.unionByName(new.filter(F.col("tile").isin(full))).withColumn("gone", F.lit(0))
        if len(full) < len(touched):
            old = self.placed(pairs.filter("x0 is not null").select("oid", F.col("x0").alias("x"), F.col("y0").alias("y")))
            left = old.join(new.select("oid", "tile"), ["oid", "tile"], "left_anti")
            delta = new.withColumn("gone", F.lit(0)).unionByName(left.withColumn("gone", F.lit(1))).filter(~F.col("tile").isin(full))
            rows = delta if rows is None else rows.unionByName(delta)
        if rows is None:
            return tiles
        written = self._write(rows.withColumn("epoch", F.lit(epoch).cast("long")), epoch)
        out = {t: p for t, p in tiles.items() if int(t) not in full}
        for t, part in written.items():
            out[t] = [*out.get(t, []), part]
        return out

    def commit(self, epoch: int, pairs: DataFrame) -> bool:
        """Apply the pairs of an epoch; False if the store has it already."""
        m = self.manifest()
        if m["epoch"] is not None and epoch <= m["epoch"]:
            return False
        tiles = self.advance(m["tiles"], epoch, pairs)
        self.folder.commit({"epoch": epoch, "tiles": tiles, "parts": _parts(tiles)})
        return True


def _parts(tiles: dict) -> list[str]:
    return sorted({p for parts in tiles.values() for p in parts})
