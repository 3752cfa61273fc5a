"""Pieces shared by the training-data operators."""

from __future__ import annotations

import atexit
import sys
import tempfile
import uuid

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

# Executors need no copy of this package: its functions travel with the tasks.
cloudpickle.register_pickle_by_value(sys.modules["proxwatch"])

#: Fixed value: the white space that parts words (space, tab, LF, VT, FF, CR), as a Java and RE2 class.
SPACES = r"[\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the cluster's checkpoint dir, or a local one where none is set."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return sc.getCheckpointDir()


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that no column of df has, whatever its case: wanted, or wanted with underscores before it."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted = f"_{wanted}"
    return wanted


def settle(df: DataFrame, codec: str = "zstd") -> DataFrame:
    """Write df as a table in the shared folder and read it back: cuts lineage, survives lost executors.

    The shuffle files of the writing job go as soon as it ends: nothing reads them again.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.option("compression", codec).parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    if not _written:
        atexit.register(_clean)
    _written.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete the files of a settled table that no later plan reads."""
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        _delete(df.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(conf).delete(where, True)


def _clean() -> None:
    for spark, path in _written:
        try:
            _delete(spark, path)
        except Exception:  # the session has ended; the folder's owner sweeps it
            return


def identified(docs: DataFrame) -> tuple[DataFrame, str]:
    """docs with a column (long) that is distinct for every row, in the order of doc_id (null first), and that column's name.

    Where the doc_ids are longs, distinct and not null they serve. Else a copy of docs is written in order, and the
    rows are numbered as they are written; rows of equal doc_id and text may take each other's places.
    """
    row = free_name(docs, "row")
    odd = docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1 or doc_id is null")
    if docs.schema["doc_id"].dataType.simpleString() in ("bigint", "int", "smallint", "tinyint") and not odd.limit(1).count():
        return docs.withColumn(row, F.col("doc_id").cast("long")), row
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text")]
    return settle(docs.repartitionByRange(*order).sortWithinPartitions(*order).withColumn(row, F.monotonically_increasing_id())), row


def salts(spark: SparkSession) -> int:
    """Ways in which a hot group is split: as many as shuffle partitions, 32 at least."""
    return max(32, int(spark.conf.get("spark.sql.shuffle.partitions")))


def salted_rank(df: DataFrame, keys: list[str], order: list[str], name: str = "rank", split: int | None = None, salt: str | None = None) -> DataFrame:
    """Add a dense rank from 0 within keys without bringing a key's rows together.

    Rows are dealt by keys and a salt hashed from the order columns; each (keys, salt)
    group is ranked alone and shifted by the row counts of the salts before it, so
    the rank is a deterministic numbering, not the global order. With a column salt of its own, which is never null, the ranks follow
    (salt, order). Keys may be null.
    """
    n = split or salts(df.sparkSession)
    at = {c: f"c{i}" for i, c in enumerate(df.columns)}  # plain names: no column of df can clash with ours
    plain, keys, order = df.toDF(*at.values()), [at[k] for k in keys], [at[o] for o in order]
    salted = plain.withColumn("salt", F.pmod(F.xxhash64(*order), F.lit(n)).cast("int") if salt is None else F.col(at[salt]))
    group = [*keys, "salt"]
    counts = salted.groupBy(*group).agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy(*keys).orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    shifts = counts.select(*[F.col(k).alias(f"of_{k}") for k in group], F.coalesce(F.sum("n").over(before), F.lit(0)).alias("shift"))
    local = salted.withColumn("local", F.row_number().over(Window.partitionBy(*group).orderBy(*order)))
    on = local["salt"] == shifts["of_salt"]
    for k in keys:
        on = on & local[k].eqNullSafe(shifts[f"of_{k}"])
    return local.join(shifts, on).select(*at.values(), (F.col("shift") + F.col("local") - 1).alias("rank")).toDF(*df.columns, name)


def words(text: Column) -> Column:
    """The words of a text; null has none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACES), "")


def ascii_lower(c: Column) -> Column:
    return F.translate(c, UPPER, LOWER)


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Connected components of an edge table of longs -> (node, component), component the least node reachable.

    Every node points at the least label in its neighbourhood and then at that label's
    own label (pointer jumping), so a chain of length n takes about log n rounds.
    Each round is two hash aggregations of edge-sized tables; state is settled in the shared folder.
    """
    both = settle(edges.select(F.col(a).alias("s"), F.col(b).alias("t")).union(edges.select(F.col(b), F.col(a))).distinct())
    label = settle(both.groupBy(F.col("s").alias("node")).agg(F.min("t").alias("m")).select("node", F.least("node", "m").alias("component")))
    while True:
        far = both.join(label.select(F.col("node").alias("t"), F.col("component").alias("c")), "t").groupBy(F.col("s").alias("node")).agg(F.min("c").alias("c"))
        near = label.join(far, "node").select("node", F.col("component").alias("old"), F.least("component", "c").alias("component"))
        # hook the old label to the new one too, so that whole trees move at once
        hooks = near.filter("component < old").groupBy(F.col("old").alias("node")).agg(F.min("component").alias("h"))
        hooked = near.join(hooks, "node", "left").select("node", "old", F.least("component", F.coalesce("h", "component")).alias("component"))
        up = hooked.select(F.col("node").alias("_n"), F.col("component").alias("_c"))
        jumped = settle(hooked.join(up, hooked["component"] == up["_n"], "left").select("node", "old", F.least("component", F.coalesce("_c", "component")).alias("component")))
        moved = jumped.filter("component < old").limit(1).count()
        discard(label)
        label = jumped.select("node", "component")
        if not moved:
            discard(both)
            return label
