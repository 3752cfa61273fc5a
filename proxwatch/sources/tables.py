"""Objects, queries and updates as views of plain tables.

Coordinates are integer expressions written once, in SQL that both Spark and DuckDB read; ``//`` stands for
integer division and DAYS() for the days since 1995-01-01.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..world import SIZE

S = SIZE


def cents(c: str) -> str:
    return f"CAST(ROUND({c} * 100) AS BIGINT)"


#: kind -> (table, id, x, y)
POINTS = {
    "orders": ("orders", "o_orderkey", f"({cents('o_totalprice')} - 100000) * {S} // 50000000", "DAYS(o_orderdate) * 435 + o_orderkey * 7919 % 435"),
    "customer": ("customer", "c_custkey", f"({cents('c_acctbal')} + 100000) * {S} // 1100001", "((c_custkey * 40503 + 12345) % 65536) * 16"),
    "supplier": ("supplier", "s_suppkey", f"({cents('s_acctbal')} + 100000) * {S} // 1100001", "((s_suppkey * 40503 + 54321) % 65536) * 16"),
    "part": ("part", "p_partkey", "(CAST(p_size AS BIGINT) - 1) * 20971 + p_partkey * 7919 % 20971", f"({cents('p_retailprice')} - 90000) * 100 + p_partkey * 31 % 100"),
}
#: kind -> (table, id, x, y, time, order after time, epoch)
STREAMS = {
    "lineitem": ("lineitem", "l_partkey", f"{cents('l_extendedprice')} * {S} // 10500000", "(CAST(ROUND(l_quantity) AS BIGINT) - 1) * 20971 + (l_orderkey * 31 + CAST(l_linenumber AS BIGINT) * 7) % 20971", "l_shipdate", "l_orderkey * 8 + CAST(l_linenumber AS BIGINT)", "DAYS(l_shipdate) // 7"),
    "events": ("events", "user_id", f"LEAST({cents('value')}, 65535) * 16", "JSON_K(props) * 10485 + event_id * 31 % 10485", "ts", "event_id", "HOURS(ts)"),
}


def spark_sql(text: str) -> str:
    out = text.replace("//", "div")
    for name, form in (("DAYS(", "datediff({}, date'1995-01-01')"), ("HOURS(", "unix_seconds(CAST({} AS TIMESTAMP)) div 3600"), ("JSON_K(", "CAST(get_json_object({}, '$.k') AS BIGINT)")):
        out = _swap(out, name, form)
    return out


def duck_sql(text: str) -> str:
    for name, form in (("DAYS(", "CAST(date_diff('day', DATE '1995-01-01', CAST({} AS DATE)) AS BIGINT)"), ("HOURS(", "CAST(floor(epoch({}) / 3600) AS BIGINT)"), ("JSON_K(", "CAST(json_extract_string({}, '$.k') AS BIGINT)")):
        text = _swap(text, name, form)
    return text


def _swap(text: str, name: str, form: str) -> str:
    while (at := text.find(name)) >= 0:
        end = text.index(")", at)
        text = text[:at] + form.format(text[at + len(name) : end]) + text[end + 1 :]
    return text


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def objects(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(oid, x, y) of a table of points."""
    name, key, x, y = POINTS[kind]
    return table(spark, sf_dir, name).select(*[F.expr(spark_sql(e)).cast("long").alias(n) for e, n in ((key, "oid"), (x, "x"), (y, "y"))])


def queries(spark: SparkSession, sf_dir: str, kind: str, k: int | str = 10) -> DataFrame:
    """(qid, qx, qy, k); k is a number or an SQL expression over qid."""
    points = objects(spark, sf_dir, kind).toDF("qid", "qx", "qy")
    return points.withColumn("k", F.expr(str(k)).cast("int"))


def updates(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(oid, x, y, ts, seq, epoch) of a table of events."""
    name, key, x, y, ts, seq, epoch = STREAMS[kind]
    parts = ((key, "oid"), (x, "x"), (y, "y"), (seq, "seq"), (epoch, "epoch"))
    return table(spark, sf_dir, name).select(*[F.expr(spark_sql(e)).cast("long").alias(n) for e, n in parts], F.expr(ts).cast("timestamp").alias("ts")).select("oid", "x", "y", "ts", "seq", "epoch")


def points_sql(kind: str) -> str:
    name, key, x, y = POINTS[kind]
    return f"SELECT CAST({key} AS BIGINT) AS oid, CAST({duck_sql(x)} AS BIGINT) AS x, CAST({duck_sql(y)} AS BIGINT) AS y FROM {name}"


def stream_sql(kind: str) -> str:
    name, key, x, y, ts, seq, epoch = STREAMS[kind]
    return f"SELECT CAST({key} AS BIGINT) AS oid, CAST({duck_sql(x)} AS BIGINT) AS x, CAST({duck_sql(y)} AS BIGINT) AS y, {ts} AS ts, CAST({duck_sql(seq)} AS BIGINT) AS seq, CAST({duck_sql(epoch)} AS BIGINT) AS epoch FROM {name}"


def as_of(moves: DataFrame, epoch: int) -> DataFrame:
    """The last position of every object up to and including an epoch: one aggregation, no window."""
    last = moves.filter(F.col("epoch") <= epoch).groupBy("oid").agg(F.max_by(F.struct("x", "y"), F.struct("ts", "seq")).alias("p"))
    return last.select("oid", "p.x", "p.y")


def quarantine(df: DataFrame, *needed: str) -> tuple[DataFrame, DataFrame]:
    """(rows with all of the needed columns, the others)."""
    whole = F.lit(True)
    for c in needed:
        whole = whole & F.col(c).isNotNull()
    return df.filter(whole), df.filter(~whole)


def previous(moves: DataFrame) -> DataFrame:
    """Every update beside the position before it."""
    w = Window.partitionBy("oid").orderBy("ts", "seq")
    return moves.withColumns({"x0": F.lag("x").over(w), "y0": F.lag("y").over(w)})
