"""The k nearest per query, in total order (d2, oid)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

ORDER = ("d2", "oid")


def rank(candidates: DataFrame, most: int) -> DataFrame:
    """(qid, rk, oid, d2) of (qid, k, oid, d2): k is a column, most its upper bound.

    The literal bound lets Spark cut every task's rows per query before the exchange (WindowGroupLimit).
    """
    w = Window.partitionBy("qid").orderBy(*ORDER)
    ranked = candidates.withColumn("rk", F.row_number().over(w)).filter((F.col("rk") <= most) & (F.col("rk") <= F.col("k")))
    return ranked.select("qid", F.col("rk").cast("long").alias("rk"), "oid", "d2")


def one(candidates: DataFrame, k: int) -> DataFrame:
    """The k nearest of a single query's candidates (oid, d2): no window, no exchange of more than k rows a task."""
    return candidates.orderBy(*ORDER).limit(k)


def ties(candidates: DataFrame) -> DataFrame:
    """Per query: objects that share their distance with another one."""
    return candidates.groupBy("qid", "d2").agg(F.count(F.lit(1)).alias("n")).groupBy("qid").agg(F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)).alias("n_tied"))


def nest(answers: DataFrame) -> DataFrame:
    """(qid, neighbours): arrays of (oid, d2), nearest first."""
    return answers.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("rk", "oid", "d2"))).alias("n")).select("qid", F.transform("n", lambda r: F.struct(r["oid"].alias("oid"), r["d2"].alias("d2"))).alias("neighbours"))


def unnest(nested: DataFrame) -> DataFrame:
    return nested.select("qid", F.posexplode("neighbours").alias("p", "n")).select("qid", (F.col("p") + 1).cast("long").alias("rk"), "n.oid", "n.d2")
