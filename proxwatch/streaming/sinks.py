"""Where an engine's answers go. A sink takes (answers of an epoch's re-evaluated queries, epoch) and replaces what it has of that epoch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import topk


def parquet(path: str) -> Callable[[DataFrame, int], None]:
    """A folder an epoch: ``epoch=<n>``, read back as one table partitioned by epoch."""
    return lambda answers, epoch: answers.write.mode("overwrite").parquet(f"{path}/epoch={epoch}")


def nested_json(path: str) -> Callable[[DataFrame, int], None]:
    """The same folders with one JSON line a query: its neighbours in order."""
    return lambda answers, epoch: topk.nest(answers).write.mode("overwrite").json(f"{path}/epoch={epoch}")


def table(name: str) -> Callable[[DataFrame, int], None]:
    """A table partitioned by epoch, whose partition of the epoch is replaced."""

    def put(answers: DataFrame, epoch: int) -> None:
        spark, rows = answers.sparkSession, answers.withColumn("epoch", F.lit(epoch).cast("long"))
        if spark.catalog.tableExists(name):
            rows.select(*spark.table(name).columns).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").insertInto(name)
        else:
            rows.write.partitionBy("epoch").format("parquet").saveAsTable(name)

    return put


def each(*many: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """Several sinks in turn."""

    def put(answers: DataFrame, epoch: int) -> None:
        for sink in many:
            sink(answers, epoch)

    return put
