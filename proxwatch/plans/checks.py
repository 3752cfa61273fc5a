"""Plan text and assertions on it."""

from __future__ import annotations

from pyspark.sql import DataFrame


def explain(df: DataFrame, mode: str = "formatted") -> str:
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)


def assert_has(df: DataFrame, *nodes: str) -> None:
    text = explain(df)
    for n in nodes:
        if n not in text:
            raise AssertionError(f"{n} is not in the plan:\n{text}")


def assert_lacks(df: DataFrame, *nodes: str) -> None:
    text = explain(df)
    for n in nodes:
        if n in text:
            raise AssertionError(f"{n} is in the plan:\n{text}")
