"""Explicit schemas and their check."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

OBJECTS = T.StructType([T.StructField("oid", T.LongType()), T.StructField("x", T.LongType()), T.StructField("y", T.LongType())])
OBJECT_UPDATES = T.StructType([*OBJECTS.fields, T.StructField("ts", T.TimestampType()), T.StructField("seq", T.LongType())])
QUERIES = T.StructType([T.StructField("qid", T.LongType()), T.StructField("qx", T.LongType()), T.StructField("qy", T.LongType()), T.StructField("k", T.IntegerType())])
QUERY_UPDATES = T.StructType([T.StructField("qid", T.LongType()), T.StructField("qx", T.LongType()), T.StructField("qy", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("seq", T.LongType())])
ANSWERS = T.StructType([T.StructField("qid", T.LongType()), T.StructField("rk", T.LongType()), T.StructField("oid", T.LongType()), T.StructField("d2", T.LongType())])
REGION_GRID = T.StructType([T.StructField("cell", T.IntegerType()), T.StructField("qid", T.LongType())])


def validate(df: DataFrame, schema: T.StructType) -> DataFrame:
    """df's columns of the schema, in its order; raises where one is missing or of another type."""
    have = {f.name: f.dataType for f in df.schema}
    for f in schema:
        if have.get(f.name) != f.dataType:
            raise TypeError(f"column {f.name}: {have.get(f.name)} where {f.dataType} is expected")
    return df.select(*schema.names)
