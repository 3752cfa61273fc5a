"""Registered queries against their oracles on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry
from proxwatch import queries

TABLES = "region nation customer supplier part orders lineitem events".split()
QUICK = [n for n in queries.ORACLES if n.startswith(("objects_", "updates_", "cell_", "tile_", "analytic_", "tumbling", "window", "range"))] + ["epoch_both", "reach_all", "ties_lattice", "insert_delete", "underfull"]


@pytest.mark.parametrize("name", QUICK)
def test_oracle(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    got = queries.QUERIES[name](spark, sf_dir).toPandas()
    want = con.sql(queries.ORACLES[name]).df()
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    order = lambda df: df[columns].astype(str).sort_values(columns).to_numpy().tolist()
    assert order(got) == order(want)


def test_entry_registers_everything(spark):
    assert set(queries.QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).columns == ["qid", "rk", "oid", "d2"]
