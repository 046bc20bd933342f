"""Every query with SQL gives the rows of that SQL, on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
from segdedup.plans import catalogue  # noqa: E402


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


def plain(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])

    def value(v):
        if v is None or v != v:
            return None
        if isinstance(v, bool):
            return v
        return round(float(v), 6) if isinstance(v, (int, float)) or type(v).__name__ == "Decimal" else str(v)

    return sorted((tuple(value(r[i]) for i in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(catalogue.ORACLES))
def test_query(spark, tiny, duck, name):
    df = catalogue.QUERIES[name](spark, tiny)
    found = duck.sql(catalogue.ORACLES[name])
    assert sorted(df.columns) == sorted(found.columns)
    assert plain(df.columns, df.collect()) == plain(found.columns, found.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["bloom_ram_model", "champions_example", "full_index_model", "holding_area_model", "model_full_index", "model_seek_bound", "ram_model", "rel_recursive", "seek_bound_model"])
def test_a_model_reads_a_table(spark, tiny, name):
    """F20 to F27, F29: what a model says is of the given tables, and Spark's tasks read them."""
    assert any(x.endswith((".parquet")) for x in catalogue.QUERIES[name](spark, tiny).inputFiles())


def test_every_order_is_in_a_week(spark, tiny):
    assert sum(r.n for r in catalogue.QUERIES["rel_recursive"](spark, tiny).collect()) == spark.read.parquet(f"{tiny}/orders.parquet").where("o_orderdate is not null").count()
