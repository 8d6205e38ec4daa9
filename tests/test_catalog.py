"""Queries on the catalog read the tables: what no row holds shows in their results."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from attrloom.sources import catalog
from tests.test_oracles import norm

#: Queries whose rows follow from what attributes hold.
READING = [
    "catalog_nodes",
    "containment_edges",
    "key_edges",
    "comparisons_exhaustive",
    "association_edges",
    "accuracy_metadata_y1",
    "accuracy_metadata_y2",
    "accuracy_metadata_y5",
    "confidence_bins",
    "confidence_minmax",
    "confidence_rank",
    "curve_metadata",
]


@pytest.fixture(scope="module")
def hollow(spark, sf, tmp_path_factory):
    """The tables with two attributes that are null in all rows, one that is null in some, and a table without rows."""
    at = str(tmp_path_factory.mktemp("hollow"))
    for t in catalog.TABLES:
        df = spark.read.parquet(f"{sf}/{t}.parquet")
        if t == "orders":
            df = df.withColumn("o_custkey", F.lit(None).cast("bigint")).withColumn("o_orderstatus", F.expr("CASE WHEN o_orderkey % 3 > 0 THEN o_orderstatus END"))
        if t == "supplier":
            df = df.withColumn("s_name", F.lit(None).cast("string"))
        (df.where("false") if t == "labels" else df).coalesce(1).write.parquet(f"{at}/{t}.parquet")
    return at


@pytest.mark.parametrize("name", READING)
def test_hollow_attributes_show(spark, sf, hollow, name):
    con = duckdb.connect()
    for t in catalog.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{hollow}/{t}.parquet/*.parquet'")
    df = entry.queries()[name](spark, hollow)
    cols = sorted(df.columns)
    rows = lambda x: sorted((tuple(norm(r[c]) for c in cols) for r in x.collect()), key=repr)
    q = con.execute(entry.oracle_sql()[name])
    names = [c[0] for c in q.description]
    assert sorted(names) == cols
    assert rows(df) == sorted((tuple(norm(r[names.index(c)]) for c in cols) for r in q.fetchall()), key=repr)
    assert rows(df) != rows(entry.queries()[name](spark, sf))
