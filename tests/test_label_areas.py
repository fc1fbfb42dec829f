"""Areas over given tables: their standard error and the z of two of them."""

import duckdb
import pytest

from neardup.plans import methods


@pytest.mark.parametrize("name", ["m_au_roc_se", "m_auc_z"])
def test_reads_the_labels_and_equals_sql(spark, sf, name):
    df = methods.QUERIES[name](spark, sf)
    con = duckdb.connect()
    for t in ("labels", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    want = con.sql(methods.ORACLES[name]).fetchall()
    assert sorted(tuple(r) for r in df.collect()) == sorted(want) and want
    assert "labels.parquet" in " ".join(methods.label_areas(spark, sf).inputFiles())
