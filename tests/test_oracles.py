"""Registered queries against their SQL on the smallest tables (a quick part of them)."""

import duckdb
import pytest

import __spark_entry__ as entry
from overlapkit.sources.io import TABLES

QUICK = ["scan_profile", "join_asof", "join_interval", "agg_cube", "win_fill", "array_sets", "fn_hash", "s_curve", "coupled_estimate", "bound_correction", "exact_nested_chain", "slice_late", "sizepart_late", "js_nonempty_buckets", "js_bottomk_union", "stream_session", "sign_projections", "sizepart_rebuilt", "conversation_grams"]


def rows(df):
    df = df[sorted(df.columns)]
    return sorted((tuple(None if v is None or v != v else round(float(v), 6) if isinstance(v, float) or hasattr(v, "__int__") and not isinstance(v, (str, bool)) else v for v in r) for r in df.itertuples(index=False, name=None)), key=repr)


@pytest.mark.parametrize("name", QUICK)
def test_same_as_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    assert rows(entry.queries()[name](spark, sf).toPandas()) == rows(con.execute(entry.oracle_sql()[name]).df())


def test_array_sets_of_all_suppliers(spark, sf):
    for folder in (sf, "/root/testdata/sf0.01"):
        n = spark.read.parquet(f"{folder}/lineitem.parquet").where("l_suppkey is not null and l_partkey is not null").select("l_suppkey").distinct().count()
        assert entry.queries()["array_sets_all"](spark, folder).count() == n * (n - 1) // 2
        test_same_as_sql(spark, folder, "array_sets_all")
