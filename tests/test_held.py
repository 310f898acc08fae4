"""Collections that are read once and kept: the open findings of round 2."""

import os
import random

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T
from test_round3 import same_as_sql


def odd_sets(spark):
    """Repeated rows, long values that differ only far behind, and values that many sets have."""
    rng = random.Random(3)
    values = [str(i) for i in range(60)] + ["x" * 70 + str(i) for i in range(20)]
    rows = [(f"s{i:02}", v) for i in range(30) for v in rng.sample(values, rng.randrange(1, 50)) for _ in range(rng.randrange(1, 4))]
    return spark.createDataFrame(rows, "set_id string, value string")


def cells(df):
    return sorted(map(tuple, df.collect()), key=repr)



@pytest.mark.parametrize("family", ["native", "portable"])
def test_sketches_of_held_sets_are_those_of_the_rows(spark, family):
    """F8: the same signatures, sizes and pairs; each value of a set is held once."""
    from overlapkit.operators import baselines as B
    from overlapkit.operators import sketches as K
    from overlapkit.sources import domains as D

    d = odd_sets(spark)
    h = D.held(d, family)
    assert h.count() == d.distinct().count() and h.agg(F.max(F.octet_length("value"))).first()[0] <= 65
    for sketch, k in (("minhash", 16), ("minhash", 80), ("ooph", 16), ("bottomk", 16)):
        assert cells(K.sketch_all(h, k, sketch, family)) == cells(K.sketch_all(d, k, sketch, family))
    assert cells(K.fused_sketch(h, 16, family=family).drop("hll")) == cells(K.fused_sketch(d, 16, family=family).drop("hll"))
    for few in (None, False):
        assert cells(B.exact_pairs(h.select("set_id", "value"), few=few)) == cells(B.exact_pairs(d, few=few))
    with pytest.raises(ValueError):
        K.minhash(h, 16, "portable" if family == "native" else "native")


def test_wide_tables_are_read_in_groups_of_columns(spark, sf):
    """F8: no row of all columns at once, whose code is too long to be compiled; every column once."""
    from overlapkit.sources import domains as D
    from overlapkit.sources.io import load_table

    t = load_table(spark, sf, "lineitem")
    out = D.extract_domains({"t": t})
    assert out._jdf.queryExecution().optimizedPlan().toString().count("Generate") > 1
    assert {r.set_id: r["count"] for r in out.groupBy("set_id").count().collect()} == {f"t.{c}": t.where(f"{c} is not null").count() for c in t.columns}


def test_stored_tables_cut_plans_and_go(spark):
    """F8: what reads one does not hold the plan that made it."""
    from overlapkit.sources.io import stored

    d = odd_sets(spark).distinct()
    with stored(d) as kept:
        assert cells(kept) == cells(d) and "Aggregate" not in kept._jdf.queryExecution().optimizedPlan().toString()
        path = kept.inputFiles()[0].removeprefix("file://")
    assert not os.path.exists(path)


def test_canonical_doubles(spark):
    """F8: plain doubles take their own digits; the same strings as by decimals."""
    from overlapkit.functions.canon import canon

    want = {0.1: "0.1", -0.1: "-0.1", 1e-3: "0.001", 9.99e-4: "0.000999", 123456.789012: "123456.789012", 123456.7890125: "123456.789013", 1e7 + 0.5: "10000000.5", -9999999.25: "-9999999.25", 5.0: "5", -0.0: "0", 1.0000005: "1.000001", 1.0000004: "1.", 1e11 + 0.5: "100000000000.5", 0.1 + 0.2: "0.3", 1 / 3: "0.333333", float("nan"): "nan"}
    got = spark.createDataFrame([(i, x) for i, x in enumerate(want)] + [(99, None)], "i int, x double").select("i", canon(F.col("x"), T.DoubleType()).alias("c"))
    assert {r.i: r.c for r in got.collect()} == dict(enumerate(want.values())) | {99: None}


def test_containment_same_as_sql(spark, sf):
    """F8"""
    same_as_sql(spark, sf, "workload_containment")


def test_containment_baseline_same_as_sql(spark, sf):
    """F9"""
    same_as_sql(spark, sf, "workload_containment_baseline")


def built_from(monkeypatch, run):
    """Folders of the files that each timed arm reads, and the rows of the result."""
    from overlapkit import experiments as X

    seen = []
    monkeypatch.setattr(X, "seconds", lambda df: seen.append({"/stored/" in f for f in df.inputFiles()}) or 1.0)
    return seen, run(X).collect()


def test_sketches_are_timed_on_stored_sets(spark, sf, monkeypatch):
    """no arm reads the tables again."""
    seen, rows = built_from(monkeypatch, lambda X: X.RUNS["sketch"](spark, sf))
    assert len(rows) == 12 and {r.n for r in rows} == {62} and seen == [{True}] * 12


def test_all_pairs_are_timed_on_stored_sets(spark, sf, monkeypatch):
    """no arm reads the tables again, and those in blocks read the stored one; hashes give the same pairs as values."""
    from overlapkit.operators import baselines as B
    from overlapkit.sources import domains as D

    d = D.users_by_day(spark, sf)
    seen, rows = built_from(monkeypatch, lambda X: X.all_pairs_times(spark, d))
    assert len(rows) == 5 and seen[0] == {True} and not any(False in x for x in seen)
    hashes = D.held(d).select("set_id", F.col("h_native").alias("value"))
    assert cells(B.exact_nested(hashes, blocks=4)) == cells(B.exact_pairs(d).select("a", "b", "card_a", "card_b", "inter", "js"))


def test_similarity_same_as_sql(spark, sf, monkeypatch):
    """with no pair of documents below the ladder made."""
    from overlapkit import workloads as W

    least = []
    monkeypatch.setattr(W, "similar_pairs", lambda sets, js, made=W.similar_pairs: least.append(js) or made(sets, js))
    same_as_sql(spark, sf, "workload_similarity")
    assert least == [min(W.LADDER)]
