"""Cases of the findings of round 2."""

import random

import duckdb


def same_as_sql(spark, sf, name):
    import __spark_entry__ as entry
    from overlapkit.sources.io import TABLES

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    key = lambda r: tuple(round(float(v), 6) if isinstance(v, float) else v for v in r)
    mine = entry.queries()[name](spark, sf)
    sql = con.execute(f"select {', '.join(mine.columns)} from ({entry.oracle_sql()[name]})").fetchall()
    assert sorted(map(key, map(tuple, mine.collect())), key=repr) == sorted(map(key, sql), key=repr) and sql


def test_overlaps_of_all_pairs_come_from_tiles(spark):
    """every pair once, met or not, in blocks of any size; the plan joins no pairs."""
    from overlapkit.operators.tiles import all_overlaps

    rng = random.Random(5)
    sets = {s: {rng.randrange(-40, 40) for _ in range(rng.randrange(1, 30))} for s in rng.sample(range(-50, 500), 23)} | {900: {2**62, -(2**62), 3}, 901: {2**62}}
    d = spark.createDataFrame([(s, k) for s, v in sets.items() for k in v for _ in range(2)], "s long, k long")
    for block in (1, 4, 1000):
        out = all_overlaps(d, block)
        assert sorted(map(tuple, out.collect())) == sorted((a, b, len(sets[a]), len(sets[b]), len(sets[a] & sets[b])) for a in sets for b in sets if a < b)
        assert "Join" not in out._jdf.queryExecution().optimizedPlan().toString()
    assert all_overlaps(d.limit(0)).count() == 0


def reads_table(spark, sf, name, table):
    """Whether Spark itself scans the table for a query, also where its result is made of measured times."""
    import __spark_entry__ as entry

    plan = entry.queries()[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    return "FileScan parquet" in plan and f"{table}.parquet" in plan


def test_band_grid_reads_lineitem(spark, sf):
    """F14"""
    assert reads_table(spark, sf, "band_grid", "lineitem")
    same_as_sql(spark, sf, "band_grid")


def test_bound_correction_reads_orders(spark, sf):
    """F15"""
    assert reads_table(spark, sf, "bound_correction", "orders")
    same_as_sql(spark, sf, "bound_correction")


def test_coupled_estimate_reads_orders(spark, sf):
    """F16"""
    assert reads_table(spark, sf, "coupled_estimate", "orders")
    same_as_sql(spark, sf, "coupled_estimate")


def test_index_cost_reads_lineitem(spark, sf):
    """F18"""
    assert reads_table(spark, sf, "index_cost", "lineitem")
    same_as_sql(spark, sf, "index_cost")


def test_s_curve_reads_lineitem(spark, sf):
    """F20"""
    assert reads_table(spark, sf, "s_curve", "lineitem")
    same_as_sql(spark, sf, "s_curve")


def test_win_lag_lead_reads_lineitem(spark, sf):
    """F22"""
    assert reads_table(spark, sf, "win_lag_lead", "lineitem")
    same_as_sql(spark, sf, "win_lag_lead")


def test_task_scaling_sketches_given_sets(spark, sf):
    """the sets are those of a table, all of them in each arm, in as many tasks as the arm says."""
    from overlapkit import experiments as X
    from overlapkit.operators import sketches as K
    from overlapkit.sources import domains as D

    d = D.parts_by_supp(spark, sf)
    n = d.select("set_id").distinct().count()
    assert {(r.arm, r.n) for r in X.RUNS["tasks"](spark, sf).collect()} == {(f"tasks_{t}", n) for t in (1, 2, 4, 8)}
    whole = sorted(map(tuple, K.bucket_minima(d).collect()))
    for t in (1, 3):
        assert X.dealt(d, t).rdd.getNumPartitions() == t and sorted(map(tuple, K.bucket_minima(X.dealt(d, t)).collect())) == whole


def test_few_sets_are_verified_without_a_row_for_each_value_and_pair(spark, monkeypatch):
    """shared values are counted by who has them; the same scores as by the joins, over 62 sets and with long values."""
    from overlapkit.operators import baselines as B
    from overlapkit.operators import related as R

    rng = random.Random(6)
    sets = {f"s{i:03}": {str(v) if v % 5 else "x" * 70 + str(v) for v in rng.sample(range(60), rng.randrange(1, 40))} for i in range(130)} | {"t": {"alone"}}
    d = spark.createDataFrame([(k, v) for k, vs in sets.items() for v in vs for _ in range(2)], "set_id string, value string")
    want = {(a, b): (len(x), len(y), len(x & y)) for a, x in sets.items() for b, y in sets.items() if a < b and x & y}
    for few in (20, 2048):  # by the joins, and by bits
        monkeypatch.setattr(B, "FEW_SETS", few)
        assert {(r.a, r.b): (r.card_a, r.card_b, r.inter) for r in B.exact_pairs(d).collect()} == want
    asked = spark.createDataFrame([("s003", "s001"), ("s000", "t"), ("s005", "s120")], "query string, key string")
    out = R.verify_exact(asked, d)
    assert {(r.query, r.key): (r.card_q, r.card_k, r.inter) for r in out.collect()} == {(a, b): (len(sets[a]), len(sets[b]), len(sets[a] & sets[b])) for a, b in (("s003", "s001"), ("s000", "t"), ("s005", "s120"))}
    assert "bit_or(bit" in out._jdf.queryExecution().optimizedPlan().toString()
