"""Hand-made cases, invariants and plans of the engine."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from overlapkit.operators import baselines as B
from overlapkit.operators import quality as Q
from overlapkit.operators import related as R
from overlapkit.operators import sketches as K
from overlapkit.operators.estimator import couple, estimate_overlap
from overlapkit.operators.slice_index import SliceIndex, classes, grow
from overlapkit.plans.bands import choose_bands, make_grid
from overlapkit.sources import domains as D

SETS = {"same1": range(200), "same2": range(200), "apart": range(1000, 1200), "inside": range(50), "half": range(100, 300), "one": [7], "text": ["é", "日本", "7", " 7 "]}


@pytest.fixture(scope="module")
def domains(spark):
    return spark.createDataFrame([(k, str(v).strip()) for k, vs in SETS.items() for v in vs], "set_id string, value string").cache()


def truth():
    sets = {k: {str(v).strip() for v in vs} for k, vs in SETS.items()}
    return {(a, b): len(sets[a] & sets[b]) / len(sets[a] | sets[b]) for a, b in itertools.combinations(sorted(sets), 2) if sets[a] & sets[b]}


def test_exact_pairs_match_python_sets(domains):
    got = {(r.a, r.b): r.js for r in B.exact_pairs(domains).collect()}
    assert got == pytest.approx(truth())
    nested = {(r.a, r.b): r.js for r in B.exact_nested(domains, cached=False, blocks=2).collect()}
    assert nested == pytest.approx(got)


@pytest.mark.parametrize("sketch", ["minhash", "ooph", "ophr", "ooph_probe"])
def test_sketches_estimate_similarity(domains, sketch):
    s = K.sketch_all(domains, 128, sketch)
    got = {(r.query, r.key): r.js for r in R.related_all(s, SliceIndex.create(128).insert(s), score="agree").collect()}
    assert got["same1", "same2"] == 1.0
    assert abs(got["half", "same1"] - 1 / 3) < 0.2
    assert all(a != "apart" and b != "apart" for (a, b), js in got.items() if js > 0.3)


def test_rotation_and_copies_are_consistent(spark):
    raw = spark.createDataFrame([("a", [None, 5, None, 2]), ("b", [None, None, None, None]), ("c", [1, 2, 3, 4])], "set_id string, raw_sig array<bigint>")
    step = (1 << 60) // 4 + 1
    got = {r.set_id: r.s for r in raw.select("set_id", K.densify("raw_sig", 4, "rotate").alias("s")).collect()}
    assert got["a"] == [5 + step, 5, 2 + step, 2] and got["c"] == [1, 2, 3, 4]
    big = spark.createDataFrame([("a", [None, 2**59 + 1, 2**59 + 3, None])], "set_id string, raw_sig array<bigint>")
    for how in ("random", "rendezvous"):
        assert set(big.select(K.densify("raw_sig", 4, how).alias("s")).first().s) <= {2**59 + 1, 2**59 + 3}


def test_estimator_algebra(spark):
    rows = [("q", "k", float(x), float(y), j / 20) for x in (1, 3, 50, 700) for y in (1, 4, 60, 900) for j in range(21)]
    g = spark.createDataFrame(rows, "query string, key string, card_q double, card_k double, js_raw double")
    for r in couple(estimate_overlap(g)).collect():
        assert r.ix / r.un == pytest.approx(r.js_raw)
        assert r.js <= r.js_raw + 1e-12 and r.jc_q <= min(r.card_q, r.card_k) / r.card_q + 1e-9 and r.jc_q >= -1e-9
        if r.corrected:
            assert r.js == pytest.approx(min(r.card_q, r.card_k) / max(r.card_q, r.card_k))
    off = couple(g, correct=False)
    assert off.where("js != js_raw or corrected").isEmpty()
    assert couple(spark.createDataFrame([("q", "k", 0.0, 3.0, 0.5)], g.schema)).first().js is None


def test_correction_never_loses_a_true_pair(domains):
    s = K.sketch_all(domains, 64, "ooph")
    pairs, t = R.related_all(s, SliceIndex.create(64).insert(s)), B.exact_pairs(domains)
    steps = [0.1, 0.3, 0.5, 0.7, 0.9]
    raw, fixed = ({r.delta: r for r in Q.quality(pairs, t, steps, score=c).collect()} for c in ("js_raw", "js"))
    for d in steps:
        assert fixed[d].tp == raw[d].tp and fixed[d].fp <= raw[d].fp


def test_slices_and_stack_agree(domains):
    for k, step in ((64, 0.05), (128, 0.1)):
        s = K.sketch_all(domains, k, "minhash")
        a = {(r.query, r.key, round(r.js_raw, 6)) for r in SliceIndex.create(k, step).insert(s).query(s, unordered=True).collect()}
        b = {(r.query, r.key, round(r.js_raw, 6)) for r in B.StackIndex.create(k, step).insert(s).query(s, unordered=True).collect()}
        assert a == b and a
    assert make_grid(64).stack_tables > 64 and make_grid(512).stack_tables > 512


def test_inserts_in_any_order_and_split(domains, spark):
    s = K.sketch_all(domains, 64, "ooph")
    whole = {tuple(r) for r in SliceIndex.create(64).insert(s).query(s, unordered=True).collect()}
    parts = SliceIndex.create(64).insert(s.where("set_id > 'm'")).insert(s.where("set_id <= 'm'"))
    assert {tuple(r) for r in parts.query(s, unordered=True).collect()} == whole
    halves = [K.oph(domains.where(F.pmod(F.xxhash64("value"), F.lit(3)) == i), 64) for i in range(3)]
    merged = grow(halves[0], halves[1].unionByName(halves[2]), 64)
    full = K.one_permutation(domains, 64)
    assert {(r.set_id, tuple(r.sig)) for r in merged.collect()} == {(r.set_id, tuple(r.sig)) for r in full.collect()}


def test_thresholds_and_verification(domains):
    s = K.sketch_all(domains, 128, "minhash")
    index = SliceIndex.create(128).insert(s)
    every = R.related_all(s, index, score="agree")
    assert {(r.query, r.key) for r in R.apply_thresholds(every, 0.9).collect()} == {("same1", "same2")}
    assert {(r.query, r.key) for r in R.apply_thresholds(every, None, 0.6, jc_side="query").collect()} >= {("inside", "same1")}  # true value 1, three standard errors above 0.6
    exact = {(r.query, r.key): r.js for r in R.verify_exact(every, domains).collect()}
    assert all(exact[p] == pytest.approx(truth()[p]) for p in exact if p in truth())
    reps, member = classes(s)
    assert reps.count() == s.count() - 1 and member.count() == s.count()


def test_bands_follow_the_threshold():
    rows = [choose_bands(64, d)[1] for d in (0.1, 0.3, 0.5, 0.7, 0.9)]
    assert rows == sorted(rows) and all(b * r <= 64 for b, r in (choose_bands(64, d) for d in (0.1, 0.5, 0.9)))


def test_plan_has_no_product_and_aggregates_early(domains):
    s = K.sketch_all(domains, 64, "ooph")
    plan = R.related_all(s, SliceIndex.create(64).insert(s))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert "partial_min" in plan


def test_types_and_nested_columns(spark):
    df = spark.createDataFrame([(1, "1", 1.0, [1, 2], {"a": 1}, True), (2, " 2 ", 2.5, None, None, None)], "i long, s string, d double, v array<int>, m map<string,int>, b boolean")
    got = {}
    for r in D.extract_domains({"t": df}).collect():
        got.setdefault(r.set_id, set()).add(r.value)
    assert got["t.i"] == {"1", "2"} == got["t.s"] and got["t.d"] == {"1", "2.5"} and got["t.b"] == {"true"}
    nested = {(r.set_id, r.value) for r in D.extract_nested(df, "t").collect()}
    assert nested == {("t.v[]", "1"), ("t.v[]", "2"), ("t.m.keys", "a"), ("t.m.values", "1")}


def test_hll_is_close_and_fused_sketch_agrees(spark):
    rng = random.Random(1)
    rows = [("x", str(rng.randrange(3000))) for _ in range(6000)]
    d = spark.createDataFrame(rows, "set_id string, value string")
    exact = len({v for _, v in rows})
    assert abs(K.cardinality(d, "hll").first().card - exact) < 0.08 * exact
    fused = K.fused_sketch(d, 64).first()
    assert abs(fused.card - exact) < 0.1 * exact and list(fused.sig) == list(K.one_permutation(d, 64).first().sig)


def test_stream_equals_batch(spark, tmp_path):
    from overlapkit.streaming import live

    d = spark.createDataFrame([("a", str(i)) for i in range(300)] + [("b", str(i)) for i in range(150, 400)], "set_id string, value string")
    d.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(d.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = stream.writeStream.foreachBatch(live.upsert_into(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {tuple(r) for r in live.read_versions(spark, str(tmp_path / "out")).select("set_id", "bucket", "val").collect()}
    assert got == {tuple(r) for r in K.bucket_minima(d).collect()}


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).columns[:2] == ["query", "key"]


def test_short_sketches_lack_bands_and_plain_buckets_meet_by_accident(spark):
    from overlapkit import experiments as X
    from overlapkit.operators import baselines as B

    d = spark.createDataFrame([("a", "1"), ("a", "2"), ("b", "3"), ("b", "4"), ("c", "1"), ("c", "2")], "set_id string, value string")
    q = {(r.sketch, r.delta): r for r in X.single_threshold(d, B.exact_pairs(d), 16, (0.5, 0.9), ("ooph", "oph", "bottomk")).collect()}
    assert len(q) == 6 and q["ooph", 0.5].f == 1.0 and q["ooph", 0.5].fp == 0
    assert q["oph", 0.5].fp > 0 and q["bottomk", 0.9].tp == 0


def test_synthetic_sets_share_half(spark):
    from overlapkit import experiments as X
    from overlapkit.operators import baselines as B

    t = B.exact_pairs(X.synthetic_sets(spark, 4, 10, 2)).collect()
    assert sorted((r.a, r.b, r.inter) for r in t) == [("s0", "s1", 5), ("s1", "s2", 5), ("s2", "s3", 5)]


def test_sign_projections_estimate_cosine_and_take_64_bits(spark):
    import numpy as np
    from pyspark.sql import functions as F

    x = np.random.default_rng(1).standard_normal((3, 16))
    x[1] = x[0] + 0.2 * x[2]
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(3, None), (4, [1.0])], "vec_id long, embedding array<double>")
    bits = {r.id: r.bits for r in K.simhash(df, 64, dim=16).collect()}
    assert bits[3] is None and bits[4] is None and any(b < 0 for b in bits.values() if b is not None) == any((np.array(K.sign_planes(64, 16)) @ r)[63] > 0 for r in x)
    est = spark.createDataFrame([(bits[0], bits[1])], "a long, b long").select(K.cos_from_hamming(F.col("a"), F.col("b"), 64).alias("c")).first().c
    assert abs(est - x[0] @ x[1] / np.linalg.norm(x[0]) / np.linalg.norm(x[1])) < 0.25


def test_best_threshold_equals_trying_every_band(spark):
    import random

    from overlapkit.operators.slice_index import WORD, SliceIndex

    rng = random.Random(4)
    for k in (64, 256):
        index = SliceIndex.create(k, 0.05)
        n, words = index.grid.n_slices, -(-index.grid.n_slices // WORD)
        sets = [sum((rng.random() < p) << i for i in range(n)) for p in (0.01, 0.03, 0.1, 0.3, 0.6, 0.8, 0.95, 0.99, 1.0) for _ in range(12)]
        rows = [(i, *[(x >> (WORD * w)) & ((1 << WORD) - 1) for w in range(words)], x.bit_count()) for i, x in enumerate(sets)]
        df = spark.createDataFrame(rows, "i long, " + "".join(f"w{w} long, " for w in range(words)) + "n_match long")
        got = {r.i: r.d for r in df.select("i", index.best_delta().alias("d")).collect()}
        for i, x in enumerate(sets):
            assert got[i] == next((d for d, masks in index.grid.masks() if any(x & m == m for m in masks)), None)


def test_optimiser_searches_bands_and_rows():
    def cost(delta, b, r, n=4000):
        low, high = (np.arange(n) + 0.5) / n * delta, delta + (np.arange(n) + 0.5) / n * (1 - delta)
        return 0.5 * delta * (1 - (1 - low**r) ** b).mean() + 0.5 * (1 - delta) * ((1 - high**r) ** b).mean()

    for delta in (0.05, 0.2, 0.5, 0.85):
        b, r = choose_bands(64, delta)
        every = {(y, x): cost(delta, y, x) for x in range(1, 65) for y in range(1, 64 // x + 1)}
        assert b * r <= 64 and cost(delta, b, r) <= min(every.values()) + 1e-5
    assert choose_bands(64, 0.05) == (32, 1)


def test_one_pass_sketches_scan_and_aggregate_values_once(spark, tmp_path):
    d = spark.range(20_000).selectExpr("concat('s', id % 5) as set_id", "cast(id as string) as value")
    d.write.parquet(str(tmp_path / "d"))
    d = spark.read.parquet(str(tmp_path / "d"))

    for sketch in ("ooph", "ophr", "minhash"):
        s = K.sketch_all(d, 64, sketch, card="hll")
        plan = s._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("Relation") == 1 and "count(distinct" not in plan
        exact = K.sketch_all(d, 64, sketch)
        assert {r.set_id: r.sig for r in s.collect()} == {r.set_id: r.sig for r in exact.collect()}
        assert all(abs(r.card - 4000) < 400 for r in s.collect())


def test_equal_tiny_sets_are_joined_once(spark):
    n = 10_000
    d = spark.range(n).selectExpr("concat('t', id) as set_id", "explode(array('yes', 'no')) as value")
    d = d.union(spark.range(3).selectExpr("concat('u', id) as set_id", "explode(array('yes', 'no', concat('x', id))) as value"))
    pairs, member = R.pipeline(d, k=16)
    assert member.count() == n + 3 and member.select("rep").distinct().count() == 4
    assert pairs.count() <= 6
    few = d.where("set_id in ('t1', 't2', 't3', 'u0', 'u1')")
    sigs = K.sketch_all(few, 16, card="exact").persist()
    empty = SliceIndex.create(16)
    pairs, member = R.related_classes(sigs, empty)
    columns = ["query", "key", "card_q", "card_k", "js_raw", "js", "jc_q", "jc_k", "corrected"]
    rows = lambda df: sorted(tuple(r) for r in df.select(*columns).collect())
    assert rows(R.expand_classes(pairs, member)) == rows(R.related_all(sigs, empty.insert(sigs)))


def test_upsert_save_and_load(spark, tmp_path):
    d = spark.range(4000).selectExpr("concat('s', id % 8) as set_id", "cast(id div 16 as string) as value")
    sigs = K.sketch_all(d, 64).persist()
    changed = sigs.where("set_id < 's4'").withColumn("sig", F.reverse("sig")).withColumn("card", F.lit(7).cast("long"))
    index = SliceIndex.create(64).insert(changed).upsert(sigs)
    key = lambda df: sorted(map(tuple, df.select("set_id", "card", "slice", "slice_hash").collect()))
    whole = SliceIndex.create(64).insert(sigs)
    assert key(index.rows) == key(whole.rows)
    index.save(str(tmp_path / "ix"), "overwrite")
    assert key(SliceIndex.load(spark, str(tmp_path / "ix")).rows) == key(whole.rows)
    part = SliceIndex.load(spark, str(tmp_path / "ix"), 64, 0.25, least=0.9)
    assert part.rows.select(F.max("slice")).first()[0] < part.grid.n_slices_from(0.9)
    assert "PartitionFilters: [isnotnull(slice_group" in part.rows._jdf.queryExecution().executedPlan().toString()
    asked = part.query(sigs, least=0.9, unordered=True).where("js_lo >= 0.9").count()
    assert asked == SliceIndex.create(64, 0.25).insert(sigs).query(sigs, least=0.9, unordered=True).where("js_lo >= 0.9").count()


def test_exact_pairs_of_two_collections(spark):
    a = {"a1": set("abcd"), "a2": set("xy"), "a3": set("q")}
    b = {"b1": set("abce"), "b2": set("xyz"), "b3": set("mno")}
    df = lambda c: spark.createDataFrame([(s, v) for s, x in c.items() for v in sorted(x) * 2], "set_id string, value string")
    got = {(r.a, r.b): (r.card_a, r.card_b, r.inter) for r in B.exact_pairs(df(a), df(b)).collect()}
    assert got == {(x, y): (len(a[x]), len(b[y]), len(a[x] & b[y])) for x in a for y in b if a[x] & b[y]}
