"""Cases of the findings of round 3."""

import random
import threading

from test_held import cells, odd_sets


def test_signatures_of_few_sets_are_sent_to_the_queries(spark):
    """no shuffle of index rows on slices, where a few hold most; the same pairs."""
    from overlapkit import workloads as W
    from overlapkit.operators import related as R
    from overlapkit.operators.slice_index import SliceIndex

    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        for k in (16, 80):
            with W.stored(W.sigs(odd_sets(spark), k=k)) as s:
                index = SliceIndex.create(k, W.STEP, family="portable")
                want = R.related_all(s, index.insert(s))
                got = R.related_all(W.spread(s), index.insert(W.sent(s, k)))
                assert cells(got) == cells(want) and want.count() > 100
                assert "SortMergeJoin" not in got._jdf.queryExecution().executedPlan().toString()
                assert W.sent(s, W.SENT_PLACES) is s
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_pairs_are_counted_for_all_thresholds_at_once(spark):
    """no row for each pair, threshold and direction."""
    from overlapkit.operators import quality as Q

    rng, ladder = random.Random(9), [0.5, 0.1, 0.9]
    names = [(f"s{i}", f"s{j}") for i in range(9) for j in range(i + 1, 9)]
    pred = {p: (rng.random(), rng.random(), rng.random()) for p in rng.sample(names, 25)}
    true = {p: (rng.random(), rng.random(), rng.random()) for p in rng.sample(names, 25)}
    turned = lambda p, x: (*p, *x) if rng.random() < 0.5 else (p[1], p[0], x[0], x[2], x[1])
    p = spark.createDataFrame([turned(p, x) for p, x in pred.items()], "query string, key string, js double, jc_q double, jc_k double")
    t = spark.createDataFrame([(*p, *x) for p, x in true.items()], "a string, b string, js double, jc_a double, jc_b double")
    for on, kinds in (("js", (0,)), ("jc", (1, 2))):
        q = Q.quality(p, t, ladder, on)
        both = [(pred.get(n, (0, 0, 0))[i], true.get(n, (0, 0, 0))[i]) for n in names for i in kinds]
        want = {d: (sum(x > d and y > d for x, y in both), sum(x > d >= y for x, y in both), sum(y > d >= x for x, y in both)) for d in ladder}
        assert {r.delta: (r.tp, r.fp, r.fn) for r in q.collect()} == want
        assert "explode(" not in q._jdf.queryExecution().optimizedPlan().toString()
        assert Q.quality(p.limit(0), t.limit(0), ladder, on).count() == 0


def held_up(monkeypatch, n):
    """Collections that are read only when all n have been asked for."""
    from overlapkit import workloads as W

    gate = threading.Barrier(n, timeout=60)
    made = dict(W.D.COLLECTIONS)
    monkeypatch.setattr(W.D, "COLLECTIONS", {c: lambda spark, sf, f=f: gate.wait() >= 0 and f(spark, sf) for c, f in made.items()})


def test_containment_measures_its_collections_at_the_same_time(spark, sf, monkeypatch):
    """the rows are those of one collection after another."""
    from overlapkit import workloads as W

    small = ("users_by_day", "props_by_user")
    want = cells(W.containment_arms(spark, sf, small[:1])) + cells(W.containment_arms(spark, sf, small[1:]))
    held_up(monkeypatch, 2)
    assert cells(W.containment_arms(spark, sf, small)) == sorted(want, key=repr)


def test_containment_baseline_measures_its_collections_at_the_same_time(spark, sf, monkeypatch):
    """the rows are those of one collection after another."""
    from overlapkit import workloads as W

    small = ("users_by_day", "props_by_user")
    want = [r for c in small for r in cells(W.containment_baseline(spark, sf, (c,), ladder=[0.5]))]
    held_up(monkeypatch, 2)
    assert cells(W.containment_baseline(spark, sf, small, ladder=[0.5])) == sorted(want, key=repr)


def test_pairs_of_texts_meet_only_at_rare_places_and_hold_no_earlier_shuffle(spark):
    """exact pairs of sets of very different sizes and of values common to most; what the sets were dealt out by can go."""
    from pyspark.sql import functions as F

    from overlapkit.operators.packed import similar_pairs

    rng = random.Random(11)
    sets = {f"d{i:03}": sorted({int(rng.random() ** 3 * 300) + 1 for _ in range(rng.choice((1, 3, 20, 90)))}) for i in range(160)}
    d = spark.createDataFrame([(k, len(v), v) for k, v in sets.items()], "set_id string, card long, h array<long>").select("set_id", "card", F.transform("h", lambda x: x * 1_000_000_007).alias("h"))
    both = [(a, b, len(set(sets[a]) & set(sets[b]))) for a in sets for b in sets if a < b]
    for js, jc in ((0.1, 0.5), (0.3, None), (None, 0.8), (0.9, None), (0.5, 0.5), (0.25, 0.75)):
        out = similar_pairs(d, js, jc)
        want = [(a, b, n) for a, b, n in both if js is not None and n / (len(sets[a]) + len(sets[b]) - n) > js or jc is not None and n / min(len(sets[a]), len(sets[b])) > jc]
        assert sorted((r.a, r.b, r.inter) for r in out.collect()) == want and want
        plan = out._jdf.queryExecution().optimizedPlan().toString()
        assert "FlatMapGroupsInArrow" not in plan and "least(p#" in plan


def test_cardinalities_of_all_collections_are_measured_at_the_same_time(spark, sf, monkeypatch):
    """F3"""
    from overlapkit import workloads as W

    gate = threading.Barrier(5, timeout=60)
    monkeypatch.setattr(W, "cardinality_rows", lambda spark, sf, c: gate.wait() >= 0 and [(c, *[0.0] * 7)])
    assert [r.collection for r in W.workload_cardinality(spark, sf).collect()] == [*W.CORPORA, "parts_nested", "props_by_user"]


def test_packed_texts_are_not_stored(spark, sf, monkeypatch):
    """hashes of a text take as much disk as the text; they are held in memory, once."""
    from overlapkit import workloads as W

    seen = []
    monkeypatch.setattr(W, "stored", lambda df, made=W.stored: seen.append(df.columns) or made(df))
    rows = W.similarity_arms(spark, sf, ("docs",), family="portable", ladder=[0.5]).collect()
    assert len(rows) == 12 and not any("h" in c for c in seen) and len(seen) == 5


def test_sensitivity_of_documents_holds_no_packed_texts(spark, sf):
    """signatures and exact pairs stay, the sets they were made of go."""
    from overlapkit import workloads as W

    s, truth = W.held_sets(spark, sf, "docs", "portable", W.LADDER)
    for df in (s, truth):
        assert "InMemoryRelation" not in df._jdf.queryExecution().optimizedPlan().toString() and df.count() > 10
