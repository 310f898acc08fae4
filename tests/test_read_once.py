"""Experiments that read their collection once and match its pairs once: F7 and F10 of round 2."""

from pyspark.sql import functions as F
from test_held import cells, odd_sets


def test_one_match_serves_both_cardinalities(spark):
    """pairs matched without cardinalities and scored afterwards are those of the index, also from whole bands."""
    from overlapkit import workloads as W
    from overlapkit.operators import related as R
    from overlapkit.operators.slice_index import SliceIndex

    s = W.sigs(odd_sets(spark)).persist()
    index = SliceIndex.create(W.WIDTH, W.STEP, family="portable")
    names = ["query", "key", "card_q", "card_k", "js_raw", "js"]
    blank = s.withColumn("card", F.lit(1).cast("long"))
    want = R.related_all(s, index.insert(s)).select(names)
    met = index.insert(blank).query(blank, unordered=True).select("query", "key", "js_raw")
    assert cells(W.scored(met, s, "card").select(names)) == cells(want) and want.where("js < js_raw").count() > 0
    over = R.related_over(blank, index, 0.1, raw=True).select("query", "key", "js_raw")
    assert cells(W.scored(over, s, "card").select(names)) == cells(want.where("js_raw > 0.1"))


def test_cardinalities_of_documents(spark, sf, monkeypatch):
    """no pair of documents below the ladder is made, and the errors are those of HLL states."""
    from overlapkit import workloads as W

    least = []
    monkeypatch.setattr(W, "similar_pairs", lambda sets, js, made=W.similar_pairs: least.append(js) or made(sets, js))
    (row,) = W.cardinality_rows(spark, sf, "docs")
    assert least == [min(W.LADDER)] and row.collection == "docs" and 0 < row.card_error_mean < 0.01 and row.card_error_max < 0.1 and row.max_diff < 0.01


def test_pairs_of_postings_are_those_of_the_index(spark, monkeypatch):
    """every pair of slices and of stacks with its score, over several tiles and cuts of them."""
    from overlapkit import workloads as W
    from overlapkit.operators import baselines as B
    from overlapkit.operators import postings as P
    from overlapkit.operators.slice_index import SliceIndex

    monkeypatch.setattr(P, "BLOCK", 11)
    monkeypatch.setattr(P, "MEETINGS", 50)
    names = ["query", "key", "card_q", "card_k", "js_raw"]
    for k in (16, 80):
        s = W.sigs(odd_sets(spark), k=k, family="native").select(F.substring("set_id", 2, 2).cast("long").alias("set_id"), "card", "sig").persist()
        for kind, pairs in ((SliceIndex, P.slice_pairs), (B.StackIndex, P.stack_pairs)):
            index = kind.create(k, 0.05)
            want = cells(index.insert(s).query(s, unordered=True).select(names))
            assert cells(pairs(index, s)) == want and len(want) > 100
            assert pairs(index, s.limit(0)).count() == 0


def test_index_times_read_documents_once(spark, sf, monkeypatch):
    """no arm reads the documents again; every set is indexed."""
    from overlapkit import experiments as X

    seen = []
    monkeypatch.setattr(X, "seconds", lambda df: seen.append({"/stored/" in f for f in df.inputFiles()}) or 1.0)
    rows = X.RUNS["index"](spark, sf).collect()
    assert len(rows) == 16 and seen == [{True}] * 16 and {r.k for r in rows} == {64, 256} and len({r.n for r in rows}) == 2


def test_representatives_shuffle_no_single_signature(spark):
    """those of classes()."""
    from overlapkit import workloads as W
    from overlapkit.operators.slice_index import classes, representatives

    s = W.sigs(odd_sets(spark), k=16)
    twice = s.union(s.where("set_id < 's09'").withColumn("set_id", F.concat(F.lit("t"), "set_id")))
    got = cells(representatives(twice.select("set_id", "card", "sig")))
    assert got == cells(classes(twice)[0].select("set_id", "card", "sig")) and len(got) < twice.count()
