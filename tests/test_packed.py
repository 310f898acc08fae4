"""Sets that come whole: the findings of round 2 on the grams of documents."""

import random

import pytest
from pyspark.sql import functions as F


@pytest.fixture(scope="module")
def odd(spark):
    """Texts with copies, near copies, an id twice, a missing id, nulls, and grams that nearly all have."""
    rng = random.Random(11)
    common, rows = "a b c d e f g", []
    for i in range(60):
        words = [rng.choice("pqrstuvwxyz") for _ in range(rng.randrange(0, 60))]
        text = " ".join(words) + (" " + common if i % 3 else "")
        near = " ".join(words[:-2] + ["m", "n"]) + " " + common
        rows += [(i, text), (100 + i, text if i % 4 else near), (200 + i, " ".join(words[:15]))]
    rows += [(300 + i, "same words in each of them here") for i in range(9)]
    return spark.createDataFrame([*rows, (5, "another text of the same id"), (None, common), (400, None), (401, ""), (402, "two words")], "doc_id long, text string")


def plain(spark, df):
    from overlapkit.sources.domains import shingle

    sets = {}
    for r in shingle(df, "doc_id", "text", 3, prefix="d").where("set_id is not null").collect():
        sets.setdefault(r.set_id, set()).add(r.value)
    return sets


@pytest.mark.parametrize(("js", "jc"), [(0.9, None), (0.1, None), (0.1, 0.5), (None, 0.8)])
def test_pairs_over_a_threshold_are_those_of_brute_force(spark, odd, js, jc):
    """no pair is lost or added, copies and texts of one id included, and no row is made for each pair and value."""
    from overlapkit.operators.packed import packed, similar_pairs

    sets = plain(spark, odd)
    want = {(a, b, len(x), len(y), len(x & y)) for a, x in sets.items() for b, y in sets.items() if a < b and (js is not None and len(x & y) / len(x | y) > js or jc is not None and len(x & y) / min(len(x), len(y)) > jc)}
    out = similar_pairs(packed(odd, "doc_id", "text", 3, "d"), js, jc)
    assert sorted(tuple(r)[:5] for r in out.collect()) == sorted(want) and len(want) > 30
    assert similar_pairs(packed(odd.limit(0), "doc_id", "text", 3, "d"), js, jc).count() == 0


@pytest.mark.parametrize("sketch", ["minhash", "ooph", "ophr", "oph"])
def test_packed_sketches_are_those_of_the_rows(spark, odd, sketch):
    """the same signatures and sizes, with no shuffle for a collection without repeated ids."""
    from overlapkit.operators import sketches as K
    from overlapkit.operators.packed import packed, sketch_packed
    from overlapkit.sources.domains import shingle

    rows = shingle(odd, "doc_id", "text", 3, prefix="d").where("set_id is not null")
    mine = sketch_packed(packed(odd, "doc_id", "text", 3, "d", "portable"), 64, sketch)
    assert sorted(map(tuple, mine.collect())) == sorted(map(tuple, K.sketch_all(rows, 64, sketch, "portable").collect()))
    once = odd.where("doc_id != 5")
    assert "Exchange" not in sketch_packed(packed(once, "doc_id", "text", 3, "d", "portable"), 64, sketch)._jdf.queryExecution().executedPlan().toString()


def test_near_copies_and_overlaps_of_documents(spark, sf):
    from test_round3 import same_as_sql

    for name in ("near_copy_docs", "exact_doc_overlap", "related_docs"):
        same_as_sql(spark, sf, name)


def test_quality_of_documents_makes_no_pair_below_the_ladder(spark, sf):
    """of the exact pairs only those that a measure counts."""
    from overlapkit import workloads as W

    _, truth = W.held_sets(spark, sf, "docs", "portable", W.LADDER)
    assert truth.agg(F.min("js")).first()[0] > min(W.LADDER)
