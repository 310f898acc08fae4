"""Related sets: candidates of an index with both scores, thresholds, top-k, verification, discovery."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from overlapkit.operators.baselines import names_of, shared_counts
from overlapkit.operators.estimator import couple
from overlapkit.operators.sketches import sketch_all
from overlapkit.operators.slice_index import WORD, SliceIndex, classes


def apply_thresholds(pairs: DataFrame, js_threshold: float | None = None, jc_threshold: float | None = None, mode: str = "any", jc_side: str = "either") -> DataFrame:
    """Strictly greater; a threshold that is None is not used; mode `any` or `all` of those that are."""
    side = {"query": F.col("jc_q"), "candidate": F.col("jc_k"), "either": F.greatest("jc_q", "jc_k")}[jc_side]
    tests = [c > t for c, t in ((F.col("js"), js_threshold), (side, jc_threshold)) if t is not None]
    if not tests:
        return pairs
    test = tests[0]
    for t in tests[1:]:
        test = (test | t) if mode == "any" else (test & t)
    return pairs.where(test)


def related(queries: DataFrame, index: SliceIndex, js_threshold: float | None = None, jc_threshold: float | None = None, score: str = "grid", correct: bool = True, mode: str = "any", jc_side: str = "either", unordered: bool = False, any_slice: bool = False) -> DataFrame:
    """(query, key, card_q, card_k, js_raw, js, jc_q, jc_k, corrected, js_lo, js_hi) of each query.

    A similarity threshold alone lets the ladder stop there; a containment threshold never prunes
    it, since small sets inside large ones have low similarity.
    """
    least = js_threshold if js_threshold is not None and jc_threshold is None and score == "grid" else 0.0
    hits = index.query(queries, score, least, unordered, any_slice)
    return apply_thresholds(couple(hits, correct=correct), js_threshold, jc_threshold, mode, jc_side)


def related_all(sigs: DataFrame, index: SliceIndex, **options) -> DataFrame:
    """Every unordered pair of the collection once."""
    return related(sigs, index, unordered=True, **options)


def least_bands(index: SliceIndex, above: float) -> list[tuple[int, int]]:
    """(first place, places) of the bands of thresholds over `above` that hold no other: a pair that shares any band shares one of these."""
    spans = {(j * r, r) for d, (b, r) in zip(index.grid.deltas, index.grid.bands) if d > above for j in range(b)}
    inside = lambda x, y: x != y and y[0] >= x[0] and y[0] + y[1] <= x[0] + x[1]
    return sorted(x for x in spans if not any(inside(x, y) for y in spans))


def related_over(sigs: DataFrame, index: SliceIndex, js_threshold: float, raw: bool = False) -> DataFrame:
    """related_all of the same settings (score grid) for pairs with js (raw: js_raw) over a threshold, joined on whole bands.

    Thresholds at or below js_threshold cannot give such a pair. Sets of equal signature and size are joined once; pairs that share a
    band are compared place by place, so single slices that agree by accident make no row. index has the settings and no rows.
    """
    reps, member = classes(sigs)
    reps = reps.select("set_id", "card", "sig").persist()
    g, n = index.grid.g, index.grid.n_slices
    spans = F.array(*[F.struct(F.lit(i + 1).alias("start"), F.lit(r).alias("r")) for i, r in least_bands(index, js_threshold)])
    keys = reps.select("set_id", F.explode(F.transform(spans, lambda x: F.xxhash64(x.start, x.r, F.slice("sig", x.start, x.r)))).alias("band"))
    met = keys.withColumnRenamed("set_id", "query").join(keys.withColumnRenamed("set_id", "key"), "band").where("query < key").select("query", "key").distinct()
    side = lambda name, c: reps.select(F.col("set_id").alias(name), F.col("card").alias(f"card_{c}"), F.col("sig").alias(f"sig_{c}"))
    both = met.join(side("query", "q"), "query").join(side("key", "k"), "key")
    words = [f"w{w}" for w in range(-(-n // WORD))]

    def matched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            q, k = (c.flatten().to_numpy().reshape(b.num_rows, -1)[:, : n * g] for c in b.columns[4:])
            same = (q == k).reshape(b.num_rows, n, g).all(2)
            bits = [(same[:, i : i + WORD] << np.arange(len(same[0, i : i + WORD]))).sum(1) if b.num_rows else np.zeros(0, np.int64) for i in range(0, n, WORD)]
            yield pa.RecordBatch.from_arrays([*b.columns[:4], *[pa.array(x.astype(np.int64)) for x in bits], pa.array(same.sum(1))], ["query", "key", "card_q", "card_k", *words, "n_match"])

    both = both.select("query", "key", "card_q", "card_k", "sig_q", "sig_k").mapInArrow(matched, f"query string, key string, card_q long, card_k long, {', '.join(f'{w} long' for w in words)}, n_match long")
    found = both.withColumn("js_raw", index.best_delta()).where(F.col("js_raw") > js_threshold)
    pairs = apply_thresholds(couple(found.select("query", "key", "card_q", "card_k", "js_raw")), None if raw else js_threshold)
    return expand_classes(pairs, member, js_threshold)


def related_topk(pairs: DataFrame, k: int, by: str = "jc_q") -> DataFrame:
    """The k best keys of each query; ties by key."""
    return pairs.withColumn("rank", F.row_number().over(W.partitionBy("query").orderBy(F.desc(by), "key"))).where(F.col("rank") <= k)


def related_classes(sigs: DataFrame, index: SliceIndex, **options) -> tuple[DataFrame, DataFrame]:
    """(pairs of class representatives, membership): sets of equal signature and cardinality are joined once.

    index has the settings and no rows. However many sets share a slice because they are equal (flags, tiny
    domains), the join sees one of them. Membership is (member, rep) of every set.
    """
    reps, member = classes(sigs)
    return related_all(reps, index.insert(reps), **options), member


def expand_classes(pairs: DataFrame, member: DataFrame, js_threshold: float | None = None, jc_threshold: float | None = None, mode: str = "any", jc_side: str = "either") -> DataFrame:
    """Every unordered pair of sets that pairs of representatives stand for, and those inside classes.

    The output is as large as the pairs are many; related_classes() alone stays small.
    """
    m = member.select(F.col("member").alias("x"), F.col("rep").alias("query")), member.select(F.col("member").alias("y"), F.col("rep").alias("key"))
    flip = F.col("x") > F.col("y")
    both = pairs.join(m[0], "query").join(m[1], "key").drop("query", "key")
    swap = {"card_q": "card_k", "card_k": "card_q", "jc_q": "jc_k", "jc_k": "jc_q"}
    across = both.select(F.least("x", "y").alias("query"), F.greatest("x", "y").alias("key"), *[F.when(flip, F.col(swap[c])).otherwise(F.col(c)).alias(c) if c in swap else F.col(c) for c in both.columns if c not in ("x", "y")])
    size = member.groupBy("rep").agg(F.count("*").alias("n"), F.first("card").alias("card")).where("n > 1")
    inside = member.select(F.col("member").alias("query"), "rep").join(size, "rep").join(member.select(F.col("member").alias("key"), "rep"), "rep").where("query < key")
    one = F.lit(1.0)
    inside = apply_thresholds(inside.select("query", "key", F.col("card").alias("card_q"), F.col("card").alias("card_k"), *[one.alias(c) for c in ("js_raw", "js", "jc_q", "jc_k")], F.lit(False).alias("corrected")), js_threshold, jc_threshold, mode, jc_side)
    shared = [c for c in inside.columns]
    return across.select(*shared).unionByName(inside)


def pipeline(domains: DataFrame, sketch: str = "ooph", k: int = 64, step: float = 0.05, family: str = "native", card: str = "hll", **options) -> tuple[DataFrame, DataFrame]:
    """All pairs of a collection in one call: sketch, index, query, estimate, correct.

    (pairs of class representatives, membership); expand_classes() gives the pairs of all sets. Cardinalities
    come from the sketching pass unless card is "exact".
    """
    sigs = sketch_all(domains, k, sketch, family, card)
    return related_classes(sigs, SliceIndex.create(k, step, family=family), **options)


def _true_scores(n: DataFrame) -> DataFrame:
    i = F.col("inter")
    return n.select("query", "key", "card_q", "card_k", "inter", (i / (F.col("card_q") + F.col("card_k") - i)).alias("js"), (i / F.col("card_q")).alias("jc_q"), (i / F.col("card_k")).alias("jc_k"))


def verify_exact(pairs: DataFrame, domains: DataFrame, js_threshold: float | None = None, jc_threshold: float | None = None) -> DataFrame:
    """Pairs with their true scores; only values of candidate sets are read again.

    Where the pairs are of few sets (baselines.FEW_SETS), all their shared values are counted and the pairs looked up. Else pairs and domains
    are read once: a value meets each pair of its set, and what both sides of a pair have is counted where the two meet.
    """
    pairs = pairs.select("query", "key").distinct().persist()  # asked for its sets, then for its scores
    names = names_of(pairs.select(F.col("query").alias("set_id")).union(pairs.select("key")))
    if names:
        every = shared_counts(domains, names).persist()
        size = every.where("a = b")
        out = pairs.withColumns({"a": F.least("query", "key"), "b": F.greatest("query", "key")})
        out = out.join(size.select(F.col("a").alias("query"), F.col("inter").alias("card_q")), "query", "left").join(size.select(F.col("a").alias("key"), F.col("inter").alias("card_k")), "key", "left")
        out = out.join(every, ["a", "b"], "left").fillna(0, ["card_q", "card_k", "inter"]).where("card_q + card_k > 0")
        return apply_thresholds(_true_scores(out), js_threshold, jc_threshold)
    sides = F.array(F.struct(F.col("query").alias("set_id"), F.lit(1).alias("side")), F.struct(F.col("key").alias("set_id"), F.lit(2).alias("side")))
    asked = pairs.select("query", "key").distinct().select("query", "key", F.explode(sides).alias("x")).select("query", "key", "x.*")
    met = domains.select("set_id", "value").join(asked, "set_id").groupBy("query", "key", "value").agg(F.bit_or("side").alias("sides"))
    n = met.groupBy("query", "key").agg(F.count_if(F.col("sides") != 2).alias("card_q"), F.count_if(F.col("sides") != 1).alias("card_k"), F.count_if(F.col("sides") == 3).alias("inter"))
    return apply_thresholds(_true_scores(n), js_threshold, jc_threshold)


def find_inclusions(pairs: DataFrame, rows: DataFrame, jc: float = 0.9, key_uniqueness: float = 0.99) -> DataFrame:
    """Likely foreign keys: the query lies in the key, whose column is nearly unique.

    pairs are unordered, rows is (set_id, n_rows). (fk, pk, jc).
    """
    both = pairs.select(F.col("query").alias("fk"), F.col("key").alias("pk"), F.col("jc_q").alias("jc"), F.col("card_k").alias("card")).union(pairs.select("key", "query", "jc_k", "card_q"))
    unique = both.join(rows, F.col("pk") == F.col("set_id")).where(F.col("card") >= key_uniqueness * F.col("n_rows"))
    return unique.where(F.col("jc") >= jc).select("fk", "pk", "jc")


def find_duplicates(pairs: DataFrame, js: float = 0.9) -> DataFrame:
    return pairs.where(F.col("js") > js)


def table_affinity(pairs: DataFrame) -> DataFrame:
    """Column matches rolled up to tables: (table_a, table_b, n_pairs, max_js, avg_js)."""
    t = lambda c: F.split_part(F.col(c), F.lit("."), F.lit(1))
    return pairs.select(F.least(t("query"), t("key")).alias("table_a"), F.greatest(t("query"), t("key")).alias("table_b"), "js").where("table_a != table_b").groupBy("table_a", "table_b").agg(F.count("*").alias("n_pairs"), F.max("js").alias("max_js"), F.avg("js").alias("avg_js"))
