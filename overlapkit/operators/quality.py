"""Accuracy measures of predicted pairs against exact ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.plans.bands import index_cost  # noqa: F401  (a cost measure, named here with the others)


def _prf(counts: DataFrame, keys: list[str]) -> DataFrame:
    tp, fp, fn = (F.col(c).cast("double") for c in ("tp", "fp", "fn"))
    precision = F.when(tp + fp > 0, tp / F.when(tp + fp > 0, tp + fp)).when(tp + fn == 0, F.lit(1.0))
    recall = F.when(tp + fn > 0, tp / F.when(tp + fn > 0, tp + fn))
    f = F.when(2 * tp + fp + fn > 0, 2 * tp / F.when(2 * tp + fp + fn > 0, 2 * tp + fp + fn)).otherwise(1.0)
    return counts.select(*keys, "tp", "fp", "fn", precision.alias("precision"), recall.alias("recall"), f.alias("f"))


def _ladder(both: DataFrame, thresholds: list[float]) -> DataFrame:
    """(delta, tp, fp, fn); each pair is looked at once for all thresholds. Without pairs there are no rows."""
    return _counts(both, [("coalesce(pred, 0D)", "coalesce(`true`, 0D)")], thresholds)


def _counts(both: DataFrame, scores: list[tuple[str, str]], thresholds: list[float]) -> DataFrame:
    """_ladder of rows that have several (pred, true)."""
    kinds = {"tp": "{p} > {d} and {t} > {d}", "fp": "{p} > {d} and not {t} > {d}", "fn": "not {p} > {d} and {t} > {d}"}
    deltas = sorted({float(d) for d in thresholds})
    n = [F.expr(f"{' + '.join(f'count_if({test.format(p=p, t=t, d=f'{d!r}D')})' for p, t in scores)} as {kind}{i}") for i, d in enumerate(deltas) for kind, test in kinds.items()]
    rows = ", ".join(f"named_struct('delta', {d!r}D, 'tp', tp{i}, 'fp', fp{i}, 'fn', fn{i})" for i, d in enumerate(deltas))
    return both.agg(F.count("*").alias("n"), *n).where("n > 0").selectExpr(f"inline(array({rows}))")


def paired(pred: DataFrame, truth: DataFrame, on: str = "js", score: str | None = None) -> DataFrame:
    """(a, b, pred, true): full outer join; `js` unordered, `jc` once for each direction."""
    if on == "js":
        p = pred.select(F.least("query", "key").alias("a"), F.greatest("query", "key").alias("b"), F.col(score or "js").alias("pred"))
        t = truth.select("a", "b", F.col("js").alias("true"))
    else:
        p = pred.select(F.col("query").alias("a"), F.col("key").alias("b"), F.col("jc_q").alias("pred")).union(pred.select("key", "query", "jc_k"))
        t = truth.select("a", "b", F.col("jc_a").alias("true")).union(truth.select("b", "a", "jc_b"))
    return p.join(t, ["a", "b"], "full_outer")


def quality(pred: DataFrame, truth: DataFrame, thresholds: list[float], on: str = "js", score: str | None = None) -> DataFrame:
    """(delta, tp, fp, fn, precision, recall, f). pred has unordered pairs (query, key, js, jc_q, jc_k)."""
    if on == "js":
        return _prf(_ladder(paired(pred, truth, on, score), thresholds), ["delta"])
    flip = F.col("query") > F.col("key")  # a pair is joined once, with its two containments
    p = pred.select(F.least("query", "key").alias("a"), F.greatest("query", "key").alias("b"), F.when(flip, F.col("jc_k")).otherwise(F.col("jc_q")).alias("p_a"), F.when(flip, F.col("jc_q")).otherwise(F.col("jc_k")).alias("p_b"))
    t = truth.select("a", "b", F.col("jc_a").alias("t_a"), F.col("jc_b").alias("t_b"))
    both = p.join(t, ["a", "b"], "full_outer")
    return _prf(_counts(both, [(f"coalesce(p_{x}, 0D)", f"coalesce(t_{x}, 0D)") for x in "ab"], thresholds), ["delta"])


def impactful(pairs: DataFrame, truth: DataFrame, thresholds: list[float]) -> DataFrame:
    """(delta, n_corrected, n_impactful, n_true, ratio): corrections used at all, and those that remove a false positive at delta."""
    p = pairs.select(F.least("query", "key").alias("a"), F.greatest("query", "key").alias("b"), "js_raw", "js")
    both = p.join(truth.select("a", "b", F.col("js").alias("true")), ["a", "b"], "full_outer").withColumn("delta", F.explode(F.array(*[F.lit(float(t)) for t in thresholds])))
    d, t = F.col("delta"), F.coalesce("true", F.lit(0.0))
    out = both.groupBy("delta").agg(F.count_if(F.col("js") < F.col("js_raw")).alias("n_corrected"), F.count_if((F.col("js_raw") > d) & (F.col("js") <= d) & (t <= d)).alias("n_impactful"), F.count_if(t > d).alias("n_true"))
    return out.select("*", F.when(F.col("n_true") > 0, F.col("n_impactful") / F.when(F.col("n_true") > 0, F.col("n_true"))).alias("ratio"))


def score_error(pred: DataFrame, truth: DataFrame, on: str = "js") -> DataFrame:
    """(n, mae, rmse, bias) over predicted pairs."""
    e = paired(pred, truth, on).where("pred is not null").select((F.col("pred") - F.coalesce("true", F.lit(0.0))).alias("e"))
    return e.agg(F.count("*").alias("n"), F.avg(F.abs("e")).alias("mae"), F.sqrt(F.avg(F.col("e") * F.col("e"))).alias("rmse"), F.avg("e").alias("bias"))


def candidate_stats(pairs: DataFrame, n_sets: int) -> DataFrame:
    """(n_candidates, selectivity): the cost of scoring is linear in them."""
    return pairs.agg(F.count("*").alias("n_candidates")).select("n_candidates", (F.col("n_candidates") / (n_sets * (n_sets - 1) / 2)).alias("selectivity"))


def index_stats(rows: DataFrame) -> DataFrame:
    """(n_rows, n_tables, n_sets) of stored slices or bands."""
    tables = F.count_distinct("slice") if "slice" in rows.columns else F.count_distinct("t", "band")
    return rows.agg(F.count("*").alias("n_rows"), tables.alias("n_tables"), F.count_distinct("set_id").alias("n_sets"))


def cardinality_impact(exact_f: DataFrame, hll_f: DataFrame) -> DataFrame:
    """(max_diff, mean_diff, p25, p50, p75) of |F with exact - F with estimated cardinalities|."""
    d = exact_f.select("delta", F.col("f").alias("fe")).join(hll_f.select("delta", F.col("f").alias("fh")), "delta").select(F.abs(F.col("fe") - F.col("fh")).alias("d"))
    return d.agg(F.max("d").alias("max_diff"), F.avg("d").alias("mean_diff"), *[F.expr(f"percentile(d, {q})").alias(n) for q, n in ((0.25, "p25"), (0.5, "p50"), (0.75, "p75"))])
