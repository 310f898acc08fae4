"""The coupled estimator: similarity and containment together from one score and two cardinalities.

With m and M the smaller and larger cardinality, one unknown alpha fixes the intersection m - alpha
and the union M + alpha. A similarity J gives alpha = (m - J M) / (1 + J), and alpha gives both
containments. No similarity can exceed m / M, so alpha below zero is an overestimate: the bound
correction sets it to zero, which lowers the similarity to m / M and the containments to their caps.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def js_max(x: Column, y: Column) -> Column:
    return F.least(x, y) / F.greatest(x, y)


def jc_max(x: Column, y: Column) -> Column:
    """Largest containment of the first set in the second."""
    return F.least(x, y) / x


def alpha(js: Column, x: Column, y: Column) -> Column:
    return (F.least(x, y) - js * F.greatest(x, y)) / (1 + js)


def estimate_overlap(pairs: DataFrame, js: str = "js_raw", x: str = "card_q", y: str = "card_k") -> DataFrame:
    """Adds alpha_raw, ix, un: what the similarity says before any correction."""
    xx, yy = F.col(x).cast("double"), F.col(y).cast("double")
    out = pairs.withColumn("alpha_raw", alpha(F.col(js), xx, yy))
    return out.withColumns({"ix": F.least(xx, yy) - F.col("alpha_raw"), "un": F.greatest(xx, yy) + F.col("alpha_raw")})


def couple(pairs: DataFrame, js: str = "js_raw", x: str = "card_q", y: str = "card_k", correct: bool = True, slack: float = 0.0) -> DataFrame:
    """Adds js, jc_q, jc_k, corrected to pairs with a similarity and two cardinalities.

    slack loosens the cap by a share of it, for cardinalities that are estimates themselves.
    Where a set is empty all scores are null. One projection, no shuffle.
    """
    xx, yy, j = F.col(x).cast("double"), F.col(y).cast("double"), F.col(js)
    known = (xx > 0) & (yy > 0)
    small, large = F.least(xx, yy), F.greatest(xx, yy)
    a = (small - j * large) / (1 + j)
    least = -small * slack
    over = known & (a < least - 1e-9)
    fixed = F.greatest(a, F.lit(0.0) if not slack else F.when(a < least, F.lit(0.0)).otherwise(a)) if correct else a
    ix = small - fixed
    return pairs.withColumns(
        {
            "js": F.when(known, F.when(over, small / large).otherwise(j) if correct else j),
            "jc_q": F.when(known, ix / xx),
            "jc_k": F.when(known, ix / yy),
            "corrected": (over if correct else F.lit(False)),
        }
    )
