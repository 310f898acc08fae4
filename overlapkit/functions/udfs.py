"""User functions: a MinHash aggregate in pandas, slices as a table function, estimates as SQL functions."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from overlapkit.functions.hashing import P31, coefficients


def minhash_agg(k: int = 64, seed: int = 1):
    """Grouped aggregate: portable MinHash signature of the strings of a group. For small groups."""
    ac = np.array(coefficients(k, seed), np.int64)

    @F.pandas_udf("array<bigint>")
    def agg(values: pd.Series) -> list[int]:
        h = np.array([int(hashlib.md5(v.encode()).hexdigest()[:15], 16) % P31 for v in values.dropna().unique()], np.int64)
        return ((ac[:, :1] * h[None, :] + ac[:, 1:]) % P31).min(1).tolist()

    return agg


@F.udtf(returnType="slice int, part array<bigint>")
class slices_of:  # noqa: N801  (a function's name in SQL)
    """Rows (slice, part): a signature cut into slices of width g."""

    def eval(self, sig: list[int], g: int):
        for i in range(0, len(sig), g):
            yield i // g, list(sig[i : i + g])


def register_sql(spark: SparkSession) -> None:
    """js_bound(x, y), jc_est(js, x, y) and js_est(js, x, y) as temporary SQL functions."""
    spark.sql("create or replace temporary function js_bound(x double, y double) returns double return least(x, y) / greatest(x, y)")
    spark.sql("create or replace temporary function js_est(js double, x double, y double) returns double return least(js, least(x, y) / greatest(x, y))")
    spark.sql("create or replace temporary function jc_est(js double, x double, y double) returns double return (least(x, y) - greatest((least(x, y) - js * greatest(x, y)) / (1 + js), 0)) / x")
