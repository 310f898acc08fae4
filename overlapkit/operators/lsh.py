"""Banding of sketches for one threshold, and pairs that share a band."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.functions.hashing import join_hash
from overlapkit.plans.bands import choose_bands


def lsh_bands(sigs: DataFrame, b: int, r: int, family: str = "native") -> DataFrame:
    """(set_id, band, band_hash): b rows a set, narrow. Sketches that are too short lack bands."""
    bands = F.transform(F.sequence(F.lit(0), F.lit(b - 1)), lambda j: F.struct(j.cast("int").alias("band"), join_hash(F.slice(F.col("sig"), j * r + 1, F.lit(r)), family).alias("band_hash"), F.size(F.slice(F.col("sig"), j * r + 1, F.lit(r))).alias("n")))
    return sigs.select("set_id", F.explode(bands).alias("x")).where(F.col("x.n") == r).select("set_id", "x.band", "x.band_hash")


def explode_bands(sigs: DataFrame, keep: tuple[str, ...], settings: list[tuple[int, tuple[int, int]]], family: str = "native") -> DataFrame:
    """(*keep, t, band, band_hash) of the bands of many thresholds (t, (bands, rows)); narrow.

    One lambda over a constant list of bands, given as text: the generated code does not grow with their number, and no call is made for each.
    """
    bands = F.expr(f"array({', '.join(f"named_struct('t', {t}, 'band', {j}, 'start', {j * r + 1}, 'r', {r})" for t, (b, r) in settings for j in range(b))})")
    bands = F.filter(bands, lambda x: x.start + x.r <= F.size("sig") + 1)  # sketches that are too short lack bands
    cut = F.transform(bands, lambda x: F.struct(x.t.alias("t"), x.band.alias("band"), join_hash(F.slice(F.col("sig"), x.start, x.r), family).alias("band_hash")))
    return sigs.select(*keep, F.explode(cut).alias("x")).select(*keep, "x.*")


def lsh_candidates(queries: DataFrame, index: DataFrame, unordered: bool = False) -> DataFrame:
    """Distinct (query, key) that share a band; unordered: each pair of one collection once."""
    q = queries.select(F.col("set_id").alias("query"), "band", "band_hash")
    k = index.select(F.col("set_id").alias("key"), "band", "band_hash")
    pairs = q.join(k, ["band", "band_hash"])
    return pairs.where(F.col("query") < F.col("key") if unordered else F.col("query") != F.col("key")).select("query", "key").distinct()


def lsh_pairs(sigs: DataFrame, delta: float, k: int, family: str = "native") -> DataFrame:
    """All pairs of a collection that one index for the threshold delta reports."""
    b, r = choose_bands(k, delta)
    bands = lsh_bands(sigs, b, r, family)
    return lsh_candidates(bands, bands, unordered=True)
