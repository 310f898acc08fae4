"""Slice index: one index for all thresholds, built from slices of signatures.

Bands of every threshold are runs of consecutive slices, as the slice width divides all their rows.
A query joins once on (slice, hash); the slices in which a pair agrees become bits, and the
highest threshold with a band inside these bits is its score. No pass per threshold.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from overlapkit.functions.hashing import join_hash
from overlapkit.operators.lsh import explode_bands
from overlapkit.operators.sketches import merge_raw
from overlapkit.plans.bands import Grid, make_grid
from overlapkit.sources.io import read_index, write_index

SENT_KEYS = 1_000_000  # hashes that are broadcast
WORD = 60  # bits of a word of the match set; bands of 2 to 6 slices never cross its end


@dataclass
class SliceIndex:
    """Rows (set_id, card, slice, slice_hash); cardinality is carried so that queries join once."""

    grid: Grid
    family: str = "native"
    rows: DataFrame | None = None

    @classmethod
    def create(cls, k: int = 64, step: float = 0.05, rows: str = "any", family: str = "native", deltas: tuple[float, ...] | None = None) -> SliceIndex:
        return cls(make_grid(k, step, rows, deltas), family)

    def slices_of(self, sigs: DataFrame) -> DataFrame:
        """Cuts signatures (set_id, card, sig) into slices; narrow."""
        g, n = self.grid.g, self.grid.n_slices
        value = (lambda i: F.element_at(F.col("sig"), i + 1).cast("string") if self.family != "native" else F.element_at(F.col("sig"), i + 1)) if g == 1 else (lambda i: join_hash(F.slice(F.col("sig"), i * g + 1, F.lit(g)), self.family))
        cut = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.struct(i.cast("int").alias("slice"), value(i).alias("slice_hash")))
        return sigs.select("set_id", "card", F.explode(cut).alias("x")).select("set_id", "card", "x.slice", "x.slice_hash").where("slice_hash is not null")

    def insert(self, sigs: DataFrame) -> SliceIndex:
        """A new index that also has sigs, of sets that it does not have yet. Needs no knowledge of sizes; order does not matter."""
        new = self.slices_of(sigs)
        return SliceIndex(self.grid, self.family, new if self.rows is None else self.rows.unionByName(new))

    def upsert(self, sigs: DataFrame) -> SliceIndex:
        """A new index in which the sets of sigs are as in sigs, whether they were there before or not."""
        if self.rows is None:
            return self.insert(sigs)
        kept = self.rows.join(sigs.select("set_id").distinct(), "set_id", "left_anti")
        return SliceIndex(self.grid, self.family, kept.unionByName(self.slices_of(sigs)))

    def save(self, path: str, mode: str = "append") -> None:
        """Writes the rows, partitioned by groups of slices; `append` adds new sets, `overwrite` also compacts."""
        write_index(self.rows, path, mode)

    @classmethod
    def load(cls, spark: SparkSession, path: str, k: int = 64, step: float = 0.05, rows: str = "any", family: str = "native", deltas: tuple[float, ...] | None = None, least: float = 0.0) -> SliceIndex:
        """A saved index of the same settings. Only slices that thresholds from `least` up use are read."""
        grid = make_grid(k, step, rows, deltas)
        return cls(grid, family, read_index(spark, path, (0, grid.n_slices_from(least))).drop("slice_group"))

    def matches(self, queries: DataFrame, unordered: bool = False) -> DataFrame:
        """(query, key, card_q, card_k, w0, w1, ..., n_match): slices in which pairs agree, as bits."""
        q = queries.select(F.col("set_id").alias("query"), F.col("card").alias("card_q"), "slice", "slice_hash")
        k = self.rows.select(F.col("set_id").alias("key"), F.col("card").alias("card_k"), "slice", "slice_hash")
        hit = q.join(k, ["slice", "slice_hash"]).where(F.col("query") < F.col("key") if unordered else F.col("query") != F.col("key"))
        words = [F.bit_or(F.when(F.col("slice") >= w * WORD, F.when(F.col("slice") < (w + 1) * WORD, F.expr(f"shiftleft(1L, slice - {w * WORD})"))).otherwise(F.lit(0).cast("long"))).alias(f"w{w}") for w in range(-(-self.grid.n_slices // WORD))]
        return hit.groupBy("query", "key").agg(F.first("card_q").alias("card_q"), F.first("card_k").alias("card_k"), *[F.coalesce(w, F.lit(0).cast("long")).alias(f"w{i}") for i, w in enumerate(words)], F.count("*").alias("n_match"))

    def best_delta(self, least: float = 0.0) -> Column:
        """Highest threshold with a band inside the match bits; null if there is none.

        A band of several slices is looked for only where as many slices match, which most pairs
        fail at once. Narrow bands are found all together by shifting the bits over each other;
        only wide ones are tried one by one. A threshold with the bands of a higher one is never
        reached and not tried.
        """
        words = range(-(-self.grid.n_slices // WORD))
        part = lambda m, w: f"{(m >> (WORD * w)) & ((1 << WORD) - 1)}L"
        first: dict[tuple[int, ...], float] = {}
        for d, masks in self.grid.masks(least):  # highest first
            first.setdefault(tuple(masks), d)
        tests = []  # one text, parsed once: hundreds of columns made one by one take seconds
        for masks, d in first.items():
            width = masks[0].bit_count()
            if width <= 6:
                starts = sum(m & -m for m in masks)
                hit = " or ".join(f"({' & '.join([f'w{w}', part(starts, w), *[f'shiftrightunsigned(w{w}, {i})' for i in range(1, width)]])}) != 0" for w in words)
            else:
                rows = ", ".join(f"array({', '.join(part(m, w) for w in words)})" for m in masks)
                hit = f"exists(array({rows}), m -> {' and '.join(f'(w{w} & m[{w}]) = m[{w}]' for w in words)})"
            tests.append(f"when n_match >= {width} and ({hit}) then {float(d)!r}D")
        return F.expr(f"case {' '.join(tests)} end") if tests else F.lit(None).cast("double")

    def query(self, sigs: DataFrame, score: str = "grid", least: float = 0.0, unordered: bool = False, any_slice: bool = False) -> DataFrame:
        """(query, key, card_q, card_k, js_raw, js_lo, js_hi, agree) of every pair with a band hit.

        score: `grid` (the threshold reached), `mid` (of its interval), `agree` (share of slices that
        agree; the usual choice in production). any_slice keeps pairs with no band hit as well.
        """
        out = self.matches(self.slices_of(sigs), unordered).withColumn("js_lo", self.best_delta(least))
        ups = dict(zip(self.grid.deltas, (*self.grid.deltas[1:], 1.0)))
        hi = F.expr(f"case {' '.join(f'when js_lo = {float(d)!r}D then {float(u)!r}D' for d, u in ups.items())} end")
        out = out.withColumns({"js_hi": hi, "agree": F.col("n_match") / F.lit(self.grid.n_slices)})
        out = out if any_slice else out.where("js_lo is not null")
        out = out.withColumn("js_raw", {"grid": F.coalesce("js_lo", F.lit(0.0)), "mid": F.coalesce((F.col("js_lo") + F.col("js_hi")) / 2, F.lit(0.0)), "agree": F.col("agree")}[score])
        return out.select("query", "key", "card_q", "card_k", "js_raw", "js_lo", "js_hi", "agree")

    def query_bands(self, sigs: DataFrame, least: float, unordered: bool = False, keys: DataFrame | None = None) -> DataFrame:
        """Candidates of thresholds from `least` up only, joined on whole bands: far fewer accidental
        collisions than on single slices. keys: signatures to ask (those of the queries if not
        given). (query, key, js_raw)."""
        settings = [(i, br) for i, (d, br) in enumerate(zip(self.grid.deltas, self.grid.bands)) if d >= least - 1e-9]
        q = explode_bands(sigs, ("set_id",), settings, self.family).withColumnRenamed("set_id", "query")
        k = explode_bands(sigs if keys is None else keys, ("set_id",), settings, self.family).withColumnRenamed("set_id", "key")
        hit = q.join(k, ["t", "band", "band_hash"]).where(F.col("query") < F.col("key") if unordered else F.col("query") != F.col("key"))
        names = F.array(*[F.lit(d) for d in self.grid.deltas])
        return hit.groupBy("query", "key").agg(F.max("t").alias("t")).select("query", "key", F.element_at(names, F.col("t") + 1).alias("js_raw"))


def grow(old: DataFrame, new: DataFrame, k: int, densify_how: str = "rendezvous") -> DataFrame:
    """(set_id, sig, raw_sig) after more values arrived for some sets: minima merge, then densify."""
    from overlapkit.operators.sketches import densify

    return merge_raw(old, new, k).select("set_id", densify("raw_sig", k, densify_how).alias("sig"), "raw_sig")


def representatives(sigs: DataFrame) -> DataFrame:
    """The representatives of classes(); only signatures whose hash repeats are shuffled."""
    keyed = sigs.select("set_id", "card", "sig", F.xxhash64("sig", "card").alias("class_key"))
    again = keyed.groupBy("class_key").agg(F.count("*").alias("n")).where("n > 1").select("class_key").persist()
    again = F.broadcast(again) if again.count() <= SENT_KEYS else again
    return keyed.join(again, "class_key", "left_anti").select("set_id", "card", "sig").union(classes(keyed.join(again, "class_key", "left_semi").drop("class_key"))[0].select("set_id", "card", "sig"))


def classes(sigs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(representatives, membership): sets of equal signature and cardinality are joined once.

    Tiny domains often have one signature; their pairs are implied by the class and never multiply
    the join.
    """
    keyed = sigs.withColumn("class_key", F.xxhash64("sig", "card"))
    reps = keyed.groupBy("class_key", "card", "sig").agg(F.min("set_id").alias("set_id"), F.count("*").alias("members"))
    member = keyed.select("class_key", "card", "sig", F.col("set_id").alias("member")).join(reps, ["class_key", "card", "sig"]).select("member", F.col("set_id").alias("rep"), "card")
    return reps.select("set_id", "card", "sig", "members"), member
