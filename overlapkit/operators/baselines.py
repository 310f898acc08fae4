"""What the slice index is compared with: an index per threshold, size-partitioned containment LSH,
asymmetric padding, and exact all-pairs."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from overlapkit.functions.hashing import h60, join_hash
from overlapkit.operators.lsh import explode_bands
from overlapkit.plans.bands import Grid, choose_bands, make_grid


SENT_VALUES = 1_000_000  # rows of a side that exact_pairs broadcasts
FEW_SETS = 2048  # sets whose pairs are counted by who has a value, as bits
BITS, CHUNK = 62, 1024  # bits of a word, kinds of values multiplied at once


@dataclass
class StackIndex:
    """One banded index for each threshold; the highest that reports a pair gives its score."""

    grid: Grid
    family: str = "native"
    rows: DataFrame | None = None

    @classmethod
    def create(cls, k: int = 64, step: float = 0.05, rows: str = "any", family: str = "native") -> StackIndex:
        return cls(make_grid(k, step, rows), family)

    def bands_of(self, sigs: DataFrame) -> DataFrame:
        """(set_id, card, t, band, band_hash): as many rows a set as all thresholds have bands."""
        return explode_bands(sigs, ("set_id", "card"), list(enumerate(self.grid.bands)), self.family)

    def insert(self, sigs: DataFrame) -> StackIndex:
        new = self.bands_of(sigs)
        return StackIndex(self.grid, self.family, new if self.rows is None else self.rows.unionByName(new))

    def query(self, sigs: DataFrame, unordered: bool = False) -> DataFrame:
        """(query, key, card_q, card_k, js_raw)."""
        q = self.bands_of(sigs).select(F.col("set_id").alias("query"), F.col("card").alias("card_q"), "t", "band", "band_hash")
        k = self.rows.select(F.col("set_id").alias("key"), F.col("card").alias("card_k"), "t", "band", "band_hash")
        hit = q.join(k, ["t", "band", "band_hash"]).where(F.col("query") < F.col("key") if unordered else F.col("query") != F.col("key"))
        names = F.array(*[F.lit(d) for d in self.grid.deltas])
        return hit.groupBy("query", "key").agg(F.first("card_q").alias("card_q"), F.first("card_k").alias("card_k"), F.max("t").alias("t")).select("query", "key", "card_q", "card_k", F.element_at(names, F.col("t") + 1).alias("js_raw"))


@dataclass
class SizePartLSH:
    """Containment LSH over parts of sets of like size.

    Part bounds are frozen when the index is created. Within a part whose largest set has u
    values, a containment t of a query of q values means a similarity of at least
    t / (u / q + 1 - t), for which bands are chosen.
    """

    k: int
    uppers: tuple[int, ...]  # largest cardinality of each part, ascending
    family: str = "native"
    rows: DataFrame | None = None

    @classmethod
    def create(cls, sigs: DataFrame, k: int = 64, parts: int = 8, family: str = "native") -> SizePartLSH:
        """Equal-depth parts of the sets that are there now."""
        n = sigs.count()
        ends = [p * (n // parts) + min(p, n % parts) for p in range(1, parts + 1)]  # places of the last set of each part, by size
        cut = sigs.agg(*[F.expr(f"percentile_disc({(e - 0.5) / n}) within group (order by card)") for e in ends if e]).first() if n else ()
        return cls(k, tuple(sorted({int(u) for u in cut})), family, sigs.select("set_id", "card", "sig"))

    def part_of(self, card: Column) -> Column:
        """Number of the first part that takes the cardinality; larger sets go to the last."""
        out = F.lit(len(self.uppers) - 1)
        for i in range(len(self.uppers) - 2, -1, -1):
            out = F.when(card <= self.uppers[i], F.lit(i)).otherwise(out)
        return out

    def insert(self, sigs: DataFrame) -> SizePartLSH:
        """Late sets go to the frozen parts, which no longer fit their sizes."""
        return SizePartLSH(self.k, self.uppers, self.family, self.rows.unionByName(sigs.select("set_id", "card", "sig")))

    def rebuild(self, parts: int = 8) -> SizePartLSH:
        return SizePartLSH.create(self.rows, self.k, parts, self.family)

    def similarity_for(self, q: Column, part: int, jc: float) -> Column:
        return F.lit(jc) / (F.lit(float(self.uppers[part])) / q + 1 - F.lit(jc))

    def query(self, sigs: DataFrame, jc: float, levels: int = 20) -> DataFrame:
        """(query, key) with a band hit in some part at the threshold that jc means there."""
        settings = [choose_bands(self.k, (i + 0.5) / levels) for i in range(levels)]
        widths = sorted({r for _, r in settings})
        parts = F.explode(F.array(*[F.struct(F.lit(p).alias("part"), self.similarity_for(F.col("card").cast("double"), p, jc).alias("s")) for p in range(len(self.uppers))]))
        level = F.least(F.floor(F.col("x.s") * levels), F.lit(levels - 1)).cast("int") + 1
        pick = lambda i: F.element_at(F.array(*[F.lit(br[i]) for br in settings]), level)
        asked = sigs.select(F.col("set_id").alias("query"), "sig", "card", parts.alias("x")).select("query", "sig", "x.part", pick(0).alias("b"), pick(1).alias("r"))
        own = self.rows.select(F.col("set_id").alias("key"), "sig", self.part_of(F.col("card")).alias("part"), F.explode(F.array(*[F.lit(r) for r in widths])).alias("r")).withColumn("b", F.floor(F.lit(self.k) / F.col("r")).cast("int"))
        hit = self._bands(asked, "query").join(self._bands(own, "key"), ["part", "r", "band", "band_hash"])
        return hit.where("query != key").select("query", "key").distinct()

    def _bands(self, rows: DataFrame, name: str) -> DataFrame:
        """(name, part, r, band, band_hash): bands of each row's own number and width; one pass."""
        each = F.transform(F.sequence(F.lit(0), F.col("b") - 1), lambda j: F.struct(j.alias("band"), join_hash(F.slice(F.col("sig"), j * F.col("r") + 1, F.col("r")), self.family).alias("band_hash")))
        return rows.select(name, "part", "r", F.explode(each).alias("y")).select(name, "part", "r", "y.*")


def asym_minhash(sigs: DataFrame, max_card: int, k: int) -> DataFrame:
    """Signatures padded to one size: each place takes the least of max_card - card virtual draws too.

    The least of n uniform draws over p values is p (1 - (1 - u)^(1/n)) for a uniform u, fixed by
    the set and the place, so no draw is made one by one.
    """
    p = float((1 << 31) - 1)
    u = lambda i: (F.pmod(h60(F.concat_ws(":", F.lit("pad"), F.col("set_id"), i.cast("string"))), F.lit(1 << 30)) + 0.5) / float(1 << 30)
    n = F.greatest(F.lit(max_card) - F.col("card"), F.lit(0))
    draw = lambda i: F.floor(F.lit(p) * (1 - F.pow(1 - u(i), 1.0 / F.greatest(n, F.lit(1))))).cast("bigint")
    padded = F.transform(F.col("sig"), lambda x, i: F.when(n > 0, F.least(x, draw(i))).otherwise(x))
    return sigs.select("set_id", "card", padded.alias("sig"))


def short(value: Column) -> Column:
    """A value, or of a long one its SHA-256: what is dealt out to compare whole texts; no value is another's sign, as signs are long."""
    return F.when(F.octet_length(value) > 64, F.concat(F.lit("#"), F.sha2(value, 256))).otherwise(value)


def names_of(domains: DataFrame) -> list[str] | None:
    """The sets of a small collection in order, None if they are more than FEW_SETS."""
    names = [r[0] for r in domains.select("set_id").distinct().limit(FEW_SETS + 1).collect()]
    return sorted(names) if len(names) <= FEW_SETS else None


def shared_counts(domains: DataFrame, names: list[str]) -> DataFrame:
    """(a, b, inter) of every pair a <= b of few sets with a common value; a = b gives the set's size.

    A value becomes the bits of the sets that have it; values of equal bits are counted and then stand
    for each other, so no pair is made for each value.
    """
    spark = domains.sparkSession
    known = spark.createDataFrame([(n, i // BITS, 1 << i % BITS) for i, n in enumerate(names)], "set_id string, word int, bit long")
    had = domains.join(F.broadcast(known), "set_id").select(short(F.col("value")).alias("value"), "word", "bit")
    if len(names) <= BITS:
        kinds = had.groupBy("value").agg(F.bit_or("bit").alias("bits")).groupBy("bits").agg(F.count("*").alias("n")).select(F.array(F.struct(F.lit(0).alias("word"), "bits")).alias("kind"), "n")
    else:
        words = had.groupBy("value", "word").agg(F.bit_or("bit").alias("bits"))
        kinds = words.groupBy("value").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("kind")).groupBy("kind").agg(F.count("*").alias("n"))
    size = len(names)

    def multiply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((size, size))
        for b in batches:
            for at in range(0, b.num_rows, CHUNK):
                kind, n = b.column(0).slice(at, CHUNK), b.column(1).slice(at, CHUNK).to_numpy()
                flat = kind.flatten()
                row, word, bits = np.repeat(np.arange(len(kind)), kind.value_lengths().to_numpy()), flat.field("word").to_numpy(), flat.field("bits").to_numpy()
                has = np.zeros((len(kind), size))
                for i in range(BITS):
                    on = (bits >> i) & 1 == 1
                    has[row[on], word[on] * BITS + i] = 1
                total += has.T @ (has * n[:, None])
        i, j = np.nonzero(np.triu(total))
        yield pa.RecordBatch.from_arrays([pa.array(i, pa.int32()), pa.array(j, pa.int32()), pa.array(total[i, j].astype(np.int64))], ["i", "j", "inter"])

    n = kinds.select("kind", "n").mapInArrow(multiply, "i int, j int, inter long").groupBy("i", "j").agg(F.sum("inter").alias("inter"))
    numbers = spark.createDataFrame(list(enumerate(names)), "i int, a string")
    return n.join(F.broadcast(numbers), "i").join(F.broadcast(numbers.toDF("j", "b")), "j").select("a", "b", "inter")


def with_scores(n: DataFrame) -> DataFrame:
    return n.select("a", "b", "card_a", "card_b", "inter", (F.col("inter") / (F.col("card_a") + F.col("card_b") - F.col("inter"))).alias("js"), (F.col("inter") / F.col("card_a")).alias("jc_a"), (F.col("inter") / F.col("card_b")).alias("jc_b"))


def exact_pairs(domains: DataFrame, other: DataFrame | None = None, few: bool | None = None) -> DataFrame:
    """(a, b, card_a, card_b, inter, js, jc_a, jc_b) of every pair with a common value.

    Pairs of up to FEW_SETS sets are counted by shared_counts (few: False if the sets are known to be more, which
    saves counting them). Else, and with another collection, an inverted list: sets are joined on the values they share, never set by set. Values shared by
    many sets are the cost; AQE splits their partitions. With another collection, its values are first cut to
    those that domains have, and only the sets that are met are counted; both by broadcast where the small
    side's number of rows is checked to be at most SENT_VALUES.
    """
    names = names_of(domains) if other is None and few is not False else None
    if names:
        every = shared_counts(domains, names).persist()  # at most FEW_SETS squared rows
        size = every.where("a = b")
        n = every.where("a < b").join(F.broadcast(size.select("a", F.col("inter").alias("card_a"))), "a").join(F.broadcast(size.select("b", F.col("inter").alias("card_b"))), "b")
        return with_scores(n)
    left = domains.distinct()
    ca = left.groupBy("set_id").agg(F.count("*").alias("card"))
    if other is None:
        right, cb = left, ca
    else:
        asked = left.select("value").distinct().persist()
        small = asked.count() <= SENT_VALUES
        right = other.join(F.broadcast(asked) if small else asked, "value", "left_semi").select("set_id", "value").distinct().persist()
        met = right.select("set_id").distinct()
        met = F.broadcast(met) if small and met.count() <= SENT_VALUES else met
        cb = other.join(met, "set_id", "left_semi").groupBy("set_id").agg(F.count_distinct("value").alias("card"))
    hit = left.select(F.col("set_id").alias("a"), "value").join(right.select(F.col("set_id").alias("b"), "value"), "value")
    hit = hit.where("a < b") if other is None else hit
    n = hit.groupBy("a", "b").agg(F.count("*").alias("inter"))
    n = n.join(ca.select(F.col("set_id").alias("a"), F.col("card").alias("card_a")), "a").join(cb.select(F.col("set_id").alias("b"), F.col("card").alias("card_b")), "b")
    return with_scores(n)


def exact_nested(domains: DataFrame, cached: bool = True, blocks: int = 1) -> DataFrame:
    """The quadratic baseline: every pair of sets intersected. cached: sets stay in memory; else
    each block of sets is read again for its comparisons. Small collections only."""
    sets = domains.groupBy("set_id").agg(F.collect_set("value").alias("v"))
    sets = sets.cache() if cached else sets
    out = None
    for i in range(blocks):
        a = sets.where(F.pmod(F.xxhash64("set_id"), F.lit(blocks)) == i) if blocks > 1 else sets
        one = a.select(F.col("set_id").alias("a"), F.col("v").alias("va")).crossJoin(sets.select(F.col("set_id").alias("b"), F.col("v").alias("vb"))).where("a < b")
        one = one.select("a", "b", F.size("va").cast("long").alias("card_a"), F.size("vb").cast("long").alias("card_b"), F.size(F.array_intersect("va", "vb")).cast("long").alias("inter"))
        out = one if out is None else out.union(one)
    return out.where("inter > 0").select("*", (F.col("inter") / (F.col("card_a") + F.col("card_b") - F.col("inter"))).alias("js"))


def ml_minhash(domains: DataFrame, tables: int = 5, distance: float = 0.3, buckets: int = 1 << 18) -> DataFrame:
    """(a, b, js_hashed) by the MinHashLSH that comes with Spark ML: a sanity baseline."""
    from pyspark.ml.feature import CountVectorizer, MinHashLSH

    sets = domains.groupBy("set_id").agg(F.collect_set("value").alias("v"))
    vectors = CountVectorizer(inputCol="v", outputCol="f", vocabSize=buckets, binary=True).fit(sets).transform(sets).select("set_id", "f")
    model = MinHashLSH(inputCol="f", outputCol="h", numHashTables=tables, seed=1).fit(vectors)
    return model.approxSimilarityJoin(vectors, vectors, distance, "d").where("datasetA.set_id < datasetB.set_id").select(F.col("datasetA.set_id").alias("a"), F.col("datasetB.set_id").alias("b"), (1 - F.col("d")).alias("js_hashed"))


def theta_pairs(domains: DataFrame, candidates: DataFrame) -> DataFrame:
    """(query, key, inter) of candidates by intersecting built-in theta sketches."""
    t = domains.groupBy("set_id").agg(F.expr("theta_sketch_agg(value)").alias("t"))
    j = candidates.join(t.select(F.col("set_id").alias("query"), F.col("t").alias("tq")), "query").join(t.select(F.col("set_id").alias("key"), F.col("t").alias("tk")), "key")
    return j.select("query", "key", F.expr("theta_sketch_estimate(theta_intersection(tq, tk))").alias("inter"))
