"""Set sketches: K-hash minima, one hash with K buckets (plain, rotated, densified), bottom-K, cardinalities.

All take domains (set_id, value) and give sigs (set_id, sig[, raw_sig]). Repeated values do not
matter to minima, so nothing is deduplicated before the one aggregating shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from overlapkit.functions.hashing import P31, base_hash, coefficients, h60_int


def hash_of(domains: DataFrame, family: str, seed: int = 0) -> Column:
    """Hash of each row's value: made here, or the one that domains.held keeps."""
    kept = [c for c in domains.columns if c.startswith("h_")]
    if not kept:
        return base_hash(F.col("value"), family, seed)
    if seed or kept != [f"h_{family}"]:
        raise ValueError(f"hashes of {family} with seed {seed} are not those that are held: {kept}")
    return F.col(kept[0])


def minhash(domains: DataFrame, k: int = 64, family: str = "native", seed: int = 1, impl: str | None = None, lgk: int | None = None) -> DataFrame:
    """(set_id, sig): the minimum of each of k hash functions over the set; with lgk also card, from an HLL state of the same pass.

    `expr` aggregates k minima in one pass with partial aggregation; `arrow` (default for k over
    64, where generated code would be too large) folds each batch in numpy before the shuffle.
    """
    impl = impl or ("expr" if k <= 64 else "arrow")
    h = hash_of(domains, family)
    ac = coefficients(k, seed)
    if impl == "expr":
        x = domains.select("set_id", F.pmod(h, F.lit(P31)).alias("h"))
        card = [] if lgk is None else [F.hll_sketch_estimate(F.hll_sketch_agg("h", lgk)).alias("card")]
        mins = x.groupBy("set_id").agg(*[F.min((F.lit(a) * F.col("h") + F.lit(c)) % P31).alias(f"m{i}") for i, (a, c) in enumerate(ac)], *card)
        return mins.select("set_id", F.array(*[F.col(f"m{i}") for i in range(k)]).alias("sig"), *(["card"] if card else []))

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, c = (np.array(x, np.int64) for x in zip(*ac))
        for b in batches:
            ids = b.column(0).dictionary_encode()
            codes, h = ids.indices.to_numpy(), b.column(1).to_numpy()
            order = np.argsort(codes, kind="stable")
            codes, h = codes[order], h[order]
            first = np.flatnonzero(np.concatenate(([True], codes[1:] != codes[:-1]))) if len(codes) else np.zeros(0, int)
            out = np.empty((len(first), k), np.int64)
            for j in range(k):
                if len(first):
                    out[:, j] = np.minimum.reduceat((a[j] * h + c[j]) % P31, first)
            n = len(first)
            yield pa.RecordBatch.from_arrays([ids.dictionary.take(pa.array(np.repeat(codes[first], k))), pa.array(np.tile(np.arange(k, dtype=np.int32), n)), pa.array(out.ravel())], ["set_id", "pos", "m"])

    parts = domains.select("set_id", F.pmod(h, F.lit(P31)).alias("h")).mapInArrow(fold, "set_id string, pos int, m long")
    mins = parts.groupBy("set_id", "pos").agg(F.min("m").alias("m"))
    return mins.groupBy("set_id").agg(F.array_sort(F.collect_list(F.struct("pos", "m"))).alias("s")).select("set_id", F.col("s.m").alias("sig"))


def bucket_minima(domains: DataFrame, k: int = 64, family: str = "native", seed: int = 0) -> DataFrame:
    """(set_id, bucket, val): one hash a value, the least of each of k buckets."""
    h = domains.select("set_id", hash_of(domains, family, seed).alias("h"))
    return h.groupBy("set_id", F.pmod("h", F.lit(k)).cast("int").alias("bucket")).agg(F.min(F.expr(f"h div {k}")).alias("val"))


def assemble(buckets: DataFrame, k: int) -> DataFrame:
    """(set_id, raw_sig): k places in bucket order, null where a bucket is empty."""
    m = buckets.groupBy("set_id").agg(F.map_from_entries(F.collect_list(F.struct("bucket", "val"))).alias("m"))
    return m.select("set_id", F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.try_element_at(F.col("m"), i)).alias("raw_sig"))


def oph(domains: DataFrame, k: int = 64, family: str = "native", seed: int = 0) -> DataFrame:
    return assemble(bucket_minima(domains, k, family, seed), k)


@lru_cache(maxsize=8)
def _sources(k: int, how: str) -> np.ndarray:
    """For each place, the places it would copy from, in order of trial."""
    if how == "rotate":
        return (np.arange(k)[:, None] + np.arange(1, k + 1)[None, :]) % k
    rendezvous = np.array([np.argsort([h60_int(f"r:{i}:{t}") for t in range(k)], kind="stable") for i in range(k)])
    if how == "rendezvous":
        return rendezvous
    probes = np.array([[h60_int(f"d:{i}:{j}") % k for j in range(1, 8 * k + 1)] for i in range(k)])
    return np.concatenate((probes, rendezvous), 1)


def densify(raw: Column | str, k: int, how: str = "rendezvous") -> Column:
    """raw_sig without nulls: `none`, `rotate` (next filled place to the right plus a step for each
    hop), `random` (hashed probes), or `rendezvous` (filled place of least hash for the target).

    Copies depend only on which places are empty, so sets of equal places agree on them.
    """
    if how == "none":
        return F.col(raw) if isinstance(raw, str) else raw
    sources, step = _sources(k, how), (1 << 60) // k + 1

    @F.arrow_udf("array<bigint>")
    def fill(rows: pa.Array) -> pa.Array:
        flat = rows.flatten()
        v = flat.fill_null(0).to_numpy(zero_copy_only=False).reshape(-1, k).copy()
        full = flat.is_valid().to_numpy(zero_copy_only=False).reshape(-1, k)
        for i in np.flatnonzero(~full.all(1) & full.any(1)):
            at = np.flatnonzero(~full[i])
            first = full[i][sources[at]].argmax(1)
            v[i, at] = v[i][sources[at, first]] + ((first + 1) * step if how == "rotate" else 0)
        return pa.ListArray.from_arrays(pa.array(np.arange(0, len(v) * k + 1, k, dtype=np.int32)), pa.array(v.ravel()))

    return fill(F.col(raw) if isinstance(raw, str) else raw)


def one_permutation(domains: DataFrame, k: int = 64, how: str = "rendezvous", family: str = "native", seed: int = 0) -> DataFrame:
    """(set_id, sig, raw_sig) of the one-hash family; raw_sig stays mergeable."""
    raw = oph(domains, k, family, seed)
    return raw.select("set_id", densify("raw_sig", k, how).alias("sig"), "raw_sig")


def bottom_k(domains: DataFrame, k: int = 64, family: str = "native") -> DataFrame:
    """(set_id, sig): the k smallest hashes of the set, ascending; shorter for smaller sets.

    A first cut of each task's rows keeps the shuffle at k rows a set and task.
    """
    h = domains.select("set_id", hash_of(domains, family).alias("h"))
    distinct = h.groupBy("set_id", "h").agg(F.lit(1).alias("one")).select("set_id", "h")
    least = distinct.withColumn("n", F.row_number().over(W.partitionBy("set_id").orderBy("h"))).where(F.col("n") <= k)
    return least.groupBy("set_id").agg(F.array_sort(F.collect_list("h")).alias("sig"))


def js_agree(a: Column, b: Column, k: int, null_equal: bool = True) -> Column:
    """Share of places that agree. null_equal: two empty places count as agreeing."""
    same = F.zip_with(a, b, (lambda x, y: x.eqNullSafe(y).cast("int")) if null_equal else (lambda x, y: F.coalesce((x == y).cast("int"), F.lit(0))))
    return F.aggregate(same, F.lit(0), lambda s, x: s + x) / k


def js_nonempty(a: Column, b: Column) -> Column:
    """Agreement of plain buckets over those that at least one set fills."""
    pairs = F.filter(F.zip_with(a, b, lambda x, y: F.struct(x.alias("x"), y.alias("y"))), lambda p: p.x.isNotNull() | p.y.isNotNull())
    return F.aggregate(pairs, F.lit(0), lambda s, p: s + F.coalesce((p.x == p.y).cast("int"), F.lit(0))) / F.size(pairs)


def js_bottomk(a: Column, b: Column, k: int) -> Column:
    """Similarity from the k smallest hashes of the union."""
    low = F.slice(F.array_sort(F.array_union(a, b)), 1, k)
    return F.size(F.array_intersect(F.array_intersect(a, b), low)) / F.size(low)


def cardinality(domains: DataFrame, how: str = "exact", lgk: int = 12, rsd: float = 0.02, stats: DataFrame | None = None) -> DataFrame:
    """(set_id, card): exact distinct counts, HLL sketches, the built-in approximation, or given numbers."""
    if how == "stats":
        return stats.select("set_id", "card")
    once = any(c.startswith("h_") for c in domains.columns)  # domains.held has every value once
    agg = {"exact": F.count("*") if once else F.count_distinct("value"), "hll": F.hll_sketch_estimate(F.hll_sketch_agg("value", lgk)), "hllpp": F.approx_count_distinct("value", rsd)}[how]
    return domains.groupBy("set_id").agg(agg.alias("card"))


def sketch_all(domains: DataFrame, k: int = 64, sketch: str = "ooph", family: str = "native", card: str = "exact") -> DataFrame:
    """sigs (set_id, card, sig, raw_sig) of any sketch: minhash, oph, ophr, ooph, bottomk.

    With card="hll" the one-hash sketches, and K-hash minima up to 64, take cardinalities from the pass that
    sketches: one scan, one shuffle of minima. Exact counts shuffle every distinct value once more.
    """
    how = {"oph": "none", "ophr": "rotate", "ooph": "rendezvous", "ooph_probe": "random"}
    if card == "hll" and sketch in how:
        return fused_sketch(domains, k, family=family, how=how[sketch]).select("set_id", "card", "sig", "raw_sig")
    if card == "hll" and sketch == "minhash" and k <= 64:
        return minhash(domains, k, family, lgk=12).select("set_id", "card", "sig", F.col("sig").alias("raw_sig"))
    if sketch == "minhash":
        s = minhash(domains, k, family).withColumn("raw_sig", F.col("sig"))
    elif sketch == "bottomk":
        s = bottom_k(domains, k, family).withColumn("raw_sig", F.col("sig"))
    else:
        s = one_permutation(domains, k, how[sketch], family)
    return s.join(cardinality(domains, card), "set_id").select("set_id", "card", "sig", "raw_sig")


def fused_sketch(domains: DataFrame, k: int = 64, lgk: int = 12, family: str = "native", how: str = "rendezvous") -> DataFrame:
    """sigs with an HLL state from the same hashes: one pass, one shuffle of bucket minima and states."""
    h = domains.select("set_id", hash_of(domains, family).alias("h"))
    per = h.groupBy("set_id", F.pmod("h", F.lit(k)).cast("int").alias("bucket")).agg(F.min(F.expr(f"h div {k}")).alias("val"), F.hll_sketch_agg("h", max(4, lgk - 6)).alias("hll"))
    m = per.groupBy("set_id").agg(F.map_from_entries(F.collect_list(F.struct("bucket", "val"))).alias("m"), F.sum(F.hll_sketch_estimate("hll")).alias("card"), F.hll_union_agg("hll").alias("hll"))
    raw = m.select("set_id", "card", F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.try_element_at(F.col("m"), i)).alias("raw_sig"), "hll")
    return raw.select("set_id", "card", densify("raw_sig", k, how).alias("sig"), "raw_sig", "hll")


def merge_raw(old: DataFrame, new: DataFrame, k: int) -> DataFrame:
    """(set_id, raw_sig) of sets that grew: place by place the smaller; densify after merging, never before."""
    both = old.select("set_id", "raw_sig").unionByName(new.select("set_id", "raw_sig")).select("set_id", F.posexplode("raw_sig").alias("bucket", "val")).where("val is not null")
    return assemble(both.groupBy("set_id", "bucket").agg(F.min("val").alias("val")), k)


def sign_planes(k: int, dim: int, seed: int = 3) -> list[list[float]]:
    """k random directions, fixed by the seed; six digits, so that other engines can take them as text."""
    return np.random.default_rng(seed).standard_normal((k, dim)).round(6).tolist()


def simhash(vectors: DataFrame, k: int = 64, seed: int = 3, id_col: str = "vec_id", vector_col: str = "embedding", dim: int | None = None) -> DataFrame:
    """(id, bits): signs of k random projections as one number, for cosine; k is at most 64.

    Null where the vector is null or not of the common length (that of the first one, unless given).
    """
    if not 1 <= k <= 64:
        raise ValueError(f"{k} projections do not fit in one number")
    if dim is None:
        first = vectors.select(F.size(vector_col)).where(F.col(vector_col).isNotNull()).first()
        dim = first[0] if first else 1
    planes = F.array(*[F.array(*[F.lit(x) for x in p]) for p in sign_planes(k, dim, seed)])
    dot = lambda p: F.aggregate(F.zip_with(F.col(vector_col), p, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    signs = F.transform(planes, lambda p, i: F.when(dot(p) > 0, F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long")))
    bits = F.aggregate(signs, F.lit(0).cast("long"), lambda s, x: s.bitwiseOR(x))
    return vectors.select(F.col(id_col).alias("id"), F.when(F.size(vector_col) == dim, bits).alias("bits"))


def cos_from_hamming(a: Column, b: Column, k: int) -> Column:
    return F.cos(F.lit(float(np.pi)) * F.bit_count(a.bitwiseXOR(b)) / k)
