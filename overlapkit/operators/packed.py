"""Sets that come whole, one row each: sketched without a shuffle, and exact pairs over a threshold by prefixes of rare values.

A text is its whole set, so its minima and its size need no row for each value. Values are held as the hashes
that the sketches use (60 or 62 bits): two different values of one pair of sets are taken for one with a chance
below 1e-12 a pair of sets of a thousand values.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.functions.hashing import P31, base_hash, coefficients
from overlapkit.operators.baselines import SENT_VALUES, with_scores
from overlapkit.operators.sketches import densify
from overlapkit.sources.io import released

GATHERED, PARTS = 4_000_000, 64  # values of a task that are sorted and sent together, ranges of hashes
SLACK = 1e-9  # of bounds, so that rounding never cuts a pair


def packed(texts: DataFrame, id_col: str, text_col: str, w: int = 3, prefix: str = "", family: str = "native") -> DataFrame:
    """(set_id, card, h): the distinct hashes of each text's word w-grams, ascending; the sets of domains.shingle, whole.

    Rows of one id make one set; only ids that repeat are shuffled. Texts without grams have no row.
    """
    from overlapkit.sources.domains import gram_list

    lists = gram_list(texts, id_col, text_col, w, prefix=prefix).where("set_id is not null").select("set_id", F.transform("grams", lambda x: base_hash(x, family)).alias("h"))
    ids = texts.select(F.concat(F.lit(prefix), F.col(id_col).cast("string")).alias("set_id")).where("set_id is not null")
    again = ids.groupBy("set_id").agg(F.count("*").alias("n")).where("n > 1").select("set_id").persist()
    if not again.isEmpty():
        few = again.count() <= SENT_VALUES
        again = F.broadcast(again) if few else again
        lists = lists.join(again, "set_id", "left_anti").union(lists.join(again, "set_id", "left_semi").groupBy("set_id").agg(F.flatten(F.collect_list("h")).alias("h")))

    def distinct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            flat, ends = _flat(b.column(1))
            rows = [np.unique(flat[i:j]) for i, j in zip(ends, ends[1:])]
            n = np.array([len(r) for r in rows], np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0).filter(pa.array(n > 0)), pa.array(n[n > 0]), _lists(np.concatenate([*rows, np.zeros(0, np.int64)]), n[n > 0])], ["set_id", "card", "h"])

    return lists.mapInArrow(distinct, "set_id string, card long, h array<long>")


def _flat(lists: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    return lists.flatten().to_numpy(), np.concatenate(([0], np.cumsum(lists.value_lengths().to_numpy())))


def _lists(flat: np.ndarray, n: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))).astype(np.int32)), pa.array(flat))


def sketch_packed(sets: DataFrame, k: int = 64, sketch: str = "ooph") -> DataFrame:
    """sigs (set_id, card, sig, raw_sig) as sketches.sketch_all gives them with exact cardinalities, of minhash, oph, ophr or ooph; narrow."""
    how = {"oph": "none", "ophr": "rotate", "ooph": "rendezvous", "ooph_probe": "random"}
    ac = coefficients(k)

    def minima(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            h, ends = _flat(b.column(2))
            n = len(ends) - 1
            if not n:
                continue
            if sketch == "minhash":
                out, x = np.empty((n, k), np.int64), h % P31
                for j, (a, c) in enumerate(ac):
                    out[:, j] = np.minimum.reduceat((a * x + c) % P31, ends[:-1])
                flat = pa.array(out.ravel())
            else:
                least = np.full(n * k, 1 << 62, np.int64)
                np.minimum.at(least, np.repeat(np.arange(n), np.diff(ends)) * k + h % k, h // k)
                flat = pa.array(least, mask=least == 1 << 62)
            raw = pa.ListArray.from_arrays(pa.array(np.arange(0, n * k + 1, k, dtype=np.int32)), flat)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), raw], ["set_id", "card", "raw_sig"])

    raw = sets.select("set_id", "card", "h").mapInArrow(minima, "set_id string, card long, raw_sig array<long>")
    return raw.select("set_id", "card", F.col("raw_sig").alias("sig") if sketch == "minhash" else densify("raw_sig", k, how[sketch]).alias("sig"), "raw_sig")


def _planes(x: np.ndarray) -> bytes:
    """Numbers byte by byte, so that equal high bytes compress away."""
    return np.ascontiguousarray(x.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _numbers(data: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(8, -1).T).view("<i8").ravel()


def _deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(part, h, s): values and their sets, sorted and packed by range of hashes."""

    def sent(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        h, s = (np.concatenate(x) for x in zip(*held))
        order = np.argsort(h, kind="stable")
        h, s = h[order], s[order]
        part = (h >> 30) % PARTS  # middle bits: both families fill them
        order = np.argsort(part, kind="stable")
        h, s, part = h[order], s[order], part[order]
        cut = np.searchsorted(part, np.arange(PARTS + 1))
        spans = [(p, i, j) for p, (i, j) in enumerate(zip(cut, cut[1:])) if i < j]
        return pa.RecordBatch.from_arrays([pa.array([p for p, _, _ in spans], pa.int32()), pa.array([_planes(np.diff(h[i:j], prepend=0)) for _, i, j in spans], pa.binary()), pa.array([_planes(s[i:j]) for _, i, j in spans], pa.binary())], ["part", "h", "s"])

    held, n = [], 0
    for b in batches:
        h, ends = _flat(b.column(1))
        held.append((h, np.repeat(b.column(0).to_numpy(), np.diff(ends))))
        n += len(h)
        if n >= GATHERED:
            yield sent(held)
            held, n = [], 0
    if n:
        yield sent(held)


def _shared(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(s, v, n): for each set the numbers of its values that others have too, and how many sets have each."""
    held = [(np.cumsum(_numbers(h)), _numbers(s)) for b in batches for h, s in zip(b.column("h").to_pylist(), b.column("s").to_pylist())]
    h, s = (np.concatenate(x) for x in zip(*held))
    order = np.argsort(h, kind="stable")
    h, s = h[order], s[order]
    first = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
    n = np.diff(np.append(first, len(h)))
    times = np.repeat(n, n)
    v = np.repeat(np.arange(len(n), dtype=np.int64) + (key[0].as_py() << 40), n)[times > 1]
    s, times = s[times > 1], times[times > 1]
    order = np.argsort(s, kind="stable")
    s, v, times = s[order], v[order], times[order]
    first = np.flatnonzero(np.concatenate(([True], s[1:] != s[:-1]))) if len(s) else np.zeros(0, int)
    for i in range(0, len(first), 100_000):
        at = first[i : i + 100_000]
        to = first[i + 100_000] if i + 100_000 < len(first) else len(s)
        size = np.diff(np.append(at, to))
        yield pa.RecordBatch.from_arrays([pa.array(s[at]), _lists(v[at[0] : to], size), _lists(times[at[0] : to].astype(np.int32), size)], ["s", "v", "n"])


def similar_pairs(sets: DataFrame, js: float | None = None, jc: float | None = None) -> DataFrame:
    """(a, b, card_a, card_b, inter, js, jc_a, jc_b) of every pair a < b of packed sets with a similarity over js or a containment over jc, exactly.

    Equal sets are compared as one and expanded at the end. A pair that qualifies shares more than a share of its
    smaller set, so among the smaller one's values, the most common of that number left out, is one that the larger
    has; the larger one's most common can be left out in the same way where only js counts. Values that one set
    alone has are found first and never make a row. Of a pair that shares more than `need` values, the rarest
    shared one has at least as many before it in either list, so a meeting at an earlier place makes no row.

    The sets and what they are dealt out by are let go before pairs are made; only the lists of shared values stay.
    Sets that are persisted already are not held a second time.
    """
    spark = sets.sparkSession
    least = min(x for x in (None if js is None else 2 * js / (1 + js), jc) if x is not None)  # of the smaller set
    held = sets.select(F.monotonically_increasing_id().alias("s"), "set_id", "card", "h")
    held = held if sets.is_cached else held.persist()

    def signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            h, ends = _flat(b.column(3))
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array([hashlib.blake2b(h[i:j].tobytes(), digest_size=16).digest() for i, j in zip(ends, ends[1:])], pa.binary())], ["s", "set_id", "card", "sign"])

    signs = held.mapInArrow(signed, "s long, set_id string, card long, sign binary")
    one = signs.groupBy("sign").agg(F.first("card").alias("card"), F.array_sort(F.collect_list(F.struct("set_id", "s"))).alias("x"), F.count("*").alias("copies")).where("copies > 1")
    one = one.select("card", "copies", F.col("x.set_id").alias("members"), F.col("x.s").alias("numbers")).persist()
    copies = one.select(F.explode(F.expr("slice(numbers, 2, size(numbers))")).alias("s"))
    copies = F.broadcast(copies) if (one.agg(F.sum("copies")).first()[0] or 0) <= SENT_VALUES else copies
    reps = held.join(copies, "s", "left_anti")
    names = reps.select("s", "set_id", "card").localCheckpoint()
    dealt = reps.select("s", "h").mapInArrow(_deal, "part int, h binary, s binary")
    shared = dealt.groupBy("part").applyInArrow(_shared, "s long, v array<long>, n array<int>")
    each = F.transform(F.arrays_zip("n", "v"), lambda x: F.struct((-x.n).alias("n"), x.v.alias("v")))
    lists = shared.select("s", each.alias("x")).groupBy("s").agg(F.array_sort(F.flatten(F.collect_list("x"))).alias("x")).join(names.select("s", "card"), "s").select("s", "card", F.col("x.v").alias("v")).localCheckpoint()  # the most common first
    one = one.localCheckpoint()
    if not sets.is_cached:
        held.unpersist()
    del held, signs, copies, reps, dealt, shared
    released(spark)
    rare = lambda share: F.expr(f"slice(v, cast(floor({share!r} * card - {SLACK!r}) as int) + 1, size(v))")
    placed = lambda share, place: (F.posexplode("v") if share is None else F.posexplode(rare(share))).alias(place, "v")
    after = lambda share, place: F.col(place) + (F.lit(0) if share is None else F.expr(f"cast(floor({share!r} * card - {SLACK!r}) as int)"))
    few = lists.where(F.size("v") > F.floor(F.lit(least) * F.col("card") - SLACK)).select(F.col("s").alias("x"), "card", placed(least, "p")).select("x", F.col("card").alias("m"), after(least, "p").alias("p"), "v")
    share = js if jc is None else None
    most = lists.select(F.col("s").alias("y"), "card", placed(share, "q")).select("y", F.col("card").alias("k"), after(share, "q").alias("q"), "v")
    need = [*([] if js is None else [f"{js / (1 + js)!r} * (m + k)"]), *([] if jc is None else [f"{jc!r} * m"])]
    need = need[0] if len(need) == 1 else f"least({', '.join(need)})"
    fits = f"(m < k or m = k and x < y) and least(p, q) >= floor({need} - {SLACK!r})"
    met = few.join(most, "v").where(fits if jc is not None else f"{fits} and m + {SLACK!r} >= {js!r} * k").select("x", "y").distinct()
    both = met.join(lists.select(F.col("s").alias("x"), F.col("card").alias("m"), F.col("v").alias("vx")), "x").join(lists.select(F.col("s").alias("y"), F.col("card").alias("k"), F.col("v").alias("vy")), "y")
    inter = both.select("x", "y", "m", "k", F.size(F.array_intersect("vx", "vy")).cast("long").alias("inter"))
    wanted = [t for t in (None if js is None else F.col("inter") / (F.col("m") + F.col("k") - F.col("inter")) > js, None if jc is None else F.col("inter") / F.col("m") > jc) if t is not None]
    found = inter.where(wanted[0] if len(wanted) == 1 else wanted[0] | wanted[1])
    copied = one.select(F.col("numbers")[0].alias("s"), "members")
    side = lambda s, name: names.join(copied, "s", "left").select(F.col("s").alias(s), F.coalesce("members", F.array("set_id")).alias(name))
    across = found.join(side("x", "xs"), "x").join(side("y", "ys"), "y").select("m", "k", "inter", F.explode("xs").alias("p"), "ys").select("m", "k", "inter", "p", F.explode("ys").alias("q"))
    flip = F.col("p") > F.col("q")
    across = across.select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), F.when(flip, F.col("k")).otherwise(F.col("m")).alias("card_a"), F.when(flip, F.col("m")).otherwise(F.col("k")).alias("card_b"), "inter")
    inside = one.select("card", "members", F.posexplode("members").alias("i", "a")).select("a", F.explode(F.expr("slice(members, i + 2, size(members))")).alias("b"), F.col("card").alias("card_a"), F.col("card").alias("card_b"), F.col("card").alias("inter"))
    return with_scores(across.unionByName(inside))
