"""Overlaps of every pair of many sets of numbers, met or not: sets are dealt in blocks, pairs are made in their tiles."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK = 4000  # sets of a block; a tile counts the pairs of two blocks at once
ROWS, MEETINGS = 500_000, 4_000_000  # rows of a batch of results, shared values counted at once


def _packed(values: np.ndarray) -> bytes:
    """Sorted numbers as steps of the narrowest type that holds them: first number, width, steps."""
    steps = np.diff(values)
    width = next((w for w in (1, 2, 4) if not len(steps) or 0 <= int(steps.min()) and int(steps.max()) < 1 << 8 * w), 8)
    return int(values[0]).to_bytes(8, "little", signed=True) + bytes([width]) + steps.astype(f"<{'i' if width == 8 else 'u'}{width}").tobytes()


def _unpacked(data: bytes) -> np.ndarray:
    width = data[8]
    steps = np.frombuffer(data, f"<{'i' if width == 8 else 'u'}{width}", offset=9).astype(np.int64)
    return np.cumsum(np.concatenate(([int.from_bytes(data[:8], "little", signed=True)], steps)))


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        lists = b.column(1)
        flat, ends = lists.flatten().to_numpy(), np.concatenate(([0], np.cumsum(lists.value_lengths().to_numpy())))
        rows = [np.sort(flat[ends[i] : ends[i + 1]]) for i in range(len(lists))]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(r) for r in rows], pa.int64()), pa.array([_packed(r) for r in rows], pa.binary())], ["s", "n", "v"])


def _counts(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Shared values of each set of the left with each of the right."""
    owner = lambda sets: np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    v, s, w, t = np.concatenate(left), owner(left), np.concatenate(right), owner(right)
    order = np.argsort(w, kind="stable")
    w, t = w[order], t[order]
    lo = np.searchsorted(w, v, "left")
    met = np.searchsorted(w, v, "right") - lo
    s, lo, met = s[met > 0], lo[met > 0], met[met > 0]
    out = np.zeros(len(left) * len(right), np.int32)
    ends, i = np.cumsum(met), 0
    while i < len(met):
        j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + MEETINGS, "right")))
        m = met[i:j]
        place = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(lo[i:j], m)
        cell, times = np.unique(np.repeat(s[i:j] * len(right), m) + t[place], return_counts=True)
        out[cell] += times.astype(np.int32)
        i = j
    return out.reshape(len(left), len(right))


def _tile(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    table = pa.Table.from_batches(batches)
    side, name, n = (table.column(c).to_numpy() for c in ("side", "s", "n"))
    data = table.column("v").to_pylist()
    x, y = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    if not len(x) or not len(y):
        return
    y = y[np.argsort(name[y])]
    both = _counts([_unpacked(data[i]) for i in x], [_unpacked(data[i]) for i in y])
    own = key[0].as_py() == key[1].as_py()  # a block with itself gives each pair once
    a, na, b, nb = name[x], n[x], name[y], n[y]
    step = max(1, ROWS // len(b))
    for i in range(0, len(a), step):
        p, q, r, s = np.repeat(a[i : i + step], len(b)), np.repeat(na[i : i + step], len(b)), np.tile(b, len(a[i : i + step])), np.tile(nb, len(a[i : i + step]))
        m, flip = both[i : i + step].ravel().astype(np.int64), p > r
        keep = p < r if own else slice(None)
        cols = [np.where(flip, r, p), np.where(flip, p, r), np.where(flip, s, q), np.where(flip, q, s), m]
        yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in cols], ["a", "b", "na", "nb", "both"])


def all_overlaps(members: DataFrame, block: int = BLOCK) -> DataFrame:
    """(a, b, na, nb, both) of every pair a < b of the sets in members (s long, k long; repeats do not matter).

    Every pair is a row of the result, however many sets there are, but what is shuffled are the sets alone,
    packed, once for each block. A set must fit in a row.
    """
    sets = members.select(F.col("s").cast("long").alias("s"), F.col("k").cast("long").alias("k")).groupBy("s").agg(F.collect_set("k").alias("v"))
    packed = sets.mapInArrow(_pack, "s long, n long, v binary").persist()
    n = -(-packed.count() // block) or 1
    own = F.pmod(F.xxhash64("s"), F.lit(n)).cast("int")
    tiles = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda o: F.struct(F.least(o, F.col("own")).alias("i"), F.greatest(o, F.col("own")).alias("j"), (F.col("own") > o).cast("int").alias("side")))
    twice = F.concat(tiles, F.array(F.struct(F.col("own").alias("i"), F.col("own").alias("j"), F.lit(1).alias("side"))))
    dealt = packed.withColumn("own", own).select("s", "n", "v", F.explode(twice).alias("x")).select("x.*", "s", "n", "v")
    return dealt.groupBy("i", "j").applyInArrow(_tile, "a long, b long, na long, nb long, both long")
