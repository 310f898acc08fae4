"""All pairs of one collection from an index, slices or stack, without a shuffled row for each meeting.

Keys of index rows are dealt out in ranges, where those that one set alone has are dropped. The rest goes to tiles of two
blocks of sets; a tile makes its pairs whole, so they are never shuffled.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.operators.baselines import SENT_VALUES, StackIndex
from overlapkit.operators.packed import _deal, _flat, _lists, _numbers, _planes
from overlapkit.operators.slice_index import WORD, SliceIndex

BLOCK, MEETINGS = 8000, 4_000_000  # sets of a block, meetings that a tile holds at once
KEYS = 1 << 12  # more than an index has for a set


def _coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each key of a set as a set of its own, named by the set and the key's place."""
    for b in batches:
        flat, ends = _flat(b.column(1))
        n = np.diff(ends)
        code = np.repeat(b.column(0).to_numpy() * KEYS, n) + np.arange(len(flat)) - np.repeat(ends[:-1], n)
        yield pa.RecordBatch.from_arrays([pa.array(code), _lists(flat & ((1 << 62) - 1), np.ones(len(flat), np.int64))], ["s", "h"])


def _sent(blocks: int) -> Callable:
    """Of one range of keys, what each tile needs: (i, j, side, g, c) with numbers of keys and codes; keys without a pair in the tile are left out."""

    def sent(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(np.cumsum(_numbers(h)), _numbers(s)) for b in batches for h, s in zip(b.column("h").to_pylist(), b.column("s").to_pylist())]
        h, c = (np.concatenate(x) for x in zip(*held))
        order = np.lexsort((c % KEYS, h))
        h, c = h[order], c[order]
        new = np.concatenate(([True], (h[1:] != h[:-1]) | (c[1:] % KEYS != c[:-1] % KEYS)))
        g = np.cumsum(new) - 1
        many = np.bincount(g)[g] > 1
        g, c = g[many], c[many]
        block = c // KEYS % blocks
        own = [(g[block == i], c[block == i]) for i in range(blocks)]
        has = [np.bincount(x, minlength=len(h)) for x, _ in own]
        rows = []
        for i in range(blocks):
            for j in range(i, blocks):
                met = has[i] > 1 if i == j else (has[i] > 0) & (has[j] > 0)
                rows += [(i, j, side, _planes(x[met[x]] + (key[0].as_py() << 40)), _planes(y[met[x]])) for side, (x, y) in enumerate((own[i], own[j])[: 1 + (i != j)]) if met[x].any()]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()))], ["i", "j", "side", "g", "c"])

    return sent


def _tile(reduce: Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, list[np.ndarray]]], names: list[str]) -> Callable:
    def tile(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sides: tuple[list, list] = ([], [])
        for b in batches:
            for side, g, c in zip(*(b.column(x).to_pylist() for x in ("side", "g", "c"))):
                sides[side].append((_numbers(g), _numbers(c)))
        own = not sides[1]
        (g, c), (w, d) = ((np.concatenate(x) for x in zip(*s)) for s in (sides[0], sides[0] if own else sides[1]))
        order = np.argsort(w, kind="stable")
        w, d = w[order], d[order]
        right, d = np.unique(d // KEYS, return_inverse=True)
        order = np.argsort(c, kind="stable")  # by set: a set's meetings are held together
        g, c = g[order], c[order]
        lo = np.searchsorted(w, g, "left")
        met = np.searchsorted(w, g, "right") - lo
        left, at = np.unique(c // KEYS, return_index=True)
        ends = np.cumsum(met)[np.append(at[1:], len(c)) - 1]
        x = 0
        while x < len(left):
            y = max(x + 1, int(np.searchsorted(ends, (ends[x - 1] if x else 0) + MEETINGS, "right")))
            i, j = at[x], at[y] if y < len(left) else len(c)
            m = met[i:j]
            place = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(lo[i:j], m)
            a, b = np.repeat(np.searchsorted(left, c[i:j] // KEYS) - x, m), d[place]
            hit = (a * len(right) + b) * KEYS + np.repeat(c[i:j] % KEYS, m)
            hit = np.sort(hit[left[a + x] < right[b]] if own else hit)
            first = np.flatnonzero(np.concatenate(([True], hit[1:] // KEYS != hit[:-1] // KEYS))) if len(hit) else np.zeros(0, int)
            if len(first):
                keep, cols = reduce(hit % KEYS, first)
                cell = hit[first][keep] // KEYS
                p, q = left[cell // len(right) + x], right[cell % len(right)]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q)), *[pa.array(v[keep]) for v in cols]], ["query", "key", *names])
            x = y

    return tile


def _pairs(keyed: DataFrame, reduce: Callable, names: list[str]) -> DataFrame:
    """keyed: (s, h), a set's number and the hashes of its keys in order."""
    blocks = -(-keyed.count() // BLOCK) or 1
    dealt = keyed.mapInArrow(_coded, "s long, h array<long>").mapInArrow(_deal, "part int, h binary, s binary")
    tiles = dealt.groupBy("part").applyInArrow(_sent(blocks), "i int, j int, side int, g binary, c binary")
    tasks = max(blocks * (blocks + 1), 4 * keyed.sparkSession.sparkContext.defaultParallelism)  # given, as tiles are small to send and long to make
    return tiles.repartition(tasks, "i", "j").groupBy("i", "j").applyInArrow(_tile(reduce, names), ", ".join(f"{n} long" for n in ("query", "key", *names)))


def _with_cards(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    few = sets.count() <= SENT_VALUES
    for name, c in (("query", "card_q"), ("key", "card_k")):
        side = sets.select(F.col("set_id").alias(name), F.col("card").alias(c))
        pairs = pairs.join(F.broadcast(side) if few else side, name)
    return pairs


def slice_pairs(index: SliceIndex, sets: DataFrame) -> DataFrame:
    """index.query(sets, unordered=True) of an index of these sets (set_id long): (query, key, card_q, card_k, js_raw)."""
    g, n = index.grid.g, index.grid.n_slices
    words = -(-n // WORD)
    alone = np.array([any(s == 1 << i for _, masks in index.grid.masks() for s in masks) for i in range(n)])

    def reduce(key: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        size = np.diff(np.append(first, len(key)))
        bits = [np.bitwise_or.reduceat(np.where(key // WORD == w, np.int64(1) << (key % WORD), 0), first) for w in range(words)]
        return (size > 1) | alone[key[first]], [*bits, size]

    cut = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.xxhash64(i, F.slice("sig", i * g + 1, F.lit(g))))
    names = [f"w{w}" for w in range(words)]
    pairs = _pairs(sets.select(F.col("set_id").alias("s"), cut.alias("h")), reduce, [*names, "n_match"])
    return _with_cards(pairs.withColumn("js_raw", index.best_delta()).where("js_raw is not null").drop(*names, "n_match"), sets).select("query", "key", "card_q", "card_k", "js_raw")


def stack_pairs(index: StackIndex, sets: DataFrame) -> DataFrame:
    """index.query(sets, unordered=True) of an index of these sets (set_id long)."""
    spans = [(t, j * r + 1, r) for t, (b, r) in enumerate(index.grid.bands) for j in range(b)]
    reached = np.array([t for t, _, _ in spans])

    def reduce(key: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        last = np.append(first[1:], len(key)) - 1
        return np.ones(len(first), bool), [reached[key[last]]]

    bands = F.expr(f"array({', '.join(f"named_struct('t', {t}, 'start', {i}, 'r', {r})" for t, i, r in spans)})")
    keyed = sets.select(F.col("set_id").alias("s"), F.transform(bands, lambda x: F.xxhash64(x.t, x.start, F.slice("sig", x.start, x.r))).alias("h"))
    deltas = F.array(*[F.lit(d) for d in index.grid.deltas])
    pairs = _pairs(keyed, reduce, ["t"]).withColumn("js_raw", F.element_at(deltas, F.col("t").cast("int") + 1)).drop("t")
    return _with_cards(pairs, sets).select("query", "key", "card_q", "card_k", "js_raw")
