"""SimHash near-duplicates by a binary-trie self-join of the fingerprints.

A trie over 64-bit fingerprints is walked together with itself: a state is a pair of nodes of
one depth with the number of bits in which their prefixes differ, and a pair is dropped once
that number exceeds the error budget (3). To spread the walk, the trie is built in four bit
rotations. Two fingerprints within three bits agree in at least one 16-bit block, so in the
rotation that starts with that block they lie under one node of depth 16: each such node is an
independent task that starts at depth 16 with no error spent. A node that holds more
fingerprints than one task should take is first replaced by the pairs of its descendants, four
levels at a time, which is the same walk done relationally.

Exact copies and equal fingerprints are one class before the walk, and a walk returns links
to the smallest member of what it has connected, never all pairs of a group.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.common import free_names, connected_components, materialise, utf8_list, whole_groups

BLOCK = 16  # bits of the blocks, of which one must agree
NIBBLE = 4  # levels that the relational walk descends at once


def fingerprint(text: bytes | None, width: int = 3, seed: int = 42) -> int:
    """64-bit majority fingerprint of word shingles; 0 for a text without words."""
    words = text.lower().split() if text else []
    if not words:
        return 0
    if len(words) <= width:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    digest = xxhash.xxh64_digest
    raw = b"".join([digest(joined[s:e], seed) for s, e in zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())])
    n = len(raw) // 8
    bits = np.frombuffer(raw, np.uint8).reshape(n, 8)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 4096):
        ones += np.unpackbits(bits[at : at + 4096], axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n).tobytes(), "big")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, fp long): fp holds the 64 bits as a signed long. Null text has fingerprint zero."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.fromiter((fingerprint(t, width, seed) for t in utf8_list(b.column(1))), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def popcount(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x)


def _settle(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Merge the labels of linked positions; label[i] stays the smallest position of i's part."""
    while len(a):
        la, lb = label[a], label[b]
        apart = la != lb
        if not apart.any():
            return
        a, b, la, lb = a[apart], b[apart], la[apart], lb[apart]
        low, high = np.minimum(la, lb), np.maximum(la, lb)
        np.minimum.at(label, high, low)
        while True:
            up = label[label]
            if (up == label).all():
                break
            label[:] = up


def trie_components(fps: np.ndarray, cell: np.ndarray, second: np.ndarray | None, depth: np.ndarray, spent: np.ndarray, budget: int) -> np.ndarray:
    """Walk node pairs of the trie over sorted fingerprints; returns each position's part.

    fps (uint64, in rotated bit order) are sorted within runs of equal cell. second marks, in a
    cell of two nodes, those of the second node (None: all cells have one node). depth and spent
    hold per cell where the walk starts and what it has already used of the budget.
    """
    n = len(fps)
    label = np.arange(n)
    first = np.flatnonzero(np.concatenate(([True], cell[1:] != cell[:-1])))
    last = np.append(first[1:], n)
    mixed = np.zeros(len(first), bool) if second is None else np.logical_or.reduceat(second, first)
    cut = last if second is None else first + np.add.reduceat((~second).astype(np.int64), first)
    for allowed in range(1, budget + 1):  # small budgets first: what they connect prunes later walks
        step = np.concatenate(([False], label[1:] != label[:-1]))
        run = np.cumsum(step)
        lo1, hi1 = first.copy(), np.where(mixed, cut, last)
        lo2, hi2 = np.where(mixed, cut, first), last.copy()
        err, at = spent.astype(np.int64).copy(), depth.astype(np.int64)
        stack = [(lo1, hi1, lo2, hi2, err, int(d), at == d) for d in np.unique(at)]
        stack = [(l1[k], h1[k], l2[k], h2[k], e[k], d) for l1, h1, l2, h2, e, d, k in stack]
        while stack:
            l1, h1, l2, h2, e, d = stack.pop()
            same = l1 == l2
            keep = (e <= allowed) & (h1 > l1) & (h2 > l2) & ~(same & (h1 - l1 == 1))
            l1, h1, l2, h2, e = (x[keep] for x in (l1, h1, l2, h2, e))
            # all leaves of both nodes are already in one part: nothing below can change it
            keep = ~((run[h1 - 1] == run[l1]) & (run[h2 - 1] == run[l2]) & (label[l1] == label[l2]))
            l1, h1, l2, h2, e = (x[keep] for x in (l1, h1, l2, h2, e))
            if not len(l1):
                continue
            leaf = (h1 - l1 == 1) & (h2 - l2 == 1)
            if leaf.any():
                a, b = l1[leaf], l2[leaf]
                near = popcount(fps[a] ^ fps[b]) <= allowed
                _settle(label, a[near], b[near])
                l1, h1, l2, h2, e = (x[~leaf] for x in (l1, h1, l2, h2, e))
            if not len(l1):
                continue
            if len(l1) > 262144:  # bounded frontier: depth first over halves
                half = len(l1) // 2
                stack.append((l1[half:], h1[half:], l2[half:], h2[half:], e[half:], d))
                stack.append((l1[:half], h1[:half], l2[:half], h2[:half], e[:half], d))
                continue
            zeros = np.concatenate(([0], np.cumsum((fps >> np.uint64(63 - d)) & np.uint64(1) == 0)))
            m1, m2, same = l1 + zeros[h1] - zeros[l1], l2 + zeros[h2] - zeros[l2], l1 == l2
            o = ~same
            stack.append((np.concatenate((l1, m1, l1, m1[o])), np.concatenate((m1, h1, m1, h1[o])), np.concatenate((l2, m2, m2, l2[o])), np.concatenate((m2, h2, h2, m2[o])), np.concatenate((e, e, e + 1, e[o] + 1)), d + 1))
    return label


def _rotated(fp, bits: int):
    """fp with its first `bits` bits moved to the end (columns)."""
    return fp if bits == 0 else F.shiftleft(fp, bits).bitwiseOR(F.shiftrightunsigned(fp, 64 - bits))


def _split(cells: DataFrame, budget: int) -> DataFrame:
    """One relational step: cells become pairs of nodes NIBBLE levels deeper."""
    masks = [m for m in range(1 << NIBBLE) if bin(m).count("1") <= budget]
    sub = F.expr(f"shiftrightunsigned(key, {64 - NIBBLE} - depth) & {(1 << NIBBLE) - 1}L")
    out = cells.withColumn("own", sub).withColumn("mask", F.explode(F.array(*[F.lit(m).cast("long") for m in masks])))
    out = out.withColumn("other", F.col("own").bitwiseXOR(F.col("mask"))).withColumn("spent", F.col("spent") + F.bit_count("mask"))
    one = F.col("left") == F.col("right")
    swap = (one & (F.col("own") > F.col("other"))) | (~one & F.col("second"))
    shift = lambda side, nib: F.concat(F.col(side), F.lower(F.hex(nib)))
    out = out.withColumn("l", shift("left", F.when(swap, F.col("other")).otherwise(F.col("own")))).withColumn("r", shift("right", F.when(swap, F.col("own")).otherwise(F.col("other"))))
    return out.where(F.col("spent") <= budget).select("rot", F.col("l").alias("left"), F.col("r").alias("right"), swap.alias("second"), (F.col("depth") + NIBBLE).alias("depth"), "spent", "key", "rep")


def fingerprint_links(classes: DataFrame, budget: int = 3, max_cell: int = 200_000) -> DataFrame:
    """Links (a, b long) between the reps of fingerprints within `budget` bits.

    classes: (fp long, rep long), one row per fingerprint. The links connect exactly the
    fingerprints that a chain of such distances connects; they are stars, not all pairs.
    """
    if budget >= 64 // BLOCK:
        raise ValueError("the blocks guarantee budgets below their number only")
    cells = classes.where("rep is not null").select(F.explode(F.array(*[F.struct(F.lit(r).alias("rot"), _rotated(F.col("fp"), r * BLOCK).alias("key")) for r in range(64 // BLOCK)])).alias("x"), "rep").select("x.*", "rep")
    cells = cells.select("rot", F.substring(F.lower(F.lpad(F.hex("key"), 16, "0")), 1, BLOCK // 4).alias("left"), "key", "rep")
    cells = cells.select("rot", "left", F.col("left").alias("right"), F.lit(False).alias("second"), F.lit(BLOCK).alias("depth"), F.lit(0).cast("long").alias("spent"), "key", "rep")
    names, done = ["rot", "left", "right"], []
    for depth in range(BLOCK, 64 - NIBBLE, NIBBLE):
        heavy = cells.groupBy(*names).count().where(F.col("count") > max_cell).select(*names)
        if heavy.isEmpty():
            break
        heavy = materialise(heavy)
        done.append(cells.join(heavy, names, "left_anti"))
        cells = materialise(_split(cells.join(heavy, names, "left_semi"), budget))
    for extra in done:
        cells = cells.unionByName(extra)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def walk(t: pa.Table) -> pa.RecordBatch:
            code = t.column("cell").to_numpy()
            fps = t.column("key").to_numpy().view(np.uint64)
            second = t.column("second").to_numpy(zero_copy_only=False)
            head = np.concatenate(([True], code[1:] != code[:-1]))
            part = trie_components(fps, code, second if second.any() else None, t.column("depth").to_numpy()[head], t.column("spent").to_numpy()[head], budget)
            rep = t.column("rep").to_numpy()
            low = np.full(len(rep), np.iinfo(np.int64).max)
            np.minimum.at(low, part, rep)
            out = low[part]
            linked = out != rep
            return pa.RecordBatch.from_arrays([pa.array(rep[linked]), pa.array(out[linked])], ["a", "b"])

        yield from map(walk, whole_groups(batches))

    exact = F.col("rot") * (1 << BLOCK) + F.conv("left", 16, 10).cast("long")
    deeper = F.xxhash64(*names).bitwiseOR(F.lit(1 << 62))
    code = F.when(F.col("depth") == BLOCK, exact).otherwise(deeper).alias("cell")
    sorted_cells = cells.select(code, "key", "second", "depth", "spent", "rep").repartition("cell").sortWithinPartitions("cell", "second", "key")
    return sorted_cells.mapInArrow(run, "a long, b long")


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, seed: int = 42, budget: int = 3, max_cell: int = 200_000) -> DataFrame:
    """(doc_id, fingerprint, component_id, fp long): near-duplicate classes of whole texts.

    Defined cases: null or empty texts have fingerprint zero and link like any other; equal
    fingerprints are linked; repeated doc_ids share a row each; a null doc_id keeps its row and
    gets the component of its fingerprint (null where that has no id at all). An empty table
    gives no rows; other columns are ignored whatever their names.
    """
    fps = materialise(fingerprints(docs, id_col, text_col, width, seed))
    classes = materialise(fps.groupBy("fp").agg(F.min("doc_id").alias("rep")))
    links = fingerprint_links(classes, budget, max_cell)
    parts = connected_components(links)
    lowest = classes.join(parts.withColumnRenamed("id", "rep"), "rep", "left").select("fp", F.coalesce("component", "rep").alias("component_id"))
    return fps.join(lowest, "fp", "left").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "fp")


def keep_one(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """docs with one document of each near-duplicate class: the one with the smallest id; columns as they were.

    Of rows that share an id, or have none, one stays where its class has no smaller id. Null, empty and
    very long texts are classed like any other, whole; of equal rows any one stays; an empty table stays
    empty; columns may have any names.
    """
    key, columns = F.col(f"`{id_col}`"), [F.col(f"`{c}`") for c in docs.columns]
    odd = docs.groupBy(key.alias("id")).agg(F.count("*").alias("n")).where("n > 1 or id is null")
    row, kept = free_names([*docs.columns], "row", "kept")
    if odd.isEmpty():
        parts = simhash_components(docs, id_col, **options).where("doc_id = component_id").select(F.col("doc_id").alias(kept))
        return docs.join(parts, key.cast("long") == F.col(kept), "left_semi").select(*columns)
    # number the rows in the order of their ids, those without one last
    order = F.coalesce(key.cast("long"), F.lit(2**63 - 1))
    numbered = materialise(docs.withColumn(row, order).repartitionByRange(row).sortWithinPartitions(row).withColumn(row, F.monotonically_increasing_id()))
    parts = simhash_components(numbered, row, **options).where("doc_id = component_id").select(F.col("doc_id").alias(kept))
    return numbered.join(parts, F.col(row) == F.col(kept), "left_semi").select(*columns)
