"""Embedding near-duplicates by NN-descent.

A neighbour graph starts from short exact searches along a few random orders of the vectors, and is
refined through neighbours-of-neighbours joins: the vectors that have a vertex as neighbour, or
are its neighbours, are compared with each other. A list that is saturated, with all its neighbours
above the threshold, is enlarged in the next round, up to four times. Edges of the threshold make
components. Vertices whose enlarged list is still full of links may have more outside it: they are
compared exactly with those of other components of their label, in blocks that are skipped only
where their centres and radii rule a link out; then all pairs inside each component are compared in
blocks. Recall is audited against brute force on a bounded sample; while it is low, further rounds
follow, and at last an exact comparison.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from overlapkit.llm.common import connected_components, forget, materialise, whole_groups

EDGE = "u long, v long, sim double"


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Unit vectors (double) of an array column whose rows have one length."""
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    x = lists.flatten().to_numpy().astype(np.float64).reshape(len(lists), -1)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _matrices(column: pa.ChunkedArray | pa.Array, edge: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
    """(from, to, unit vectors) of each run that begins at edge; lengths may differ between runs."""
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    size = np.diff(lists.offsets.to_numpy()) if len(lists) else np.zeros(0, int)
    ends = [*edge[1:].tolist(), len(lists)]
    if len(size) and (size == size[0]).all():
        x = _matrix(lists)
        yield from ((a, b, x[a:b]) for a, b in zip(edge.tolist(), ends))
    else:
        yield from ((a, b, _matrix(lists.slice(a, b - a))) for a, b in zip(edge.tolist(), ends))


def valid_vectors(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """(id, label, vec): rows that can link: label and id not null, components finite, not all zero."""
    rows = df.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{label_col}`").alias("label"), F.col(f"`{vector_col}`").cast("array<double>").alias("vec"))
    finite = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where("id is not null and label is not null and vec is not null").where(finite & F.exists("vec", lambda x: x != 0))


def _top(edges: DataFrame, k: int, most: int, threshold: float) -> DataFrame:
    """The neighbour list of each vertex: the k best, and where those are all links, the further links up to `most`.

    So a list that is saturated grows until it ends below the threshold.
    """
    best = edges.groupBy("u", "v").agg(F.max("sim").alias("sim"))
    ranked = best.withColumn("n", F.row_number().over(W.partitionBy("u").orderBy(F.desc("sim"), "v"))).where(F.col("n") <= most)
    return ranked.where((F.col("n") <= k) | (F.col("sim") >= threshold)).drop("n")


def _best_in(ids: np.ndarray, x: np.ndarray, k: int, most: int, threshold: float, floor: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(u, v, sim) of the best k others of each row, and of up to `most` if they are links, those above its floor."""
    s = x @ x.T
    np.fill_diagonal(s, -2.0)
    n = min(most, len(ids) - 1)
    if n < 1:
        return ids[:0], ids[:0], s[0][:0]
    near = np.argpartition(-s, n - 1, axis=1)[:, :n]
    sim = np.take_along_axis(s, near, 1)
    least = np.full(len(ids), -1.5) if floor is None else floor
    if n > k:
        kth = -np.partition(-sim, k - 1, axis=1)[:, k - 1]
        keep = (sim > least[:, None]) & (sim >= np.minimum(kth, threshold)[:, None])
    else:
        keep = sim > least[:, None]
    return np.repeat(ids, keep.sum(1)), ids[near[keep]], sim[keep]


def initial_graph(vectors: DataFrame, k: int, most: int, threshold: float, orders: int, block: int, seed: int = 17) -> DataFrame:
    """Edges from exact searches in blocks of neighbours along random sign codes, within labels."""
    out = None
    for r in range(orders):

        def code(batches: Iterator[pa.RecordBatch], r: int = r) -> Iterator[pa.RecordBatch]:
            for b in batches:
                lists = b.column(2)
                sizes = np.diff(lists.offsets.to_numpy()) if len(lists) else np.zeros(0, int)
                codes = np.zeros(len(lists), np.int64)
                for d in np.unique(sizes):
                    pick = np.flatnonzero(sizes == d)
                    planes = np.random.default_rng([seed, r, int(d)]).standard_normal((int(d), 40))
                    bits = _matrix(lists.take(pa.array(pick))) @ planes > 0
                    codes[pick] = bits @ (1 << np.arange(39, -1, -1, dtype=np.int64))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(codes), pa.array(sizes, pa.int32())], ["id", "label", "vec", "code", "dim"])

        schema = f"id long, label {vectors.schema['label'].dataType.simpleString()}, vec array<double>, code long, dim int"
        coded = vectors.mapInArrow(code, schema)
        ranged = coded.withColumn("label", F.xxhash64("label")).repartitionByRange("label", "dim", "code").sortWithinPartitions("label", "dim", "code", "id")
        found = ranged.mapInArrow(lambda bs: _blocks(bs, k, most, threshold, block), EDGE)
        out = found if out is None else out.unionByName(found)
    return _top(out, k, most, threshold)


def _blocks(batches: Iterator[pa.RecordBatch], k: int, most: int, threshold: float, block: int) -> Iterator[pa.RecordBatch]:
    """Searches runs of equal label and dimension, `block` rows at a time; blocks overlap by half."""
    for b in batches:
        label, dim, ids = b.column(1).to_numpy(), b.column(4).to_numpy(), b.column(0).to_numpy()
        edge = np.flatnonzero(np.concatenate(([True], (label[1:] != label[:-1]) | (dim[1:] != dim[:-1])))) if b.num_rows else np.zeros(0, int)
        for lo, hi in zip(edge.tolist(), [*edge[1:].tolist(), b.num_rows]):
            for at in range(lo, max(lo + 1, hi - block // 2), block // 2):
                end = min(at + block, hi)
                u, v, s = _best_in(ids[at:end], _matrix(b.column(2).slice(at, end - at)), k, most, threshold)
                yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v), pa.array(s)], ["u", "v", "sim"])


def refine(graph: DataFrame, vectors: DataFrame, k: int, most: int, threshold: float, cell: int, seed: int) -> DataFrame:
    """One neighbours-of-neighbours round: neighbours and reverse neighbours of a vertex are compared.

    Vertices with many reverse neighbours have them dealt into cells at random, new ones each round.
    """
    # what a new neighbour must beat: the last of a full list, or of a list that may still grow the threshold
    n, last = F.count("*"), F.min("sim")
    grows = (n >= k) & (n < most) & (last >= threshold)
    floor = graph.groupBy("u").agg(F.when(grows, F.lit(np.nextafter(threshold, 0))).when(n >= k, last).otherwise(F.lit(-1.5)).alias("floor"))
    both = graph.select(F.col("u").alias("center"), F.col("v").alias("id")).union(graph.select(F.col("v").alias("center"), F.col("u").alias("id"))).distinct()
    cells = both.groupBy("center").agg(F.ceil(F.count("*") / cell).alias("cells"))
    dealt = both.join(cells, "center").select(F.xxhash64("center", F.pmod(F.xxhash64("id", F.lit(seed)), "cells")).alias("cell"), "id")
    members = dealt.join(vectors.select("id", "vec"), "id").join(floor.withColumnRenamed("u", "id"), "id", "left")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches):
            code, ids, floors = t.column("cell").to_numpy(), t.column("id").to_numpy(), t.column("floor").to_numpy(zero_copy_only=False)
            floors = np.nan_to_num(floors.astype(float), nan=-1.5)
            edge = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))
            parts = [_best_in(ids[a:b], x, k, most, threshold, floors[a:b]) for a, b, x in _matrices(t.column("vec"), edge)]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*parts)], ["u", "v", "sim"])

    found = members.select("cell", "id", "vec", "floor").repartition("cell").sortWithinPartitions("cell").mapInArrow(compare, EDGE)
    return _top(graph.unionByName(found), k, most, threshold)


def exact_links(vectors: DataFrame, parts: DataFrame, threshold: float, block: int = 512) -> DataFrame:
    """(id, linked long): for each vertex the weight of the others of its component that it links with.

    All pairs inside a component are compared, so full lists cut nothing here. Components are cut into
    blocks by a hash, and pairs of blocks are compared; only counts leave a comparison.
    """
    sized = parts.groupBy("component").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    rows = vectors.join(parts, "id").join(sized, "component").withColumn("own", F.pmod(F.xxhash64("id"), "blocks").cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    pair = F.xxhash64("component", F.least("own", "other"), F.greatest("own", "other")).alias("cell")
    rows = rows.select(pair, "id", "vec", "weight", (F.col("own") > F.col("other")).alias("second"), (F.col("own") == F.col("other")).alias("alone"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches):
            code, ids, w = t.column("cell").to_numpy(), t.column("id").to_numpy(), t.column("weight").to_numpy()
            second, alone = t.column("second").to_numpy(zero_copy_only=False), t.column("alone").to_numpy(zero_copy_only=False)
            edge = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))
            n = np.zeros(len(ids), np.int64)
            for a, b, x in _matrices(t.column("vec"), edge):
                near = x @ x.T >= threshold
                np.fill_diagonal(near, False)
                if not alone[a]:  # of two blocks only pairs across them count here
                    near &= second[a:b, None] != second[None, a:b]
                n[a:b] = near @ w[a:b]
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(n)], ["id", "linked"])

    dealt = rows.repartition("cell").sortWithinPartitions("cell")
    return dealt.mapInArrow(count, "id long, linked long").groupBy("id").agg(F.sum("linked").alias("linked"))


def saturated_links(graph: DataFrame, parts: DataFrame, vectors: DataFrame, threshold: float, k: int | None, block: int = 512) -> DataFrame:
    """Edges (u, v) that join components where full lists hide a link: one for each two blocks that have any.

    A vertex with k neighbours of the threshold may have links that its list has no room for; one
    with fewer has them all in its list. So a link that no list holds has two saturated ends.
    Those of a component are cut into blocks; two blocks of different components are compared
    vector by vector unless the angle between their centres exceeds the sum of their radii and of
    the threshold's angle, where the triangle inequality leaves no link. With k None all vertices count as saturated.
    """
    full = vectors.select("id") if k is None else graph.where(F.col("sim") >= threshold).groupBy("u").count().where(F.col("count") >= k).select(F.col("u").alias("id"))
    rows = vectors.join(full, "id", "left_semi").join(parts, "id").select("id", "vec", "component", F.xxhash64("label", F.size("vec")).alias("space"))
    sized = rows.groupBy("space", "component").agg(F.ceil(F.count("*") / block).alias("blocks"))
    cut = F.xxhash64("space", "component", F.pmod(F.xxhash64("id"), "blocks")).alias("block")
    members = materialise(rows.join(sized, ["space", "component"]).select(cut, "id", "vec", "space", "component"))
    theta = float(np.arccos(min(1.0, max(-1.0, threshold))))

    def centre(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches):
            code = t.column("block").to_numpy()
            edge = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))
            centres, radii = [], []
            for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(code)]):
                x = _matrix(t.column("vec").slice(a, b - a))
                c = x.sum(0)
                c = c / np.linalg.norm(c) if np.linalg.norm(c) > 1e-9 else x[0]
                centres.append(c.tolist())
                radii.append(float(np.arccos(np.clip(x @ c, -1, 1)).max()))
            first = pa.array(edge)
            yield pa.RecordBatch.from_arrays([pa.array(code[edge]), *(t.column(c).combine_chunks().take(first) for c in ("space", "component")), pa.array(centres, pa.list_(pa.float64())), pa.array(radii)], ["block", "space", "component", "vec", "radius"])

    balls = materialise(members.repartition("block").sortWithinPartitions("block").mapInArrow(centre, "block long, space long, component long, vec array<double>, radius double"))
    tiles = balls.groupBy("space").agg(F.ceil(F.count("*") / block).cast("int").alias("tiles"))
    dealt = balls.join(tiles, "space").withColumn("own", F.pmod(F.xxhash64("block"), "tiles").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    pair = F.xxhash64("space", F.least("own", "other"), F.greatest("own", "other")).alias("cell")
    dealt = dealt.select(pair, "block", "component", "vec", "radius", (F.col("own") > F.col("other")).alias("second"), (F.col("own") == F.col("other")).alias("alone"))

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches):
            code, block, comp, radius = (t.column(c).to_numpy() for c in ("cell", "block", "component", "radius"))
            second, alone = t.column("second").to_numpy(zero_copy_only=False), t.column("alone").to_numpy(zero_copy_only=False)
            edge = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))
            for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(code)]):
                x = _matrix(t.column("vec").slice(a, b - a))
                near = np.arccos(np.clip(x @ x.T, -1, 1)) <= theta + radius[a:b, None] + radius[None, a:b] + 1e-6
                near &= (comp[a:b, None] != comp[None, a:b]) & (block[a:b, None] < block[None, a:b])
                if not alone[a]:
                    near &= second[a:b, None] != second[None, a:b]
                i, j = np.nonzero(near)
                yield pa.RecordBatch.from_arrays([pa.array(block[a:b][i]), pa.array(block[a:b][j])], ["a", "b"])

    near = materialise(dealt.repartition("cell").sortWithinPartitions("cell").mapInArrow(close, "a long, b long"))
    cell = F.xxhash64("a", "b").alias("cell")
    sides = near.select(cell, F.col("a").alias("block"), F.lit(False).alias("second")).union(near.select(cell, F.col("b").alias("block"), F.lit(True).alias("second")))

    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches):
            code, ids = t.column("cell").to_numpy(), t.column("id").to_numpy()
            second = t.column("second").to_numpy(zero_copy_only=False)
            edge = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))
            for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(code)]):
                x, two = _matrix(t.column("vec").slice(a, b - a)), second[a:b]
                s = x[~two] @ x[two].T
                i, j = np.unravel_index(int(s.argmax()), s.shape)
                best = s[i, j : j + 1] >= threshold
                yield pa.RecordBatch.from_arrays([pa.array(ids[a:b][~two][i : i + 1][best]), pa.array(ids[a:b][two][j : j + 1][best])], ["u", "v"])

    return sides.join(members.select("block", "id", "vec"), "block").select("cell", "id", "vec", "second").repartition("cell").sortWithinPartitions("cell").mapInArrow(link, "u long, v long")


def audit(vectors: DataFrame, parts: DataFrame, threshold: float, queries: int = 256) -> tuple[int, int]:
    """(links found, links there are) of a bounded hash sample of vectors against all, by brute force.

    As all pairs inside a component are compared in the end, a link is found if both ends are in one.
    """
    asked = vectors.join(parts, "id", "left").select("id", "label", "vec", F.coalesce("component", "id").alias("component")).orderBy(F.xxhash64("id")).limit(queries).collect()
    if not asked:
        return 0, 0
    by_dim: dict[int, list] = {}
    for r in asked:
        by_dim.setdefault(len(r.vec), []).append(r)
    sent = {d: (np.array([r.vec for r in rs]), [r.label for r in rs], np.array([r.id for r in rs]), np.array([r.component for r in rs])) for d, rs in by_dim.items()}

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            there = found = 0
            lists = b.column(2)
            sizes = np.diff(lists.offsets.to_numpy()) if len(lists) else np.zeros(0, int)
            for d, (q, labels, qid, qcomp) in sent.items():
                pick = np.flatnonzero(sizes == d)
                if not len(pick):
                    continue
                near = _matrix(lists.take(pa.array(pick))) @ (q / np.linalg.norm(q, axis=1, keepdims=True)).T >= threshold
                label = b.column(1).take(pa.array(pick)).to_pylist()
                ids, comp = b.column(0).to_numpy()[pick], b.column(3).to_numpy()[pick]
                near &= (np.array(label, object)[:, None] == np.array(labels, object)[None, :]) & (ids[:, None] != qid[None, :])
                there += int(near.sum())
                found += int((near & (comp[:, None] == qcomp[None, :])).sum())
            yield pa.RecordBatch.from_arrays([pa.array([found]), pa.array([there])], ["found", "there"])

    rows = vectors.join(parts, "id", "left").select("id", "label", "vec", F.coalesce("component", "id").alias("component"))
    r = rows.mapInArrow(scan, "found long, there long").agg(F.sum("found"), F.sum("there")).first()
    return int(r[0] or 0), int(r[1] or 0)


AUDITED = ((256, 30), (2048, 0))  # vectors asked, and the links they must show, or else the next number is asked


def near_duplicates(df: DataFrame, threshold: float = 0.93, k: int = 10, most: int = 40, orders: int = 3, block: int = 256, rounds: int = 2, more_rounds: int = 3, recall: float = 0.99, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """One row a vector: vec_id, n_links, component_id, kept, audited_links, recall.

    Vectors link within one label at a cosine of the threshold or more, in double precision.
    audited_links and recall (null without a link to judge by) are the same in every row: how many links a
    bounded sample has by brute force, and the share of them found; below the wanted recall all vectors
    are compared exactly, block by block, and it is 1.

    Defined cases: vectors that are null, empty, zero or hold null or non-finite components, and
    those without a label, link with nothing; vectors of different length never link; very long
    vectors are compared whole; equal vectors are one vertex of their number; a row without an id has
    no links and null component; repeated ids are separate vectors of one vertex name; neighbours
    of equal similarity rank by id. Other columns are ignored whatever their names. An empty table gives no rows.
    """
    ok = valid_vectors(df, id_col, vector_col, label_col)
    vertices = materialise(ok.groupBy("label", "vec").agg(F.min("id").alias("id"), F.count("*").alias("weight")).select("id", "label", "vec", "weight"))
    graph = materialise(initial_graph(vertices.select("id", "label", "vec"), k, most, threshold, orders, block))
    parts = None
    for r in range(rounds + more_rounds):
        old, graph = graph, materialise(refine(graph, vertices, k, most, threshold, 64, r))
        forget(old)
        if r + 1 < rounds:
            continue
        edges = graph.where(F.col("sim") >= threshold).select("u", "v")
        parts = materialise(connected_components(edges, "u", "v"))
        hidden = materialise(saturated_links(graph, parts, vertices, threshold, most))
        if not hidden.isEmpty():
            parts = materialise(connected_components(edges.union(hidden), "u", "v"))
        for queries, enough in AUDITED:
            found, there = audit(vertices, parts, threshold, queries)
            if there >= enough:
                break
        if found >= recall * there:
            break
    else:  # the rounds ran out below the recall: every vertex is compared as if its list were full
        every = vertices.select("id").distinct().join(parts, "id", "left").select("id", F.coalesce("component", "id").alias("component"))
        hidden = materialise(saturated_links(graph, every, vertices, threshold, None))
        parts = materialise(connected_components(edges.union(hidden).union(parts.select("id", "component")), "u", "v"))
        found = there
    forget(graph)
    linked = exact_links(vertices.select("id", "vec", "weight"), parts, threshold)
    known = vertices.join(parts, "id", "left").join(linked, "id", "left").select("label", "vec", (F.coalesce("linked", F.lit(0)) + F.col("weight") - 1).alias("links"), F.coalesce("component", "id").alias("component"))
    rows = df.select(F.col(f"`{id_col}`").cast("long").alias("vec_id"), F.col(f"`{label_col}`").alias("label"), F.col(f"`{vector_col}`").cast("array<double>").alias("vec"))
    out = rows.join(known, ["label", "vec"], "left")
    component = F.when(F.col("vec_id").isNull(), F.lit(None).cast("long")).otherwise(F.coalesce("component", "vec_id"))
    shown = (F.lit(there).cast("long").alias("audited_links"), F.lit(found / there if there else None).cast("double").alias("recall"))
    return out.select("vec_id", F.when(F.col("vec_id").isNull(), 0).otherwise(F.coalesce("links", F.lit(0))).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"), *shown)
