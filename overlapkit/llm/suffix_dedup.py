"""Removal of repeated byte strings, by suffix sorting one bucket at a time.

Two places hold the same string of `length` bytes exactly if they agree on a sample place inside
it, on what lies left of that place and on what lies right of it. The sample is a difference cover
chosen by content: in each window of `length` bytes the gram of least hash is sampled. As equal
windows sample the same place, any two equal windows have a sampled place at the same distance
from their starts, which is what a difference cover of positions guarantees, at about
2 / (length - gram) of all places. Long ties between windows are then not compared byte by byte:
each sampled place has a rank among the sorted right parts and among the sorted left parts of
its bucket, and two windows are equal if these ranks fall together at the depths they need.

Buckets are the sampled grams. Grams that occur once are dropped before any text moves. The text
around the others goes to its bucket, equal texts of one batch of documents once. Buckets are sorted
whole, several small ones at a time. A bucket has at most one row for each different text around its
gram in each batch, and a task holds the largest it gets: a gram between many different texts
is the limit of its memory, not the size of the corpus or the number of copies.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.common import materialise, utf8_list, whole_groups

SEGMENT = 1 << 20  # bytes whose places fit beside a hash in one number
LAST = 2**63 - 1
ALONE, FIRST, FURTHER = 0, 1, 2  # roles of a sampled place among those of its gram in a batch
ROLE = 61  # the first bit of the role in a packed place


def gram_hashes(x: np.ndarray, gram: int) -> np.ndarray:
    """64-bit hash of every gram of the bytes x, by doubling."""
    base = np.uint64(0x9E3779B97F4A7C15)
    parts, h, size = [], x.astype(np.uint64) + np.uint64(1), 1
    mult = base
    while True:
        if gram & size:
            parts.append((h, size, mult))
        if size * 2 > gram:
            break
        h = h[:-size] * mult + h[size:]
        mult = mult * mult
        size *= 2
    out, at, n = None, 0, len(x) - gram + 1
    for h, size, mult in reversed(parts):
        piece = h[at : at + n]
        out = piece.copy() if out is None else out * mult + piece
        at += size
    out ^= out >> np.uint64(29)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    out ^= out >> np.uint64(32)
    return out


def sliding_min(v: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values."""
    n = len(v)
    if n < w:
        return v[:0]
    pad = -n % w
    p = np.concatenate((v, np.full(pad, np.iinfo(v.dtype).max, v.dtype))).reshape(-1, w)
    ahead = np.minimum.accumulate(p, 1).ravel()
    back = np.minimum.accumulate(p[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(back[: n - w + 1], ahead[w - 1 : n])


def cover(x: np.ndarray, ends: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(gram hash, place, first window start, last window start) of the sampled places.

    x holds documents that end at `ends`; windows do not cross an end.
    """
    none = (np.zeros(0, np.uint64), *(np.zeros(0, np.int64),) * 3)
    if len(x) < length:
        return none
    h = gram_hashes(x, gram)
    packed = (h >> np.uint64(20) << np.uint64(20)) | np.arange(len(h), dtype=np.uint64)
    place = (sliding_min(packed, length - gram + 1) & np.uint64(SEGMENT - 1)).astype(np.int64)
    whole = np.ones(len(place), bool)  # windows inside one document
    for e in ends[:-1]:
        whole[max(0, e - length + 1) : e] = False
    start = np.flatnonzero(whole)
    if not len(start):
        return none
    at = place[start]
    new = np.concatenate(([True], at[1:] != at[:-1]))
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(start)) - 1
    return h[at[first]], at[first], start[first], start[last]


def _segments(texts: list[bytes | None]) -> Iterator[list[int]]:
    """Numbers of documents to read as one segment; one of SEGMENT bytes or more stands alone."""
    group, size = [], 0
    for i, t in enumerate(texts):
        n = len(t) if t else 0
        if n >= SEGMENT:
            yield [i]
        elif n:
            if size + n >= SEGMENT:
                yield group
                group, size = [], 0
            group.append(i)
            size += n
    if group:
        yield group


def anchors(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """(h, uid, place): sampled places; place packs a role, the offset and how far left its windows start.

    The role, in the bits from ROLE up, is ALONE in its batch with its gram, the FIRST of several, or a FURTHER one. Of a batch only the first
    place of a gram asks whether it occurs elsewhere; further ones are known to repeat and go
    anywhere, so a very common gram fills no task.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            uids, texts = b.column(0).to_numpy(), utf8_list(b.column(1))
            parts: list[tuple] = []
            for group in _segments(texts):
                joined = b"".join(texts[i] for i in group)
                x = np.frombuffer(joined, np.uint8)
                ends = np.cumsum([len(texts[i]) for i in group])
                begins = ends - [len(texts[i]) for i in group]
                # a document beyond the segment size is cut into overlapping segments of whole windows
                for off in range(0, max(1, len(x) - length + 1), SEGMENT - length + 1) if len(x) >= SEGMENT else (0,):
                    part = x[off : off + SEGMENT] if len(x) >= SEGMENT else x
                    h, at, s0, s1 = cover(part, np.array([len(part)]) if len(x) >= SEGMENT else ends, length, gram)
                    doc = np.zeros(len(at), np.int64) if len(x) >= SEGMENT else np.searchsorted(ends, at, "right")
                    local = at + off - begins[doc]
                    packed = (local << 16) | ((at - s0) << 8) | (at - s1)
                    parts.append((h.view(np.int64), uids[np.array(group, np.int64)[doc]], packed))
            if parts:
                h, uid, place = map(np.concatenate, zip(*parts))
                _, first, which, n = np.unique(h, return_index=True, return_inverse=True, return_counts=True)
                asks = np.zeros(len(h), bool)
                asks[first] = True
                role = np.where(asks, np.where(n[which] > 1, FIRST, ALONE), FURTHER).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(uid), pa.array(place | (role << ROLE))], ["h", "uid", "place"])

    return docs.select("uid", "text").mapInArrow(run, "h long, uid long, place long")


def repeated(found: DataFrame) -> DataFrame:
    """(h, uid, place) of the rows of `anchors` whose gram occurs more than once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.RecordBatch | None = None  # the last row, of which it is not yet known whether it is alone
        tied = False
        for b in batches:
            if not b.num_rows:
                continue
            h = b.column(0).to_numpy()
            place = b.column(2).to_numpy()
            known = (place >> ROLE) != ALONE
            b = pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(place & ((1 << ROLE) - 1))], ["h", "uid", "place"])
            if held is not None:
                same = held.column(0)[0].as_py() == h[0]
                if tied or same:
                    yield held
                tied = same
            else:
                tied = False
            equal = h[1:] == h[:-1]
            keep = known | np.concatenate(([tied], equal)) | np.concatenate((equal, [False]))
            out = b.slice(0, len(h) - 1).filter(pa.array(keep[:-1]))
            if out.num_rows:
                yield out
            held = b.slice(len(h) - 1)
            tied = bool(keep[-1])
        if held is not None and tied:
            yield held

    # rows that ask come together by their gram; further rows that fall among them are repeated as well
    deal = F.when(F.shiftright("place", ROLE) == FURTHER, F.xxhash64("uid", "place")).otherwise(F.col("h"))
    return found.repartition(deal).sortWithinPartitions("h").mapInArrow(run, "h long, uid long, place long")


REGION = "k long, h long, uid long, place long, region binary"


def regions(places: DataFrame, docs: DataFrame, length: int) -> DataFrame:
    """Texts around sampled places, keyed by bucket. A text seen before in the batch goes out
    without its bytes, keyed by its document: it is covered as a whole."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                b = whole.slice(at, 512)
                texts = utf8_list(b.column(1))
                lists = b.column(2)
                flat = lists.flatten()
                h_all, p_all = flat.field(0).to_numpy(), flat.field(1).to_numpy()
                sizes = np.diff(lists.offsets.to_numpy())
                doc = np.repeat(np.arange(len(sizes)), sizes)
                uid = b.column(0).to_numpy()[doc]
                order = np.lexsort((p_all, uid))  # the first in this order is the earliest
                seen: set = set()
                out, text = [], []
                for i in order.tolist():
                    p = int(p_all[i])
                    a, lo, hi = p >> 16, p >> 8 & 255, p & 255
                    region = texts[doc[i]][a - lo : a - hi + length]
                    mark = (int(h_all[i]), lo, hi, region)
                    if mark in seen:
                        text.append(None)
                    else:
                        seen.add(mark)
                        text.append(region)
                    out.append(i)
                k = np.where([t is None for t in text], uid[out], h_all[out]) if out else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(h_all[out], pa.int64()), pa.array(uid[out], pa.int64()), pa.array(p_all[out], pa.int64()), pa.array(text, pa.binary())], ["k", "h", "uid", "place", "region"])

    lists = places.groupBy("uid").agg(F.collect_list(F.struct("h", "place")).alias("at"))  # of one document
    return docs.join(lists, "uid").select("uid", "text", "at").mapInArrow(run, REGION)


def _padded(strings: list[bytes], width: int) -> np.ndarray:
    return np.frombuffer(b"".join(s.ljust(width, b"\0") for s in strings), np.uint8).reshape(len(strings), width)


def _ranks(bucket: np.ndarray, strings: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, common): rows sorted by bucket and string; bytes shared with the row before (-1: other bucket)."""
    key = np.concatenate((bucket.astype(">u4").view(np.uint8).reshape(-1, 4), strings), 1)
    order = np.argsort(np.ascontiguousarray(key).view(f"S{key.shape[1]}").ravel(), kind="stable")
    s, n, b = strings[order], sizes[order], bucket[order]
    differ = s[1:] != s[:-1]
    common = np.where(differ.any(1), differ.argmax(1), s.shape[1])
    common = np.minimum(common, np.minimum(n[1:], n[:-1]))
    common[b[1:] != b[:-1]] = -1
    return order, np.concatenate(([-1], common))


def repeats_in_block(h: np.ndarray, uid: np.ndarray, place: np.ndarray, region: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(uid, start, end) of the windows of a block of whole buckets that start earlier elsewhere."""
    first = np.lexsort((place, uid))  # document order; windows of one key keep it below
    h, uid, place, region = h[first], uid[first], place[first], [region[i] for i in first.tolist()]
    same = np.concatenate(([False], (uid[1:] == uid[:-1]) & (place[1:] == place[:-1]) & (h[1:] == h[:-1])))
    if same.any():  # a repeated row of the table is the same place
        h, uid, place, region = h[~same], uid[~same], place[~same], [r for r, s in zip(region, same) if not s]
    a, lo, hi = place >> 16, place >> 8 & 255, place & 255
    _, bucket = np.unique(h, return_inverse=True)
    m, most = len(h), int(lo.max(initial=0))
    right = _padded([r[x:] for r, x in zip(region, lo.tolist())], length)
    left = _padded([r[:x][::-1] for r, x in zip(region, lo.tolist())], most + 1)
    r_order, r_common = _ranks(bucket, right, length - hi)
    l_order, l_common = _ranks(bucket, left, lo)
    hit = np.zeros((m, most + 2), bool)
    r_class, l_class = np.empty(m, np.int64), np.empty(m, np.int64)
    for j in range(most + 1):  # windows that start j bytes left of their sampled place
        rows = np.flatnonzero((hi <= j) & (j <= lo))
        if len(rows) < 2:
            continue
        r_class[r_order] = np.cumsum(r_common < length - j)
        l_class[l_order] = np.cumsum(l_common < j)
        key = r_class[rows] * (m + 1) + l_class[rows]
        order = np.argsort(key, kind="stable")
        k = key[order]
        hit[rows[order[1:][k[1:] == k[:-1]]], j] = True
    step = np.diff(np.concatenate((np.zeros((m, 1), np.int8), hit.astype(np.int8)), 1), axis=1)
    row, begin = np.nonzero(step == 1)
    _, stop = np.nonzero(step == -1)
    return uid[row], a[row] - (stop - 1), a[row] - begin + length


def covered(found: DataFrame, length: int, block_rows: int = 60_000) -> DataFrame:
    """(uid, span): stretches of bytes that earlier strings cover; span packs start and length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def emit(uid, start, end):
            return pa.RecordBatch.from_arrays([pa.array(uid), pa.array((start << 24) | np.minimum(end - start, (1 << 24) - 1))], ["uid", "span"])

        held: list[pa.Table] = []

        def block() -> pa.RecordBatch:
            t = pa.concat_tables(held).combine_chunks()
            return emit(*repeats_in_block(t.column("h").to_numpy(), t.column("uid").to_numpy(), t.column("place").to_numpy(), t.column("region").to_pylist(), length))

        for t in whole_groups(batches):
            full = pc.is_valid(t.column("region"))
            rest = t.filter(pc.invert(full))
            if rest.num_rows:
                p = rest.column("place").to_numpy()
                yield emit(rest.column("uid").to_numpy(), (p >> 16) - (p >> 8 & 255), (p >> 16) - (p & 255) + length)
            t = t.filter(full)
            if t.num_rows:
                held.append(t)
            if sum(x.num_rows for x in held) >= block_rows:
                yield block()
                held = []
        if held:
            yield block()

    return found.repartition("k").sortWithinPartitions("k").mapInArrow(run, "uid long, span long")


def merge_spans(spans: list[int] | np.ndarray, n: int) -> list[tuple[int, int]]:
    """Maximal runs of the union of packed spans within n bytes."""
    out: list[list[int]] = []
    for p in sorted(spans):
        s, e = p >> 24, min(n, (p >> 24) + (p & ((1 << 24) - 1)))
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [tuple(x) for x in out]


def remove_repeats(docs: DataFrame, length: int = 100, gram: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept (binary).

    Every byte is removed that a string of `length` bytes covers which also starts earlier: in a
    document of smaller id, or earlier in the same. Defined cases: a null text is empty; texts of
    under `length` bytes lose nothing; very long ones are read whole, in overlapping segments;
    documents without id come last; of documents with one id
    the one whose text has the smaller hash comes first, and of equal rows any one. Other columns are
    ignored whatever their names. An empty table gives no rows.
    """
    base = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.coalesce(F.col(f"`{text_col}`").cast("string").cast("binary"), F.lit(b"")).alias("text"))
    odd = base.groupBy("doc_id").count().where("count > 1 or doc_id is null")
    if odd.isEmpty():
        source = base.select(F.col("doc_id").alias("uid"), "text").where("uid is not null")
    else:  # number the documents by id and text hash
        order = [F.coalesce("doc_id", F.lit(LAST)), F.xxhash64("text")]
        ids = base.select(order[0].alias("i"), order[1].alias("t")).distinct().repartitionByRange("i", "t").sortWithinPartitions("i", "t").select("i", "t", F.monotonically_increasing_id().alias("uid"))
        source = base.withColumn("i", order[0]).withColumn("t", order[1]).join(materialise(ids), ["i", "t"]).select("uid", "text", "doc_id")
    given = "doc_id" in source.columns
    slim = source.select("uid", "text") if given else source
    places = repeated(anchors(slim, length, gram))
    spans = covered(regions(places, slim, length), length)
    per_doc = spans.groupBy("uid").agg(F.collect_list("span").alias("spans"))  # of one document

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = None
        for b in batches:
            cols: list[list] = [[] for _ in range(5)]
            for uid, text, spans in zip(b.column(0).to_pylist(), utf8_list(b.column(1)), b.column(2).to_pylist()):
                runs = merge_spans(spans or [], len(text))
                if uid == before and len(text) >= length:  # an equal row: all its strings start in the one before
                    runs = [(0, len(text))]
                before = uid
                kept, at = [], 0
                for s, e in runs:
                    kept.append(text[at:s])
                    at = e
                kept.append(text[at:])
                left = b"".join(kept)
                for c, v in zip(cols, (len(text), len(text) - len(left), len(runs), hashlib.sha256(left).hexdigest(), left)):
                    c.append(v)
            yield pa.RecordBatch.from_arrays([b.column(3), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())))], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    out = source.join(per_doc, "uid", "left").select("uid", "text", "spans", F.col("doc_id") if given else F.col("uid").alias("doc_id"))
    if given:
        out = out.repartition("uid").sortWithinPartitions("uid")
    return out.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
