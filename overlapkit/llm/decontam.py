"""Benchmark decontamination with suffix arrays of the training text.

Every Arrow batch of documents is cut into shards of a bounded number of words. Words become numbers
of the benchmark's vocabulary (0: a word that no benchmark has, which no match can cross), and a
shard's suffix array orders its suffixes by their words, by prefix doubling among those still tied.
Each suffix of each benchmark item is binary-searched in that array: its neighbours there give the
longest verbatim match in the shard, and the range of suffixes that begin with its window gives all
places of the window. The other way round, places that a window hits are searched among the
item suffixes, which gives each document its longest match.

The benchmark is the small side. It is sent to the executors in pieces of at most
`piece_bytes` of text, one held at a time, so its size does not matter for memory.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.common import free_names, placed, places, utf8_list

# A-Z to lower case; what no word holds becomes a space. Bytes from 0x80 belong to words.
WORD_BYTES = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(WORD_BYTES).split() if text else []


STEP = 16  # words compared at a time
ASKED = 1 << 16  # suffixes searched at a time


def suffix_array(seq: np.ndarray, vocab: int, depth: int) -> np.ndarray:
    """Places of the words above 0 in the order of their next `depth` words; a 0 ends a suffix.

    The first key holds three words (two of a huge vocabulary); then ranks are doubled among suffixes
    that are still tied and have not ended. Full ties stay in the order of their places.
    """
    n, pos = len(seq), np.flatnonzero(seq)
    if not len(pos):
        return pos
    zeros = np.append(np.flatnonzero(seq == 0), n)
    left = zeros[np.searchsorted(zeros, pos)] - pos  # words up to the end of each suffix
    ext = np.concatenate((seq.astype(np.int64), np.zeros(3, np.int64)))
    h = 3 if (vocab + 1) ** 3 < 2**63 else 2
    key = ext[pos] * (vocab + 1) + ext[pos + 1]
    if h == 3:
        key = key * (vocab + 1) + np.where(left > 1, ext[pos + 2], 0)
    order = np.argsort(key, kind="stable")
    pos, key, left = pos[order], key[order], left[order]
    rank = np.zeros(n + 1, np.int64)  # 1 + the slot at which a place's group of equal suffixes begins
    tied = np.arange(len(pos))
    begin = np.concatenate(([True], key[1:] != key[:-1]))
    while True:
        rank[pos[tied]] = np.maximum.accumulate(np.where(begin, tied, 0)) + 1
        tied = tied[~(begin & np.append(begin[1:], True))]
        tied = tied[left[tied] >= h]  # the members of a group have all ended before, or none has
        if h >= depth or not len(tied):
            return pos
        own, then = rank[pos[tied]], rank[pos[tied] + h]
        order = np.lexsort((pos[tied], then, own))
        own, then = own[order], then[order]
        pos[tied], left[tied] = pos[tied][order], left[tied][order]  # a group keeps its slots
        begin = np.concatenate(([True], (own[1:] != own[:-1]) | (then[1:] != then[:-1])))
        h *= 2


def shared_words(a: np.ndarray, at: np.ndarray, b: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(equal words up to length, whether a is the smaller where they differ) of suffixes a[at:] and b[start:].

    a and b end in STEP zeros or more; length is at most the words of the suffix of b.
    """
    same, less = np.zeros(len(at), np.int64), np.zeros(len(at), bool)
    live, off = np.flatnonzero(length > 0), 0
    cols = np.arange(STEP)
    while len(live):
        x, y = a[np.minimum(at[live] + off, len(a) - STEP)[:, None] + cols], b[np.minimum(start[live] + off, len(b) - STEP)[:, None] + cols]
        differ = (x != y) | (cols + off >= length[live][:, None])
        first = differ.argmax(1)
        stop = differ[np.arange(len(live)), first]
        same[live] = off + np.where(stop, first, STEP)
        less[live] = stop & (x[np.arange(len(live)), first] < y[np.arange(len(live)), first]) & (same[live] < length[live])
        live = live[~stop]
        off += STEP
    return same, less


def search(order: np.ndarray, a: np.ndarray, b: np.ndarray, start: np.ndarray, length: np.ndarray, after: bool = False) -> np.ndarray:
    """Where b[start:][:length] belongs in the suffix array `order` of a; after: behind those that begin with it."""
    lo, hi = np.zeros(len(start), np.int64), np.full(len(start), len(order), np.int64)
    while True:
        open_ = np.flatnonzero(lo < hi)
        if not len(open_):
            return lo
        mid = (lo[open_] + hi[open_]) // 2
        same, less = shared_words(a, order[mid], b, start[open_], length[open_])
        right = less | (after & (same >= length[open_]))
        lo[open_] = np.where(right, mid + 1, lo[open_])
        hi[open_] = np.where(right, hi[open_], mid)


def longest_of(order: np.ndarray, a: np.ndarray, b: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(words, place in a) of the longest match of each b[start:][:length]: that of a neighbour in the array."""
    words, place = np.zeros(len(start), np.int64), np.zeros(len(start), np.int64)
    if not len(order):
        return words, place
    for at in range(0, len(start), ASKED):
        s, n = start[at : at + ASKED], length[at : at + ASKED]
        slot = search(order, a, b, s, n)
        for near in (np.minimum(slot, len(order) - 1), np.maximum(slot - 1, 0)):
            same, _ = shared_words(a, order[near], b, s, n)
            better = same > words[at : at + ASKED]
            words[at : at + ASKED][better] = same[better]
            place[at : at + ASKED][better] = order[near][better]
    return words, place


class BenchmarkPiece:
    """Some benchmark items: their words as numbers, one after another, their suffixes and unique windows."""

    def __init__(self, items: list[tuple[int, bytes]], width: int = 10):
        self.width, self.vocab = width, {}
        each = [(i, [self.vocab.setdefault(w, len(self.vocab) + 1) for w in words_of(t)]) for i, t in items]
        each = [(i, w) for i, w in each if w]
        size = np.array([len(w) for _, w in each], np.int64)
        begin = np.concatenate(([0], np.cumsum(size + 1)))[: len(each)].astype(np.int64)
        self.seq = np.zeros(int((size + 1).sum()) + STEP, np.int32)
        for (_, w), at in zip(each, begin):
            self.seq[at : at + len(w)] = w
        self.longest = int(size.max()) if len(each) else 0
        self.start = np.flatnonzero(self.seq)  # every suffix of every item
        owner = np.searchsorted(begin, self.start, "right") - 1
        self.item, self.word = np.array([i for i, _ in each], np.int64)[owner], self.start - begin[owner]
        self.left = size[owner] - self.word
        self.order = suffix_array(self.seq, len(self.vocab), self.longest)
        self.suffix_of = np.zeros(len(self.seq), np.int64)  # place -> its suffix
        self.suffix_of[self.start] = np.arange(len(self.start))
        # windows: one suffix stands for all that begin with the same one
        self.n_words = np.minimum(self.left, width)
        is_window = (self.left >= width) | (self.word == 0)
        groups: dict[tuple[int, ...], list[int]] = {}
        for k in np.flatnonzero(is_window):
            groups.setdefault(tuple(self.seq[self.start[k] : self.start[k] + self.n_words[k]].tolist()), []).append(int(k))
        self.windows = np.array([g[0] for g in groups.values()], np.int64)
        self.items = [sorted(set(self.item[g].tolist())) for g in groups.values()]

    def occurrences(self, order: np.ndarray, seq: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(window number, place) of every occurrence of a window in a shard with the suffix array order."""
        which, places = [], []
        for at in range(0, len(self.windows), ASKED):
            w = self.windows[at : at + ASKED]
            lo = search(order, seq, self.seq, self.start[w], self.n_words[w])
            n = search(order, seq, self.seq, self.start[w], self.n_words[w], after=True) - lo
            which.append(np.repeat(np.arange(at, at + len(w)), n))
            places.append(order[np.arange(n.sum()) + np.repeat(lo - (np.cumsum(n) - n), n)])
        return (np.concatenate(which), np.concatenate(places)) if which else (np.zeros(0, np.int64),) * 2


class Shard:
    """Some documents as numbers of one benchmark piece, and their suffix array."""

    def __init__(self, each: list[list[bytes]], piece: BenchmarkPiece):
        size = np.array([len(w) for w in each], np.int64)
        self.begin = np.concatenate(([0], np.cumsum(size + 1)))  # a zero after each document
        self.seq = np.zeros(self.begin[-1] + STEP, np.int32)
        get = piece.vocab.get
        for w, at in zip(each, self.begin):
            self.seq[at : at + len(w)] = [get(x, 0) for x in w]
        self.order = suffix_array(self.seq, len(piece.vocab), piece.longest)

    def doc_of(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.begin, place, "right") - 1


def pieces(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", width: int = 10, piece_bytes: int = 16 << 20) -> list:
    """Broadcasts of the benchmark, each of a checked size. Items without id or words are no items; of repeated ids all texts count."""
    spark = benchmark.sparkSession
    b = benchmark.select(F.col(f"`{id_col}`").cast("long").alias("item_id"), F.col(f"`{text_col}`").cast("string").cast("binary").alias("text")).where("item_id is not null and text is not null")
    total = b.agg(F.coalesce(F.sum(F.length("text")), F.lit(0))).first()[0]
    n = max(1, -(-total // piece_bytes))
    out = []
    for k in range(n):
        part = b if n == 1 else b.where(F.pmod(F.xxhash64("item_id"), F.lit(n)) == k)
        rows = [(r.item_id, bytes(r.text)) for r in part.toLocalIterator()]
        out.append(spark.sparkContext.broadcast(BenchmarkPiece(sorted(rows), width)))
    return out


SHARD_BYTES = 6 << 20  # of text in a shard: about a million words
RESULTS = (("n_words", "long"), ("n_hit", "long"), ("n_items", "long"), ("items_sha256", "string"), ("contaminated", "boolean"), ("items", "array<long>"), ("longest", "long"), ("longest_item", "long"), ("longest_item_word", "long"), ("longest_word", "long"))


def shards(batch: pa.RecordBatch, column: int) -> Iterator[tuple[pa.RecordBatch, list[list[bytes]]]]:
    """Parts of a batch of about SHARD_BYTES of text each (or one longer text), with their words."""
    lengths = np.array([len(t) if t else 0 for t in utf8_list(batch.column(column))], np.int64)
    at = 0
    while at < batch.num_rows:
        n = max(1, int(np.searchsorted(np.cumsum(lengths[at:]), SHARD_BYTES)))
        part = batch.slice(at, n)
        yield part, [words_of(t) for t in utf8_list(part.column(column))]
        at += n


def let_go(sent, index: list) -> None:
    """With several pieces, only one stays in an executor's memory."""
    if len(index) > 1:
        sent._value = None
        del sent._value


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 10, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None, piece_bytes: int = 16 << 20) -> DataFrame:
    """Per document: doc_id, columns keep, and RESULTS.

    n_words, n_hit, n_items, items_sha256, contaminated and items say what windows hit; a window is `width`
    consecutive words of an item, or a whole shorter item. longest is the number of words of the longest
    verbatim match that begins where a window does, with its item, the item's word and the document's word
    (from 0); 0 and nulls if nothing is hit. Ties go to the match that begins first in the document,
    then to the smallest item and word.

    Null and empty texts have no words; very long texts are shards of their own; repeated rows and null
    ids give a row each; an empty benchmark hits nothing; an empty table gives no rows. Columns outside
    keep are ignored; a result whose name a kept column has gets an underscore at its end. One
    pass without a shuffle.
    """
    keep = keep or []
    index = pieces(benchmark, width=width, piece_bytes=piece_bytes)
    names = free_names(keep, "doc_id", *(n for n, _ in RESULTS))

    def look(each: list[list[bytes]]) -> list[tuple]:
        size = np.array([len(w) for w in each], np.int64)
        begin = np.concatenate(([0], np.cumsum(size + 1)))
        hit = np.zeros(begin[-1] + 1, np.int64)
        items: list[set[int]] = [set() for _ in each]
        best: list[tuple] = [(0, None, None, None)] * len(each)
        for sent in index:
            piece = sent.value
            shard = Shard(each, piece)
            which, place = piece.occurrences(shard.order, shard.seq)
            np.add.at(hit, place, 1)
            np.add.at(hit, place + piece.n_words[piece.windows[which]], -1)
            for d, k in set(zip(shard.doc_of(place).tolist(), which.tolist())):
                items[d].update(piece.items[k])
            place = np.unique(place)
            ends = np.flatnonzero(shard.seq == 0)  # a word that no item has, or the end of a document
            words, _ = longest_of(piece.order, piece.seq, shard.seq, place, ends[np.searchsorted(ends, place)] - place)
            owner = shard.doc_of(place)
            rank = np.lexsort((place, -words, owner))
            for j in rank[np.concatenate(([True], owner[rank][1:] != owner[rank][:-1]))].tolist() if len(rank) else ():  # the best of each document
                d, at, n = int(owner[j]), place[j : j + 1], words[j : j + 1]
                lo, hi = (int(search(piece.order, piece.seq, shard.seq, at, n, after)[0]) for after in (False, True))
                found = piece.suffix_of[piece.order[lo:hi]]
                item, word = min(zip(piece.item[found].tolist(), piece.word[found].tolist()))
                known, new = best[d], (int(n[0]), item, word, int(at[0] - begin[d]))
                if not known[0] or (-new[0], new[3], *new[1:3]) < (-known[0], known[3], *known[1:3]):
                    best[d] = new
            let_go(sent, index)
        covered = np.concatenate(([0], np.cumsum(np.cumsum(hit)[:-1] > 0)))
        out = []
        for i in range(len(each)):
            n = int(covered[begin[i] + size[i]] - covered[begin[i]])
            sha = hashlib.sha256(",".join(sorted(map(str, items[i]))).encode()).hexdigest()
            out.append((int(size[i]), n, len(items[i]), sha, n > 0, sorted(items[i]), *best[i]))
        return out

    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_(), pa.list_(pa.int64()), pa.int64(), pa.int64(), pa.int64(), pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b, each in shards(whole, 1):
                arrays = [pa.array(c, t) for c, t in zip(zip(*look(each)), kinds)]
                yield pa.RecordBatch.from_arrays([b.column(0), *(b.column(2 + i) for i in range(len(keep))), *arrays], places(len(keep) + 1 + len(RESULTS)))

    types = ["long", *(docs.schema[c].dataType.simpleString() for c in keep), *(t for _, t in RESULTS)]
    source = docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string"), *[F.col(f"`{c}`") for c in keep]).toDF(*places(len(keep) + 2))
    return source.mapInArrow(run, placed(types)).toDF(names[0], *keep, *names[1:])


def longest_matches(docs: DataFrame, benchmark: DataFrame, min_words: int = 10, id_col: str = "doc_id", text_col: str = "text", piece_bytes: int = 16 << 20) -> DataFrame:
    """The longest verbatim match of each item suffix in the whole corpus: item_id, item_word, doc_id, doc_word, n_words.

    One row for each word of an item from which min_words or more (or the whole of a shorter item) stand in
    some document. Every shard's suffix array gives its best; the best of all shards stays, ties go to the
    smallest doc_id, then to the first place. Null and empty texts match nothing, very long texts are shards
    of their own, repeated rows change nothing, documents without an id are places like others (the
    smallest id wins over none), empty tables give no rows, other columns are ignored whatever their names.
    """
    index = pieces(benchmark, width=min_words, piece_bytes=piece_bytes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b, each in shards(whole, 1):
                ids = b.column(0)
                for sent in index:
                    piece = sent.value
                    shard = Shard(each, piece)
                    words, _ = longest_of(shard.order, shard.seq, piece.seq, piece.start, piece.left)
                    good = np.flatnonzero((words >= min_words) | ((piece.word == 0) & (words == piece.left) & (words > 0)))
                    lo = search(shard.order, shard.seq, piece.seq, piece.start[good], words[good])
                    n = search(shard.order, shard.seq, piece.seq, piece.start[good], words[good], after=True) - lo
                    rows = []
                    for j, at, m in zip(good.tolist(), lo.tolist(), n.tolist()):
                        place = shard.order[at : at + m]
                        doc = shard.doc_of(place)
                        known = [(i is None, i or 0, int(p - shard.begin[d])) for d, p in zip(doc.tolist(), place.tolist()) for i in (ids[d].as_py(),)]
                        none, i, p = min(known)
                        rows.append((int(piece.item[j]), int(piece.word[j]), None if none else i, p, int(words[j])))
                    let_go(sent, index)
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*rows) if rows else [[]] * 5)], places(5))

    source = docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string")).toDF("c0", "c1")
    found = source.mapInArrow(run, placed(["long"] * 5)).toDF("item_id", "item_word", "doc_id", "doc_word", "n_words")
    best = F.min(F.struct(-F.col("n_words"), F.col("doc_id").isNull(), "doc_id", "doc_word").alias("x"))
    return found.groupBy("item_id", "item_word").agg(best.alias("x")).select("item_id", "item_word", "x.doc_id", "x.doc_word", (-F.col("x.col1")).alias("n_words"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """docs without those that hold an item window; columns as they were.

    Rows with a null or empty text stay, very long texts are read whole, repeated rows go or stay together,
    an empty benchmark drops nothing, an empty table stays empty; columns may have any names.
    """
    found = contamination(docs, benchmark, keep=docs.columns, **options)
    flag = found.columns[len(docs.columns) + 5]
    return found.where(~F.col(f"`{flag}`")).select(*[F.col(f"`{c}`") for c in docs.columns])
