"""Language identification by unigram pieces, summed over all segmentations.

Each language has a probability for every piece of a fixed public vocabulary. A word's
probability is the sum over all ways to cut it into pieces (a forward pass over its characters),
a text's that of its words. The piece probabilities are fitted by expectation maximisation,
forwards and backwards over the word counts of labelled documents.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from overlapkit.llm.common import free_names, placed, places
from overlapkit.llm.vocab import DEFAULT_MODEL, NORMAL, SPACE, USER, read_model

WORDS = re.compile(r"[^\W\d_]+")  # letters, and numerals such as ½ that words_in() takes out
FLOOR = 1e-7  # probability of one character that no piece of a language has
TINY = 1e-290
SENT_IDS = 200_000  # languages, and training ids of all of them, that are broadcast


def words_in(text: str | None) -> list[str]:
    """Lower-cased runs of letters of a text."""
    words = WORDS.findall(text.lower()) if text else []
    if all(map(str.isalpha, words)):
        return words
    return [x for w in words for x in ("".join(c if c.isalpha() else " " for c in w).split())]


def vocabulary(path: str = DEFAULT_MODEL) -> list[str]:
    """Every piece of the model file that can be part of a word, lower-cased: letters, or the space mark at a word's start and letters."""
    m = read_model(path)
    low = {p.lower() for p, k in zip(m.pieces, m.kinds) if k in (NORMAL, USER)}
    return sorted(p for p in low if (p[1:] if p.startswith(SPACE) else p).isalpha() or p == SPACE)


def word_counts(docs: DataFrame, lang_col: str = "lang", text_col: str = "text") -> DataFrame:
    """(lang, word, n) of lower-cased words; words are counted in each batch before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            counts: Counter = Counter()
            for lang, text in zip(b.column(0).to_pylist(), b.column(1)):
                counts.update((lang, w) for w in words_in(text.as_py()))
            langs, words = zip(*counts) if counts else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(words, pa.string()), pa.array(list(counts.values()), pa.int64())], ["lang", "word", "n"])

    return docs.select(F.col(lang_col).alias("lang"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))


def training_sample(labelled: DataFrame, per_lang: int, lang_col: str = "lang", id_col: str = "doc_id") -> DataFrame:
    """At most per_lang documents of each language, those of the smallest hash of their id.

    A first pass counts the rows of each language, a second keeps ids whose hash lies below a share that
    leaves about twice per_lang of them, so that no task ranks the ids of a whole language. Whole
    texts are fetched where they lie.
    """
    rows = labelled.where(F.col(f"`{lang_col}`").isNotNull() & F.col(f"`{id_col}`").isNotNull())
    ids = rows.select(F.col(f"`{lang_col}`").alias("lang"), F.col(f"`{id_col}`").alias("id"))
    counts = ids.groupBy("lang").agg(F.count("*").alias("n")).persist()
    counts = F.broadcast(counts) if counts.count() <= SENT_IDS else counts
    few = F.col("n") * (F.xxhash64("id") / F.lit(2.0**64) + 0.5) < 2 * per_lang
    thin = ids.join(counts, "lang").where((F.col("n") <= 2 * per_lang) | few).select("lang", "id").distinct()
    ranked = thin.withColumn("rank", F.row_number().over(W.partitionBy("lang").orderBy(F.xxhash64("id"), "id"))).where(F.col("rank") <= per_lang)
    picked = ranked.select("lang", "id").persist()
    n = picked.count()
    picked = F.broadcast(picked) if n <= SENT_IDS else picked  # beyond that many languages Spark joins by a shuffle
    return rows.join(picked, [rows[f"`{lang_col}`"] == picked["lang"], rows[f"`{id_col}`"] == picked["id"]], "left_semi")


def fit_pieces(words: dict[str, int], pieces: list[str], rounds: int = 2, smoothing: float = 0.05) -> np.ndarray:
    """Piece probabilities of one language from its word counts, by EM over all segmentations."""
    trie: dict = {}
    for i, p in enumerate(pieces):
        node = trie
        for c in p:
            node = node.setdefault(c, {})
        node[""] = i
    first = np.zeros(len(pieces))
    arcs_of = []
    for word, n in words.items():
        w = SPACE + word
        arcs = []
        for s in range(len(w)):
            node = trie
            for e in range(s + 1, len(w) + 1):
                node = node.get(w[e - 1])
                if node is None:
                    break
                i = node.get("")
                if i is not None:
                    arcs.append((s, e, i))
                    first[i] += n * (e - s)
        arcs_of.append((len(w), arcs, n))
    p = (first + smoothing) / (first + smoothing).sum()
    for _ in range(rounds):
        count = np.zeros(len(pieces))
        prob = p.tolist()
        for size, arcs, n in arcs_of:
            forward = [0.0] * (size + 1)
            forward[0] = 1.0
            at = 0
            total = len(arcs)
            for s in range(size):
                f = forward[s]
                got = False
                while at < total and arcs[at][0] == s:
                    _, e, i = arcs[at]
                    forward[e] += f * prob[i]
                    got |= e == s + 1
                    at += 1
                if not got:
                    forward[s + 1] += f * FLOOR
            if forward[size] < TINY:
                continue
            backward = [0.0] * (size + 1)
            backward[size] = 1.0
            at = total - 1
            scale = n / forward[size]
            for s in range(size - 1, -1, -1):
                got = False
                while at >= 0 and arcs[at][0] == s:
                    _, e, i = arcs[at]
                    mass = prob[i] * backward[e]
                    backward[s] += mass
                    count[i] += forward[s] * mass * scale
                    got |= e == s + 1
                    at -= 1
                if not got:
                    backward[s] += FLOOR * backward[s + 1]
        p = (count + smoothing) / (count + smoothing).sum()
    return p


class SegmentModel:
    """Trie of pieces with one probability per language at each accepting node."""

    def __init__(self, langs: list[str], pieces: list[str], probs: np.ndarray, memory_words: int = 400_000):
        self.langs, self.memory_words = langs, memory_words
        self.longest = max(map(len, pieces), default=1)
        self.trie: dict = {}
        for p, row in zip(pieces, probs.T.tolist()):
            node = self.trie
            for c in p:
                node = node.setdefault(c, {})
            node[""] = tuple(row)
        self.seen: dict[str, tuple[float, ...]] = {}

    def word(self, word: str) -> tuple[float, ...]:
        """Log probability of a word per language: the forward sums over all its segmentations."""
        w = SPACE + word
        n, k = len(w), len(self.langs)
        alpha: list = [None] * (n + 1)
        alpha[0] = [1.0] * k
        shift = 0.0
        for s in range(n):
            a = alpha[s]
            node, e, single = self.trie, s, False
            while e < n:
                node = node.get(w[e])
                if node is None:
                    break
                e += 1
                row = node.get("")
                if row is not None:
                    single |= e == s + 1
                    b = alpha[e]
                    alpha[e] = [x * y for x, y in zip(a, row)] if b is None else [z + x * y for x, y, z in zip(a, row, b)]
            if not single:
                b = alpha[s + 1]
                alpha[s + 1] = [x * FLOOR for x in a] if b is None else [z + x * FLOOR for x, z in zip(a, b)]
            if max(alpha[s + 1]) < 1e-100:  # very long words: rescale what is still open
                reach = min(n, s + self.longest) + 1  # no arc has gone farther
                top = max(max(x) for x in alpha[s + 1 : reach] if x is not None)
                shift += math.log(top)
                for j in range(s + 1, reach):
                    if alpha[j] is not None:
                        alpha[j] = [x / top for x in alpha[j]]
        return tuple(math.log(max(x, TINY)) + shift for x in alpha[n])

    def logprobs(self, word: str) -> tuple[float, ...]:
        out = self.seen.get(word)
        if out is None:
            out = self.word(word)
            if len(word) <= 40:
                if len(self.seen) >= self.memory_words:
                    self.seen.clear()
                self.seen[word] = out
        return out

    def predict(self, text: str | None) -> tuple[str, float]:
        """(language, its posterior); und and 0 for a text without letters."""
        words = words_in(text)
        if not words or not self.langs:
            return "und", 0.0
        get, slow = self.seen.get, self.logprobs
        total = [math.fsum(x) for x in zip(*[get(w) or slow(w) for w in words])]
        best = max(total)
        post = 1.0 / sum(math.exp(x - best) for x in total)
        return self.langs[total.index(best)], post


def train(labelled: DataFrame, per_lang: int = 500, model_path: str = DEFAULT_MODEL, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id", rounds: int = 2) -> tuple[list[str], list[str], np.ndarray]:
    """(languages, pieces, probabilities) from at most per_lang whole documents of each language.

    Rows without id, language or letters teach nothing; ties of a hash go by id; of repeated ids all
    texts count; very long texts are read whole; other columns are ignored whatever their names; an empty
    table gives a model without languages.
    """
    pieces = vocabulary(model_path)
    sample = training_sample(labelled.select(id_col, lang_col, text_col), per_lang, lang_col, id_col)
    by_lang: dict[str, dict[str, int]] = {}
    for r in word_counts(sample, lang_col, text_col).toLocalIterator():  # bounded by the sample
        by_lang.setdefault(r.lang, {})[r.word] = r.n
    langs = sorted(by_lang)
    probs = np.array([fit_pieces(dict(sorted(by_lang[x].items())), pieces, rounds) for x in langs]).reshape(len(langs), len(pieces))
    return langs, pieces, probs


def predict(docs: DataFrame, model: tuple[list[str], list[str], np.ndarray], id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Per document: doc_id, columns keep, lang_pred, score.

    Null texts and texts without a letter are `und` with score 0; with no learned language all
    are. Equal scores go to the first language by name. Very long
    texts are read whole; repeated rows and null ids give a row each; an empty table gives no rows. Columns outside keep are ignored; a result whose name a kept
    column has gets an underscore at its end. One pass, no shuffle.
    """
    keep = keep or []
    sent = docs.sparkSession.sparkContext.broadcast(model)  # bounded: languages x pieces
    first, *last = free_names(keep, "doc_id", "lang_pred", "score")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = SegmentModel(*sent.value)
        for b in batches:
            found = [machine.predict(t.as_py()) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), *(b.column(2 + i) for i in range(len(keep))), pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.float64())], places(len(keep) + 3))

    types = ["long", *(docs.schema[c].dataType.simpleString() for c in keep), "string", "double"]
    source = docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string"), *[F.col(f"`{c}`") for c in keep]).toDF(*places(len(keep) + 2))
    return source.mapInArrow(run, placed(types)).toDF(first, *keep, *last)


def held_out(id_col: str, folds: int, fold: int):
    """Whether crc32 of the id as text falls into a fold (null ids do not)."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string")), F.lit(folds)) == fold, F.lit(False))
