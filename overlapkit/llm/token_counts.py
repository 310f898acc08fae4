"""Greedy longest-match word-piece lengths by a linear automaton.

The vocabulary is a trie with two roots, one for pieces that start a word and one for pieces that
go on with it. Each node has a failure link and the number of tokens that the link pops: where no
edge fits, the automaton follows the link and adds the popped count, so that a word costs time
linear in its length and no piece is ever built. A word that the vocabulary cannot cover counts
as one unknown token.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.vocab import DEFAULT_MODEL, NORMAL, SPACE, USER, read_model


def vocabulary(path: str = DEFAULT_MODEL) -> tuple[list[str], list[str]]:
    """(pieces that start a word, pieces that go on) of a public vocabulary file."""
    m = read_model(path)
    usable = [p for p, k in zip(m.pieces, m.kinds) if k in (NORMAL, USER)]
    return [p[1:] for p in usable if p.startswith(SPACE) and len(p) > 1 and SPACE not in p[1:]], [p for p in usable if SPACE not in p]


class LongestMatch:
    """The automaton: edges, failure links, popped token counts."""

    def __init__(self, starts: Iterable[str], goes_on: Iterable[str]):
        self.edges: list[dict[str, int]] = [{}, {}]  # node 0: root of a word, node 1: root of what follows
        full = [False, False]
        for root, pieces in ((0, starts), (1, goes_on)):
            for piece in pieces:
                node = root
                for c in piece:
                    nxt = self.edges[node].get(c)
                    if nxt is None:
                        nxt = self.edges[node][c] = len(self.edges)
                        self.edges.append({})
                        full.append(False)
                    node = nxt
                full[node] = node > 1
        self.link = [-1] * len(full)  # -1: nothing can be popped, the word is unknown
        self.popped = [0] * len(full)
        queue = deque([0, 1])
        while queue:
            node = queue.popleft()
            for c, child in self.edges[node].items():
                if full[child]:
                    self.link[child], self.popped[child] = 1, 1
                else:
                    at, n = self.link[node], self.popped[node]
                    while at >= 0 and c not in self.edges[at]:
                        n += self.popped[at]
                        at = self.link[at]
                    if at >= 0:
                        self.link[child], self.popped[child] = self.edges[at][c], n
                queue.append(child)

    def count(self, word: str) -> int:
        """Number of pieces of the word; 0 if they cannot cover it."""
        edges, link, popped = self.edges, self.link, self.popped
        node, n = 0, 0
        for c in word:
            nxt = edges[node].get(c)
            while nxt is None:
                n += popped[node]
                node = link[node]
                if node < 0:
                    return 0
                nxt = edges[node].get(c)
            node = nxt
        while node > 1:  # what is left is popped piece by piece
            n += popped[node]
            node = link[node]
        return n if node == 1 else 0


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_path: str = DEFAULT_MODEL, memory_words: int = 300_000) -> DataFrame:
    """Per document: doc_id, n_words, n_tokens, n_unknown (words that count as one unknown token).

    Words are what lies between white space. Null and empty texts count 0; very long texts and
    words are read whole; repeated rows and null ids give a row each; an empty table gives no rows; other columns are ignored
    whatever their names. One pass, no shuffle; counts of words seen before are remembered, up to memory_words in a task.
    """
    starts, goes_on = vocabulary(model_path)
    sent = docs.sparkSession.sparkContext.broadcast((starts, goes_on))  # bounded by the vocabulary file

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = LongestMatch(*sent.value)
        count = automaton.count

        class Seen(dict):
            def __missing__(self, word):
                if len(self) >= memory_words:
                    self.clear()
                n = self[word] = count(word)
                return n

        seen = Seen()
        for b in batches:
            n_words, n_tokens, n_unknown = [], [], []
            for text in b.column(1):
                words = (text.as_py() or "").split()
                counts = [seen[w] for w in words]
                unknown = counts.count(0)
                n_words.append(len(words))
                n_tokens.append(sum(counts) + unknown)
                n_unknown.append(unknown)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(x, pa.int64()) for x in (n_words, n_tokens, n_unknown))], ["doc_id", "n_words", "n_tokens", "n_unknown"])

    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_words long, n_tokens long, n_unknown long")
