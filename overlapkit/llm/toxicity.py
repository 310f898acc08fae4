"""Toxicity scores of whole texts by a bidirectional gated recurrent network, trained in numpy.

A text is cut into overlapping windows of words; a word of over 64 bytes (scripts without spaces,
glued tokens) is cut into overlapping pieces that enter as words. A word enters as word inputs (its
log odds in the labelled documents, the largest log odds of its beginnings, a trained embedding) and character
inputs (largest and mean log odds of its character n-grams, the mean of their trained embeddings). Two gated recurrent layers read a
window in both directions, attention pools their states, and a logistic unit scores it. The score
of a text is that of its most toxic window, calibrated on the labelled documents.

Labels are of documents, not windows: training takes, of each toxic document, the windows that
the log odds and later the network itself find worst, and hard and random windows of clean ones.
Log odds that train the network leave out the document at hand.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.common import free_names, placed, places

WIDTH, STRIDE = 32, 24  # words of a window, words between the starts of two
HIDDEN, EMBED = 12, 6
ODDS = 4  # inputs that are log odds: of the word, largest and mean of its n-grams, largest of its beginnings
ODDS_BITS, WORD_BITS, GRAM_BITS = 18, 15, 16
LONGEST, PIECE_STRIDE = 64, 48  # bytes of a word taken whole; bytes between the starts of a longer one's pieces
STEMS = range(4, 9)  # bytes of the beginnings of words that are inputs
CUT = b"\0"  # in no word
SPACED = bytes(c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: str | None) -> list[bytes]:
    """Words of a text; longer ones than LONGEST bytes as overlapping pieces, with CUT at cut ends."""
    words = text.lower().encode("utf-8", "replace").translate(SPACED).split() if text else []
    if all(len(w) <= LONGEST for w in words):
        return words
    return [p for w in words for p in (pieces_of(w) if len(w) > LONGEST else (w,))]


def pieces_of(word: bytes) -> list[bytes]:
    starts = range(0, len(word) - LONGEST + PIECE_STRIDE, PIECE_STRIDE)
    return [CUT * (i > 0) + word[i : i + LONGEST] + CUT * (i + LONGEST < len(word)) for i in starts]


def grams_of(word: bytes) -> list[int]:
    """Hashes of the character n-grams of 3 to 5 bytes, with marks at both ends of the word (none where it is cut)."""
    w = (b"" if word.startswith(CUT) else b"^") + word.strip(CUT) + (b"" if word.endswith(CUT) else b"$")
    n = len(w)
    return [crc32(w[i : i + k]) for k in (3, 4, 5) for i in range(n - k + 1)] or [crc32(w)]


def stems_of(word: bytes) -> list[int]:
    """Hashes of the beginnings of a word, of STEMS bytes; a shorter word is its own only one."""
    w = word.strip(CUT)
    return [crc32(w[:k]) for k in STEMS if k <= len(w)] or [crc32(w)]


def window_starts(n: int) -> range:
    """Starts of all windows of a text of n words; the last one reaches its end."""
    return range(0, max(1, n - WIDTH + STRIDE), STRIDE)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-x))


def _gru(p: np.ndarray, u: np.ndarray, keep: list | None = None) -> np.ndarray:
    """States (T, B, H) of a gated recurrent layer over projected inputs (T, B, 3H)."""
    t, b, k = p.shape
    n = k // 3
    h = np.zeros((b, n), np.float32)
    out = np.empty((t, b, n), np.float32)
    for i in range(t):
        hu = h @ u
        zr = _sigmoid(p[i, :, : 2 * n] + hu[:, : 2 * n])
        z, r = zr[:, :n], zr[:, n:]
        c = np.tanh(p[i, :, 2 * n :] + r * hu[:, 2 * n :])
        if keep is not None:
            keep.append((h, z, r, c, hu[:, 2 * n :]))
        h = c + z * (h - c)
        out[i] = h
    return out


def _gru_back(dout: np.ndarray, u: np.ndarray, kept: list) -> tuple[np.ndarray, np.ndarray]:
    """Gradients of the projected inputs and of u."""
    t, b, n = dout.shape
    dp, du, dh = np.empty((t, b, 3 * n), np.float32), np.zeros_like(u), np.zeros((b, n), np.float32)
    for i in range(t - 1, -1, -1):
        h, z, r, c, hu = kept[i]
        dh = dh + dout[i]
        dc = dh * (1 - z) * (1 - c * c)
        dz = dh * (h - c) * z * (1 - z)
        dr = dc * hu * r * (1 - r)
        dp[i] = np.concatenate((dz, dr, dc), 1)
        dhu = np.concatenate((dz, dr, dc * r), 1)
        du += h.T @ dhu
        dh = dh * z + dhu @ u.T
    return dp, du


def flat(lists) -> tuple[np.ndarray, np.ndarray]:
    """(numbers one after another, how many of each list)."""
    lists = list(lists)
    n = np.fromiter(map(len, lists), np.int64, len(lists))
    return np.fromiter((x for y in lists for x in y), np.int64, int(n.sum())), n


def largest(odds: np.ndarray, g: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Largest odds among the hashes of each list."""
    return np.maximum.reduceat(odds[g & ((1 << ODDS_BITS) - 1)], np.cumsum(n) - n) if len(n) else np.zeros(0, np.float32)


class Network:
    """Parameters, word features and the forward pass."""

    def __init__(self, seed: int = 11):
        rng = np.random.default_rng(seed)
        d = ODDS + 2 * EMBED
        f = lambda *s: (rng.standard_normal(s) * 0.2).astype(np.float32)
        self.p = {"we": f(1 << WORD_BITS, EMBED) * 0.1, "ce": f(1 << GRAM_BITS, EMBED) * 0.1, "wf": f(d, 3 * HIDDEN), "wb": f(d, 3 * HIDDEN), "bf": np.zeros(3 * HIDDEN, np.float32), "bb": np.zeros(3 * HIDDEN, np.float32), "uf": f(HIDDEN, 3 * HIDDEN), "ub": f(HIDDEN, 3 * HIDDEN), "att": f(2 * HIDDEN), "out": f(2 * HIDDEN), "bias": np.zeros(1, np.float32)}
        self.word_odds = self.gram_odds = self.stem_odds = np.zeros(1 << ODDS_BITS, np.float32)
        self.scale = (1.0, 0.0)  # calibration of a document's largest logit

    def features(self, words: list[bytes], grams: list[list[int]]):
        """(inputs, word rows, flat n-gram rows, their starts and lengths) of some words."""
        h = np.fromiter(map(crc32, words), np.int64, len(words))
        g, n = flat(grams)
        return self.inputs(h, g, n, largest(self.stem_odds, *flat(map(stems_of, words))))

    def inputs(self, h: np.ndarray, g: np.ndarray, n: np.ndarray, stem: np.ndarray, word_odds=None, gram_odds=None):
        """The same from hashes: h of the words, g of their n-grams one after another, n of each; stem: largest odds of their beginnings."""
        wo, go = (self.word_odds if word_odds is None else word_odds), (self.gram_odds if gram_odds is None else gram_odds)
        s = np.cumsum(n) - n
        odds = go[g & ((1 << ODDS_BITS) - 1)]
        rows, grows = h & ((1 << WORD_BITS) - 1), g & ((1 << GRAM_BITS) - 1)
        chars = np.add.reduceat(self.p["ce"][grows], s) / n[:, None].astype(np.float32)
        x = np.concatenate((wo[h & ((1 << ODDS_BITS) - 1)][:, None], np.maximum.reduceat(odds, s)[:, None], (np.add.reduceat(odds, s) / n)[:, None].astype(np.float32), stem[:, None], self.p["we"][rows], chars), 1).astype(np.float32)
        return x, rows, grows, s, n

    def project(self, x: np.ndarray) -> np.ndarray:
        return np.concatenate((x @ self.p["wf"] + self.p["bf"], x @ self.p["wb"] + self.p["bb"]), 1)

    def logits(self, proj: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """Window logits; proj row 0 is padding, ids (T, B) are rows of proj."""
        k = 3 * HIDDEN
        hf = _gru(proj[:, :k][ids], self.p["uf"])
        hb = _gru(proj[:, k:][ids[::-1]], self.p["ub"])[::-1]
        a = hf @ self.p["att"][:HIDDEN] + hb @ self.p["att"][HIDDEN:]
        a = np.where(ids > 0, a, np.float32(-1e9))
        a = np.exp(a - a.max(0))
        a /= a.sum(0)
        return (a * (hf @ self.p["out"][:HIDDEN] + hb @ self.p["out"][HIDDEN:])).sum(0) + self.p["bias"][0]

    def step(self, feats: tuple, ids: np.ndarray, y: np.ndarray) -> tuple[float, dict]:
        """Loss and gradients of one batch of windows; feats are of the batch's words (row 0 padding)."""
        p, k = self.p, 3 * HIDDEN
        x, rows, grows, s, n = feats
        proj = self.project(x)
        proj[0] = 0
        kf, kb = [], []
        hf = _gru(proj[:, :k][ids], p["uf"], kf)
        hb = _gru(proj[:, k:][ids[::-1]], p["ub"], kb)
        both = np.concatenate((hf, hb[::-1]), 2)
        e = both @ p["att"]
        e = np.where(ids > 0, e, np.float32(-1e9))
        a = np.exp(e - e.max(0))
        a /= a.sum(0)
        v = both @ p["out"]
        logit = (a * v).sum(0) + p["bias"][0]
        prob = _sigmoid(logit)
        loss = float(-np.mean(y * np.log(prob + 1e-7) + (1 - y) * np.log(1 - prob + 1e-7)))
        d = ((prob - y) / len(y)).astype(np.float32)
        dv = a * d
        de = a * (v - (a * v).sum(0)) * d
        g = {"bias": np.array([d.sum()], np.float32), "out": np.einsum("tb,tbh->h", dv, both), "att": np.einsum("tb,tbh->h", de, both)}
        dboth = dv[:, :, None] * p["out"] + de[:, :, None] * p["att"]
        dpf, g["uf"] = _gru_back(dboth[:, :, :HIDDEN], p["uf"], kf)
        dpb, g["ub"] = _gru_back(dboth[::-1, :, HIDDEN:], p["ub"], kb)
        dproj = np.zeros_like(proj)
        np.add.at(dproj[:, :k], ids.ravel(), dpf.reshape(-1, k))
        np.add.at(dproj[:, k:], ids[::-1].ravel(), dpb.reshape(-1, k))
        dproj[0] = 0
        g["wf"], g["wb"] = x.T @ dproj[:, :k], x.T @ dproj[:, k:]
        g["bf"], g["bb"] = dproj[:, :k].sum(0), dproj[:, k:].sum(0)
        dx = dproj[:, :k] @ p["wf"].T + dproj[:, k:] @ p["wb"].T
        g["we"], g["ce"] = np.zeros_like(p["we"]), np.zeros_like(p["ce"])
        np.add.at(g["we"], rows, dx[:, ODDS : ODDS + EMBED])
        np.add.at(g["ce"], grows, np.repeat(dx[:, ODDS + EMBED :] / n[:, None].astype(np.float32), n, axis=0))
        return loss, g


def _odds(tox: np.ndarray, clean: np.ndarray, share: float, strength: float = 4.0) -> np.ndarray:
    x = np.log((np.maximum(tox, 0) + strength * share) / (np.maximum(clean, 0) + strength * (1 - share))) - np.log(share / (1 - share))
    return np.clip(x, -1.5, 4).astype(np.float32)


def fit(rows: list[tuple[str, int]], epochs: int = 3, windows: int = 3, batch: int = 128, seed: int = 5) -> Network:
    """A network from labelled texts [(text, 0 or 1)]. With one class only, a network of that class's score."""
    net, rng = Network(), np.random.default_rng(seed)
    docs = [(words_of(t), int(y)) for t, y in rows]
    docs = [(w, y) for w, y in docs if w]
    n_tox = sum(y for _, y in docs)
    if not n_tox or n_tox == len(docs):
        net.scale = (0.0, 4.0 if n_tox else -4.0)
        return net
    share = n_tox / len(docs)
    mask = (1 << ODDS_BITS) - 1
    index: dict[bytes, int] = {b"": 0}
    docs = [(np.fromiter((index.setdefault(x, len(index)) for x in w), np.int64, len(w)), y) for w, y in docs]
    hashes = np.fromiter(map(crc32, index), np.int64, len(index))
    kinds = {}
    for kind, cut_up in (("g", grams_of), ("s", stems_of)):
        numbers, sizes = flat(map(cut_up, index))
        kinds[kind] = numbers.astype(np.uint32), sizes, np.cumsum(sizes) - sizes
    del index, numbers
    sizes = kinds["g"][1]

    def at_words(ids: np.ndarray, kind: str) -> np.ndarray:
        numbers, n, begin = kinds[kind][0], kinds[kind][1][ids], kinds[kind][2]
        return numbers[np.arange(n.sum()) + np.repeat(begin[ids] - (np.cumsum(n) - n), n)].astype(np.int64)

    def inputs(ids: np.ndarray, y: int):
        return net.inputs(hashes[ids], at_words(ids, "g"), sizes[ids], largest(tables["s"][y], at_words(ids, "s"), kinds["s"][1][ids]), tables["w"][y], tables["g"][y])

    counts = {(kind, y): np.zeros(mask + 1, np.float32) for kind in "wgs" for y in (0, 1)}
    for ids, y in docs:
        own = np.unique(ids)
        counts["w", y][np.unique(hashes[own] & mask)] += 1
        for kind in "gs":
            counts[kind, y][np.unique(at_words(own, kind) & mask)] += 1
    tables = {}
    for kind in "wgs":
        t, c = counts[kind, 1], counts[kind, 0]
        tables[kind] = {None: _odds(t, c, share), 1: _odds(t - 1, c, share), 0: _odds(t, c - 1, share)}
    net.word_odds, net.gram_odds, net.stem_odds = (tables[kind][None] for kind in "wgs")

    def cut(ids: np.ndarray) -> np.ndarray:
        """(windows, WIDTH) word numbers, 0 where a window has no word."""
        starts = window_starts(len(ids))
        padded = np.zeros(starts[-1] + WIDTH, np.int64)
        padded[: len(ids)] = ids
        return np.lib.stride_tricks.sliding_window_view(padded, WIDTH)[::STRIDE]

    def prepare(wins: np.ndarray, y: int):
        words, ids = np.unique(np.concatenate(([0], wins.T.ravel())), return_inverse=True)
        return inputs(words, y), ids[1:].reshape(WIDTH, len(wins))

    def ranked(y: int, by_network: bool) -> list[tuple[np.ndarray, np.ndarray]]:
        """(windows, values) of each document of a class, worst window first."""
        value_of = np.zeros((len(sizes), 6 * HIDDEN if by_network else 1), np.float32)
        for at in range(0, len(sizes), 20_000):
            part = np.arange(at, min(at + 20_000, len(sizes)))
            x = inputs(part, y)[0]
            value_of[part] = net.project(x) if by_network else x[:, [0, 1, 3]].sum(1, keepdims=True)
        value_of[0] = 0 if by_network else -9
        out = []
        for ids, z in docs:
            if z == y:
                wins = cut(ids)
                value = np.concatenate([net.logits(value_of, np.ascontiguousarray(wins[i : i + 1024].T)) for i in range(0, len(wins), 1024)]) if by_network else value_of[wins, 0].max(1)
                order = np.argsort(-value, kind="stable")
                out.append((wins[order], value[order]))
        return out

    state = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.p.items()}
    done = 0
    for mined in (False, True):
        by: dict[int, np.ndarray] = {}
        by[1] = np.concatenate([w[:windows][v[:windows] >= v[0] - (2.0 if mined else 1.0)] for w, v in ranked(1, mined)])
        by[0] = np.concatenate([np.concatenate((w[:2], w[2:][rng.integers(0, len(w) - 2, 1)] if len(w) > 2 else w[:0])) for w, _ in ranked(0, mined)])
        for _ in range(epochs):
            # half a batch of each class, each with the odds that leave out its own documents
            steps = max(8, min(60, max(len(by[0]), len(by[1])) // (batch // 2)))
            for _ in range(steps):
                grads: dict[str, np.ndarray] = {}
                for y in (0, 1):
                    pick = by[y][rng.integers(0, len(by[y]), batch // 2)]
                    feats, ids = prepare(pick, y)
                    _, g = net.step(feats, ids, np.full(len(pick), y, np.float32))
                    for k, v in g.items():
                        grads[k] = grads[k] + v if k in grads else v
                done += 1
                rate = 0.01 * min(1.0, done / 20)
                for k, g in grads.items():
                    m, v = state[k]
                    m *= 0.9
                    m += 0.1 * g
                    v *= 0.999
                    v += 0.001 * g * g
                    net.p[k] -= rate * (m / (1 - 0.9**done)) / (np.sqrt(v / (1 - 0.999**done)) + 1e-6)
    top = [np.array([v[0] for _, v in ranked(z, True)]) for z in (0, 1)]
    y = np.repeat((0.0, 1.0), (len(top[0]), len(top[1])))
    top = np.concatenate(top)
    a, b = 1.0, 0.0
    weight = np.where(y == 1, np.sqrt(1 / y.mean() - 1), 1.0)
    for _ in range(200):  # calibration: logistic regression on the largest logit, with a small ridge
        q = _sigmoid(a * top + b)
        d = weight * (q - y)
        s = weight * q * (1 - q) + 1e-9
        h = np.array([[(s * top * top).sum() + 0.1, (s * top).sum()], [(s * top).sum(), s.sum() + 0.1]])
        move = np.linalg.solve(h, np.array([(d * top).sum() + 0.1 * (a - 1), d.sum() + 0.1 * b]))
        a, b = a - float(np.clip(move[0], -1, 1)), b - float(np.clip(move[1], -1, 1))
        if np.abs(move).max() < 1e-8:
            break
    net.scale = (max(a, 0.05), b)
    return net


class Scorer:
    """Scores texts; projected inputs of words seen before are remembered in one table."""

    def __init__(self, net: Network, memory_words: int = 120_000):
        self.net, self.memory = net, memory_words
        self.table = np.zeros((memory_words, 6 * HIDDEN), np.float32)
        self.index: dict[bytes, int] = {b"": 0}

    def _rows(self, texts: list[list[bytes]]) -> list[list[int]]:
        index = self.index
        fresh = {w for words in texts for w in words if w not in index}
        if len(index) + len(fresh) > self.memory:
            index.clear()
            index[b""] = 0
            fresh = {w for words in texts for w in words}
            if len(fresh) >= self.memory:
                self.table = np.zeros((len(fresh) + 1, 6 * HIDDEN), np.float32)
                self.memory = len(fresh) + 1
        new = list(fresh)
        for at in range(0, len(new), 8192):
            part = new[at : at + 8192]
            rows = range(len(index), len(index) + len(part))
            self.table[rows.start : rows.stop] = self.net.project(self.net.features(part, [grams_of(w) for w in part])[0])
            index.update(zip(part, rows))
        return [[index[w] for w in words] for words in texts]

    def scores(self, texts: list[str | None]) -> np.ndarray:
        """Scores of whole texts, over all their windows, a bounded number of words at a time."""
        words = [words_of(t) for t in texts]
        best = np.full(len(texts), -np.inf)
        at = 0
        while at < len(words):  # groups of texts of about 100,000 words
            end, size = at, 0
            while end < len(words) and (end == at or size + len(words[end]) <= 100_000):
                size += len(words[end])
                end += 1
            wins, owner = [], []
            for i, row in enumerate(self._rows(words[at:end])):
                if row:
                    starts = window_starts(len(row))
                    padded = np.zeros(starts[-1] + WIDTH, np.int32)
                    padded[: len(row)] = row
                    wins.append(np.lib.stride_tricks.sliding_window_view(padded, WIDTH)[::STRIDE])
                    owner += [at + i] * len(starts)
            if wins:
                ids = np.concatenate(wins)
                owner = np.array(owner)
                for j in range(0, len(ids), 1024):
                    np.maximum.at(best, owner[j : j + 1024], self.net.logits(self.table, np.ascontiguousarray(ids[j : j + 1024].T)))
            at = end
        a, b = self.net.scale
        out = _sigmoid(np.clip(a * np.where(np.isfinite(best), best, 0.0) + b, -30, 30))
        return np.where(np.isfinite(best), out, min(0.01, float(_sigmoid(b))) if a else _sigmoid(b))


def training_rows(docs: DataFrame, labels: DataFrame, per_class: int = 2000, max_bytes: int = 64 << 20, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> list[tuple[str, int]]:
    """At most per_class labelled whole texts and max_bytes of text of each class, those of the smallest hashes of their ids.

    Texts of over an eighth of max_bytes are no training texts, and the others are taken whole up to
    max_bytes together, so the driver holds a bounded sample. Null labels, ids and texts are no rows.
    """
    key, text = F.col(f"`{id_col}`"), F.col(f"`{text_col}`").cast("string")
    picked = None
    for y in (0, 1):
        part = labels.where(F.col(f"`{label_col}`") == y).where(key.isNotNull()).select(key.alias("id"), F.lit(y).alias("y")).distinct().orderBy(F.xxhash64("id"), "id").limit(per_class)
        picked = part if picked is None else picked.union(part)
    texts = docs.select(key.alias("id"), text.alias("text")).where(F.octet_length("text") <= max_bytes // 8).join(F.broadcast(picked), "id")  # at most 2 x per_class ids
    held: list[list[tuple]] = [[], []]  # of each class a heap, largest hash first
    size, past = [0, 0], [None, None]  # bytes held; negative of the least hash passed over
    for r in texts.select(F.xxhash64("id").alias("h"), "id", "text", "y").toLocalIterator():
        heapq.heappush(held[r.y], (-r.h, r.id, r.text))
        size[r.y] += len(r.text.encode())
        while size[r.y] > max_bytes:
            h, _, t = heapq.heappop(held[r.y])
            size[r.y] -= len(t.encode())
            past[r.y] = h if past[r.y] is None else max(past[r.y], h)
    return sorted((t, y) for y in (0, 1) for h, _, t in held[y] if past[y] is None or h > past[y])


def train(docs: DataFrame, labels: DataFrame, per_class: int = 2000, **options) -> Network:
    """A network from a bounded sample of labelled documents (per_class, max_bytes of training_rows).

    Null texts, ids and labels are left out, empty texts say nothing, very long ones are cut into all their windows;
    a document with both labels counts for both; repeated rows count again; other columns are
    ignored whatever their names. Without a document of both classes the network gives one score.
    """
    return fit(training_rows(docs, labels, per_class, **options))


def score(docs: DataFrame, net: Network, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Per document: doc_id, score (0 to 1), and the columns keep between them.

    Null texts and texts without a word get a low score. All windows of whole texts are scored, of
    very long ones as well, in one pass without a shuffle. Repeated rows, ties and null ids give a row
    each; an empty table gives no rows. Columns outside keep are ignored; a result whose name a
    kept column has gets an underscore at its end.
    """
    keep = keep or []
    sent = docs.sparkSession.sparkContext.broadcast(net)  # bounded by the network's size
    first, last = free_names(keep, "doc_id", "score")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(sent.value)
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                b = whole.slice(at, 1000)
                yield pa.RecordBatch.from_arrays([b.column(0), *(b.column(2 + i) for i in range(len(keep))), pa.array(scorer.scores(b.column(1).to_pylist()), pa.float64())], places(len(keep) + 2))

    types = ["long", *(docs.schema[c].dataType.simpleString() for c in keep), "double"]
    source = docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string"), *[F.col(f"`{c}`") for c in keep]).toDF(*places(len(keep) + 2))
    return source.mapInArrow(run, placed(types)).toDF(first, *keep, last)


def drop_toxic(docs: DataFrame, net: Network, threshold: float = 0.7, **options) -> DataFrame:
    """docs without those of a score of the threshold or more; columns as they were.

    Rows with a null or empty text stay, repeated rows go or stay together, a score equal to the
    threshold goes; an empty table stays empty; columns may have any names.
    """
    out = score(docs, net, keep=docs.columns, **options)
    return out.where(F.col(f"`{out.columns[-1]}`") < threshold).select(*[F.col(f"`{c}`") for c in docs.columns])
