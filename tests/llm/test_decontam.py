"""Suffix arrays of shards, longest matches and the registered query against brute force."""

import hashlib
import random
import re

import numpy as np

from overlapkit.llm import decontam


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def shared(a, b):
    n = 0
    while n < len(a) and n < len(b) and a[n] == b[n]:
        n += 1
    return n


def test_suffix_array_is_sorted():
    rng = random.Random(1)
    for _ in range(200):
        v = rng.choice([1, 2, 5])
        seq = np.array([rng.choice([0, *list(range(1, v + 1)) * 4]) for _ in range(rng.randint(0, 120))] + [0] * 16, np.int32)

        def suffix(i, seq=seq):
            return seq[i : i + int(np.flatnonzero(seq[i:] == 0)[0])].tolist()

        places = [i for i in range(len(seq)) if seq[i]]
        assert decontam.suffix_array(seq, v, len(seq)).tolist() == sorted(places, key=lambda i: (suffix(i), i))
        part = decontam.suffix_array(seq, v, 5).tolist()
        assert sorted(part) == places and [suffix(i)[:5] for i in part] == sorted(suffix(i)[:5] for i in part)


def brute(docs, items, width=10):
    """Per document: the columns of the contract, then the longest match from a hit place (words, item, item word, word)."""
    out = []
    for t in docs:
        w, hit, found, best = words(t), set(), set(), (0, None, None, None)
        for i, it in items:
            k = words(it)
            for j in range(max(1, len(k) - width + 1) if k else 0):
                win = k[j : j + width]
                for p in range(len(w) - len(win) + 1):
                    if w[p : p + len(win)] == win:
                        hit.update(range(p, p + len(win)))
                        found.add(i)
                        n, x, y = max((shared(w[p:], words(b)[q:]), -a, -q) for a, b in items for q in range(len(words(b))))
                        if (n, -p) > (best[0], -(best[3] or 0)) or best[1] is None:
                            best = (n, -x, -y, p)
        out.append((len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest(), bool(hit), *best))
    return out


def some(rng):
    vocab = ["".join(rng.choice("abc") for _ in range(2)) for _ in range(4)]
    text = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    items = [(i, text(n)) for i, n in enumerate([25, 12, 10, 3, 40])] + [(6, "Zq9 Été"), (7, ""), (8, None)]
    docs = [text(rng.randint(0, 40)) for _ in range(25)] + [items[0][1].upper() + "! x " + items[4][1], None, "", "zq9, Été", items[4][1][9:] + " ?? " + items[1][1], items[0][1] + " stranger strange", items[1][1] + " stranger " + items[1][1]]
    return docs, items


def test_longest_matches_of_documents_and_items(spark):
    docs, items = some(random.Random(11))
    d = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    want = brute(docs, [(i, t) for i, t in items if t])
    for piece in (16 << 20, 60):
        got = {r.doc_id: r for r in decontam.contamination(d, b, piece_bytes=piece).collect()}
        for i, x in enumerate(want):
            r = got[i]
            assert (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) == x[:5]
            if piece > 60 or not x[4]:
                assert (r.longest, r.longest_item, r.longest_item_word, r.longest_word) == x[5:]
            else:  # a piece sees its own items only; the best of them wins
                assert 0 < r.longest <= x[5]
    rows = {(r.item_id, r.item_word): (r.n_words, r.doc_id, r.doc_word) for r in decontam.longest_matches(d, b).collect()}
    expect = {}
    for i, it in items:
        k = words(it)
        for j in range(len(k)):
            n, doc, p = max(((shared(k[j:], words(t)[p:]), -x, -p) for x, t in enumerate(docs) for p in range(len(words(t)))), default=(0, 0, 0))
            if n >= 10 or (j == 0 and n == len(k)):
                expect[i, j] = (n, -doc, -p)
    assert rows == expect


def test_registered_query(spark, sf):
    from overlapkit.llm.queries import op7_decontamination

    got = {r.doc_id: r for r in op7_decontamination(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    windows = {}
    for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect():
        k = words(r.text)
        for j in range(max(1, len(k) - 9) if k else 0):
            windows.setdefault(tuple(k[j : j + 10]), set()).add(str(r.item_id))
    sizes = {len(k) for k in windows}
    for r in docs:
        w, hit, found = words(r.text), set(), set()
        for n in sizes:
            for p in range(len(w) - n + 1):
                if tuple(w[p : p + n]) in windows:
                    hit.update(range(p, p + n))
                    found |= windows[tuple(w[p : p + n])]
        g = got[r.doc_id]
        assert (g.n_words, g.n_hit, g.n_items, g.items_sha256, g.contaminated) == (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit))
        assert (g.longest >= 10) == bool(hit)
    assert any(r.contaminated for r in got.values())
