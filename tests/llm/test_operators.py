"""Operators on small tables against brute force, and their defined cases."""

import hashlib
import random
import re

import numpy as np
import pytest

from overlapkit.llm import decontam, html_text, langid, nn_descent, piece_fst, secrets, simhash_trie, suffix_dedup, token_counts, toxicity
from overlapkit.llm.vocab import DEFAULT_MODEL, read_model

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, first=0):
    return spark.createDataFrame([(first + i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], SCHEMA)


ODD = [None, "", " ", "a", "é" * 50, "word " * 3000, "same text here", "same text here"]


def odd_docs(spark):
    """Nulls everywhere, repeated rows, repeated and missing ids."""
    rows = [(i, t, None, None, None) for i, t in enumerate(ODD)] + [(3, "a", None, None, None), (None, "no id " * 30, None, None, None), (6, "other text of one id", None, None, None)]
    return spark.createDataFrame(rows, SCHEMA)


# 10 SimHash


def brute_parts(fps):
    part = list(range(len(fps)))
    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                a, b = part[i], part[j]
                part = [min(a, b) if x in (a, b) else x for x in part]
    return part


def test_trie_walk_is_exact(spark):
    rng = random.Random(3)
    fps = [rng.getrandbits(64) for _ in range(150)]
    for base in fps[:40]:
        f = base
        for _ in range(rng.randint(1, 6)):
            for b in rng.sample(range(64), rng.randint(1, 4)):
                f ^= 1 << b
            fps.append(f)
    fps = list(dict.fromkeys(fps))
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    classes = spark.createDataFrame(list(zip(signed, range(len(fps)))), "fp long, rep long")
    want = brute_parts(fps)
    for cell in (200_000, 3):  # a small cell size makes the relational walk do part of the work
        part = list(range(len(fps)))
        for a, b in sorted((r.a, r.b) for r in simhash_trie.fingerprint_links(classes, 3, cell).collect()):
            x, y = part[a], part[b]
            part = [min(x, y) if p in (x, y) else p for p in part]
        assert part == want


def test_fingerprint_by_definition():
    import xxhash

    for text in ("Ab\tcd  ef GH", "one", "", "x y", "İ Ab c d\x0be"):
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
        grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
        h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        assert simhash_trie.fingerprint(text.encode()) == sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash_defined_cases(spark):
    out = simhash_trie.simhash_components(odd_docs(spark))
    assert out.count() == odd_docs(spark).count()
    got = {(r.doc_id, r.fingerprint): r.component_id for r in out.collect()}
    assert got[0, "0" * 16] == got[1, "0" * 16] == 0
    assert simhash_trie.simhash_components(odd_docs(spark).limit(0)).count() == 0
    kept = simhash_trie.keep_one(odd_docs(spark))
    assert kept.columns == odd_docs(spark).columns and 0 < kept.count() <= 9


# 4 suffixes


def brute_repeats(texts, length):
    seen, out = set(), []
    for t in texts:
        b = (t or "").encode()
        hit = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            w = b[i : i + length]
            if w in seen:
                hit[i : i + length] = True
            seen.add(w)
        kept = bytes(x for x, h in zip(b, hit) if not h)
        out.append((len(b), int(hit.sum()), int((np.diff(np.concatenate(([0], hit.astype(int)))) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


def test_repeats_are_removed_exactly(spark):
    rng = random.Random(5)
    passage = "".join(rng.choice("abcde ") for _ in range(260))
    texts = ["".join(rng.choice("ab ") for _ in range(rng.randint(0, 400))) for _ in range(40)]
    texts += [t[:50] + passage[: rng.randint(90, 260)] + t[50:] for t in texts[:20]] + [passage, passage, "x" * 350, None, "", "é" * 99, "For " * 200]
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.remove_repeats(docs_of(spark, texts)).collect()}
    assert [got[i] for i in range(len(texts))] == brute_repeats(texts, 100)


def test_repeats_defined_cases(spark):
    out = suffix_dedup.remove_repeats(odd_docs(spark)).collect()
    assert len(out) == odd_docs(spark).count()
    assert suffix_dedup.remove_repeats(odd_docs(spark).limit(0)).count() == 0
    two = spark.createDataFrame([(1, "abcdefgh " * 30)] * 2, "doc_id long, text string")
    assert sorted(r.n_removed for r in suffix_dedup.remove_repeats(two).collect())[1] == 270


# 7 decontamination


def test_contamination_against_brute_force(spark):
    rng = random.Random(7)
    vocab = ["".join(rng.choice("abc") for _ in range(2)) for _ in range(6)]
    text = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    items = [(i, text(n)) for i, n in enumerate([25, 12, 10, 3, 2, 1])] + [(6, "Zq9 Été"), (7, ""), (8, None), (None, "aa bb")]
    texts = [text(rng.randint(0, 60)) for _ in range(30)] + [items[0][1].upper() + "! x " + items[1][1], None, "", "zq9, Été"]
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    bench = spark.createDataFrame(items, "item_id long, text string")
    for piece in (16 << 20, 40):  # one broadcast piece, and many
        got = {r.doc_id: r for r in decontam.contamination(docs_of(spark, texts), bench, piece_bytes=piece).collect()}
        for d, t in enumerate(texts):
            w, hit, found = words(t), set(), set()
            for i, it in items:
                k = words(it)
                for j in range(max(1, len(k) - 9) if k and i is not None else 0):
                    win = k[j : j + 10]
                    for p in range(len(w) - len(win) + 1):
                        if w[p : p + len(win)] == win:
                            hit.update(range(p, p + len(win)))
                            found.add(i)
            sha = hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest()
            assert (got[d].n_words, got[d].n_hit, got[d].n_items, got[d].items_sha256) == (len(w), len(hit), len(found), sha)
    runs = decontam.longest_matches(docs_of(spark, texts), bench).where("item_id = 0 and doc_id = 30").collect()
    assert max(r.n_words for r in runs) == 25
    clean = decontam.drop_contaminated(docs_of(spark, texts), bench)
    assert clean.columns == docs_of(spark, texts).columns and clean.where("doc_id = 30").isEmpty()


# 8 secrets


def test_secret_base_by_definition():
    rng = random.Random(2)
    parts = ["password", "Token", "api_key", "apikey", "=", ":", " ", '"', "'", "AKIA", "abcdef0123456789", "ABCDEFGH12345678", "secret", "ſecret", "x", "é", "\n", "/+_.-"]
    rx = [re.compile(r"""((?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd])|(?:[Pp][Aa][Ss][Ss][Ww][Dd])|(?:[Ss][Ee][Cc][Rr][Ee][Tt])|(?:[Tt][Oo][Kk][Ee][Nn])|(?:[Aa][Pp][Ii]_?[Kk][Ee][Yy]))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), re.compile("AKIA[A-Z0-9]+"), re.compile("[0-9a-f]+")]
    for _ in range(3000):
        t = "".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))
        want = [(m.start(), m.end(), 0) for m in rx[0].finditer(t) if len(m[2]) >= 12] + [(m.start(), m.end(), 1) for m in rx[1].finditer(t) if len(m[0]) >= 18] + [(m.start(), m.end(), 2) for m in rx[2].finditer(t) if len(m[0]) >= 16]
        assert secrets.base_spans(t) == sorted(want, key=lambda x: (x[0], x[2]))


def test_markov_models_separate_strings(spark):
    model = secrets.train()
    rows = secrets.labelled_samples(1000, seed=99)
    right = sum((secrets.llr(t, model) > 0) == bool(y) for t, y in rows)
    assert right / len(rows) > 0.97
    text = "key Zk3vQ9xT7bLm2RwYc8Hd5NfP and an_ordinary_identifier_name_2024_total"
    assert [s[2] for s in secrets.scan_text(text, model)[1]] == [3]
    assert secrets.redact_text(text, secrets.scan_text(text, model)[1]).startswith("key [secret] and")
    out = {r.doc_id: r for r in secrets.scan(odd_docs(spark)).collect()}
    assert out[0].spans == "" and secrets.redact(odd_docs(spark)).columns == odd_docs(spark).columns


# 3 and 6 tokens


def test_longest_match_counts():
    rng = random.Random(1)
    for _ in range(800):
        v = ["".join(rng.choice("ab") for _ in range(rng.randint(1, 5))) for _ in range(rng.randint(1, 6))]
        k = rng.randint(0, len(v))
        machine = token_counts.LongestMatch(v[:k], v[k:])
        for _ in range(8):
            w = "".join(rng.choice("ab") for _ in range(rng.randint(0, 9)))
            at = n = 0
            while at < len(w):
                end = next((e for e in range(len(w), at, -1) if w[at:e] in (v[:k] if at == 0 else v[k:])), None)
                if end is None:
                    n = 0
                    break
                at, n = end, n + 1
            assert machine.count(w) == n


def test_token_count_defined_cases(spark):
    got = {r.doc_id: r for r in token_counts.token_counts(odd_docs(spark)).where("doc_id in (0, 1, 5)").collect()}
    assert got[0].n_tokens == got[1].n_tokens == 0 and got[5].n_words == 3000


def test_pieces_equal_the_library():
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=DEFAULT_MODEL)
    machine = piece_fst.PieceTransducer(read_model())
    rng = random.Random(3)
    texts = ["", " ", "  a  b", "\n", "日本語", "🙂🙂 x", "a" * 40, "▁▁", "The quick brown fox"] + ["".join(rng.choice("abcdetheing \n▁éß日0123-_🙂") for _ in range(rng.randint(1, 60))) for _ in range(3000)]
    for t in texts:
        ids = machine.encode(t)
        assert ids == lib.encode(t) and machine.decode(ids) == lib.decode(ids)


def test_piece_weights_give_least_path():
    m = read_model()
    m.model_type, m.pieces, m.scores, m.kinds = 1, ["<unk>", "▁", "a", "b", "ab", "aba", "▁a", "ba"], [0, -2, -3, -3, -4, -4.5, -2.5, -3.2], [2] + [1] * 7
    machine = piece_fst.PieceTransducer(m)
    best = {}

    def walk(s, cost, path):
        if not s:
            best[cost] = path
        for i, p in list(enumerate(m.pieces))[1:]:
            if s.startswith(p):
                walk(s[len(p) :], cost - m.scores[i], [*path, i])

    walk("▁ababa", 0, [])
    assert machine.encode("ababa") == best[min(best)]


def test_encode_and_decode_tables(spark):
    rows = piece_fst.encode(odd_docs(spark))
    assert rows.where("not round_trip").isEmpty()
    back = {r.doc_id: r.text for r in piece_fst.decode(rows.where("doc_id = 4")).collect()}
    assert back[4] == ODD[4]


# 5 pages


def test_main_text_of_pages():
    tree = html_text.grow_tree(html_text.LABELLED)
    page = '<html><head><title>T</title><style>p{}</style></head><body><nav><a href="/">Home</a></nav><div class="ad">Buy now</div><article><h1>A &amp; B</h1><p>One\n two<br>three <b>bo</b>ld<p>Sh.<section id="comments"><p>nice and rather long comment here</p></section></article><aside>x</aside><footer>&copy; me</footer><script>if (a<b) "</p>"</script></body></html>'
    assert html_text.extract_text(page, tree) == "A & B One two three bold Sh."
    assert html_text.extract_text(None, tree) == html_text.extract_text("<p", tree) == ""
    right = sum(html_text.decide(tree, r[:-1]) == r[-1] for r in html_text.LABELLED)
    assert right == len(html_text.LABELLED)


# 2 toxicity and 9 language


def test_network_gradients():
    net = toxicity.Network()
    words = [b"", b"alpha", b"beta", b"gamma"]
    ids = np.array([[1, 2], [3, 1], [2, 0]])
    y = np.array([1.0, 0.0], np.float32)
    for k in net.p:
        net.p[k] = net.p[k].astype(np.float64)
    feats = lambda: net.features(words, [toxicity.grams_of(w) for w in words])
    _, g = net.step(feats(), ids, y)
    for name, at in (("uf", (2, 5)), ("wb", (4, 20)), ("att", (3,)), ("out", (7,)), ("bias", (0,))):
        was = net.p[name][at]
        net.p[name][at] = was + 1e-2
        up = net.step(feats(), ids, y)[0]
        net.p[name][at] = was - 1e-2
        down = net.step(feats(), ids, y)[0]
        net.p[name][at] = was
        assert (up - down) / 2e-2 == pytest.approx(float(g[name][at]), rel=0.05, abs=2e-4)


def test_toxicity_learns_and_scores_all_windows(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("aeiountrs") for _ in range(rng.randint(2, 6)))
    def text(bad):
        w = [word() for _ in range(rng.randint(40, 160))]
        for _ in range(bad):
            w[rng.randrange(len(w))] = rng.choice(["zokka", "zokkare", "vilpo"])
        return " ".join(w)
    rows = [(text(3 if y else 0), y) for y in [0, 1] * 150]
    net = toxicity.fit(rows)
    test = [(text(3 if y else 0), y) for y in [0, 1] * 50]
    score = toxicity.Scorer(net).scores([t for t, _ in test])
    assert np.mean((score >= 0.7) == np.array([y for _, y in test])) > 0.95
    long = " ".join([text(0) for _ in range(10)] + ["vilpo zokka zokkare vilpo"])
    assert toxicity.Scorer(net).scores([long])[0] > 0.7
    out = toxicity.score(odd_docs(spark), net).collect()
    assert len(out) == odd_docs(spark).count() and all(0 <= r.score <= 1 for r in out)
    assert toxicity.drop_toxic(odd_docs(spark), net).columns == odd_docs(spark).columns


def test_long_words_are_read_to_their_end(spark):
    for size in (3, 64, 65, 112, 113, 500):
        word = bytes(97 + i * i % 23 for i in range(size))
        want = {toxicity.crc32(m[i : i + k]) for m in [b"^" + word + b"$"] for k in (3, 4, 5) for i in range(len(m) - k + 1)}
        assert {g for w in toxicity.words_of(word.decode()) for g in toxicity.grams_of(w)} == want
    rng = random.Random(4)
    text = lambda bad: " ".join(rng.choice(["grubworm", "vileness"] if bad and rng.random() < 0.2 else ["alpha", "beta", "gamma", "delta", "omega"]) for _ in range(40))
    net = toxicity.fit([(text(i % 2 == 1), i % 2) for i in range(300)])
    glued = lambda bad: "\u00a0".join(["alpha"] * 40 + (["grubworm", "vileness"] * 8 if bad else ["beta"] * 16))
    clean, toxic = toxicity.Scorer(net).scores([glued(False), glued(True)])
    assert toxic > 0.7 > clean


def test_forward_sums_over_segmentations():
    pieces = ["▁", "▁a", "a", "b", "ab", "ba"]
    p = np.array([[0.1, 0.2, 0.2, 0.1, 0.3, 0.1]])
    m = langid.SegmentModel(["x"], pieces, p)
    prob = dict(zip(pieces, p[0]))

    def total(w):
        return 1.0 if not w else sum(prob[q] * total(w[len(q) :]) for q in pieces if w.startswith(q))

    assert np.exp(m.word("abab")[0]) == pytest.approx(total("▁abab"))
    assert np.isfinite(m.word("ab" * 3000)[0])


def test_language_held_out(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    apart = langid.held_out("doc_id", 4, 2)
    model = langid.train(docs.where(~apart), per_lang=60)
    got = langid.predict(docs.where(apart), model).join(docs.select("doc_id", "lang"), "doc_id")
    assert got.where("lang_pred = lang").count() >= 0.95 * got.count()
    odd = {r.doc_id: r for r in langid.predict(odd_docs(spark), model).where("doc_id in (0, 1, 2)").collect()}
    assert all(r.lang_pred == "und" for r in odd.values())
    empty = langid.train(docs.limit(0))
    assert langid.predict(odd_docs(spark), empty).where("lang_pred <> 'und'").isEmpty()


# 1 embeddings


def test_neighbours_against_brute_force(spark):
    rng = np.random.default_rng(2)
    base = rng.standard_normal((60, 16))
    x = np.concatenate([base, np.repeat(base[:1], 40, 0) + 0.08 * rng.standard_normal((40, 16)), base[1:6] + 0.05 * rng.standard_normal((5, 16)), base[7:8]])
    label = [int(i) for i in rng.integers(0, 2, len(x))]
    rows = [(i, [float(z) for z in v], label[i]) for i, v in enumerate(x)]
    rows += [(200, None, 1), (201, [0.0] * 16, 1), (202, [float("nan")] * 16, 1), (203, rows[0][1], None), (204, [None] * 16, 0), (205, [1.0, 2.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: r for r in nn_descent.near_duplicates(df).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (u @ u.T >= 0.93) & (np.array(label)[:, None] == np.array(label)[None, :])
    np.fill_diagonal(near, False)
    comp = np.arange(len(x))
    for _ in range(len(x)):
        comp = np.minimum(comp, np.where(near, comp[None, :], len(x)).min(1))
    assert [got[i].n_links for i in range(len(x))] == near.sum(1).tolist()
    assert [got[i].component_id for i in range(len(x))] == comp.tolist()
    assert all(got[i].n_links == 0 and got[i].component_id == i and got[i].kept for i in range(200, 206))
    assert nn_descent.near_duplicates(df.limit(0)).count() == 0


def test_full_lists_do_not_hide_links(spark):
    # groups of more near copies than a list holds, with links only across them: every list is full of its own group
    rng = np.random.default_rng(5)
    c = rng.standard_normal(16)
    c /= np.linalg.norm(c)
    side = np.linalg.qr(np.column_stack([c, rng.standard_normal((16, 3))]))[0].T[1:]
    centres = [c, np.cos(0.32) * c + np.sin(0.32) * side[0], np.cos(0.7) * c + np.sin(0.7) * side[1]]
    x = np.concatenate([m + 0.012 * rng.standard_normal((30, 16)) for m in centres])
    df = spark.createDataFrame([(i, [float(z) for z in v], 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.93
    np.fill_diagonal(near, False)
    assert near[:30, 30:60].sum() > 600 and not near[:60, 60:].any() and (u[:30] @ u[:30].T).min() > u[:30].dot(u[30:60].T).max()
    got = {r.vec_id: r for r in nn_descent.near_duplicates(df).collect()}
    assert [got[i].n_links for i in range(90)] == near.sum(1).tolist()
    assert [got[i].component_id for i in range(90)] == [0] * 60 + [60] * 30


def test_low_recall_ends_in_an_exact_comparison(spark, monkeypatch):
    rng = np.random.default_rng(8)
    base = rng.standard_normal((300, 16))
    x = rng.permutation(np.concatenate([base, base[:60] + 0.15 * rng.standard_normal((60, 16))]))
    df = spark.createDataFrame([(i, [float(z) for z in v], 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.93
    np.fill_diagonal(near, False)
    asked = []
    monkeypatch.setattr(nn_descent, "audit", lambda *a: asked.append(1) or (0, 1))
    got = {r.vec_id: r.n_links for r in nn_descent.near_duplicates(df, k=2, orders=1, block=4, rounds=1, more_rounds=0).collect()}
    assert asked and near.sum() > 60 and [got[i] for i in range(len(x))] == near.sum(1).tolist()


# The pipeline


def test_pipeline_against_its_parts(spark, sf):
    import corpus_pipeline as cp

    assert [len(s) for s in cp.STAGES] == [2] * 5
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = cp.run(spark, sf)
    assert set(docs.columns) <= set(out.columns)
    kept = {r.doc_id: r for r in out.select("doc_id", "round_trip", "text").collect()}
    assert all(r.round_trip for r in kept.values())
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    net = toxicity.train(docs, labels.where(~langid.held_out("doc_id", 3, 1)))
    left = docs.join(toxicity.score(docs, net).where("score < 0.7").select("doc_id"), "doc_id").orderBy("doc_id").collect()
    fps = [simhash_trie.fingerprint(r.text.encode()) for r in left]
    left = [r for i, (r, p) in enumerate(zip(left, brute_parts(fps))) if p == i]
    bench = [decontam.words_of(r.text.encode()) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    windows = {tuple(w[j : j + 10]) for w in bench for j in range(len(w) - 9)}
    model = secrets.train()
    want = {}
    for r in left:
        w = decontam.words_of(r.text.encode())
        if not any(tuple(w[j : j + 10]) in windows for j in range(len(w) - 9)):
            want[r.doc_id] = secrets.redact_text(r.text, secrets.scan_text(r.text, model)[1])
    assert {d: r.text for d, r in kept.items()} == want


def test_nothing_is_registered_twice():
    import __spark_entry__ as e

    names = [n for n in e.queries() if re.match(r"op\d+_", n)]
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11)) and "pipeline" in e.queries()
