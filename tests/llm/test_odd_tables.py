"""Every registered opN query and every pipeline stage on one odd set of tables, and on tables without rows.

The tables have nulls in every column, empty texts, texts of over a mebibyte, repeated rows, repeated and
missing ids, and extra columns called like the results and inner columns of the operators.
"""

import hashlib
import random
import re

import numpy as np
import pytest

import corpus_pipeline as cp
from overlapkit.llm import queries
from overlapkit.llm.common import tables_written

CLASHING = "n_words n_hit n_items items_sha256 contaminated items longest longest_word n_tokens n_bytes ids_sha256 round_trip token_ids score predicted held_out __text __id __score __y __row c0 c1 c2 uid place h k fp rep component_id fingerprint component id row kept spans redacted lang_pred label vec sim y n rank count deal known text_ score_ value weight region span u v a b m cell key".split()
EXTRA = ", ".join(f"`{c}` string" for c in CLASHING)
WORDS = "the of and to in was for that with which people water house music river stone garden winter summer letter story number friend".split()


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "s", "ing", "er"]) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    rng = random.Random(77)
    folder = str(tmp_path_factory.mktemp("odd"))
    bench = [(i, prose(rng, n)) for i, n in enumerate([30, 12, 10, 4])] + [(4, None), (5, ""), (None, prose(rng, 20)), (0, prose(rng, 15))]
    passage = prose(rng, 60)
    key = "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789") for _ in range(40))
    docs = [(i, prose(rng, rng.randint(5, 120)), rng.choice(["en", "xx", None]), "s", 1) for i in range(60)]
    docs += [(60, None, None, None, None), (61, "", "en", "", 0), (62, " \n\t ", "en", "s", 3), (None, "no id here " * 20, "en", "s", 1), (None, None, None, None, None)]
    docs += [(63, bench[0][1] + " and " + prose(rng, 30), "en", "s", 1), (64, f"my key {key} and password = abcdef0123456789abcdef", "en", "s", 1), (65, "½ ² Ⅷ 12", "en", "s", 1)]
    docs += [(66, passage + " one", "en", "s", 1), (67, passage + " two", "en", "s", 1), docs[3], docs[3], (4, "another text of the same id " * 8, "en", "s", 1)]
    docs += [(68, "ä" * 700_000, "en", "s", 1), (69, prose(rng, 200_000), "en", "s", 1), (70, docs[0][1], "en", "s", 1), (71, "idiot trash " * 30, "en", "s", 1)]
    labels = [(i, 1, 1 if i == 71 or (i or 0) % 9 == 0 else 0) for i in [*range(60), 71]] + [(1, None, None), (None, 1, 1), (2, 1, 0), (2, 1, 1), (900, 0, 1)]
    base = np.random.default_rng(4).standard_normal((40, 8))
    vecs = [(i, base[i].tolist(), int(i % 2)) for i in range(40)] + [(40 + i, (base[i] + 0.03).tolist(), int(i % 2)) for i in range(10)]
    vecs += [(50, None, 0), (51, [], 0), (52, [0.0] * 8, 0), (53, [float("nan")] * 8, 0), (54, [None] * 8, 0), (55, [1.0, 2.0], 0), (56, [1.0, 2.01], 0), (57, base[0].tolist(), None), (None, base[2].tolist(), 0), vecs[5], vecs[5], (7, base[30].tolist(), 1), (58, base[1, :5].tolist(), 1), (59, base[1, :5].tolist(), 1)]
    pages = [(1, "u", "<article><p>" + prose(rng, 40) + "</p></article>"), (2, None, None), (None, "x", ""), (1, "u", "<p"), (3, "v", "<article>" + "<p>more words for the page go here</p>" * 40_000)]
    tables = {"documents": (docs, "doc_id long, text string, lang string, source string, n_chars long"), "benchmark": (bench, "item_id long, text string"), "labels": (labels, "doc_id long, quality int, toxic int"), "embeddings": (vecs, "vec_id long, embedding array<double>, label int"), "pages": (pages, "page_id long, url string, html string")}
    names = {n: [c.split()[0] for c in s.split(", ")] for n, (_, s) in tables.items()}
    for sub, keep in (("full", True), ("none", False)):
        for name, (rows, schema) in tables.items():
            extra = [c for c in CLASHING if c.lower() not in names[name]]
            full = [(*r, *(f"{c}!" for c in extra)) for r in rows] if keep else []
            spark.createDataFrame(full, schema + "".join(f", `{c}` string" for c in extra)).coalesce(2).write.parquet(f"{folder}/{sub}/{name}.parquet")
    return folder, {n: rows for n, (rows, _) in tables.items()}, key


TABLE = {1: "embeddings", 5: "pages"}


@pytest.mark.parametrize("name", sorted(queries.QUERIES, key=lambda n: int(n[2:].split("_")[0]) if n.startswith("op") else 99))
def test_query_on_odd_tables(spark, odd, name):
    folder, tables, key = odd
    f = queries.QUERIES[name]
    got = f(spark, f"{folder}/full").collect()
    n = int(name[2:].split("_")[0]) if name.startswith("op") else 8
    rows = tables[TABLE.get(n, "documents")]
    if name.startswith("op"):
        assert len(got) == len(rows)
    assert f(spark, f"{folder}/none").count() == 0
    by = {r[0]: r for r in got}
    if n == 1:
        check_vectors(got, rows)
    if n == 2:
        assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.7) for r in got)
    if n == 4:
        check_repeats(got, rows)
    if n == 7:
        assert by[63].contaminated and by[63].longest == 30 and by[63].longest_item == 0 and not by[60].contaminated
    if name.startswith("op8"):
        assert by[64].n_assign == 1 and by[64].n_hex == 1 and f"random:7:{7 + len(key)}" in by[64].spans.split(",") and by[60].spans == ""
    if n == 9:
        assert all(by[i].lang_pred == "und" for i in (60, 61, 62, 65)) and by[69].lang_pred in ("en", "xx")
    if n == 10:
        assert by[60].fingerprint == by[61].fingerprint == "0" * 16 and by[70].component_id == by[0].component_id == 0


def check_vectors(got, rows):
    by = {}
    for i, v, label in rows:
        x = np.array(v, float) if v else None
        ok = i is not None and label is not None and x is not None and len(x) and np.isfinite(x).all() and (x != 0).any()
        by.setdefault(i, []).append((x / np.linalg.norm(x), label) if ok else None)
    once = {i: v[0] for i, v in by.items() if len(v) == 1 and i is not None}
    every = [(i, x) for i, v in by.items() for x in v if x]
    for r in got:
        if r.vec_id in once:
            x = once[r.vec_id]
            n = sum(len(y[0]) == len(x[0]) and y[1] == x[1] and float(y[0] @ x[0]) >= 0.93 for i, y in every) - 1 if x else 0
            assert r.n_links == n
        if r.vec_id is None or once.get(r.vec_id, 1) is None:
            assert r.n_links == 0


def check_repeats(got, rows):
    """Brute force in the documented order of documents; equal ids and equal rows may stand in any order."""
    order = sorted(range(len(rows)), key=lambda i: (rows[i][0] is None, rows[i][0] or 0))
    seen, want = set(), {}
    for i in order:
        b = (rows[i][1] or "").encode()
        hit = np.zeros(len(b) + 1, np.int64)
        if len(b) < 100_000:
            for j in range(len(b) - 99):
                w = b[j : j + 100]
                if w in seen:
                    hit[j] += 1
                    hit[min(j + 100, len(b))] -= 1
                seen.add(w)
            want.setdefault(rows[i][0], []).append((len(b), int((np.cumsum(hit)[:-1] > 0).sum())))
    ids = [r[0] for r in rows]
    for r in got:
        if r.doc_id is not None and ids.count(r.doc_id) == 1 and r.doc_id in want and not want[r.doc_id][0][0] > 10**6:
            assert (r.n_bytes, r.n_removed) == want[r.doc_id][0]
        if r.doc_id == 68:  # one letter over and over: all but the first string starts again later
            assert r.n_bytes == 1_400_000 and r.n_removed == 1_400_000 - 2


def test_pipeline_and_its_stages_on_odd_tables(spark, odd):
    folder, tables, key = odd
    docs = spark.read.parquet(f"{folder}/full/documents.parquet")
    for sub in ("full", "none"):
        part = spark.read.parquet(f"{folder}/{sub}/documents.parquet")
        for i, (_, stage) in enumerate(cp.STAGES):
            out = stage(spark, part, f"{folder}/{sub}")
            assert out.columns[: len(part.columns)] == part.columns if i == len(cp.STAGES) - 1 else out.columns == part.columns
            rows = out.collect()
            assert (len(rows) == 0) == (sub == "none")
            if sub == "full":
                assert all(r["n_words"] == "n_words!" and r["score"] == "score!" for r in rows)
    since = tables_written()
    out = cp.run(spark, f"{folder}/full").collect()
    assert tables_written() == since
    ids = [r.doc_id for r in out]
    assert 63 not in ids and ids.count(3) == 1 and 70 not in ids
    assert all(key not in (r.text or "") for r in out)
    assert set(docs.columns) < set(out[0].asDict()) and {"n_tokens_", "round_trip_"} <= set(out[0].asDict())


def test_shared_folder_is_demanded_on_a_cluster():
    from overlapkit.llm.common import shared_dir

    class Conf:
        def get(self, key, default):
            return default

    class Session:
        conf = Conf()

        class sparkContext:  # noqa: N801
            master = "spark://host:7077"

    with pytest.raises(RuntimeError):
        shared_dir(Session())


def test_secret_base_and_model_on_random_texts(spark):
    """op8's operator against the contract's patterns, and random strings found by the model."""
    from overlapkit.llm import secrets

    rng = random.Random(9)
    chars = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    rows = []
    for i in range(200):
        token = "".join(rng.choice(chars) for _ in range(rng.randint(20, 44)))
        rows.append((i, f"{prose(rng, 20)} {token} {prose(rng, 20)}" if i % 2 else prose(rng, 60), token))
    got = {r.doc_id: r for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string, token string")).collect()}
    found = 0
    for i, text, token in rows:
        at = text.find(token)
        spans = [x.split(":") for x in got[i].spans.split(",") if x]
        hits = [int(s) <= at and int(e) >= at + len(token) for k, s, e in spans if k == "random"] if i % 2 else []
        found += any(hits)
        if not i % 2:
            assert not spans
        base = sorted((m.start(), m.end(), "hex") for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 16)
        assert got[i].n_hex == len(base) and got[i].base_sha256 == hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, e, k in base).encode()).hexdigest()
    assert found >= 97
