"""Transducers of the piece model: their parts, their composition and the registered query."""

import hashlib
import random
import re

import numpy as np
import sentencepiece

from overlapkit.llm import piece_fst
from overlapkit.llm.vocab import DEFAULT_MODEL, SPACE, PieceModel, read_model

LIB = sentencepiece.SentencePieceProcessor(model_file=DEFAULT_MODEL)


def small(**options):
    words = ["▁", "▁a", "a", "b", "ab", "aba", "bb", "▁ab", "x▁"]
    return PieceModel(["<unk>", *words], [0.0, *(-1.0 - 0.3 * i for i in range(len(words)))], [2] + [1] * len(words), 1, **options)


def test_normaliser_of_every_setting():
    rng = random.Random(2)
    for prefix in (False, True):
        for extra in (False, True):
            for escape in (False, True):
                m = small(dummy_prefix=prefix, remove_extra=extra, escape=escape)
                for _ in range(300):
                    t = "".join(rng.choice("ab  ▁") for _ in range(rng.randint(1, 8)))
                    want = re.sub(" +", " ", t).strip(" ") if extra else t
                    want = (" " + want if prefix and want else want).replace(" ", SPACE if escape else " ")
                    got = piece_fst.normaliser(m).apply(t if extra else piece_fst.BEGIN + t)
                    assert got == want, (prefix, extra, escape, t)


def test_composition_reads_raw_text():
    m = small(dummy_prefix=True, remove_extra=False)
    machine = piece_fst.PieceTransducer(m)
    composed = machine.machine
    assert {piece_fst.BEGIN, " ", SPACE} <= set(composed.arcs[0])  # all three read as the space mark
    assert len({composed.arcs[0][x][1] for x in (piece_fst.BEGIN, " ", SPACE)}) == 1
    rng = random.Random(3)
    weight = dict(zip(m.pieces, m.scores))

    def best(s):
        """Least weight of all ways to cut s, over pieces and single unknown characters."""
        cost = [0.0] + [np.inf] * len(s)
        for e in range(1, len(s) + 1):
            for b in range(e):
                piece = s[b:e]
                w = -weight[piece] if piece in weight else (piece_fst.UNKNOWN_PENALTY - min(x for x in m.scores if x < 0) if e == b + 1 else np.inf)
                cost[e] = min(cost[e], cost[b] + w)
        return cost[-1]

    for _ in range(400):
        t = "".join(rng.choice("ab x?▁") for _ in range(rng.randint(1, 9)))
        s = SPACE + t.replace(" ", SPACE)
        ids = machine.encode(t)
        cuts = "".join(m.pieces[i] if i else "?" for i in ids)
        if "?" not in s and "x" not in s:
            assert cuts == s and np.isclose(-sum(m.scores[i] for i in ids), best(s))
        elif "x" not in s:  # a run of unknown characters is one unknown piece
            assert cuts == re.sub("[?]+", "?", s)


def test_decode_of_ids_that_are_none(spark):
    df = spark.createDataFrame([(1, [5, None, -3, 10**6]), (2, None), (3, []), (None, [5])], "doc_id long, token_ids array<int>")
    got = {r.doc_id: r.text for r in piece_fst.decode(df).collect()}
    one = piece_fst.PieceTransducer(read_model()).decode([5])
    assert got[2] is None and got[3] == "" and got[None] == one and "�" in got[1]
    assert piece_fst.decode(df.limit(0)).count() == 0


def test_long_texts_without_spaces():
    rng = random.Random(5)
    machine = piece_fst.PieceTransducer(read_model())
    for alphabet in ("ab", "abcdefghijklmnopqrstuvwxyz", "天地玄黃a", "x"):
        t = "".join(rng.choice(alphabet) for _ in range(20_000))
        assert machine.encode(t) == LIB.encode(t)


def test_registered_query_equals_the_library(spark, sf):
    from overlapkit.llm.queries import op6_sentencepiece

    got = {r.doc_id: r for r in op6_sentencepiece(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    assert len(got) == len(docs)
    for r in docs:
        ids = LIB.encode(r.text or "")
        assert got[r.doc_id].n_tokens == len(ids) and got[r.doc_id].ids_sha256 == hashlib.sha256(np.array(ids, "<i4").tobytes()).hexdigest()
