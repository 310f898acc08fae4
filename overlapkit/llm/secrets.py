"""Secret scan: fixed patterns plus character Markov models of random strings against identifiers.

Two first-order character models are trained from labelled samples, one of random strings (keys,
digests, generated passwords), one of ordinary identifiers, words, numbers and rulers. The sum of a
token's log-likelihood ratios says how much likelier the random model makes it. A token is a secret
where that sum outweighs the odds against one (LEAST nats: about one token in a million). Nothing
else decides; short tokens fail because few characters cannot say enough.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("assign", "access", "hex", "random")  # ties of one start go in this order
KEYWORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")  # maximal runs, so the same as runs of any length filtered by length
TOKEN = re.compile(r"[A-Za-z0-9+/_=-]{8,}")  # no 8 characters reach LEAST; fewer are not worth a look
LEAST = 14.0

# Ordinary words in four languages, from which the negative labelled sample is composed.
PARTS = """get set put add remove delete update create build make find search index count total size length width height
name title value key item list array table row column field record entry node edge graph tree path file folder
user account customer order invoice payment price amount date time start end begin first last next previous
current parent child source target input output result error warning message status state type kind class object
function method module package service client server request response header body content page section image
the and that with from this have were which their about would there other into more between only quickly family often through information
der die das und nicht auch eine werden zwischen durch versicherung geschwindigkeit freundschaft zeichen schreiben
schule gesellschaft entwicklung verbindung berechtigung einheiten
les des une pour dans avec leur nous vous cette beaucoup toujours travailler nation mouvement heureux eau ville
quelque question premiere maison
los las una para como pero donde cuando siempre trabajo informacion ciudad tiempo gobierno derecho nosotros cambio
todos ejemplo desarrollo""".split()
ALPHABETS = ("0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/")


def labelled_samples(n: int = 4000, seed: int = 7) -> list[tuple[str, int]]:
    """The labelled training rows: (string, 1 random / 0 ordinary), the same on every machine."""
    rng, rows = random.Random(seed), []
    for i in range(n):
        alphabet = ALPHABETS[i % len(ALPHABETS)]
        rows.append(("".join(rng.choice(alphabet) for _ in range(rng.randint(20, 48))), 1))
        rows.append((_ordinary(rng, i), 0))
    return rows


def _ordinary(rng: random.Random, i: int) -> str:
    """One ordinary token; the styles go round, so that each has its share of the sample."""
    parts = [rng.choice(PARTS) for _ in range(rng.randint(2, 6))]
    digits = "".join(rng.choice("0123456789") for _ in range(rng.randint(8, 20)))
    style = i % 14
    if style == 11:  # numbers in one piece or in groups, dates
        return digits if i % 3 else f"{rng.randint(1900, 2100)}-{rng.randint(10, 12)}-{rng.randint(10, 28)}" if i % 2 else "-".join(digits[j : j + 4] for j in range(0, len(digits), 4))
    if style == 12:  # rulers, dashes and stretched letters
        return rng.choice("-=_+/" + "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ") * rng.randint(8, 60) if i % 2 else "".join(x * rng.randint(3, 30) for x in rng.sample("-=_+/", 3))
    join = {0: "_", 1: "-", 2: "/", 3: "_"}.get(style, "")
    if style in (3, 4, 5):
        parts = [p.upper() for p in parts]
    elif style in (6, 7):
        parts = [p.title() if j or style == 7 else p for j, p in enumerate(parts)]
    text = join.join(parts)
    text = text.capitalize() if style in (8, 9) else text
    return text + (str(rng.randint(1, 2030)) if i % 5 == 0 else "")


def train(samples: Iterable[tuple[str, int]] | None = None, smoothing: float = 0.5) -> np.ndarray:
    """The two models as one table, from labelled strings (repeated ones count again, empty ones and an
    empty sample teach nothing, very long ones are read whole): 256 x 256 log-likelihood ratios of character pairs (random over ordinary); row 0 starts a string."""
    counts = np.full((2, 256, 256), 0.0)
    for text, label in labelled_samples() if samples is None else samples:
        codes = np.frombuffer(b"\0" + text.encode("latin-1", "replace"), np.uint8)
        np.add.at(counts[label], (codes[:-1], codes[1:]), 1)
    seen = np.zeros(256, bool)
    seen[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-.")] = True
    smooth = np.where(seen, smoothing, 1e-9)
    p = (counts + smooth) / (counts + smooth).sum(2, keepdims=True)
    return np.log(p[1]) - np.log(p[0])


def llr(token: str, model: np.ndarray) -> float:
    """Mean log-likelihood ratio per character; above 0: random is likelier. Its sum is what decides."""
    codes = np.frombuffer(b"\0" + token.encode("latin-1", "replace"), np.uint8)
    return float(model[codes[:-1], codes[1:]].mean())


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind) of the fixed patterns, leftmost and non-overlapping within each kind."""
    found = []
    low = text.lower() if text.isascii() else text.translate(_LOWER)
    if any(k in low for k in KEYWORDS):
        found += [(m.start(), m.end(), 0) for m in ASSIGN.finditer(text) if len(m[2]) >= 12]
    if "AKIA" in text:
        found += [(m.start(), m.end(), 1) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    found += [(m.start(), m.end(), 2) for m in HEX.finditer(text)]
    return sorted(found, key=lambda x: (x[0], x[2]))


_LOWER = {c: c + 32 for c in range(65, 91)}


def model_spans(text: str, base: list[tuple[int, int, int]], model: np.ndarray, least: float = LEAST) -> list[tuple[int, int, int]]:
    """Further spans: tokens, and what base spans leave of them, whose summed ratio is over `least` nats."""
    tokens = [m.span() for m in TOKEN.finditer(text)]
    if base and tokens:
        tokens = [x for t in tokens for x in _outside(*t, base)]
    if not tokens:
        return []
    codes = np.frombuffer(text.encode("latin-1", "replace"), np.uint8)
    at = np.array(tokens)
    before = np.concatenate(([0.0], np.cumsum(model[codes[:-1], codes[1:]])))  # sums of the pairs up to each place
    ratio = before[at[:, 1] - 1] - before[at[:, 0]] + model[0, codes[at[:, 0]]]
    return [(s, e, 3) for s, e in at[ratio > least].tolist()]


def _outside(start: int, end: int, base: list[tuple[int, int, int]]) -> Iterator[tuple[int, int]]:
    """The parts of start:end that no base span covers; base is in the order of starts."""
    for s, e, _ in base:
        if e <= start or s >= end:
            continue
        if s > start:
            yield start, s
        start = max(start, e)
    if start < end:
        yield start, end


def render(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, e, k in spans)


def scan_text(text: str | None, model: np.ndarray, least: float = LEAST) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(base spans, all spans) of one text; None is read as empty."""
    text = text or ""
    base = base_spans(text)
    return base, sorted(base + model_spans(text, base, model, least), key=lambda x: (x[0], x[2]))


def redact_text(text: str | None, spans: list[tuple[int, int, int]], mark: str = "[secret]") -> str | None:
    """text with each span (overlaps merged) replaced by a mark."""
    if not spans:
        return text
    out, at, end = [], 0, -1
    for s, e, _ in spans:
        if s >= end:
            out += [text[at:s], mark] if s >= at else []
            end = at = e
        else:
            end = at = max(end, e)
    return "".join(out) + text[at:]


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", samples: list | None = None, least: float = LEAST) -> DataFrame:
    """One row per document: doc_id, n_assign, n_access, n_hex, base_sha256, spans, redacted text.

    Null and empty texts have no spans; very long texts are read whole; spans of one start go by the
    order of KINDS; repeated rows and null ids give a row each; other columns are ignored whatever their
    names; an empty table gives no rows. No shuffle, one pass, memory of one Arrow batch.
    """
    model = train(samples)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = {k: [] for k in ("a", "c", "h", "sha", "spans", "red")}
            for text in b.column(1):
                text = text.as_py()
                base, spans = scan_text(text, model, least)
                for k, name in enumerate("ach"):
                    rows[name].append(sum(x[2] == k for x in base))
                rows["sha"].append(hashlib.sha256(render(base).encode()).hexdigest())
                rows["spans"].append(render(spans))
                rows["red"].append(redact_text(text, spans) if spans else None)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(rows[k], pa.int64()) for k in "ach"), pa.array(rows["sha"], pa.string()), pa.array(rows["spans"], pa.string()), pa.array(rows["red"], pa.string())], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "redacted"])

    schema = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, redacted string"
    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").cast("string").alias("text")).mapInArrow(run, schema)


def redact(docs: DataFrame, text_col: str = "text", length_col: str | None = "n_chars", samples: list | None = None, least: float = LEAST) -> DataFrame:
    """docs with the secrets of text_col replaced; length_col, where docs has it, follows the text.

    A null text stays null, an empty one empty; very long texts are read whole; repeated rows and
    nulls elsewhere stay rows; overlapping secrets are one mark; an empty table stays empty; other
    columns keep their names and values whatever they are called.
    """
    model = train(samples)

    @F.pandas_udf("string")
    def clean(texts):
        return texts.map(lambda t: redact_text(t, scan_text(t, model, least)[1]), na_action="ignore")

    out = docs.withColumn(text_col, clean(F.col(f"`{text_col}`").cast("string")))
    if length_col and length_col in docs.columns:
        out = out.withColumn(length_col, F.coalesce(F.length(F.col(f"`{text_col}`")).cast(docs.schema[length_col].dataType), F.col(f"`{length_col}`")))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns])
