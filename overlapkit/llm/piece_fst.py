"""SentencePiece encoding and decoding as shortest paths through weighted transducers.

Three machines are compiled from a model file: the normaliser (begin of text and white space to the
space mark), the pieces (a trie whose nodes return to the start with a piece's id and weight), and byte
fallback (a character without a piece to its bytes). Pieces and fallback share their start, so their
union repeats. The normaliser is composed with it once; the result reads raw text. Composed with a
text it gives a lattice over the text's places, and the path of least weight in the tropical semiring
(weights add along a path, the smaller path wins) is the encoding.

Unigram models weigh a piece by its negative score. BPE models weigh pairs, by one more machine with
the last piece as its state: after it, a piece costs 0 if merging leaves the two apart, else infinity.
Its arcs are made when a lattice first asks for them and kept. A place is reached by exactly one
finite path, that of merging its prefix, because a sequence of pieces is a merge result if and
only if each adjacent pair is.

No piece holds a space mark after another character, so the lattice falls apart into words at
these marks and at characters of byte fallback; paths of words seen before are remembered.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.common import free_names, placed, places
from overlapkit.llm.vocab import BPE, BYTE, DEFAULT_MODEL, NORMAL, SPACE, UNKNOWN, USER, PieceModel, read_model

UNKNOWN_PENALTY = 10.0  # below the lowest score, as public decoders of the format have it


BEGIN = "\ud800"  # begin of text; no valid text holds it
OTHER = "\ud801"  # as a symbol: any that the state has no arc of its own for; as an output: the symbol read
BYTES = -1  # output of byte fallback: the bytes of the character


@dataclass
class Transducer:
    """A weighted transducer: arcs[state][symbol] = (outputs, next state), at most one for a symbol.

    returns[state] = (output, weight, next state) reads nothing: it leads back to a start, where the machine repeats.
    """

    arcs: list[dict[str, tuple]] = field(default_factory=lambda: [{}])
    returns: dict[int, tuple] = field(default_factory=dict)

    def state(self) -> int:
        self.arcs.append({})
        return len(self.arcs) - 1

    def step(self, state: int, symbol: str) -> tuple | None:
        """(outputs, next state) for a symbol; None if the machine does not read it there."""
        arc = self.arcs[state].get(symbol) or self.arcs[state].get(OTHER)
        return arc and ("".join(symbol if o == OTHER else o for o in arc[0]), arc[1])

    def apply(self, text: str) -> str:
        """The only output of a machine without returns, such as a normaliser."""
        out, state = [], 0
        for symbol in text:
            outputs, state = self.step(state, symbol)
            out.append(outputs)
        return "".join(out)


def normaliser(model: PieceModel) -> Transducer:
    """One state that marks spaces; if spaces are removed three: nothing yet, in a word, spaces after one."""
    space = SPACE if model.escape else " "
    prefix = space if model.dummy_prefix else ""
    if not model.remove_extra:
        return Transducer([{BEGIN: (prefix, 0), " ": (space, 0), OTHER: (OTHER, 0)}])
    drop = lambda to: {BEGIN: ("", 0), " ": ("", to)}
    return Transducer([{**drop(0), OTHER: (prefix + OTHER, 1)}, {**drop(2), OTHER: (OTHER, 1)}, {**drop(2), OTHER: (space + OTHER, 1)}])


def pieces_and_bytes(ids: dict[str, int], weights: dict[str, float], fallback: float) -> Transducer:
    """The union of the pieces and of byte fallback, whose weight is `fallback`, repeated."""
    m = Transducer()
    for piece, i in ids.items():
        state = 0
        for c in piece:
            if c not in m.arcs[state]:
                m.arcs[state][c] = ("", m.state())
            state = m.arcs[state][c][1]
        m.returns[state] = (i, weights[piece], 0)
    m.arcs[0][OTHER] = ("", m.state())  # a character that no piece begins with, then one that is no piece alone
    for state in [to for _, to in m.arcs[0].values()]:
        m.returns.setdefault(state, (BYTES, fallback, 0))
    return m


def compose(first: Transducer, second: Transducer) -> Transducer:
    """The machine that feeds what `first` puts out, a symbol or nothing at a time, to `second`; reachable states only."""
    out, number, todo = Transducer(), {(0, 0): 0}, [(0, 0)]
    at = lambda pair: number.get(pair) if pair in number else (number.setdefault(pair, out.state()), todo.append(pair))[0]
    while todo:
        f, s = pair = todo.pop()
        here = number[pair]
        symbols = dict.fromkeys(first.arcs[f])
        if OTHER in symbols:  # passed on as it is, so whatever second has arcs for
            symbols |= dict.fromkeys(second.arcs[s])
        for symbol in symbols:
            arc = first.step(f, symbol)
            if arc is None:
                continue
            outputs, after = arc
            if len(outputs) > 1:
                raise ValueError("a machine that puts out several symbols at once is applied, not composed")
            then = second.arcs[s].get(outputs) if outputs else ("", s)
            if then is None and OTHER in second.arcs[s]:
                then = second.arcs[s][OTHER]
            if then is not None:
                out.arcs[here][symbol] = ("", at((after, then[1])))
        if s in second.returns:
            output, weight, to = second.returns[s]
            out.returns[here] = (output, weight, at((f, to)))
    return out


class _Paths(dict):
    """Shortest paths of words; those not seen yet are found when asked for."""

    def __init__(self, machine: PieceTransducer):
        self.machine = machine

    def __missing__(self, word: str) -> tuple[int, ...]:
        found = self.machine.shortest_path(word)
        if len(word) <= 64:
            if len(self) >= self.machine.memory_words:
                self.clear()
            self[word] = found
        return found


class PieceTransducer:
    """Compiled machines of one model; encode() and decode() are their shortest paths and outputs."""

    def __init__(self, model: PieceModel, memory_words: int = 400_000, memory_pairs: int = 1_000_000):
        if model.charsmap:
            raise NotImplementedError("only models without a character map in their normaliser are compiled")
        self.model, self.memory_words, self.memory_pairs = model, memory_words, memory_pairs
        self.bpe = model.model_type == BPE
        self.ids = {p: i for i, (p, k) in enumerate(zip(model.pieces, model.kinds)) if k in (NORMAL, USER)}
        self.score = {p: model.scores[i] for p, i in self.ids.items()}
        self.unknown = next((i for i, k in enumerate(model.kinds) if k == UNKNOWN), 0)
        self.bytes = [-1] * 256
        self.out: list[bytes] = []
        for i, (p, k) in enumerate(zip(model.pieces, model.kinds)):
            if k == BYTE:
                self.bytes[int(p[3:5], 16)] = i
            self.out.append(bytes([int(p[3:5], 16)]) if k == BYTE else p.replace(SPACE, " ").encode() if k in (NORMAL, USER) else " ⁇ ".encode() if k == UNKNOWN else b"")
        self.outputs = [*self.out, b"\xef\xbf\xbd"]  # the last for ids that are none
        self.fallback = min(self.bytes) >= 0
        splits = all(SPACE not in p.lstrip(SPACE) for p in self.ids)
        spaces = {SPACE, " ", BEGIN} if model.escape else {SPACE}
        known = "".join(re.escape(p) for p in self.ids if len(p) == 1 and p not in spaces)
        unpaired = {c for p in self.ids for c in p} - {p for p in self.ids if len(p) == 1}
        mark = "[" + "".join(sorted(spaces)) + "]"
        # words of the lattice; where the vocabulary allows no cut, the whole text is one
        self.words = re.compile(f"{mark}*[{known}]+|{mark}+|." if splits and not unpaired and known else "(?s:.+)", re.S)
        fallback = 0.0 if self.bpe else UNKNOWN_PENALTY - min(self.score.values(), default=0.0)
        self.normal = normaliser(model)
        tokens = pieces_and_bytes(self.ids, {p: 0.0 if self.bpe else -x for p, x in self.score.items()}, fallback)
        self.before = self.normal if model.remove_extra else None  # applied to the text, not composed
        self.machine = tokens if self.before else compose(self.normal, tokens)
        self.start = self._nested()
        self.paths = _Paths(self)
        self.pairs: dict[int, bool] = {}

    def _nested(self) -> dict:
        """The start of the machine with arcs as nested dictionaries; "" holds the output and weight of the return."""
        nodes: list[dict] = [{} for _ in self.machine.arcs]
        for state, arcs in enumerate(self.machine.arcs):
            for symbol, (_, to) in arcs.items():
                nodes[state][symbol] = nodes[to]
        for state, (output, weight, to) in self.machine.returns.items():
            nodes[state][""] = (output, weight)
        return nodes[0]

    def _stay_apart(self, first: int, second: int) -> bool:
        """Whether merging the characters of two pieces ends with exactly these two."""
        if len(self.pairs) >= self.memory_pairs:
            self.pairs.clear()
        score, a, b = self.score, self.model.pieces[first], self.model.pieces[second]
        parts, left = list(a + b), len(a)  # left: how many parts lie before the cut
        gains = [score.get(x + y, -math.inf) for x, y in zip(parts, parts[1:])]
        while gains:
            best = max(gains)
            if best == -math.inf:
                break
            at = gains.index(best)
            if at == left - 1:  # a merge across the cut
                self.pairs[first * len(self.out) + second] = False
                return False
            left -= at < left
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
            del gains[at]
            if at:
                gains[at - 1] = score.get(parts[at - 1] + parts[at], -math.inf)
            if at < len(gains):
                gains[at] = score.get(parts[at] + parts[at + 1], -math.inf)
        known = self.pairs[first * len(self.out) + second] = parts == [a, b]
        return known

    def shortest_path(self, word: str) -> tuple[int, ...]:
        """Outputs of the path of least weight of one word of the lattice."""
        n = len(word)
        came: list[tuple[int, int] | None] = [None] * (n + 1)  # of the best path to a place: where its last arc begins, its output
        (self._by_pairs if self.bpe else self._by_scores)(word, n, came)
        out: list[int] = []
        at = n
        while at:
            s, piece = came[at]
            if piece >= 0:
                out.append(piece)
            elif self.fallback:
                out += [self.bytes[x] for x in reversed(word[s].encode("utf-8", "surrogatepass"))]
            elif not (s and came[s][1] < 0):
                out.append(self.unknown)  # a run of unknown characters is one
            at = s
        return tuple(reversed(out))

    def _by_scores(self, word: str, n: int, came: list) -> None:
        """Places in order, as the lattice has no cycles: each arc relaxes the place it leads to."""
        best: list[float | None] = [0.0, *[None] * n]
        for s in range(n):
            base, node = best[s], self.start
            if base is None:
                continue
            for e in range(s + 1, n + 1):
                node = node.get(word[e - 1]) or node.get(OTHER)
                if node is None:
                    break
                arc = node.get("")
                if arc is not None and (best[e] is None or base + arc[1] < best[e]):
                    best[e], came[e] = base + arc[1], (s, arc[0])

    def _by_pairs(self, word: str, n: int, came: list) -> None:
        """With weights of 0 and infinity any finite path is a shortest one, and each place has but one, so
        places may wait in any order and their arcs may be tried one at a time: last in, first out, with long
        arcs first, reaches the end soonest."""
        size, pairs, start = len(self.out), self.pairs, self.start
        waiting: list[tuple[int, int, list]] = []
        s, last = 0, -1
        while True:
            arcs, node = [], start
            for e in range(s, n):
                after = node.get(word[e])
                if after is None:
                    after = node.get(OTHER)
                    if after is None:
                        break
                node = after
                arc = node.get("")
                if arc is not None:
                    arcs.append((e + 1, arc[0]))
            while True:
                while not arcs:
                    if not waiting:
                        raise ValueError("the model's pieces have no merges that lead to them")
                    s, last, arcs = waiting.pop()
                e, piece = arcs.pop()
                if came[e] is None:
                    if last < 0 or piece < 0:
                        break
                    apart = pairs.get(last * size + piece)
                    if apart or apart is None and self._stay_apart(last, piece):
                        break
            came[e] = (s, piece)
            if e == n:
                return
            if arcs:
                waiting.append((s, last, arcs))
            s, last = e, piece

    def encode(self, text: str) -> list[int]:
        if not text:
            return []
        raw = self.before.apply(text) if self.before else BEGIN + text
        return list(chain.from_iterable(map(self.paths.__getitem__, self.words.findall(raw))))

    def decode(self, ids: list[int]) -> str:
        """Output side of the machine: bytes of the pieces, without the dummy prefix. Ids that are none give the replacement character."""
        known = len(self.out)
        return self.text_of([i if i is not None and 0 <= i < known else known for i in ids])

    def text_of(self, ids: list[int]) -> str:
        """decode() of ids that the machine has put out itself."""
        raw = b"".join(map(self.outputs.__getitem__, ids)).decode("utf-8", "replace")
        return raw[1:] if self.model.dummy_prefix and raw.startswith(" ") else raw


def _pack(model: PieceModel) -> tuple:
    return (model.pieces, model.scores, model.kinds, model.model_type, model.charsmap, model.dummy_prefix, model.remove_extra, model.escape)


_machines: dict[bytes, PieceTransducer] = {}


def machine_of(packed: tuple) -> PieceTransducer:
    """The compiled machine of a model; a Python worker compiles one for all its tasks."""
    key = hashlib.sha256(repr(packed).encode("utf-8", "surrogatepass")).digest()
    if key not in _machines:
        _machines.clear()
        _machines[key] = PieceTransducer(PieceModel(*packed))
    return _machines[key]


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_path: str = DEFAULT_MODEL, keep: list[str] | None = None, ids: bool = True) -> DataFrame:
    """Per document: doc_id, columns keep, n_tokens, n_bytes (tokens of byte fallback), ids_sha256, round_trip, and token_ids.

    ids_sha256 is of the ids as 32-bit little-endian numbers; round_trip says whether decoding gives the text back.
    Null and empty texts have no tokens; very long texts are read whole; of paths of equal weight the one
    with the longer last piece wins; repeated rows and null ids give a row each; an empty table gives no rows.
    Columns outside keep are ignored; a result whose name a kept column has gets an underscore
    at its end. One pass without a shuffle.
    """
    keep = keep or []
    sent = docs.sparkSession.sparkContext.broadcast(_pack(read_model(model_path)))  # bounded by the model file
    first, *results = free_names(keep, "doc_id", "n_tokens", "n_bytes", "ids_sha256", "round_trip", *(["token_ids"] if ids else []))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = machine_of(sent.value)
        fallback = np.isin(np.arange(len(machine.out)), machine.bytes)
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                b = whole.slice(at, 256)
                n_tokens, n_bytes, sha, same, lists = [], [], [], [], []
                for text in b.column(1):
                    text = text.as_py() or ""
                    out = machine.encode(text)
                    codes = np.array(out, "<i4")
                    n_tokens.append(len(out))
                    n_bytes.append(int(fallback[codes].sum()))
                    sha.append(hashlib.sha256(codes.tobytes()).hexdigest())
                    same.append(machine.text_of(out) == text)
                    lists.append(pa.array(codes.astype(np.int32)) if ids else None)
                arrays = [pa.array(n_tokens, pa.int64()), pa.array(n_bytes, pa.int64()), pa.array(sha, pa.string()), pa.array(same, pa.bool_())]
                if ids:
                    offsets = np.concatenate(([0], np.cumsum([len(x) for x in lists]))).astype(np.int32)
                    arrays.append(pa.ListArray.from_arrays(pa.array(offsets), pa.concat_arrays(lists) if lists else pa.array([], pa.int32())))
                yield pa.RecordBatch.from_arrays([b.column(0), *(b.column(2 + i) for i in range(len(keep))), *arrays], places(len(keep) + 1 + len(arrays)))

    types = ["long", *(docs.schema[c].dataType.simpleString() for c in keep), "long", "long", "string", "boolean", *(["array<int>"] if ids else [])]
    source = docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string"), *[F.col(f"`{c}`") for c in keep]).toDF(*places(len(keep) + 2))
    return source.mapInArrow(run, placed(types)).toDF(first, *keep, *results)


def decode(tokens: DataFrame, id_col: str = "doc_id", ids_col: str = "token_ids", model_path: str = DEFAULT_MODEL) -> DataFrame:
    """(doc_id, text) of lists of piece ids.

    A null list gives a null text, an empty one an empty text; ids that are null or that the model does
    not have decode to the replacement character; lists of any length are read whole; repeated
    rows and null ids give a row each; other columns are ignored whatever their names; an empty table gives no rows.
    """
    sent = tokens.sparkSession.sparkContext.broadcast(_pack(read_model(model_path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = machine_of(sent.value)
        for b in batches:
            texts = [None if x is None else machine.decode(x) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return tokens.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{ids_col}`").alias("token_ids")).mapInArrow(run, "doc_id long, text string")
