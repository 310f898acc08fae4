"""Reads a SentencePiece model file: pieces, scores, kinds and the normaliser's settings."""

from __future__ import annotations

import struct
from dataclasses import dataclass, field
from pathlib import Path

DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE = "▁"
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6  # kinds of pieces in the file format
UNIGRAM, BPE = 1, 2  # kinds of models


def _fields(raw: bytes):
    """(field number, value) of a protobuf message; fixed 32-bit values as floats."""
    at, end = 0, len(raw)

    def varint() -> int:
        nonlocal at
        shift = out = 0
        while True:
            b = raw[at]
            at += 1
            out |= (b & 127) << shift
            if b < 128:
                return out
            shift += 7

    while at < end:
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        elif kind == 2:
            n = varint()
            yield key >> 3, raw[at : at + n]
            at += n
        elif kind == 5:
            yield key >> 3, struct.unpack("<f", raw[at : at + 4])[0]
            at += 4
        else:
            yield key >> 3, raw[at : at + 8]
            at += 8


@dataclass
class PieceModel:
    pieces: list[str] = field(default_factory=list)
    scores: list[float] = field(default_factory=list)
    kinds: list[int] = field(default_factory=list)
    model_type: int = UNIGRAM
    charsmap: bytes = b""
    dummy_prefix: bool = True
    remove_extra: bool = True
    escape: bool = True


def read_model(path: str = DEFAULT_MODEL) -> PieceModel:
    m = PieceModel()
    for n, v in _fields(Path(path).read_bytes()):
        if n == 1:
            p = dict(_fields(v))
            m.pieces.append(p[1].decode("utf-8"))
            m.scores.append(p.get(2, 0.0))
            m.kinds.append(p.get(3, NORMAL))
        elif n == 2:
            m.model_type = dict(_fields(v)).get(3, UNIGRAM)
        elif n == 3:
            s = dict(_fields(v))
            m.charsmap = s.get(2, b"")
            m.dummy_prefix, m.remove_extra, m.escape = bool(s.get(3, 1)), bool(s.get(4, 1)), bool(s.get(5, 1))
    return m
