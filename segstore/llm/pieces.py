"""The vocabulary of a SentencePiece model file, read without the library (a small protobuf reader)."""

from __future__ import annotations

import struct
from functools import lru_cache

NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
SPACE = "▁"


def default_model() -> str:
    from segstore import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _varint(data: bytes, i: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[i]
        i += 1
        value |= (byte & 127) << shift
        if byte < 128:
            return value, i
        shift += 7


def _fields(data: bytes):
    i = 0
    while i < len(data):
        key, i = _varint(data, i)
        kind = key & 7
        if kind == 0:
            value, i = _varint(data, i)
        else:
            if kind == 2:
                n, i = _varint(data, i)
            else:
                n = {1: 8, 5: 4}[kind]
            value, i = data[i : i + n], i + n
        yield key >> 3, value


class Vocabulary:
    """Pieces with their merge rank (lower merges first) and what the normalizer asks for."""

    def __init__(self, path: str):
        self.pieces: list[tuple[str, float, int]] = []
        self.dummy_prefix, self.squeeze = True, True
        with open(path, "rb") as f:
            data = f.read()
        for number, value in _fields(data):
            if number == 1:
                d = dict(_fields(value))
                self.pieces.append((d[1].decode("utf-8"), struct.unpack("<f", d.get(2, b"\0\0\0\0"))[0], d.get(3, NORMAL)))
            elif number == 3:
                d = dict(_fields(value))
                self.dummy_prefix, self.squeeze = bool(d.get(3, 1)), bool(d.get(4, 1))
                if d.get(2):
                    raise ValueError("models with a character map are not supported")
        if any(kind in (USER, UNUSED) for _, _, kind in self.pieces):
            raise ValueError("models with user-defined or unused pieces are not supported")
        if self.squeeze or not self.dummy_prefix:
            raise ValueError("only models that keep white space and add a leading space are supported")
        self.rank = {p: -s for p, s, kind in self.pieces if kind == NORMAL}
        self.id = {p: i for i, (p, _, kind) in enumerate(self.pieces) if kind == NORMAL}
        self.byte_id = {int(p[3:5], 16): i for i, (p, _, kind) in enumerate(self.pieces) if kind == BYTE}
        self.unknown = next((i for i, (_, _, kind) in enumerate(self.pieces) if kind == UNKNOWN), 0)
        inner = [p for p in self.rank if SPACE in p.lstrip(SPACE) or ("\n" in p and len(p) > 1)]
        if inner:
            raise ValueError("a piece crosses a word start")
        if "\n" in self.rank:
            raise ValueError("the line end must not be a piece")
        self.longest = max(map(len, self.rank), default=1)

    def normalize(self, text: str) -> str:
        """Spaces become the space mark, and one is put in front of a text that is not empty."""
        return SPACE + text.replace(" ", SPACE) if text else ""


@lru_cache(maxsize=4)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)
