"""A SentencePiece model file read as a unigram vocabulary, and the pieces' matchers.

The file given here is of the BPE kind; its pieces and scores are taken as a unigram
vocabulary with log scores as they stand. Scores that are whole numbers add up exactly, so a
text may be split wherever no piece can cross, and the words' best paths joined.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterator
from dataclasses import dataclass

SPACE = "▁"
UNK_PENALTY = 10.0
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
DEFAULT_PATH = "/opt/tokenizers/piece_bpe_32k.model"
CACHE = 300_000  # words a worker remembers
CACHED_LENGTH = 48


def _varint(b: bytes, i: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        c = b[i]
        i += 1
        value |= (c & 127) << shift
        shift += 7
        if c < 128:
            return value, i


def _fields(b: bytes) -> Iterator[tuple[int, object]]:
    i = 0
    while i < len(b):
        key, i = _varint(b, i)
        kind = key & 7
        if kind == 0:
            value, i = _varint(b, i)
        elif kind == 2:
            n, i = _varint(b, i)
            value, i = b[i : i + n], i + n
        elif kind == 5:
            value, i = struct.unpack("<f", b[i : i + 4])[0], i + 4
        else:
            value, i = b[i : i + 8], i + 8
        yield key >> 3, value


@dataclass(frozen=True)
class Vocabulary:
    pieces: tuple[str, ...]
    scores: tuple[float, ...]
    kinds: tuple[int, ...]
    dummy_prefix: bool = True

    @property
    def matchable(self) -> list[int]:
        return [i for i, k in enumerate(self.kinds) if k in (NORMAL, USER, UNUSED) and self.pieces[i]]

    @property
    def unk_score(self) -> float:
        return min(self.scores[i] for i in self.matchable) - UNK_PENALTY

    @property
    def byte_ids(self) -> list[int]:
        """Ids of the 256 byte pieces, or an empty list."""
        got = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(self.pieces, self.kinds, strict=True)) if k == BYTE}
        return [got[b] for b in range(256)] if len(got) == 256 else []

    @property
    def unk_id(self) -> int:
        return next((i for i, k in enumerate(self.kinds) if k == UNKNOWN), 0)

    def splitter(self) -> re.Pattern[str]:
        """Finds stretches that no piece can cross: space markers start a word, and control
        characters in no piece stand alone. A vocabulary with a piece that crosses is not
        split at all."""
        every = [self.pieces[i] for i in self.matchable]
        whole = any(s != int(s) for s in self.scores)
        if whole or any(re.search(f"[^{SPACE}]{SPACE}", p) for p in every):
            return re.compile(r"(?s).+")
        inner = set("".join(every))
        alone = "".join(re.escape(chr(c)) for c in range(32) if chr(c) not in inner)
        return re.compile(f"{SPACE}*[^{SPACE}{alone}]+|{SPACE}+" + (f"|[{alone}]" if alone else ""))

    def normalized(self, text: str) -> str:
        if not text:
            return ""
        return (SPACE if self.dummy_prefix else "") + text.replace(" ", SPACE)


def load(path: str = DEFAULT_PATH) -> Vocabulary:
    """Read on the driver; operators send the content to executors."""
    with open(path, "rb") as f:
        data = f.read()
    rows, prefix, extra, charsmap = [], True, True, b""
    for number, value in _fields(data):
        if number == 1:
            one = dict(_fields(value))
            rows.append((one[1].decode(), one.get(2, 0.0), one.get(3, NORMAL)))
        elif number == 3:
            norm = dict(_fields(value))
            prefix, extra, charsmap = bool(norm.get(3, 1)), bool(norm.get(4, 1)), norm.get(2, b"")
    if extra or charsmap:
        raise ValueError("only models without text normalisation are read: others would not round-trip")
    return Vocabulary(*map(tuple, zip(*rows, strict=True)), prefix)
