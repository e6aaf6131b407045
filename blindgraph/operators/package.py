"""What a query is to the server: labels in clear, edges only as ciphertexts."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass


@dataclass(frozen=True)
class EncryptedQuery:
    """labels by slot (sorted), root label and height, one cell a slot pair, the filler for
    pairs that are data edges, the scheme, how many mappings a message packs, the modulus."""

    qid: str
    labels: tuple[int, ...]
    root_label: int
    height: int
    cells: tuple[int, ...]
    filler: int
    scheme: str
    pack: int
    p: int

    @property
    def m(self) -> int:
        return len(self.labels)

    @property
    def quota(self) -> dict[int, int]:
        return dict(sorted(Counter(self.labels).items()))

    @property
    def width(self) -> int:
        return (self.p.bit_length() + 7) // 8
