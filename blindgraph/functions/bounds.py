"""Size bounds of messages, with room for the carries of sums."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Sequence


def max_factors_a(bits_p: int, bits_q: int, bits_r: int, m: int | None = None) -> int:
    """Most mappings that one product of sums may hold under p. With m the inner sum of
    m(m-1)/2 terms gets its carry bits."""
    carry = math.ceil(math.log2(max(1, m * (m - 1) // 2))) if m else 0
    return bits_p // (bits_q + bits_r + carry)


def max_query_b(bits_p: int, bits_q: int, bits_r: int, pack: int = 1) -> int:
    """Largest query whose product over all pairs, summed `pack` times, stays under p."""
    carry, c = math.ceil(math.log2(pack)) if pack > 1 else 0, 1
    while (c + 1) * c // 2 * (bits_q + bits_r) + carry <= bits_p:
        c += 1
    return c


def choose_scheme(m: int, c: int) -> str:
    return "B" if m <= c else "A"


def mapping_bound(held: Sequence[int], wanted: Sequence[int]) -> int:
    """Most injective label-preserving mappings into a ball with these label counts."""
    have, need = Counter(held), Counter(wanted)
    return math.prod(math.perm(have[label], n) for label, n in need.items())


def error_bound(scheme: str, q: int, pack: int) -> tuple[float, float]:
    """(false positive, false negative) chance a message, by a union over its mappings."""
    if scheme == "A":
        return -math.expm1(pack * math.log1p(-1 / q)), 0.0
    return 0.0, 1 / q
