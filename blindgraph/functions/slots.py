"""Edge masks: bit i*m - i*(i+1)/2 + (j-i-1) stands for the slot pair i < j of m slots."""

from __future__ import annotations

import itertools
import math
from collections import Counter
from collections.abc import Iterable, Sequence


def bit(m: int, i: int, j: int) -> int:
    i, j = min(i, j), max(i, j)
    return i * m - i * (i + 1) // 2 + (j - i - 1)


def pairs(m: int) -> list[tuple[int, int]]:
    return list(itertools.combinations(range(m), 2))


def mask_of(m: int, edges: Iterable[tuple[int, int]]) -> int:
    out = 0
    for i, j in edges:
        out |= 1 << bit(m, i, j)
    return out


def edges_of(m: int, mask: int) -> list[tuple[int, int]]:
    return [p for p in pairs(m) if mask >> bit(m, *p) & 1]


def permutations(labels: Sequence[int]) -> Iterable[tuple[int, ...]]:
    """Slot permutations that keep labels; labels must be sorted."""
    groups = [[i for i, x in enumerate(labels) if x == v] for v in sorted(set(labels))]
    for parts in itertools.product(*(itertools.permutations(g) for g in groups)):
        yield tuple(itertools.chain.from_iterable(parts))


def permutation_count(labels: Sequence[int]) -> int:
    return math.prod(math.factorial(n) for n in Counter(labels).values())


def gather(m: int, perm: Sequence[int]) -> list[int]:
    """For each pair of query slots the bit of the pair of matching slots they go to."""
    return [bit(m, perm[i], perm[j]) for i, j in pairs(m)]


def permuted(mask: int, bits: Sequence[int]) -> int:
    return sum(((mask >> b) & 1) << p for p, b in enumerate(bits))


def connected(m: int, mask: int, used: int | None = None) -> bool:
    nb = neighbours(m, mask)
    seen, todo = {0}, [0]
    while todo:
        for v in nb[todo.pop()] - seen:
            seen.add(v)
            todo.append(v)
    return len(seen) == m


def neighbours(m: int, mask: int) -> list[set[int]]:
    nb: list[set[int]] = [set() for _ in range(m)]
    for i, j in edges_of(m, mask):
        nb[i].add(j)
        nb[j].add(i)
    return nb


#: SQL of a permuted mask, from columns `mask` and `bits`.
PERMUTED_SQL = "aggregate(transform(bits, (b, p) -> shiftleft(shiftright(mask, b) & 1L, p)), 0L, (x, y) -> x | y)"
