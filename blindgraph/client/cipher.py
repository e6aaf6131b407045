"""The private-key cipher over a cyclic group: a message times a random number times g**x.

Products of ciphertexts raise the power of g**x, sums keep it, so a sum is only meaningful
between ciphertexts with as many factors. Stripping leaves message times random numbers,
never the message alone. Kept for study; it is no production cryptography.
"""

from __future__ import annotations

import random
from dataclasses import dataclass
from functools import lru_cache

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

_SMALL = [n for n in range(3, 2000, 2) if all(n % d for d in range(3, int(n**0.5) + 1, 2))]


@dataclass(frozen=True)
class ClientKey:
    """x and g are secret; p is public. q marks non-edges (or edges); lengths in bits."""

    p: int
    q: int
    g: int
    x: int
    bits_p: int
    bits_q: int
    bits_r: int


@dataclass(frozen=True)
class Tagged:
    """A ciphertext and the number of ciphertexts multiplied into it."""

    value: int
    factors: int = 1


def is_prime(n: int, rng: random.Random, rounds: int = 24) -> bool:
    if n < 4 or n % 2 == 0:
        return n in (2, 3)
    if any(n % s == 0 and n != s for s in _SMALL):
        return False
    d, r = n - 1, 0
    while d % 2 == 0:
        d, r = d // 2, r + 1
    for _ in range(rounds):
        y = pow(rng.randrange(2, n - 1), d, n)
        if y in (1, n - 1):
            continue
        for _ in range(r - 1):
            y = y * y % n
            if y == n - 1:
                break
        else:
            return False
    return True


def prime(bits: int, rng: random.Random) -> int:
    while True:
        n = rng.getrandbits(bits) | 1 << (bits - 1) | 1
        if is_prime(n, rng):
            return n


@lru_cache(maxsize=16)
def keygen(bits_p: int = 2048, bits_q: int = 32, bits_r: int = 32, seed: int | None = None) -> ClientKey:
    """A fresh key from the system's randomness, or a repeatable one from a seed (tests)."""
    rng = random.SystemRandom() if seed is None else random.Random(seed)
    p = prime(bits_p, rng)
    return ClientKey(p, prime(bits_q, rng), rng.randrange(2, p - 1), rng.randrange(2, p - 1), bits_p, bits_q, bits_r)


def encrypt(key: ClientKey, message: int, r: int | None = None) -> int:
    """Randomised; the random number is never a multiple of q, which would forge a mark."""
    rng = random.SystemRandom()
    while r is None or r % key.q == 0:
        r = rng.getrandbits(key.bits_r) or 1
    return message * r % key.p * _power(key, 1) % key.p


def product(key_p: int, a: Tagged, b: Tagged) -> Tagged:
    return Tagged(a.value * b.value % key_p, a.factors + b.factors)


def plus(key_p: int, a: Tagged, b: Tagged) -> Tagged:
    if a.factors != b.factors:
        raise ValueError("sums need ciphertexts with as many factors each")
    return Tagged((a.value + b.value) % key_p, a.factors)


@lru_cache(maxsize=4096)
def _power(key: ClientKey, factors: int) -> int:
    return pow(key.g, key.x * factors, key.p)


@lru_cache(maxsize=4096)
def _inverse(key: ClientKey, factors: int) -> int:
    return pow(_power(key, factors), -1, key.p)


def strip(key: ClientKey, value: int, factors: int) -> int:
    """Message times random numbers, as an integer below p."""
    return value * _inverse(key, factors) % key.p


def residue(key: ClientKey, value: bytes | None, factors: int) -> int | None:
    return None if value is None else strip(key, int.from_bytes(value, "big"), factors) % key.q


def residue_column(key: ClientKey, value: str, factors: str) -> Column:
    """The stripped message modulo q, client side, as a column."""
    @F.pandas_udf("long")
    def udf(v: pd.Series, f: pd.Series) -> pd.Series:
        return pd.Series([residue(key, bytes(x), int(n)) for x, n in zip(v, f, strict=True)], dtype="int64")

    return udf(F.col(value), F.col(factors))


def encrypt_column(key: ClientKey, message: str, width: int) -> Column:
    """Ciphertexts of a long column as fixed-width binary, client side."""
    @F.pandas_udf("binary")
    def udf(v: pd.Series) -> pd.Series:
        return v.map(lambda x: encrypt(key, int(x)).to_bytes(width, "big"))

    return udf(F.col(message))
