"""Quadratic residues modulo a product of two primes: keys, tests and draws. Keys never enter a DataFrame."""

from __future__ import annotations

import random
from dataclasses import dataclass
from math import gcd

import numpy as np

#: Bases that decide primality for all numbers below 3.3e24.
WITNESSES = (2, 3, 5, 7, 11, 13, 17, 19, 23, 29, 31, 37, 41)


@dataclass(frozen=True)
class Keys:
    q1: int
    q2: int

    @property
    def n(self) -> int:
        return self.q1 * self.q2

    @property
    def bits(self) -> int:
        return self.n.bit_length()


def is_prime(n: int, rng: random.Random | None = None) -> bool:
    if n < 2:
        return False
    for p in WITNESSES:
        if n % p == 0:
            return n == p
    odd, twos = n - 1, 0
    while odd % 2 == 0:
        odd //= 2
        twos += 1
    rng = rng or random.Random(n)
    bases = list(WITNESSES) + [rng.randrange(2, n - 1) for _ in range(12 if n.bit_length() > 80 else 0)]
    for a in bases:
        x = pow(a, odd, n)
        if x in (1, n - 1):
            continue
        for _ in range(twos - 1):
            x = x * x % n
            if x == n - 1:
                break
        else:
            return False
    return True


def make_keys(k: int, seed: int) -> Keys:
    """Two primes of k/2 bits whose product has k bits."""
    rng, half = random.Random(seed), k // 2

    def prime() -> int:
        while True:
            c = rng.getrandbits(half) | 1 | 3 << (half - 2)
            if is_prime(c, rng):
                return c

    while (q1 := prime()) == (q2 := prime()):
        pass
    return Keys(q1, q2)


#: Primes of the toy modulus, for which products fit DECIMAL(38).
TOY = Keys(536870909, 1073741789)


def jacobi(y: int, n: int) -> int:
    """Jacobi symbol, without factors of n."""
    y, sign = y % n, 1
    while y:
        twos = (y & -y).bit_length() - 1
        y >>= twos
        if twos % 2 and n % 8 in (3, 5):
            sign = -sign
        if y % 4 == 3 and n % 4 == 3:
            sign = -sign
        y, n = n % y, y
    return sign if n == 1 else 0


def is_square(z: int, keys: Keys, both: bool = True) -> bool:
    """Euler's criterion for the primes; one is enough where the Jacobi symbol is known to be 1."""
    qs = (keys.q1, keys.q2) if both else (keys.q1,)
    return all(pow(z % q, (q - 1) // 2, q) == 1 for q in qs)


def squares(zs: list[int], keys: Keys) -> list[bool]:
    """``is_square`` by one prime for many numbers at once, by quadratic reciprocity; primes of up to 64 bits, else one by one."""
    q = keys.q1
    if q.bit_length() > 64:
        return [is_square(z, keys, both=False) for z in zs]
    a = np.array([z % q for z in zs], np.uint64)
    n, flips, result = np.full(len(a), q, np.uint64), np.zeros(len(a), bool), np.zeros(len(a), bool)
    at, u = np.arange(len(a)), np.uint64
    live = a > 0
    a, n, flips, at = a[live], n[live], flips[live], at[live]
    while len(a):
        twos = np.bitwise_count((a & (~a + u(1))) - u(1)).astype(np.uint64)  # trailing zeros
        a = a >> twos
        flips ^= ((twos & u(1)) > 0) & (((n & u(7)) == 3) | ((n & u(7)) == 5))
        less = a < n
        flips ^= less & ((a & n & u(3)) == 3)
        a, n = np.where(less, n, a) - np.where(less, a, n), np.where(less, a, n)
        live = a > 0
        if not live.all():
            done = ~live
            result[at[done]] = ~flips[done] & (n[done] == 1)
            a, n, flips, at = a[live], n[live], flips[live], at[live]
    return result.tolist()


def draw(keys: Keys, square: bool, rng: random.Random) -> int:
    """A random square, or a random non-square of Jacobi symbol 1."""
    n = keys.n
    while True:
        x = rng.randrange(2, n)
        if gcd(x, n) != 1:
            continue
        if square:
            return x * x % n
        if jacobi(x, n) == 1 and not is_square(x, keys):
            return x


def request(keys: Keys, cols: int, wanted: int, seed: int) -> list[int]:
    """One non-square at ``wanted``, squares elsewhere, all of Jacobi symbol 1."""
    rng = random.Random(seed)
    return [draw(keys, j != wanted, rng) for j in range(cols)]


def to_bytes(x: int, k: int) -> bytes:
    return x.to_bytes((k + 7) // 8, "big")
