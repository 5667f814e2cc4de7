"""Seeded choices as hashes of stable ids: retries repeat them, and any SQL engine can recompute them."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

MODULUS = 2**31 - 1  # prime, so x -> a x + b with a > 0 permutes [0, MODULUS)
HASH_RANGE = 1 << 28


def phash_int(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:7], 16)


def phash(*parts: Column) -> Column:
    """The first seven hex digits of the md5 of the parts' concatenation, as a number below 2**28."""
    text = F.concat(*[p.cast("string") for p in parts]) if len(parts) > 1 else parts[0].cast("string")
    return F.conv(F.substring(F.md5(text), 1, 7), 16, 10).cast("long")


def permutation(i: int, seed: str) -> tuple[int, int]:
    return 1 + phash_int(f"perm-a|{seed}|{i}") % (MODULUS - 1), phash_int(f"perm-b|{seed}|{i}") % MODULUS


def is_prime(n: int) -> bool:
    if n < 2 or n % 2 == 0:
        return n == 2
    odd, twos = n - 1, 0
    while odd % 2 == 0:
        odd, twos = odd // 2, twos + 1
    for a in (2, 3, 5, 7):  # enough below 3.2e9
        if n == a:
            return True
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


def primes(repetition: int, seed: str) -> tuple[int, int]:
    """Two primes below 2**31 for one repetition; their product stays below 2**61."""
    out = []
    for name, base in (("p1", 1 << 30), ("p2", 1 << 29)):
        n = base + phash_int(f"{name}|{seed}|{repetition}")
        while not is_prime(n):
            n += 1
        out.append(n)
    return out[0], out[1]
