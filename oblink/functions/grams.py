"""n-grams, min-hash signatures and bins of strings."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from oblink.functions.hashing import MODULUS, permutation, phash, phash_int, primes

#: Permutations are numbered for this length, so that shorter vectors are prefixes of longer ones.
LONGEST = 4


def ngrams(text: Column, n: int, distinct: bool = True) -> Column:
    """Overlapping substrings of n characters; a shorter text is one gram."""
    s = F.coalesce(text, F.lit(""))
    every = F.transform(F.sequence(F.lit(1), F.length(s) - (n - 1)), lambda i: F.substr(s, i, F.lit(n)))
    out = F.when(F.length(s) < n, F.array(s)).otherwise(F.array_distinct(every) if distinct else every)
    return out


def shingles(text: Column, k: int) -> Column:
    """Distinct runs of k words; fewer words are one run."""
    words = F.filter(F.split(F.coalesce(text, F.lit("")), r"\s+"), lambda x: x != "")

    def runs(w: Column) -> Column:
        every = F.transform(F.sequence(F.lit(1), F.size(w) - (k - 1)), lambda i: F.array_join(F.slice(w, i, F.lit(k)), " "))
        return F.when(F.size(w) < k, F.array(F.array_join(w, " "))).otherwise(F.array_distinct(every))

    return F.transform(F.array(words), runs)[0]  # a lambda's argument is computed once, an inlined column once a use


def gram_hashes(grams: Column) -> Column:
    return F.transform(grams, lambda g: phash(g))


def minimum(hashes: Column, i: int, seed: str) -> Column:
    """Minimum of the gram hashes under permutation i."""
    a, b = permutation(i, seed)
    return F.array_min(F.transform(hashes, lambda x: (x * a + b) % MODULUS))


def bin_of(rho: Column, repetition: int, l: int, seed: str) -> Column:
    p1, p2 = primes(repetition, seed)
    return (((rho % p1) * p2) % p1 % l).cast("int")


def signatures_sql(text: Column, n: int, t: int, d: int, seed: str) -> Column:
    """All t * d minima with JVM functions only; hashes is bound once, as the argument of a one-element transform."""
    hashes = F.array(gram_hashes(ngrams(text, n)))
    order = [r * LONGEST + k for r in range(d) for k in range(t)]
    return F.transform(hashes, lambda h: F.array(*[minimum(h, i, seed) for i in order]))[0]


#: Characters that are looked at together, and hashes of grams that a worker keeps between batches.
AT_ONCE, KEPT = 1 << 19, 1 << 19

_known: dict[int, dict[int, int]] = {}


def _minima(texts: list[str | None], n: int, perms: np.ndarray) -> np.ndarray:
    """The minima of each text's grams under all permutations; texts are taken together until they have AT_ONCE characters."""
    out, some, size = [np.zeros((0, len(perms)), np.int64)], [], 0
    for s in texts:
        some.append(s or "")
        size += len(some[-1])
        if size >= AT_ONCE:
            out.append(_minima_of_some(some, n, perms))
            some, size = [], 0
    if some:
        out.append(_minima_of_some(some, n, perms))
    return np.concatenate(out)


def _minima_of_some(texts: list[str], n: int, perms: np.ndarray) -> np.ndarray:
    """Grams are packed into one number each, and each distinct one is hashed and permuted once. A gram too wide for that
    has the number -1 - k, where k is its place among such grams; so has a text shorter than n."""
    bits, lengths = 63 // n, np.array([len(s) for s in texts])
    codes = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    counts = np.maximum(lengths - n + 1, 1)
    first = np.cumsum(counts) - counts
    begin = np.cumsum(lengths) - lengths
    at = np.arange(counts.sum()) + np.repeat(begin - first, counts)  # where each gram begins
    short = np.repeat(lengths < n, counts)
    padded = np.concatenate([codes, np.zeros(n, np.int64)])
    keys, wide = np.zeros(len(at), np.int64), short.copy()
    for k in range(n):
        c = padded[at + k]
        wide |= c >> bits > 0
        keys = (keys << bits) | (c & ((1 << bits) - 1))
    others: dict[str, int] = {}
    if wide.any():
        flat, whole = "".join(texts), np.repeat(lengths, counts)
        for i in np.nonzero(wide)[0]:
            gram = flat[at[i] : at[i] + (whole[i] if short[i] else n)]
            keys[i] = -1 - others.setdefault(gram, len(others))
    names = list(others)
    place, distinct = pd.factorize(keys)
    known = _known.setdefault(n, {})
    if len(known) > KEPT:
        known.clear()
    hashes = np.empty(len(distinct), np.int64)
    for i, key in enumerate(distinct.tolist()):
        h = phash_int(names[-1 - key]) if key < 0 else known.get(key)
        if h is None:
            h = known[key] = phash_int("".join(chr((key >> (bits * k)) & ((1 << bits) - 1)) for k in reversed(range(n))))
        hashes[i] = h
    return np.stack([np.minimum.reduceat(((hashes * a + b) % MODULUS)[place], first) for a, b in perms], axis=1)


def signatures(text: Column, n: int, t: int, d: int, seed: str) -> Column:
    """All t * d minima, an Arrow batch at a time: grams are hashed once per distinct gram and worker batch."""
    perms = [permutation(r * LONGEST + k, seed) for r in range(d) for k in range(t)]

    @F.pandas_udf("array<bigint>")
    def minima(s: pd.Series) -> pd.Series:
        return pd.Series(list(_minima(s.tolist(), n, perms)))

    return minima(text)


def bins(text: Column, n: int, t: int, d: int, l: int, seed: str) -> Column:
    """The bin of each repetition: array<int> of size d. The minima never leave the worker."""
    perms = [permutation(r * LONGEST + k, seed) for r in range(d) for k in range(t)]
    pq = np.array([primes(r, seed) for r in range(d)], np.int64)

    @F.pandas_udf("array<int>")
    def binned(s: pd.Series) -> pd.Series:
        rho = _minima(s.tolist(), n, perms).reshape(len(s), d, t).sum(axis=2)
        return pd.Series(list((((rho % pq[:, 0]) * pq[:, 1]) % pq[:, 0] % l).astype(np.int32)))

    return binned(text)


def bins_of_signature(sig: Column, t: int, d: int, l: int, seed: str, stored_t: int | None = None) -> Column:
    """Bins from stored signatures of stored_t minima a repetition: any shorter t, fewer d, other l without new hashing."""
    w = stored_t or t
    rho = [sum((sig[r * w + k] for k in range(1, t)), sig[r * w]) for r in range(d)]
    return F.array(*[bin_of(x, r, l, seed) for r, x in enumerate(rho)])
