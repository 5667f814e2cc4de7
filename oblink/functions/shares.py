"""Boolean (XOR) sharing of numbers as column expressions. A model of what two hosts would hold, in one process."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from oblink.functions.hashing import phash


def mask(seed: str, rid: Column) -> Column:
    """56 pseudo-random bits for one value."""
    return F.shiftleft(phash(F.lit(f"{seed}|hi|"), rid), 28).bitwiseOR(phash(F.lit(f"{seed}|lo|"), rid))


def split(x: Column, rid: Column, seed: str) -> tuple[Column, Column]:
    a = mask(seed, rid)
    return a, x.cast("long").bitwiseXOR(a)


def join(a: Column, b: Column) -> Column:
    return a.bitwiseXOR(b)


def _and(x: tuple[Column, Column], y: tuple[Column, Column], rid: Column, seed: str) -> tuple[Column, Column]:
    """Shares of x & y with a dealt triple (u, v, u & v): only x ^ u and y ^ v are opened."""
    u, v = (mask(f"{seed}|{n}", rid) for n in "uv")
    u0, v0, w0 = (mask(f"{seed}|{n}0", rid) for n in "uvw")
    w1 = u.bitwiseAND(v).bitwiseXOR(w0)
    d = join(*x).bitwiseXOR(u)
    e = join(*y).bitwiseXOR(v)
    left = d.bitwiseAND(e).bitwiseXOR(d.bitwiseAND(v0)).bitwiseXOR(e.bitwiseAND(u0)).bitwiseXOR(w0)
    right = d.bitwiseAND(v.bitwiseXOR(v0)).bitwiseXOR(e.bitwiseAND(u.bitwiseXOR(u0))).bitwiseXOR(w1)
    return left, right


#: Lanes of a shared value, and the depth of the fold that tells whether any lane is set.
LANES, DEPTH = 64, 6


def _layer(k: int, shift: int, rid: Column, seed: str):
    def fold(z: Column) -> Column:
        own = (z["a"], z["b"])
        far = (F.shiftrightunsigned(own[0], shift), F.shiftrightunsigned(own[1], shift))
        c = _and(own, far, rid, f"{seed}|{k}")
        return F.struct(own[0].bitwiseXOR(far[0]).bitwiseXOR(c[0]).alias("a"), own[1].bitwiseXOR(far[1]).bitwiseXOR(c[1]).alias("b"))

    return fold


def equal(x: tuple[Column, Column], y: tuple[Column, Column], rid: Column, seed: str) -> tuple[Column, Column]:
    """One-bit shares of x = y: lanes of x ^ y are folded with OR in log2(64) AND layers, then negated."""
    state = F.struct(x[0].bitwiseXOR(y[0]).alias("a"), x[1].bitwiseXOR(y[1]).alias("b"))
    for k, shift in enumerate((32, 16, 8, 4, 2, 1)):
        state = F.transform(F.array(state), _layer(k, shift, rid, seed))[0]  # the argument is computed once, however often used
    return state["a"].bitwiseAND(F.lit(1)).bitwiseXOR(F.lit(1)), state["b"].bitwiseAND(F.lit(1))
