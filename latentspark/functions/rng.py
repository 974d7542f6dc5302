"""Draws that are pure functions of (seed, epoch, site).

A retried or speculative task repeats its draws, and a result does not depend on partitioning.
``uniform`` is exact in any SQL engine that has md5; ``fast_uniform`` is the cheaper form for runs that
are not compared with one.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, functions as F

DENOMINATOR = float(1 << 52)


def _col(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def uniform(seed: int, epoch: int, *site) -> Column:
    """In [0, 1): 52 bits of md5('seed:epoch:site...')."""
    key = F.concat_ws(":", F.lit(f"{seed}:{epoch}"), *[_col(s).cast("string") for s in site])
    return F.conv(F.substring(F.md5(key), 1, 13), 16, 10).cast("long") / F.lit(DENOMINATOR)


_TURNS = [t for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for t in four * 4]
_SINES = [np.uint32(int(abs(math.sin(i + 1)) * 2**32)) for i in range(64)]


def _md5_head(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first two 32-bit words of the md5 of messages of one padded block each: (16, n) words, many side by side."""
    used = [bool(w.any()) for w in words]
    start = [np.uint32(x) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]
    a, b, c, d = (np.full(words.shape[1], x) for x in start)
    for i in range(64):
        if i < 16:
            f, g = d ^ (b & (c ^ d)), i
        elif i < 32:
            f, g = c ^ (d & (b ^ c)), (5 * i + 1) % 16
        elif i < 48:
            f, g = b ^ c ^ d, (3 * i + 5) % 16
        else:
            f, g = c ^ (b | ~d), 7 * i % 16
        f += a
        f += _SINES[i]
        if used[g]:
            f += words[g]
        turn = f << np.uint32(_TURNS[i])
        f >>= np.uint32(32 - _TURNS[i])
        turn |= f
        turn += b
        a, d, c, b = d, c, b, turn
    return a + start[0], b + start[1]


def uniform_of_positions(seed: int, epoch: int, docs: np.ndarray, sizes: np.ndarray, pos: np.ndarray, step: int = 4096) -> np.ndarray:
    """``uniform(seed, epoch, doc, pos)`` of document after document, each with so many positions."""
    heads = [f"{seed}:{epoch}:{d}:".encode() for d in docs.tolist()]
    length = np.array([len(h) for h in heads], np.int64)
    if len(heads) and length.max() + 10 > 55:
        raise ValueError("seed and epoch are too long for one block")
    padded = np.frombuffer(b"".join(h.ljust(64, b"\0") for h in heads), np.uint8).reshape(-1, 64)
    owner, out = np.repeat(np.arange(len(heads)), sizes), np.empty(len(pos))
    for s in range(0, len(pos), step):
        own, p = owner[s : s + step], pos[s : s + step].astype(np.int64)
        text, at = padded[own], np.arange(len(p)) * 64 + length[own]
        flat, digits = text.reshape(-1), 1 + sum((p >= 10**i).astype(np.int64) for i in range(1, 10))
        for i in range(int(digits.max())):
            here = np.flatnonzero(digits > i)
            flat[at[here] + digits[here] - 1 - i] = 48 + p[here] // 10**i % 10
        flat[at + digits] = 0x80
        bits = 8 * (length[own] + digits)
        text[:, 56], text[:, 57] = bits & 255, bits >> 8
        x, y = _md5_head(np.ascontiguousarray(text.view("<u4").T))
        out[s : s + step] = ((x.byteswap().astype(np.int64) << 20) | (y.byteswap() >> np.uint32(12))) / DENOMINATOR
    return out


def fast_uniform(seed: int, epoch: int, *site) -> Column:
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(epoch), *[_col(s) for s in site]), 12) / F.lit(DENOMINATOR)


def normal(seed: int, epoch: int, *site) -> Column:
    """Box-Muller over two uniforms of the site."""
    u, v = uniform(seed, epoch, *site, F.lit("a")), uniform(seed, epoch, *site, F.lit("b"))
    return F.sqrt(-2 * F.log(1 - u)) * F.cos(2 * math.pi * v)


def erlang(seed: int, epoch: int, shape: int, *site) -> Column:
    """Gamma with a small integer shape: minus the sum of log uniforms."""
    total = F.lit(0.0)
    for i in range(shape):
        total = total - F.log(1 - uniform(seed, epoch, *site, F.lit(i)))
    return total


SCALE = float(1 << 40)


def scaled(weight: Column) -> Column:
    """A weight below 2**22 as an integer, so that sums do not depend on order."""
    return F.floor(weight * SCALE).cast("long")


def pick(weights: list[Column], u: Column) -> Column:
    """The first index whose running sum exceeds u * total, unrolled so that it stays in generated code."""
    total = weights[0]
    for w in weights[1:]:
        total = total + w
    out, run, cut = None, None, u * total
    for k, w in enumerate(weights[:-1]):
        run = w if run is None else run + w
        c = run.cast("double") > cut
        out = F.when(c, F.lit(k)) if out is None else out.when(c, F.lit(k))
    last = F.lit(len(weights) - 1)
    return last if out is None else out.otherwise(last)


def pick_array(weights: Column, u: Column) -> Column:
    """As ``pick`` for an array of any length."""
    total = F.aggregate(weights, F.lit(0).cast("long"), lambda a, x: a + x)
    step = lambda a, x: F.struct(
        (a["run"] + x).alias("run"), (a["at"] + F.when((a["run"] + x).cast("double") > u * total, 0).otherwise(1)).alias("at")
    )
    at = F.aggregate(weights, F.struct(F.lit(0).cast("long").alias("run"), F.lit(0).alias("at")), step, lambda a: a["at"])
    return F.least(at, F.size(weights) - 1)
