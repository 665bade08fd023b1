"""HyperMinHash sketches of shingle sets.

A set's hashes are dealt to ``BUCKETS`` buckets by their leading bits. A bucket keeps the least remaining value in 16 bits:
its count of leading zeros (6 bits) and the 10 bits after the first one. Two registers agree with the probability of the sets' Jaccard
similarity, but for a small chance of accidental agreement that ``similarity`` takes off again.
"""

from __future__ import annotations

from functools import cache

import numpy as np

from graphshard.llm.common import U64, mix

BUCKETS, BUCKET_BITS, MANTISSA = 128, 7, 10
EMPTY = np.uint16(0xFFFF)
_STARTS = np.arange(BUCKETS, dtype=U64) << U64(64 - BUCKET_BITS)


def registers(hashes: np.ndarray) -> np.ndarray:
    """The 128 registers of a sorted array of distinct 64-bit hashes."""
    out = np.full(BUCKETS, EMPTY, np.uint16)
    if len(hashes):
        at = np.searchsorted(hashes, _STARTS)
        inside = at < len(hashes)
        least = hashes[np.minimum(at, len(hashes) - 1)]
        inside &= (least >> U64(64 - BUCKET_BITS)) == np.arange(BUCKETS, dtype=U64)
        part, power = np.frexp((least << U64(BUCKET_BITS)).astype(np.float64))
        zeros = np.clip(64 - power, 0, 62)
        mantissa = np.clip(((part - 0.5) * 2 ** (MANTISSA + 1)).astype(np.int64), 0, 2**MANTISSA - 1)
        out[inside] = ((zeros << MANTISSA) | mantissa).astype(np.uint16)[inside]
    return out


@cache
def _probes() -> np.ndarray:
    """For each bucket an order in which to look for a register to borrow; the same for every sketch."""
    return np.argsort(mix(np.arange(BUCKETS * BUCKETS, dtype=U64) + U64(12345)).reshape(BUCKETS, BUCKETS), axis=1)


def densified(regs: np.ndarray) -> np.ndarray:
    """Rows of registers with empty ones filled from others of the same row, so that small sets can be banded too."""
    out, todo = regs.copy(), regs == EMPTY
    todo &= ~todo.all(axis=1, keepdims=True)
    for step in range(BUCKETS):
        rows = np.flatnonzero(todo.any(axis=1))
        if not len(rows):
            break
        seen = regs[rows][:, _probes()[:, step]]
        take = todo[rows] & (seen != EMPTY)
        out[rows] = np.where(take, seen, out[rows])
        todo[rows] &= ~take
    return out


def bands(regs: np.ndarray, count: int, rows: int) -> np.ndarray:
    """(sketches, count) 64-bit keys; a key covers ``rows`` registers of the filled sketch and the band's number."""
    full = densified(regs).astype(U64)
    with np.errstate(over="ignore"):
        keys = np.zeros((len(regs), count), U64) + mix(np.arange(count, dtype=U64) + U64(77))
        for r in range(rows):
            keys = mix(keys * U64(0x9E3779B97F4A7C15) + full[:, np.arange(count) * rows + r])
    return keys


@cache
def _accident(step: int) -> float:
    """Chance that two unrelated registers agree when a bucket holds 2 ** (step / 2) values on average."""
    load = 2.0 ** (step / 2)
    edges = np.concatenate([[0.0]] + [2.0**-z * (0.5 + np.arange(2**MANTISSA) / 2.0 ** (MANTISSA + 1)) for z in range(62, -1, -1)] + [[1.0]])
    p = -np.diff(np.exp(-load * edges))
    return float((p**2).sum() / max(1e-12, p.sum() ** 2))


def similarity(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Estimated Jaccard similarity of rows of registers, corrected for accidental agreement."""
    either = (a != EMPTY) | (b != EMPTY)
    same = ((a == b) & either).sum(axis=1) / np.maximum(1, either.sum(axis=1))
    load = np.sqrt(np.maximum(1, na) * np.maximum(1, nb)) / BUCKETS
    step = np.clip(np.rint(2 * np.log2(np.maximum(load, 2.0**-6))).astype(int), -12, 60)
    chance = np.array([_accident(int(s)) for s in step.ravel()]).reshape(step.shape)
    return np.clip((same - chance) / (1 - chance), 0, 1)
