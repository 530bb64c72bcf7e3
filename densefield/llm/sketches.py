"""Set sketches over many sets at once: SuperMinHash and classical MinHash, and band keys of either."""

from __future__ import annotations

import numpy as np

from .common import mix64

_STEP = np.uint64(0x9E3779B97F4A7C15)
_TOGETHER = 1 << 15
_ODD = mix64(np.arange(1, 257, dtype=np.uint64)) | np.uint64(1)


def super_minhash(values: np.ndarray, starts: np.ndarray, registers: int = 64) -> np.ndarray:
    """SuperMinHash signatures of the sets ``values[starts[i]:starts[i+1]]`` (distinct 64-bit hashes), as float64 of shape (sets, registers).

    Every element deals ranks 0, 1, 2, ... to the registers by a random permutation of its own, each with a random fraction, and a register keeps the least
    rank + fraction. Ranks of one element never meet in a register, so registers are negatively correlated and the Jaccard estimate has less variance than
    independent hashes. All sets advance rank by rank together; a set stops as soon as no later rank can lower any of its registers. Empty sets: infinity.
    """
    n = len(starts) - 1
    sizes = np.diff(starts)
    out = np.full(n * registers, np.inf)
    owner = np.repeat(np.arange(n, dtype=np.int64), sizes)
    x, perm = values.astype(np.uint64), None
    for step in range(registers):
        if not len(x):
            break
        with np.errstate(over="ignore"):
            r = mix64(x + _STEP * np.uint64(step + 1))
        fraction = (r >> np.uint64(24)).astype(np.float64) * (1.0 / (1 << 40))
        pick = (step + (r & np.uint64(0xFFFFFF)) % np.uint64(registers - step)).astype(np.int64)
        if perm is None:
            chosen = pick  # at rank 0 every permutation is still the identity
        else:
            rows = np.arange(len(x))
            chosen = perm[rows, pick].astype(np.int64)
            perm[rows, pick] = perm[:, step]
            perm[rows, step] = chosen
        np.minimum.at(out, owner * registers + chosen, step + fraction)
        open_sets = out.reshape(n, registers).max(axis=1) >= step + 1
        stay = open_sets[owner]
        if perm is None:
            x, owner, pick = x[stay], owner[stay], pick[stay]
            perm = np.tile(np.arange(registers, dtype=np.uint8), (len(x), 1))
            rows = np.arange(len(x))
            perm[rows, pick] = 0
            perm[:, 0] = pick
        elif not stay.all():
            x, owner, perm = x[stay], owner[stay], perm[stay]
    return out.reshape(n, registers)


def minhash(values: np.ndarray, starts: np.ndarray, registers: int = 64) -> np.ndarray:
    """Classical MinHash signatures: one seeded hash for each register, its least value per set. Same shape as ``super_minhash``; empty sets: the largest value."""
    n = len(starts) - 1
    full = np.flatnonzero(np.diff(starts))
    out = np.full((n, registers), np.iinfo(np.uint64).max, np.uint64)
    x = values.astype(np.uint64)
    # a few sets at a time, so that the passes of all registers stay in the processor's cache
    at, lo = starts[full], 0
    while lo < len(full):
        hi = max(lo + 1, int(np.searchsorted(at, at[lo] + _TOGETHER)))
        end = at[hi] if hi < len(full) else len(x)
        own, cuts = x[at[lo] : end], at[lo:hi] - at[lo]
        spare = np.empty_like(own)
        for j in range(registers):
            np.bitwise_xor(own, _ODD[-1 - j % len(_ODD)], out=spare)
            np.multiply(spare, _ODD[j % len(_ODD)], out=spare)
            out[full[lo:hi], j] = np.minimum.reduceat(spare, cuts)
        lo = hi
    return out


def band_keys(signatures: np.ndarray, rows: int) -> np.ndarray:
    """One 64-bit key for each band of ``rows`` registers, as int64 of shape (sets, bands); equal bands give equal keys, and bands don't share keys."""
    bits = np.ascontiguousarray(signatures).view(np.uint64)
    bands = bits.shape[1] // rows
    with np.errstate(over="ignore"):
        key = mix64(np.arange(1, bands + 1, dtype=np.uint64) * _STEP)[None, :].repeat(len(bits), axis=0)
        for i in range(rows):
            key = mix64(key * np.uint64(0xD6E8FEB86659FD93) + bits[:, i : bands * rows : rows])
    return key.view(np.int64)


def set_marks(values: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A 128-bit mark of each set: sums of two mixes of its elements, as two int64 arrays. Empty sets: 0."""
    with np.errstate(over="ignore"):
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix64(values), dtype=np.uint64)])
        other = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix64(values ^ _STEP), dtype=np.uint64)])
        return (total[starts[1:]] - total[starts[:-1]]).view(np.int64), (other[starts[1:]] - other[starts[:-1]]).view(np.int64)
