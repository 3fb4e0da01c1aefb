"""Least hashes of the character n-grams of texts, for a batch of texts at once.

The grams of a batch are numbered, each different one is hashed once, and a text's least hash under a seed is the least of its
part of one array. Hashes equal Spark's ``xxhash64``, so keys are what its expressions would give.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc

from spark_er.sources.arrow import values

P1, P2, P3, P4, P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
SEED = np.uint64(42)
CHARS = 2_000_000
MOST = 2**62


def _rotl(x: np.ndarray, bits: int) -> np.ndarray:
    return (x << np.uint64(bits)) | (x >> np.uint64(64 - bits))


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * P2
    h = (h ^ (h >> np.uint64(29))) * P3
    return h ^ (h >> np.uint64(32))


def _round(acc: np.ndarray, word: np.ndarray) -> np.ndarray:
    return _rotl(acc + word * P2, 31) * P1


def hash_int(number: int, seeds: np.ndarray) -> np.ndarray:
    """xxhash64 of one 32-bit number under many seeds."""
    h = seeds + P5 + np.uint64(4)
    h = h ^ np.array([number & 0xFFFFFFFF], np.uint64) * P1
    return _mixed(_rotl(h, 23) * P2 + P3)


def hash_long(numbers: np.ndarray) -> np.ndarray:
    h = _rotl(numbers * P2, 31) * P1 ^ (SEED + P5 + np.uint64(8))
    return _mixed(_rotl(h, 27) * P1 + P4)


def _hash_rows(rows: np.ndarray) -> np.ndarray:
    """xxhash64 of byte strings of one length, a row each."""
    n, length = rows.shape
    at = 0
    if length >= 32:
        seed = np.full(n, SEED)
        acc = [seed + P1 + P2, seed + P2, seed, seed - P1]
        while at + 32 <= length:
            words = np.ascontiguousarray(rows[:, at : at + 32]).view("<u8")
            acc = [_round(a, words[:, k]) for k, a in enumerate(acc)]
            at += 32
        h = _rotl(acc[0], 1) + _rotl(acc[1], 7) + _rotl(acc[2], 12) + _rotl(acc[3], 18)
        for a in acc:
            h = (h ^ _round(np.zeros(n, np.uint64), a)) * P1 + P4
    else:
        h = np.full(n, SEED + P5, np.uint64)
    h = h + np.uint64(length)
    while at + 8 <= length:
        word = np.ascontiguousarray(rows[:, at : at + 8]).view("<u8")[:, 0]
        h = _rotl(h ^ _round(np.zeros(n, np.uint64), word), 27) * P1 + P4
        at += 8
    if at + 4 <= length:
        word = np.ascontiguousarray(rows[:, at : at + 4]).view("<u4")[:, 0].astype(np.uint64)
        h = _rotl(h ^ word * P1, 23) * P2 + P3
        at += 4
    for k in range(at, length):
        h = _rotl(h ^ rows[:, k].astype(np.uint64) * P5, 11) * P1
    return _mixed(h)


def hash_grams(chars: np.ndarray) -> np.ndarray:
    """xxhash64 of strings of equally many code points, a row each."""
    n, width = chars.shape
    sizes = 1 + (chars >= 0x80) + (chars >= 0x800) + (chars >= 0x10000)
    raw = np.frombuffer(np.ascontiguousarray(chars, "<u4").tobytes().decode("utf-32-le", "surrogatepass").encode("utf-8", "surrogatepass"), np.uint8)
    length = sizes.sum(axis=1)
    first = np.cumsum(length) - length
    out = np.empty(n, np.uint64)
    for size in np.unique(length):
        rows = np.flatnonzero(length == size)
        out[rows] = _hash_rows(raw[first[rows][:, None] + np.arange(size)])
    return out


def _numbered(c: np.ndarray, n: int, kept: np.ndarray) -> tuple[np.ndarray, int]:
    """The same number for equal n-grams: exact, as numbers that outgrow 62 bits are made dense first."""
    code, letters = pd.factorize(c)
    letter, width = code, len(letters)
    code, most = code[: len(c) - n + 1], width
    for k in range(1, n):
        if most * width > MOST:
            code, seen = pd.factorize(code)
            most = len(seen)
        code = code * width + letter[k : len(c) - n + 1 + k]
        most *= width
    code, seen = pd.factorize(code[kept])
    return code, len(seen)


def _least(texts: list[str], n: int, seeds: int) -> np.ndarray:
    """Least hashes of texts of at least n characters: a row for each, a column for each seed."""
    size = np.array([len(t) for t in texts])
    c = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4")
    whole = np.ones(len(c), bool)
    for k in range(1, n):  # a gram does not reach into the next text
        whole[np.cumsum(size) - k] = False
    at = np.flatnonzero(whole)
    code, different = _numbered(c, n, at)
    place = np.empty(different, np.int64)
    place[code] = at
    base = hash_long_seeded(hash_grams(c[place[:, None] + np.arange(n)]), seeds)
    starts = np.cumsum(size - n + 1) - (size - n + 1)
    return np.stack([np.minimum.reduceat(h[code], starts) for h in base], axis=1)


def hash_long_seeded(numbers: np.ndarray, seeds: int) -> list[np.ndarray]:
    """For each seed s the signed xxhash64 of (number, s)."""
    h = hash_long(numbers)
    return [hash_int(s, h).view(np.int64) for s in range(seeds)]


def least_hashes(texts: Sequence[str], n: int, seeds: int) -> np.ndarray:
    """Least hashes of texts that are not empty; one of up to n characters is one gram."""
    out = np.empty((len(texts), seeds), np.int64)
    by_width: dict[int, list[int]] = {}
    for k, t in enumerate(texts):
        by_width.setdefault(min(len(t), n), []).append(k)
    for width, rows in by_width.items():
        done = 0
        while done < len(rows):  # a part of about CHARS characters at a time
            end, chars = done, 0
            while end < len(rows) and (end == done or chars + len(texts[rows[end]]) <= CHARS):
                chars += len(texts[rows[end]])
                end += 1
            part = rows[done:end]
            out[part] = _least([texts[k] for k in part], width, seeds)
            done = end
    return out


def band_keys(texts: pa.Array, n: int, bands: int, rows: int) -> pa.Array:
    """For each text an array of its band keys ``band:least:least...``; none for an empty text."""
    held = [(k, t) for k, t in enumerate(values(texts)) if t]
    sizes = np.zeros(len(texts), np.int32)
    sizes[[k for k, _ in held]] = bands
    offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32())
    if not held:
        return pa.ListArray.from_arrays(offsets, pa.array([], pa.string()))
    least = least_hashes([t for _, t in held], n, bands * rows)
    part = lambda k: pc.cast(pa.array(np.ascontiguousarray(least[:, k])), pa.string())
    made = [pc.binary_join_element_wise(str(b), *(part(b * rows + k) for k in range(rows)), ":") for b in range(bands)]
    order = np.arange(len(held) * bands).reshape(bands, -1).T.ravel()
    return pa.ListArray.from_arrays(offsets, pa.concat_arrays(made).take(pa.array(order)))


def keys_of(n: int, bands: int, rows: int):
    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for t in texts:
            yield band_keys(t, n, bands, rows)

    return run
