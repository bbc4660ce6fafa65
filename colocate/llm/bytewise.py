"""Vectorised hashing of words, shingles and byte windows for the operators that leave the JVM."""

from __future__ import annotations

import ctypes
import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
_C = ctypes.CDLL(None)
_SEED = np.random.RandomState(20240607)
#: A random odd multiplier, its inverse modulo 2^64, and a random 64-bit value for each byte.
BASE = int(_SEED.randint(1, 2**31)) * 2**33 + int(_SEED.randint(1, 2**31)) * 2 + 1
INVERSE = pow(BASE, -1, 1 << 64)
BYTE = _SEED.randint(0, 2**32, 256, dtype=np.uint64) << U(32) | _SEED.randint(0, 2**32, 256, dtype=np.uint64)
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
BLANKS = b"\t\n\x0b\x0c\r "
WORD = re.compile(rb"[^\x20\x09-\x0D]+")
#: Bytes hashed at once.
PIECE = 1 << 21
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    if base not in _powers or len(_powers[base]) < n:
        steps = np.full(max(n, PIECE + 4096), base, dtype=U)
        steps[0] = 1
        _powers[base] = np.multiply.accumulate(steps)
    return _powers[base][:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _hash_words(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    gap = SPACE[data]
    edge = np.flatnonzero(np.diff(np.r_[True, gap, True].astype(np.int8)))
    start, end = edge[::2], edge[1::2]
    cum = np.zeros(len(data) + 1, dtype=U)
    np.cumsum(BYTE[data] * powers(BASE, len(data)), out=cum[1:])
    h = (cum[end] - cum[start]) * powers(INVERSE, len(data) + 1)[start]
    return start, mix(h + (end - start).astype(U) * U(0x9E3779B97F4A7C15))


def word_hashes(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(place, hash) of every white-space separated word, in order; long inputs piece by piece, cut at white space."""
    places, hashes, at = [], [], 0
    whole = np.frombuffer(data, dtype=np.uint8)
    while at < len(data):
        to = min(at + PIECE, len(data))
        while to < len(data) and not SPACE[whole[to]]:
            to += 1
        p, h = _hash_words(whole[at:to])
        places.append(p + at)
        hashes.append(h)
        at = to
    return (np.concatenate(places), np.concatenate(hashes)) if places else (np.zeros(0, dtype=np.int64), np.zeros(0, dtype=U))


def shingle_sets(texts: list[str | None], width: int = 5) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text; a text of fewer words is one shingle, one without words none."""
    data = [(t or "").encode("utf-8", "surrogatepass").translate(LOWER) for t in texts]
    place, h = word_hashes(b" ".join(data))
    edges = np.cumsum([0] + [len(d) + 1 for d in data])
    first = np.searchsorted(place, edges)
    rolled = np.zeros(max(len(h) - width + 1, 0), dtype=U)
    for k in range(width):
        rolled = rolled * U(0xD1342543DE82EF95) + h[k : k + len(rolled)]
    rolled = mix(rolled)
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(np.unique(rolled[a : b - width + 1]))
        elif b > a:
            acc = U(b - a)
            with np.errstate(over="ignore"):
                for x in h[a:b]:
                    acc = acc * U(0xD1342543DE82EF95) + x
            out.append(mix(np.array([acc], dtype=U)))
        else:
            out.append(np.zeros(0, dtype=U))
    return out


def set_id(shingles: np.ndarray, text: str | None, width: int) -> bytes | None:
    """A 128-bit identity of the shingle set of a text; of a set of one shingle by its words, since one hash has 64 bits only."""
    if not len(shingles):
        return None
    if len(shingles) == 1:
        words, left = [], (text or "").encode("utf-8", "surrogatepass").translate(LOWER)
        while len(words) < width and (left := left.lstrip(BLANKS)):
            word = WORD.match(left)[0]
            words.append(word)
            left = left[len(word) :]
        return hashlib.blake2b(b" ".join(words), digest_size=16).digest()
    with np.errstate(over="ignore"):
        halves = [mix(np.array([mix(shingles ^ U(salt)).sum() + U(len(shingles))], dtype=U)) for salt in (0x5851F42D4C957F2D, 0x2545F4914F6CDD1D)]
    return np.concatenate(halves).tobytes()


def release() -> None:
    """Give freed memory back to the system: workers live on, and share their executor's memory with the next task's."""
    pa.default_memory_pool().release_unused()
    if hasattr(_C, "malloc_trim"):
        _C.malloc_trim(0)


def lengths(texts: pa.Array) -> list[int]:
    """Bytes of each text of an Arrow column, without making Python strings."""
    return pc.fill_null(pc.binary_length(texts), 0).to_pylist()


def batches_of(sizes: list[int], most: int) -> list[tuple[int, int]]:
    """Cut a list into ranges of about ``most`` bytes, at least one element each."""
    out, at, held = [], 0, 0
    for k, s in enumerate(sizes):
        if k > at and held + s > most:
            out.append((at, k))
            at, held = k, 0
        held += s
    return [*out, (at, len(sizes))] if sizes else out
