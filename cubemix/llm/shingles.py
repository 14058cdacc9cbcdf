"""Vectorised words and five-word shingles as 64-bit hashes (numpy)."""

from __future__ import annotations

import hashlib

import numpy as np

SHINGLE = 5
CHUNK_BYTES = 1 << 20  # of text that is hashed at once: bounds the temporary arrays
_U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U(33))
    x = x * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


def stream(n: int, salt: int) -> np.ndarray:
    """n fixed pseudo-random 64-bit numbers."""
    return mix(mix(np.arange(1, n + 1, dtype=_U) * _U(0x9E3779B97F4A7C15) + _U(salt)))


_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_BYTE = stream(256, 11)
_STEP = stream(SHINGLE, 23) | _U(1)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_powers: dict[str, np.ndarray] = {}


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "p" not in _powers or len(_powers["p"]) < n:
        size = max(n, CHUNK_BYTES + 4096)
        for name, base in (("p", _BASE), ("q", _INVERSE)):
            steps = np.full(size, base, dtype=_U)
            steps[0] = 1
            _powers[name] = np.cumprod(steps, dtype=_U)
    return _powers["p"], _powers["q"]


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the lower-cased ``texts`` and, per word, the index of its text."""
    joined = b"\n".join(texts) + b"\n"
    buf = np.frombuffer(joined, dtype=np.uint8)
    space = _SPACE[buf]
    edge = np.diff(space.astype(np.int8), prepend=np.int8(1))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge[1:] == 1) + 1
    p, q = _power(len(buf))
    prefix = np.zeros(len(buf) + 1, dtype=_U)
    np.cumsum(_BYTE[buf] * p[: len(buf)], dtype=_U, out=prefix[1:])
    ends = ends[: len(starts)]
    hashes = mix((prefix[ends] - prefix[starts]) * q[starts] + (ends - starts).astype(_U))
    sizes = np.fromiter((len(t) + 1 for t in texts), dtype=np.int64, count=len(texts))
    owner = np.searchsorted(np.cumsum(sizes), starts, side="right")
    return hashes, owner


def shingle_sets(texts: list[str | None]) -> list[np.ndarray]:
    """Per text its sorted distinct shingle hashes: five neighbouring words, or all words where fewer."""
    out: list[np.ndarray] = []
    group: list[bytes] = []
    size = 0
    for text in texts:
        raw = (text or "").encode("utf-8", "surrogatepass").lower()
        group.append(raw)
        size += len(raw)
        if size >= CHUNK_BYTES:
            out += _sets(group)
            group, size = [], 0
    return out + (_sets(group) if group else [])


def _sets(group: list[bytes]) -> list[np.ndarray]:
    words, owner = word_hashes(group)
    bounds = np.searchsorted(owner, np.arange(len(group) + 1))
    n = len(words) - SHINGLE + 1
    if n > 0:
        rolled = words[:n] * _STEP[0]
        for k in range(1, SHINGLE):
            rolled += words[k : n + k] * _STEP[k]
        rolled = mix(rolled)
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
        if b - a >= SHINGLE:
            out.append(np.unique(rolled[a : b - SHINGLE + 1]))
        elif b > a:
            few = mix((words[a:b] * _STEP[: b - a]).sum(dtype=_U, keepdims=True) + _U(b - a))
            out.append(few)
        else:
            out.append(np.empty(0, dtype=_U))
    return out


def set_digest(shingles: np.ndarray) -> bytes:
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest()
