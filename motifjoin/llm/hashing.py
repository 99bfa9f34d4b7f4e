"""Word hashes as numpy arrays, shared by the operators on word windows."""

from __future__ import annotations

import numpy as np
import xxhash

from .common import resident

MEMO_LIMIT = 300_000
#: Multipliers of the two window hashes: fixed odd values.
_STEP, _SIDE_STEP = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _looked_up(words: list[bytes], name: str, digest) -> list:
    memo: dict = resident(name, dict)
    if len(memo) >= MEMO_LIMIT:
        memo.clear()
    for w in {w for w in words if w not in memo}:
        memo[w] = digest(w)
    return list(map(memo.__getitem__, words))


def word_hashes(words: list[bytes]) -> np.ndarray:
    """A 64-bit hash of each word, alike in every process."""
    return np.array(_looked_up(words, "word hashes", xxhash.xxh64_intdigest), dtype=np.uint64)


def wide_word_hashes(words: list[bytes]) -> np.ndarray:
    """A 128-bit hash of each word, as two columns."""
    return np.frombuffer(b"".join(_looked_up(words, "wide word hashes", xxhash.xxh3_128_digest)), dtype="<u8").reshape(-1, 2)


def mix(x: np.ndarray) -> np.ndarray:
    """Scrambles 64-bit values one to one (the finaliser of a published generator; its constants are fixed values)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def windows(hashes: np.ndarray, width: int, step: np.uint64 = _STEP) -> np.ndarray:
    """A hash of every ``width`` consecutive words."""
    n = len(hashes) - width + 1
    if n < 1:
        return np.zeros(0, dtype=np.uint64)
    out = np.full(n, width, dtype=np.uint64)
    for k in range(width):
        out = out * step + hashes[k : k + n]
    return mix(out)


def wide_windows(words: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit hashes of every ``width`` consecutive words: 128 bits in all."""
    h = wide_word_hashes(words)
    return windows(h[:, 0], width), windows(h[:, 1], width, _SIDE_STEP)
