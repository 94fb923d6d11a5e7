"""Five-word shingles of texts, MinHash signatures and their bands."""

from __future__ import annotations

import math

import numpy as np
import xxhash

SHINGLE = 5
MIN_JACCARD = 0.8
# Odd factors that keep a shingle's words apart, and that mix hashes.
_C = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def word_hashes(raw: bytes) -> np.ndarray:
    """64-bit hashes of the words (runs of other than ASCII white space, A-Z as a-z) of a text's UTF-8."""
    return np.fromiter(map(xxhash.xxh3_64_intdigest, raw.lower().split()), np.uint64)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(29))


def pair_mix(a: np.ndarray, b: np.ndarray, gap: np.ndarray) -> np.ndarray:
    return mixed(a * _C[0] + b * _C[1] + gap.astype(np.uint64))


def shingles(w: np.ndarray) -> np.ndarray:
    """Hashes of all five-word shingles of a sequence of word hashes; one of the whole if it is shorter."""
    if len(w) < SHINGLE:
        return mixed((w * _C[: len(w)]).sum(keepdims=True, dtype=np.uint64)) if len(w) else w
    n = len(w) - SHINGLE + 1
    h = np.zeros(n, np.uint64)
    for k in range(SHINGLE):
        h += w[k : k + n] * _C[k]
    return mixed(h)


def permuted(h: np.ndarray, k: int) -> np.ndarray:
    """The k-th of a family of hashes of shingle hashes."""
    return mixed(h ^ mixed(np.full(1, k + 1, np.uint64) * _C[2]))


def signature(h: np.ndarray, rows: int, bands: int) -> np.ndarray:
    """Band values of a whole document's shingle hashes: each mixes `rows` MinHashes; documents without a word have none."""
    if not len(h):
        return np.zeros(0, np.int64)
    low = np.array([permuted(h, k).min() for k in range(rows * bands)], np.uint64).reshape(bands, rows)
    out = np.arange(1, bands + 1, dtype=np.uint64)
    for r in range(rows):
        out = mixed(out * _C[3] + low[:, r])
    return out.view(np.int64)


def collision(jaccard: float, rows: int, bands: int) -> float:
    """Probability that two documents of this similarity share a band."""
    return 1 - (1 - jaccard**rows) ** bands


def tuned(rows: int, recall: float, jaccard: float = MIN_JACCARD) -> int:
    """The least number of bands of `rows` MinHashes that collide with probability `recall` at the similarity."""
    return math.ceil(math.log(1 - recall) / math.log(1 - jaccard**rows))


def sliding_min(x: np.ndarray, span: int) -> np.ndarray:
    """Minimum of each run of span values, from prefix and suffix minima of blocks."""
    n = len(x) - span + 1
    if n <= 0:
        return x[:0]
    full = np.full(-(-len(x) // span) * span, np.iinfo(x.dtype).max, x.dtype)
    full[: len(x)] = x
    blocks = full.reshape(-1, span)
    ahead = np.minimum.accumulate(blocks, 1).reshape(-1)
    back = np.minimum.accumulate(blocks[:, ::-1], 1)[:, ::-1].reshape(-1)
    return np.minimum(back[:n], ahead[span - 1 : span - 1 + n])
