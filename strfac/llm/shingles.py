"""Sets of word shingles, their MinHash samples, bands and odd sketches, in numpy.

A word is hashed to 64 bits once per batch; a shingle's hash mixes its words' hashes in order. MinHash sample i is the
least product of a shingle's hash with odd multiplier i. An odd sketch is a bitmap in which every sample flips one bit,
so two sketches differ (XOR) in few bits if and only if most samples agree.
"""

from __future__ import annotations

import math

import numpy as np
import xxhash

#: A pair of similarity 0.8 meets in none of the bands with probability (1 - 0.8 ** ROWS) ** BANDS < 5e-7.
BANDS, ROWS = 48, 6
#: Samples in all; the bands take the first, an odd sketch all of them.
SAMPLES = 512
SKETCH_BITS = 2048
_U = np.uint64
_CHUNK = 1 << 15


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U(33))
    x = x * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


def multipliers(n: int, seed: int = 1) -> np.ndarray:
    return _mix(np.arange(1, n + 1, dtype=_U) + _U(seed << 32)) | _U(1)


_MULTIPLIERS = multipliers(SAMPLES)


class WordHashes:
    """Hashes of words; remembers up to ``most`` of them."""

    def __init__(self, most: int = 300_000):
        self.known: dict[bytes, int] = {}
        self.most = most

    def of(self, words: list[bytes]) -> np.ndarray:
        known = self.known
        if len(known) > self.most:
            known.clear()
        for w in set(words).difference(known):
            known[w] = xxhash.xxh3_64_intdigest(w)
        return np.fromiter(map(known.__getitem__, words), _U, len(words))


def shingle_set(text: str | None, words: WordHashes, n: int) -> np.ndarray:
    """Distinct shingle hashes of a text in order of size; with fewer than ``n`` words, the whole sequence is the one shingle."""
    split = (text or "").encode(errors="surrogatepass").lower().split()
    if not split:
        return np.empty(0, _U)
    h = words.of(split)
    k = min(n, len(h))
    with np.errstate(over="ignore"):
        out = np.full(len(h) - k + 1, k if k < n else 0, _U)
        for i in range(k):
            out = _mix(out * _U(0x9E3779B97F4A7C15) + h[i : len(h) - k + 1 + i])
    return np.unique(out)


def set_key(s: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(s.tobytes()) if len(s) else b""


def minhash(sets: list[np.ndarray]) -> np.ndarray:
    """SAMPLES least products for each (non-empty) set."""
    out = np.empty((len(sets), SAMPLES), _U)
    at = 0
    with np.errstate(over="ignore"):
        while at < len(sets):
            end, size = at, 0
            while end < len(sets) and (end == at or size + len(sets[end]) <= _CHUNK):
                size += len(sets[end])
                end += 1
            x = np.concatenate(sets[at:end])
            starts = np.cumsum([0, *(len(s) for s in sets[at : end - 1])])
            product = np.empty_like(x)
            for i, m in enumerate(_MULTIPLIERS):
                np.multiply(x, m, out=product)
                out[at:end, i] = np.minimum.reduceat(product, starts)
            at = end
    return out


def bands(samples: np.ndarray) -> np.ndarray:
    """One key per band; keys of different bands don't meet."""
    parts = samples[:, : BANDS * ROWS].reshape(len(samples), BANDS, ROWS)
    with np.errstate(over="ignore"):
        key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=_U), parts.shape[:2])
        for r in range(ROWS):
            key = _mix(key * _U(0x9E3779B97F4A7C15) + parts[:, :, r])
    return key.view(np.int64)


def odd_sketch(samples: np.ndarray) -> np.ndarray:
    """SKETCH_BITS / 64 integers per set: parity of the samples that fall on each bit."""
    with np.errstate(over="ignore"):
        place = _mix(samples + np.arange(1, SAMPLES + 1, dtype=_U) * _U(0x9E3779B97F4A7C15)) % _U(SKETCH_BITS)
    flips = np.zeros((len(samples), SKETCH_BITS), np.uint8)
    np.bitwise_xor.at(flips, (np.arange(len(samples))[:, None], place.astype(np.int64)), 1)
    return np.packbits(flips, axis=1, bitorder="little").view("<u8").astype(_U).view(np.int64)


def sketch_similarity(differing_bits: float) -> float:
    """Estimated Jaccard similarity from the number of bits in which two odd sketches differ."""
    share = min(2.0 * differing_bits / SKETCH_BITS, 1 - 1e-9)
    return 1.0 + SKETCH_BITS / (4.0 * SAMPLES) * math.log(1.0 - share)


def most_differing_bits(similarity: float, slack: float) -> int:
    """Differing bits that a pair of at least ``similarity`` exceeds only if its estimate is off by more than ``slack``."""
    return next((b for b in range(SKETCH_BITS + 1) if sketch_similarity(b) < similarity - slack), SKETCH_BITS + 1) - 1
