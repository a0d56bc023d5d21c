"""Word hashing and set sketches over raw UTF-8 bytes, vectorised in numpy."""

from __future__ import annotations

import numpy as np

_U = np.uint64
_rng = np.random.default_rng(20240517)
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | _U(1)
_BYTE_LOWER = _BYTE.copy()
_BYTE_LOWER[65:91] = _BYTE[97:123]
_BASE = int(_rng.integers(1, 2**62)) * 2 + 1
_BASE_INV = pow(_BASE, -1, 2**64)
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
#: For plain terms: every ASCII character but letters and digits separates.
_PUNCTUATION = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
_BLOCK = 1 << 20
_pow = np.ones(1, np.uint64)
_inv = np.ones(1, np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> _U(30))
        x = x * _U(0xBF58476D1CE4E5B9)
        x = x ^ (x >> _U(27))
        x = x * _U(0x94D049BB133111EB)
        return x ^ (x >> _U(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _pow, _inv
    if len(_pow) < n:
        n = max(n, _BLOCK + 4096)
        for name, base in (("_pow", _BASE), ("_inv", _BASE_INV)):
            a = np.full(n, base, np.uint64)
            a[0] = 1
            globals()[name] = np.cumprod(a, dtype=np.uint64)
    return _pow, _inv


def _block(blob: bytes | memoryview, lower: bool, space: np.ndarray, stems: tuple[int, ...] = ()) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, start and end of each word of a block that neither starts nor ends inside a word; with ``stems`` a row of hashes
    for the word and one for each length, of so many first bytes."""
    a = np.frombuffer(blob, np.uint8)
    word = ~space[a]
    edge = np.flatnonzero(np.diff(np.concatenate(([False], word, [False])).astype(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    power, inverse = _powers(len(a))
    total = np.empty(len(a) + 1, np.uint64)
    total[0] = 0
    with np.errstate(over="ignore"):
        np.cumsum((_BYTE_LOWER if lower else _BYTE)[a] * power[: len(a)], out=total[1:])
        shift = inverse[starts]
        h = [mix((total[to] - total[starts]) * shift + (to - starts).astype(np.uint64) * _U(0x9E3779B97F4A7C15)) for to in (ends, *(np.minimum(ends, starts + n) for n in stems))]
    return np.stack(h) if stems else h[0], starts, ends


def _cut(blob: bytes, at: int) -> int:
    """The first white space at or after ``at``, or the end."""
    step = 4096
    while at < len(blob):
        near = np.flatnonzero(_SPACE[np.frombuffer(blob, np.uint8, min(step, len(blob) - at), at)])
        if len(near):
            return at + int(near[0])
        at += step
    return len(blob)


def word_hashes(texts: list[bytes], lower: bool = True, terms: bool = False, stems: tuple[int, ...] = ()) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of all words in order, and where each text's words begin in them (one more entry than texts).

    Works through about 1 MB at a time; a word longer than that is hashed whole. ``terms``: punctuation separates too.
    With ``stems`` the hashes have a row for the words and one for each length of first bytes.
    """
    space = _PUNCTUATION if terms else _SPACE
    out, counts, at = [], [], 0
    while at < len(texts):
        if len(texts[at]) > _BLOCK:
            blob, pos, n = texts[at], 0, 0
            while pos < len(blob):
                end = _cut(blob, min(len(blob), pos + _BLOCK))
                h = _block(memoryview(blob)[pos:end], lower, space, stems)[0]
                out.append(h)
                n, pos = n + h.shape[-1], end
            counts.append(np.array([n]))
            at += 1
            continue
        begin, size = at, 0
        while at < len(texts) and size + len(texts[at]) <= _BLOCK + 1024:
            size += len(texts[at]) + 1
            at += 1
        at = max(at, begin + 1)
        group = texts[begin:at]
        h, starts, _ = _block(b"\n".join(group), lower, space, stems)
        first = np.cumsum([0, *(len(t) + 1 for t in group)])
        out.append(h)
        counts.append(np.diff(np.searchsorted(starts, first)))
    n = np.concatenate(counts) if counts else np.zeros(0, np.int64)
    return np.concatenate(out, axis=-1) if out else np.zeros((1 + len(stems), 0) if stems else 0, np.uint64), np.concatenate(([0], np.cumsum(n))).astype(np.int64)


_STEP = _rng.integers(1, 2**63, 64, dtype=np.uint64) | _U(1)


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of ``k`` words in order; with fewer words, of the whole sequence; none without words."""
    n = len(words)
    if n == 0:
        return words
    with np.errstate(over="ignore"):
        if n < k:
            h = np.array([n], np.uint64)
            for j in range(n):
                h = mix(h * _STEP[j] + words[j])
            return h
        h = words[: n - k + 1] * _STEP[0]
        for j in range(1, k):
            h = h + words[j : n - k + 1 + j] * _STEP[j]
        return mix(h + _U(k))


def shingle_set(text: bytes, k: int) -> np.ndarray:
    """The sorted distinct shingle hashes of one text."""
    return np.unique(shingles(word_hashes([text])[0], k))


class MinHasher:
    """``size`` minima of 32-bit multiply-add hashes, seeded; 0 members give all ones."""

    def __init__(self, size: int, seed: int = 1) -> None:
        r = np.random.default_rng(seed)
        self.a = r.integers(0, 2**31, size, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
        self.b = r.integers(0, 2**32, size, dtype=np.uint64).astype(np.uint32)

    def __call__(self, members: np.ndarray) -> np.ndarray:
        x = (members >> _U(32)).astype(np.uint32)
        best = np.full(len(self.a), 0xFFFFFFFF, np.uint32)
        with np.errstate(over="ignore"):
            for at in range(0, len(x), 512):
                np.minimum(best, (self.a[:, None] * x[None, at : at + 512] + self.b[:, None]).min(axis=1), out=best)
        return best


def odd_sketch(samples: np.ndarray, bits: int) -> np.ndarray:
    """Parity bitmap: each (place, sample) pair flips one of ``bits`` bits."""
    place = np.arange(len(samples), dtype=np.uint64) << _U(32)
    at = (mix(samples.astype(np.uint64) | place) % _U(bits)).astype(np.int64)
    return np.packbits((np.bincount(at, minlength=bits) & 1).astype(np.uint8))


def odd_estimate(differing: np.ndarray, samples: int, bits: int) -> np.ndarray:
    """Similarity estimated from how many bits of two parity bitmaps differ."""
    share = np.maximum(1.0 - 2.0 * np.asarray(differing, float) / bits, 1e-9)
    return 1.0 + bits / (4.0 * samples) * np.log(share)
