"""Hashed word shingles of whole texts, vectorised over a slice of a batch."""

from __future__ import annotations

import numpy as np

from .common import LOWER

WORDS = 5
_BASE = 0x100000001B3 * 0x9E3779B1 % 2**64 | 1
_INVERSE = pow(_BASE, -1, 2**64)
_PLACE = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], np.uint64)
_SPACE = np.zeros(256, bool)
_SPACE[[*b" \t\n\r\x0b\x0c"]] = True
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    """base ** 0 .. base ** (n - 1), modulo 2 ** 64."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        steps = np.full(max(n, 1 << 16), base, np.uint64)
        steps[0] = 1
        have = _powers[base] = np.multiply.accumulate(steps)
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(slice_texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of the texts in order, and where each text's words begin (one more entry at the end).

    Words are runs of other bytes than 0x20 and 0x09-0x0D, A-Z lower-cased.
    """
    parts = [t.encode("utf-8", "surrogatepass") for t in slice_texts]
    raw = np.frombuffer(b" ".join([*parts, b""]).translate(LOWER), np.uint8)
    ends_at = np.cumsum([len(p) + 1 for p in parts])
    blank = _SPACE[raw]
    step = np.diff(blank.view(np.int8), prepend=1)
    starts = np.flatnonzero(step == -1)
    ends = np.flatnonzero(step == 1)[: len(starts)]
    sums = np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * _power(_BASE, len(raw)))
    before = sums[starts] - (raw[starts].astype(np.uint64) + np.uint64(1)) * _power(_BASE, len(raw))[starts]
    hashes = mix((sums[ends - 1] - before) * _power(_INVERSE, len(raw))[starts])
    return hashes, np.concatenate(([0], np.searchsorted(starts, ends_at)))


def shingle_sets(slice_texts: list[str], words: int = WORDS):
    """For each text its sorted distinct shingle hashes; a text of fewer words, but not none, is one shingle."""
    h, at = word_hashes(slice_texts)
    place = np.resize(_PLACE, words) * np.arange(1, 2 * words, 2, dtype=np.uint64)
    n = max(0, len(h) - words + 1)
    rolled = np.zeros(n, np.uint64)
    for j in range(words):
        rolled += h[j : j + n] * place[j]
    rolled = mix(rolled)
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if b - a >= words:
            yield np.unique(rolled[a : b - words + 1])
        elif b > a:
            yield mix(np.array([(h[a:b] * place[: b - a]).sum(dtype=np.uint64) + np.uint64(b - a)], np.uint64))
        else:
            yield np.zeros(0, np.uint64)
