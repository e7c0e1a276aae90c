"""Words of a text found and hashed by numpy on its UTF-8 bytes."""

from __future__ import annotations

import numpy as np
import xxhash

#: Bytes of a text that are hashed together; a word longer than that has a hash of its own.
BLOCK = 1 << 18
_LETTER = np.random.default_rng(41).integers(0, 1 << 64, 256, np.uint64)
_STEP = 0x9E3779B97F4A7C15

#: By byte value: is it part of a word? Space and tab to carriage return part words; or all but digits, lower-case letters and what is beyond ASCII does.
SPACED = np.array([not (c == 32 or 9 <= c <= 13) for c in range(256)])
LETTERS = np.array([48 <= c <= 57 or 97 <= c <= 122 or c >= 128 for c in range(256)])


def powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base))
    out[0] = 1
    return np.multiply.accumulate(out)


_UP, _DOWN = powers(_STEP, BLOCK + 1), powers(pow(_STEP, -1, 1 << 64), BLOCK + 1)


def mix(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit hashes."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def hashed_words(raw: bytes, kind: np.ndarray = SPACED) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, first byte and byte after the last of every word."""
    whole, at = np.frombuffer(raw, np.uint8), 0
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    while at < len(raw):
        data = whole[at : at + BLOCK]
        word = kind[data]
        if at + BLOCK < len(raw) and word[-1]:  # not inside a word, unless it is longer than a block
            gaps = np.flatnonzero(~word)
            if not len(gaps):
                stop = at + BLOCK
                while stop < len(raw) and (more := kind[whole[stop : stop + BLOCK]]).all():
                    stop += len(more)
                if stop < len(raw):
                    stop += int(np.argmin(more))
                out.append((np.array([xxhash.xxh64_intdigest(raw[at:stop])], np.uint64), np.array([at]), np.array([stop])))
                at = stop
                continue
            data, word = data[: gaps[-1] + 1], word[: gaps[-1] + 1]
        edge = np.flatnonzero(np.diff(np.concatenate([[False], word, [False]])))
        first, past = edge[::2], edge[1::2]
        sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(_LETTER[data] * _UP[: len(data)], out=sums[1:])
        out.append((mix((sums[past] - sums[first]) * _DOWN[first] + (past - first).astype(np.uint64)), first + at, past + at))
        at += len(data)
    if not out:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))
