"""Cutting texts into pieces whose windows can only repeat within one bucket.

Every window of WIDTH bytes holds GRAM-grams; the one of smallest hash, leftmost in a tie, is its anchor.
Equal windows have equal anchors at equal places, so windows may be dealt out by anchor.  Consecutive
windows with one anchor form a piece: one row stands for some thirty windows.
"""

from __future__ import annotations

import numpy as np

WIDTH, GRAM = 100, 32
SPAN = WIDTH - GRAM + 1
#: So many bytes are scanned together; places inside must fit PLACE bits.
PLACE = 20
BLOCK = 1 << 18
ONE = np.uint64(1)
MASK = np.uint64((1 << PLACE) - 1)

_rng = np.random.default_rng(20240229)
_TABLES = [_rng.integers(0, 1 << 64, 256, np.uint64) for _ in range(2)]
_STEP = 0x9E3779B97F4A7C15
_BACK = pow(_STEP, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base))
    out[0] = 1
    return np.multiply.accumulate(out)


_UP, _DOWN = (_powers(b, BLOCK + 2 * WIDTH + 2) for b in (_STEP, _BACK))


def mix(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit hashes."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def _prefix(data: np.ndarray, table: int) -> np.ndarray:
    """Sums from which the hash of any stretch follows."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_TABLES[table][data] * _UP[: len(data)], out=out[1:])
    return out


def _stretch(prefix: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hashes of the bytes from a to b, wherever they stand."""
    return mix((prefix[b] - prefix[a]) * _DOWN[a] + (b - a).astype(np.uint64))


def scan_block(data: np.ndarray, edges: np.ndarray, hot: np.ndarray) -> tuple[np.ndarray, ...]:
    """Pieces of several texts laid end to end: text number, first window, windows, place of the anchor in the
    piece, anchor hash, content hash, and whether the anchor is hot.

    ``edges`` are the texts' borders; every text has WIDTH bytes or more.  A piece whose anchor is in the sorted
    array ``hot`` is given window by window, each under the hash of its own content.
    """
    h, size = _TABLES[0][data], 1
    while size < GRAM:
        h = h[:-size] * np.uint64(pow(_STEP, size, 1 << 64)) + h[size:]
        size *= 2
    h = mix(h)
    low = (h & ~MASK) | np.arange(len(h), dtype=np.uint64)
    size = 1
    while 2 * size <= SPAN:
        low = np.minimum(low[:-size], low[size:])
        size *= 2
    if size < SPAN:
        low = np.minimum(low[: len(low) - (SPAN - size)], low[SPAN - size :])
    at = (low & MASK).astype(np.int64)
    first = edges[:-1]
    past = edges[1:] - (WIDTH - 1)  # after the last window of each text
    cuts = np.unique(np.concatenate([np.flatnonzero(at[1:] != at[:-1]) + 1, first, past[past < len(at)]]))
    ends = np.append(cuts[1:], len(at))
    text = np.searchsorted(first, cuts, side="right") - 1
    keep = cuts < past[text]
    a, b, text = cuts[keep], ends[keep], text[keep]
    prefix = _prefix(data, 1)
    anchor, content, rel = h[at[a]], _stretch(prefix, a, b - 1 + WIDTH), at[a] - a
    split = np.zeros(len(a), bool)
    if len(hot) and len(a):
        found = hot[np.minimum(np.searchsorted(hot, anchor), len(hot) - 1)] == anchor
        if found.any():
            count = (b - a)[found]
            one = np.repeat(a[found], count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
            other = _prefix(data, 0)
            parts = (np.repeat(text[found], count), one, one + 1, np.zeros(len(one), np.int64), mix(_stretch(other, one, one + WIDTH)), _stretch(prefix, one, one + WIDTH))
            text, a, b, rel, anchor, content = (np.concatenate([x[~found], y]) for x, y in zip((text, a, b, rel, anchor, content), parts, strict=True))
            split = np.concatenate([split[~found], np.ones(len(one), bool)])
    return text, a - first[text], b - a, rel, anchor, content, split


def blocks_of(texts: list[bytes], limit: int = BLOCK):
    """Lay texts of WIDTH bytes or more end to end: (numbers of the texts, offsets into them, data, edges).

    A text longer than a block is cut with an overlap, so that each of its windows is in exactly one part.
    """
    part, size = [], 0
    for i, t in enumerate(texts):
        if len(t) < WIDTH:
            continue
        step = limit - WIDTH + 1
        for off in range(0, max(1, len(t) - WIDTH + 1), step):
            piece = t[off : off + limit]
            if size + len(piece) > limit and part:
                yield _laid(part)
                part, size = [], 0
            part.append((i, off, piece))
            size += len(piece)
    if part:
        yield _laid(part)


def _laid(part: list[tuple[int, int, bytes]]):
    data = np.frombuffer(b"".join(p for _, _, p in part), np.uint8)
    edges = np.concatenate([[0], np.cumsum([len(p) for _, _, p in part])]).astype(np.int64)
    return np.array([i for i, _, _ in part], np.int64), np.array([o for _, o, _ in part], np.int64), data, edges
