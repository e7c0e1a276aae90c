"""Burrows-Wheeler transforms of small text collections, merged by interleave refinement.

A collection is strings with an end mark, read as rings.  A shard's transform lists, in the order of its
sorted rotations, what precedes each of them.  Two shards are merged without sorting rotations again: start
with one shard after the other, and again and again sort the merged sequence stably by what precedes; after t
rounds of STEP characters the interleave is right for prefixes of t * STEP, and the places where neighbours
part give the common prefixes.  Places whose common prefixes reach DEPTH are an interval: a repeated string.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

DEPTH, STEP = 100, 5
PACK = 7  # characters that fit in 63 bits


@dataclass
class Shard:
    """``order``: places of the sorted rotations in the shard's laid-out characters; ``before``: the STEP characters before each, packed."""

    order: np.ndarray
    before: np.ndarray


@dataclass
class Layout:
    """Strings laid out with their end marks: characters (bytes plus one, end mark 0), the string of each place, its start and ring length."""

    chars: np.ndarray
    owner: np.ndarray
    start: np.ndarray
    size: np.ndarray

    def shift(self, places: np.ndarray, by: int) -> np.ndarray:
        """Places ``by`` characters on, around the ring."""
        own = self.owner[places]
        start, size = self.start[own], self.size[own]
        return start + (places - start + by) % size

    def grams(self, n: int) -> np.ndarray:
        """The n characters from each place on, packed."""
        out = np.zeros(len(self.chars), np.int64)
        here = np.arange(len(self.chars))
        for j in range(n):
            out = (out << 9) | self.chars[self.shift(here, j) if j else here]
        return out


def lay(strings: list[bytes]) -> Layout:
    sizes = np.array([len(s) + 1 for s in strings], np.int64)
    start = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    chars = np.frombuffer(b"\0".join(strings) + b"\0", np.uint8).astype(np.int64) + 1
    chars[start + sizes - 1] = 0
    return Layout(chars, np.repeat(np.arange(len(strings)), sizes), start, sizes)


def sort_rotations(text: Layout, first: int, last: int, packed: np.ndarray) -> np.ndarray:
    """Places of strings first..last-1 sorted by their rotations' first DEPTH characters or more, by prefix doubling."""
    a, b = int(text.start[first]), int(text.start[last - 1] + text.size[last - 1])
    places = np.arange(a, b)
    order = np.argsort(packed[a:b], kind="stable")
    rank = _ranks(packed[a:b][order], order)
    depth = PACK
    while depth < DEPTH and rank.max() + 1 < len(rank):
        key = rank * np.int64(len(rank)) + rank[text.shift(places, depth) - a]
        order = np.argsort(key, kind="stable")
        rank = _ranks(key[order], order)
        depth *= 2
    return order + a


def _ranks(keys: np.ndarray, order: np.ndarray) -> np.ndarray:
    out = np.empty(len(order), np.int64)
    out[order] = np.concatenate([[0], np.cumsum(keys[1:] != keys[:-1])])
    return out


def merge(one: Shard, two: Shard) -> tuple[Shard, np.ndarray]:
    """The merged shard, and each place's common prefix with the place before, in whole STEPs up to DEPTH."""
    n, m = len(one.order), len(two.order)
    _, code = np.unique(np.concatenate([one.before, two.before]), return_inverse=True)
    code = code.astype(np.uint16 if code.max() < 1 << 16 else np.int32)
    low, high = code[:n], code[n:]
    side = np.concatenate([np.zeros(n, bool), np.ones(m, bool)])
    block = np.zeros(n + m, np.int32)
    shared = np.full(n + m, DEPTH, np.int16)
    shared[0] = 0
    before = np.empty(n + m, code.dtype)
    for depth in range(0, DEPTH, STEP):
        before[~side], before[side] = low, high
        order = np.argsort(before, kind="stable")
        side, moved, key = side[order], block[order], before[order]
        parted = np.concatenate([[True], (key[1:] != key[:-1]) | (moved[1:] != moved[:-1])])
        shared[parted & (shared == DEPTH)] = depth
        block = np.cumsum(parted, dtype=np.int32) - 1
        if block[-1] == n + m - 1:
            break
    shared[0] = 0
    merged = Shard(np.empty(n + m, np.int64), np.empty(n + m, np.int64))
    merged.order[~side], merged.order[side] = one.order, two.order
    merged.before[~side], merged.before[side] = one.before, two.before
    return merged, shared


def repeated_intervals(strings: list[bytes], shard_bytes: int = 32_768) -> tuple[Layout, np.ndarray, np.ndarray]:
    """Layout, places in sorted order, and the interval of each: places in one interval agree on DEPTH characters.

    Strings are cut into shards of about ``shard_bytes``, each is transformed, and the transforms are merged in pairs.
    """
    text = lay(strings)
    packed = text.grams(PACK)
    ahead = packed >> (9 * (PACK - STEP))
    preceding = ahead[text.shift(np.arange(len(ahead)), -STEP)]
    cuts = [0]
    for i in range(1, len(strings)):
        if text.start[i] - text.start[cuts[-1]] >= shard_bytes:
            cuts.append(i)
    if len(cuts) == 1 and len(strings) > 1:
        cuts.append(len(strings) // 2)
    shards = []
    for a, b in zip(cuts, [*cuts[1:], len(strings)], strict=True):
        order = sort_rotations(text, a, b, packed)
        shards.append(Shard(order, preceding[order]))
    empty = Shard(np.zeros(0, np.int64), np.zeros(0, np.int64))
    if len(shards) == 1:
        shards.append(empty)
    shared = None
    while len(shards) > 1:
        merged = []
        for i in range(0, len(shards) - 1, 2):
            one, shared = merge(shards[i], shards[i + 1])
            merged.append(one)
        shards = merged + shards[len(shards) - len(shards) % 2 :]
    return text, shards[0].order, np.cumsum(shared < DEPTH) - 1
