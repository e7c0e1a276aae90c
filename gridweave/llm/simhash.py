"""SimHash near-duplicates with deletion-variant signatures.

Two fingerprints that differ in at most d bits agree, up to one bit, on one of d // 2 + 1 segments.
Each segment is indexed once for every bit with that bit blanked out, so such a pair meets under an
equal key; the keys are dealt out, sorted, and candidates are verified on all 64 bits where they lie.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import discard, map_batches, store, with_end
from gridweave.llm.components import connected_components

#: So many shingles are counted at a time, whatever the length of a text.
CHUNK = 1 << 15
#: Up to this size the pairs of a bucket are compared lag by lag; in larger ones links are found by search.
SMALL_RUN = 48
#: Where the segment and the blanked bit begin in a key; a segment has fewer bits, but for 0 or 1 bits of difference.
SHIFT = 40


def fingerprint(text: str | None, width: int = 4, seed: int = 42) -> int:
    """64-bit SimHash of the ``width``-word shingles, repeats included; 0 where there is no word.

    Words are what white space (space, tab to carriage return) parts, A-Z lower-cased; a text of
    fewer words is one shingle.  A bit is set if it is set in over half the shingle hashes.
    """
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    width = min(width, len(words))
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    n = len(words) - width + 1
    ones, one = np.zeros(64, np.int64), xxhash.xxh64_intdigest
    for at in range(0, n, CHUNK):
        a, b = starts[at : min(n, at + CHUNK)].tolist(), ends[at + width - 1 : min(n, at + CHUNK) + width - 1].tolist()
        h = np.fromiter((one(line[i:j], seed) for i, j in zip(a, b, strict=True)), np.uint64, len(a))
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view(np.uint64)[0])


def _fingerprints(batches: Iterator[pa.RecordBatch], width: int, seed: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        made = np.array([fingerprint(t.as_py(), width, seed) for t in batch.column(1)], np.uint64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made.view(np.int64))], ["doc_id", "fp"])


def fingerprints(docs: DataFrame, width: int = 4, seed: int = 42, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id and fp (the fingerprint as a signed long) of every row."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    return map_batches(rows, partial(_fingerprints, width=width, seed=seed), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, fp long")


def segments(max_bits: int) -> list[tuple[int, int]]:
    """First bit and length of each segment."""
    m = max_bits // 2 + 1
    edge = [64 * i // m for i in range(m + 1)]
    return [(a, b - a) for a, b in zip(edge, edge[1:], strict=False)]


def variant_index(fps: DataFrame, max_bits: int) -> DataFrame:
    """One row for each fingerprint, segment and blanked bit: key, and the columns of ``fps``.

    A key is the bits that are left of the segment, above them the segment and the bit.
    """
    out = []
    for s, (low, n) in enumerate(segments(max_bits)):
        bits = F.shiftrightunsigned("fp", low).bitwiseAND(F.lit((1 << n) - 1))
        out += [bits.bitwiseAND(F.lit(((1 << n) - 1) & ~(1 << b))).bitwiseOR(F.lit((s * 64 + low + b) << SHIFT)) for b in range(n)]
    keyed = fps.withColumn("key", F.explode(F.array(*out)))
    return keyed.select("key", *[c for c in keyed.columns if c != "key"])


@dataclass(frozen=True)
class _Rule:
    """Which pairs under a key are links."""

    max_bits: int
    seg_of: np.ndarray
    firsts: np.ndarray

    def linked(self, key: np.ndarray, a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
        """Pairs within the limits that are to be told of under this key: an agreeing segment under its first bit only."""
        at = (key >> SHIFT) & 4095
        x = a[0] ^ b[0]
        return (np.bitwise_count(x) <= self.max_bits) & (((x & self.seg_of[at // 64]) != 0) | (self.firsts[at // 64] == at % 64))


def _rule(max_bits: int) -> _Rule:
    cut = segments(max_bits)
    return _Rule(max_bits, np.array([((1 << n) - 1) << low for low, n in cut], np.uint64), np.array([low for low, _ in cut]))


def _links(batches: Iterator[pa.RecordBatch], rule: _Rule) -> Iterator[pa.RecordBatch]:
    """Verified links among the fingerprints of each key; the rows come sorted by key. The last column names the nodes."""
    held = None
    for batch in with_end(batches):
        last = batch is None
        if not last:
            now = [batch.column(0).to_numpy(), *(batch.column(i).to_numpy().view(np.uint64) for i in range(1, batch.num_columns))]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
        if held is None:
            return
        key = held[0]
        cut = len(key) if last else int(np.searchsorted(key, key[-1]))  # the last key may go on in the next batch
        if cut:
            a, b = _runs(key[:cut], [x[:cut] for x in held[1:]], rule)
            yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], ["a", "b"])
        held = [x[cut:] for x in held]


def _runs(key: np.ndarray, fps: list[np.ndarray], rule: _Rule) -> tuple[np.ndarray, np.ndarray]:
    new = np.concatenate([[True], key[1:] != key[:-1]]) if len(key) else np.zeros(0, bool)
    start = np.flatnonzero(new)
    length = np.diff(np.concatenate([start, [len(key)]]))
    left = np.repeat(start + length, length) - np.arange(len(key)) - 1  # rows of the same key that follow
    small = np.repeat(length <= SMALL_RUN, length)
    node, out_a, out_b = fps[-1], [], []
    at, lag = np.flatnonzero(small & (left >= 1)), 1
    while len(at):
        ok = at[rule.linked(key[at], [x[at] for x in fps], [x[at + lag] for x in fps])]
        out_a.append(node[ok])
        out_b.append(node[ok + lag])
        lag += 1
        at = at[left[at] >= lag]
    for s, n in zip(start[length > SMALL_RUN].tolist(), length[length > SMALL_RUN].tolist(), strict=True):
        a, b = _search([x[s : s + n] for x in fps], key[s : s + 1], rule)
        out_a.append(a)
        out_b.append(b)
    none = [np.zeros(0, np.uint64)]
    return np.concatenate(out_a or none), np.concatenate(out_b or none)


def _search(fps: list[np.ndarray], key: np.ndarray, rule: _Rule) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links among many fingerprints of one key.

    What has been reached is taken out of what is compared next, so a dense bucket costs little more than
    its size and links less than its size, and no link between components is lost.
    """
    out_a, out_b, open_ = [], [], np.arange(len(fps[0]))
    while len(open_):
        queue, open_ = [int(open_[0])], open_[1:]
        while queue and len(open_):
            x = queue.pop()
            near = rule.linked(key, [f[x : x + 1] for f in fps], [f[open_] for f in fps])
            if near.any():
                met, open_ = open_[near], open_[~near]
                out_a.append(np.full(len(met), fps[-1][x], np.uint64))
                out_b.append(fps[-1][met])
                queue += met.tolist()
    none = [np.zeros(0, np.uint64)]
    return np.concatenate(out_a or none), np.concatenate(out_b or none)


def _dealt_links(index: DataFrame, rule: _Rule) -> DataFrame:
    """Links a, b of an index, found where equal keys meet."""
    return map_batches(index.repartition("key").sortWithinPartitions("key"), partial(_links, rule=rule), "a long, b long")


def fingerprint_links(nodes: DataFrame, max_bits: int, size: int) -> DataFrame:
    """Pairs a, b that link all of nodes(fp, node) whose fingerprints are within ``max_bits`` of each other, directly or on the way."""
    least = store(nodes.groupBy("fp").agg(F.min("node").alias("least")), "simhash-prints", size)
    spread = least.select("fp").repartition(max(1, -(-size // 40_000)))  # each fingerprint becomes 64 rows
    links = _dealt_links(variant_index(spread, max_bits), _rule(max_bits))
    named = links.join(least.select(F.col("fp").alias("a"), F.col("least").alias("x")), "a").join(least.select(F.col("fp").alias("b"), F.col("least").alias("y")), "b")
    equal = nodes.join(least, "fp").where("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b"))
    out = named.select(F.col("x").alias("a"), F.col("y").alias("b")).union(equal)
    out.stored_at = least.stored_at
    return out


def near_duplicates(docs: DataFrame, *, width: int = 4, max_bits: int = 4, seed: int = 42, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: doc_id, fp, fingerprint (16 hex digits), component_id (smallest doc_id reachable).

    Fingerprints link at ``max_bits`` or fewer differing bits.  Null, empty and wordless texts have
    fingerprint zero and link like any other; repeated rows stay; an empty table gives an empty
    result; other columns are ignored.  Equal fingerprints are one node, so copies make no pairs.
    """
    marked = store(fingerprints(docs, width, seed, doc_id=doc_id, text=text), "simhash")
    nodes = store(marked.groupBy("fp").agg(F.min("doc_id").alias("least")), "simhash-nodes", marked.count())
    size = nodes.count()
    spread = nodes.select("fp").repartition(max(1, -(-size // 40_000)))  # each fingerprint becomes 64 rows
    links = _dealt_links(variant_index(spread, max_bits), _rule(max_bits))
    roots = connected_components(links, rows=size)
    tops = nodes.join(roots, nodes["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    tops = store(tops, "simhash-roots", size)
    discard(nodes, roots)
    first = tops.groupBy("root").agg(F.min("least").alias("component_id"))
    named = tops.join(first, "root").select("fp", "component_id")
    return marked.join(named, "fp").select("doc_id", "fp", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
