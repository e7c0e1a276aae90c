"""Near-duplicate groups at a Jaccard similarity: SimHash candidates, completed by prefixes, all verified on whole sets.

The deletion-variant index of ``simhash`` finds texts whose fingerprints differ in a few bits; what it finds is
linked only if the sets of shingles are similar enough.  Fingerprints of pairs at 0.8 differ in ten bits on
average, which no selective index reaches, so a second search completes the first: two similar sets share
a shingle of their prefixes, and pairs that do and lie in different groups so far are compared too.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from fractions import Fraction
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import discard, map_batches, store, with_end
from gridweave.llm.components import connected_components
from gridweave.llm.simhash import fingerprint_links
from gridweave.llm.words import hashed_words, mix

_WORD = np.uint64(0xD6E8FEB86659FD93)


@dataclass(frozen=True)
class SimilarityRules:
    """What counts as similar: Jaccard similarity of the sets of different ``width``-word shingles.

    ``max_bits`` is what the fingerprints of a first candidate differ in at most.  Shingles that stand in more
    than ``hot_rows`` texts come last in the order of the prefixes, at most ``most_hot`` of them.  The pairs under
    a shingle of more than ``crowd`` texts are compared in blocks of about ``block_rows`` texts and ``block_bytes``
    of parities.  All these change what candidates cost, never which pairs link.
    """

    width: int = 5
    similarity: float = 0.8
    max_bits: int = 5
    hot_rows: int = 50
    most_hot: int = 2_000_000
    crowd: int = 32
    block_rows: int = 512
    block_bytes: int = 8 << 20

    @property
    def ratio(self) -> tuple[int, int]:
        """The similarity as a fraction of whole numbers, so that a pair of exactly that similarity counts."""
        return Fraction(str(self.similarity)).as_integer_ratio()

    def prefix(self, n: int) -> int:
        """So many of the first of n shingles, in whatever order all texts share, that two similar texts have one in common."""
        num, den = self.ratio
        return n - -(-num * n // den) + 1 if n else 0


def shingle_set(text: str | None, rules: SimilarityRules) -> np.ndarray:
    """Hashes of the different shingles of a text, sorted as signed longs; A-Z lower-cased, fewer words are one shingle."""
    words = hashed_words((text or "").encode("utf-8", "surrogatepass").lower())[0]
    width = min(rules.width, len(words))
    if not width:
        return np.zeros(0, np.int64)
    h = np.full(len(words) - width + 1, np.uint64(width))
    for j in range(width):
        h = (h + words[j : len(words) - width + 1 + j]) * _WORD
    return np.unique(mix(h).view(np.int64))


def set_node(shingles: np.ndarray) -> int:
    """Equal sets are one node; 0 where there is no word."""
    return int(np.uint64(xxhash.xxh64_intdigest(shingles.tobytes())).view(np.int64)) if len(shingles) else 0


def set_fingerprint(shingles: np.ndarray, chunk: int = 1 << 15) -> int:
    """SimHash of a set: the bits that are set in over half its hashes, as a signed long."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(shingles), chunk):
        part = shingles[at : at + chunk]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(shingles), bitorder="little").view(np.int64)[0])


def parity(shingles: np.ndarray) -> bytes:
    """A bit for each of as many buckets as there are shingles, or up to twice as many: whether it holds an odd number of them."""
    size = max(64, 1 << max(0, len(shingles) - 1).bit_length())
    count = np.bincount((shingles.view(np.uint64) & np.uint64(size - 1)).astype(np.int64), minlength=size)
    return np.packbits(count.astype(np.uint8) & 1, bitorder="little").tobytes()


def may_be_similar(na: int, x: bytes, nb: int, y: bytes, ratio: tuple[int, int]) -> bool:
    """False only if two sets of these sizes and parities cannot be similar: buckets that differ in parity count no more than items that differ."""
    num, den = ratio
    if den * min(na, nb) < num * max(na, nb):
        return False
    a, b = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    if len(a) != len(b):
        a, b = (a, b) if len(a) > len(b) else (b, a)
        a = np.bitwise_xor.reduce(a.reshape(-1, len(b)), axis=0)
    return (den + num) * int(np.bitwise_count(a ^ b).sum()) <= (den - num) * (na + nb)


def _marks(batches: Iterator[pa.RecordBatch], rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    """Node of each text, and for the first text of a node in a task its fingerprint, size and parities."""
    seen: set[int] = set()
    for batch in batches:
        nodes, rest = [], []
        for t in batch.column(1):
            h = shingle_set(t.as_py(), rules)
            node = set_node(h)
            nodes.append(node)
            rest.append((None, len(h), None) if node in seen else (set_fingerprint(h), len(h), parity(h)))
            seen.add(node)
        kinds = (pa.int64(), pa.int64(), pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(nodes, pa.int64()), *(pa.array([r[i] for r in rest], k) for i, k in enumerate(kinds))], ["doc_id", "node", "fp", "n", "bits"])


def _head_counts(batches: Iterator[pa.RecordBatch], rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    """In how many different sets of a batch each shingle of twice the prefix stands, in the order of the hashes; a set counts once a task."""
    seen: set[int] = set()
    for batch in batches:
        new = [np.zeros(0, np.int64)]
        for t in batch.column(0):
            h = shingle_set(t.as_py(), rules)
            if (node := set_node(h)) not in seen:
                seen.add(node)
                new.append(h[: 2 * rules.prefix(len(h))])
        keys, n = np.unique(np.concatenate(new), return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(n.astype(np.int64))], ["key", "n"])


def _postings(batches: Iterator[pa.RecordBatch], hot, rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    """The prefix of every set, frequent shingles last: key, node, size."""
    keys, rank = hot.value
    seen: set[int] = set()
    for batch in batches:
        parts, nodes, sizes = [np.zeros(0, np.int64)], [], []
        for t in batch.column(0):
            h = shingle_set(t.as_py(), rules)
            node = set_node(h)
            if not len(h) or node in seen:
                continue
            seen.add(node)
            at = np.minimum(np.searchsorted(keys, h), max(0, len(keys) - 1))
            common = keys[at] == h if len(keys) else np.zeros(len(h), bool)
            p, rare = rules.prefix(len(h)), h[~common]
            parts.append(rare[:p] if p <= len(rare) else np.concatenate([rare, h[common][np.argsort(rank[at[common]])][: p - len(rare)]]))
            nodes.append(node)
            sizes.append(len(h))
        each = [len(x) for x in parts[1:]]
        columns = [np.repeat(np.array(x, np.int64), each) for x in (nodes, sizes)]
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(parts)), *map(pa.array, columns)], ["key", "node", "n"])


def _shared(batches: Iterator[pa.RecordBatch], ratio: tuple[int, int]) -> Iterator[pa.RecordBatch]:
    """Of postings sorted by key, size and node those whose key has several nodes, with the node before and the first one under the key where sizes allow.

    Holds a batch, the row before it and the first row of its key, however many rows a key has.
    """
    num, den = ratio
    first = before = np.zeros((3, 0), np.int64)  # key, node, n of one row, or of none
    held = np.zeros((3, 0), np.int64)

    def given(rows: np.ndarray, after: np.ndarray, first: np.ndarray, before: np.ndarray) -> tuple[pa.RecordBatch, np.ndarray]:
        key = rows[0]
        whole = np.concatenate([before, rows], axis=1)
        start = np.concatenate([[True], whole[0][1:] != whole[0][:-1]])
        at = np.maximum.accumulate(np.where(start, np.arange(len(start)), 0))
        lead = whole[:, at]
        if before.shape[1]:
            go_on = at == 0
            lead[:, go_on] = first
            start, lead = start[1:], lead[:, 1:]
            prev = whole[:, :-1]
        else:
            prev = np.concatenate([rows[:, :1], rows[:, :-1]], axis=1)
        next_key = np.concatenate([key[1:], after[0][:1]]) if after.shape[1] else key[1:]
        goes_on = np.concatenate([key[: len(next_key)] == next_key, np.zeros(len(key) - len(next_key), bool)])
        ok = ~start | goes_on
        fits = lambda x: ~start & (den * x[2] >= num * rows[2])  # noqa: E731  sizes rise under a key
        p, q = fits(prev), fits(lead) & (lead[1] != prev[1])
        columns = [pa.array(rows[i][ok]) for i in range(3)] + [pa.array(x[1][ok], mask=~m[ok]) for x, m in ((prev, p), (lead, q))]
        return pa.RecordBatch.from_arrays(columns, ["key", "node", "n", "before", "first"]), lead[:, -1:]

    for batch in batches:
        if not batch.num_rows:
            continue
        rows = np.stack([batch.column(i).to_numpy() for i in range(3)])
        if held.shape[1]:
            rows = np.concatenate([held, rows], axis=1)
        fresh = np.concatenate([[True], (rows[0][1:] != rows[0][:-1]) | (rows[1][1:] != rows[1][:-1])])  # a node may come from several tasks
        rows = rows[:, fresh]
        held, rows = rows[:, -1:], rows[:, :-1]
        if rows.shape[1]:
            out, first = given(rows, held, first, before)
            before = rows[:, -1:]
            yield out
    if held.shape[1]:
        yield given(held, np.zeros((3, 0), np.int64), first, before)[0]


def _possible(batches: Iterator[pa.RecordBatch], rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    """The pairs that sizes and parities allow to be similar."""
    for batch in batches:
        cols = [batch.column(i).to_pylist() for i in range(2, 6)]
        ok = [may_be_similar(*x, rules.ratio) for x in zip(*cols, strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(ok, pa.bool_()))


def _few(batches: Iterator[pa.RecordBatch], ratio: tuple[int, int]) -> Iterator[pa.RecordBatch]:
    """Pairs of different groups under keys of few nodes; rows key, node, n, root come sorted by key."""
    num, den = ratio
    held = None
    for batch in with_end(batches):
        if batch is not None:
            now = np.stack([batch.column(i).to_numpy() for i in range(4)])
            held = now if held is None else np.concatenate([held, now], axis=1)
        if held is None:
            return
        cut = held.shape[1] if batch is None else int(np.searchsorted(held[0], held[0][-1]))
        (key, node, n, root), held = held[:, :cut], held[:, cut:]
        found, lag, at = [np.zeros((2, 0), np.int64)], 1, np.arange(cut - 1)
        while len(at := at[at + lag < cut]) and len(at := at[key[at] == key[at + lag]]):
            x, y = n[at], n[at + lag]
            ok = at[(root[at] != root[at + lag]) & (den * np.minimum(x, y) >= num * np.maximum(x, y))]
            found.append(np.stack([np.minimum(node[ok], node[ok + lag]), np.maximum(node[ok], node[ok + lag])]))
            lag += 1
        a, b = np.concatenate(found, axis=1)
        order = np.lexsort((b, a))
        a, b = a[order], b[order]
        new = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])[: len(a)]
        yield pa.RecordBatch.from_arrays([pa.array(a[new]), pa.array(b[new])], ["a", "b"])


def _blocks(batches: Iterator[pa.RecordBatch], rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    """Pairs of different groups in pairs of blocks that sizes and parities allow to be similar.

    The rows crowd, i, j, block, node, n, root, bits come sorted by crowd, i, j and n; one pair of blocks is held.
    """
    held: list[tuple] = []

    def pairs() -> pa.RecordBatch:
        a, b = _block_pairs(held, rules.ratio)
        held.clear()
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    for batch in batches:
        for row in zip(*(batch.column(i).to_pylist() for i in range(8)), strict=True):
            if held and held[-1][:3] != row[:3]:
                yield pairs()
            held.append(row)
    if held:
        yield pairs()


def _block_pairs(held: list[tuple], ratio: tuple[int, int]) -> tuple[np.ndarray, np.ndarray]:
    num, den = ratio
    i, j = held[0][1:3]
    block, node, n, root = (np.array([r[c] for r in held], np.int64) for c in (3, 4, 5, 6))
    width = np.array([len(r[7]) for r in held])
    out_a, out_b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for w in np.unique(width).tolist():
        mine = np.flatnonzero(width == w)
        some = np.flatnonzero((width == w) | (width == 2 * w))  # sizes that differ more are not similar
        bits = np.stack([np.bitwise_xor.reduce(np.frombuffer(held[x][7], np.uint8).reshape(-1, w), axis=0) for x in some.tolist()]).view(np.uint64)
        for at, x in enumerate(mine.tolist()):  # sorted by n, so the first of ``some`` are of this width
            past = int(np.searchsorted(n[some], den * n[x] // num, "right"))
            ok = np.flatnonzero((root[some[at + 1 : past]] != root[x]) & ((block[some[at + 1 : past]] != block[x]) | (i == j))) + at + 1
            differ = np.bitwise_count(bits[ok] ^ bits[at]).sum(axis=1, dtype=np.int64)
            ok = some[ok[(den + num) * differ <= (den - num) * (n[x] + n[some[ok]])]]
            out_a.append(np.minimum(node[ok], node[x]))
            out_b.append(np.maximum(node[ok], node[x]))
    return np.concatenate(out_a), np.concatenate(out_b)


def _verified(batches: Iterator[pa.RecordBatch], rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    """The pairs whose whole sets are similar."""
    num, den = rules.ratio
    for batch in batches:
        ok = []
        for x, y in zip(batch.column(2), batch.column(3), strict=True):
            x, y = np.frombuffer(x.as_py(), np.int64), np.frombuffer(y.as_py(), np.int64)
            both = len(np.intersect1d(x, y, assume_unique=True))
            ok.append(den * both >= num * (len(x) + len(y) - both))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(ok, pa.bool_()))


def _sets(batches: Iterator[pa.RecordBatch], rules: SimilarityRules) -> Iterator[pa.RecordBatch]:
    seen: set[int] = set()
    for batch in batches:
        out = {node: h for t in batch.column(0) if (node := set_node(h := shingle_set(t.as_py(), rules))) not in seen}
        seen.update(out)
        yield pa.RecordBatch.from_arrays([pa.array(list(out), pa.int64()), pa.array([h.tobytes() for h in out.values()], pa.binary())], ["node", "items"])


def _frequent(rows: DataFrame, rules: SimilarityRules) -> tuple[np.ndarray, np.ndarray]:
    """The shingles that stand in many heads, sorted, and their rank by frequency; at most most_hot, 16 bytes each, reach the driver."""
    counts = map_batches(rows.select("text"), partial(_head_counts, rules=rules), "key long, n long").groupBy("key").agg(F.sum("n").alias("n"))
    got = counts.where(F.col("n") > rules.hot_rows).orderBy(F.desc("n"), "key").limit(rules.most_hot).toArrow()
    keys, n = got.column("key").to_numpy(), got.column("n").to_numpy()
    keys, n = keys[order := np.argsort(keys)], n[order]
    rank = np.empty(len(keys), np.int64)
    rank[np.lexsort((keys, n))] = np.arange(len(keys))
    return keys, rank


def _possible_pairs(pairs: DataFrame, nodes: DataFrame, rules: SimilarityRules) -> DataFrame:
    side = lambda c: nodes.select(F.col("node").alias(c), F.col("n").alias(f"n{c}"), F.col("bits").alias(f"bits{c}"))
    ends = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "na", "bitsa", "nb", "bitsb")
    return map_batches(ends, partial(_possible, rules=rules), "a long, b long")


def _crowded_pairs(met: DataFrame, nodes: DataFrame, rules: SimilarityRules) -> DataFrame:
    """Pairs under keys of many nodes, of rows crowd, node, n, root.

    Keys whose smallest node is the same, as those of one group of near copies mostly are, are one crowd, whose
    nodes are compared once: in pairs of blocks, each a task's work of bounded size, and by numpy, so that no
    pair is a row before the parities allow it.
    """
    crowd = met.select("crowd", "node", "root").distinct().join(nodes.select("node", "n", "bits"), "node")
    crowd = store(crowd, "similar-crowds")
    sizes = crowd.groupBy("crowd").agg(F.count(F.lit(1)).alias("m"), F.sum(F.length("bits")).alias("size"))
    sizes = sizes.select("crowd", F.greatest(F.ceil(F.col("m") / rules.block_rows), F.ceil(F.col("size") / rules.block_bytes)).cast("int").alias("g"))
    dealt = crowd.join(sizes, "crowd").withColumn("block", F.pmod(F.xxhash64("node"), F.col("g")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.expr("sequence(0, g - 1)")))
    dealt = dealt.select("crowd", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "node", "n", "root", "bits")
    dealt = dealt.repartition("crowd", "i", "j").sortWithinPartitions("crowd", "i", "j", "n")
    out = store(map_batches(dealt, partial(_blocks, rules=rules), "a long, b long").distinct(), "similar-crowded")
    discard(crowd)
    return out


def _similar_links(rows: DataFrame, nodes: DataFrame, pairs: DataFrame, rules: SimilarityRules, label: str) -> DataFrame:
    """Which of the pairs a, b of nodes are similar, by whole sets that are made anew for the texts of the pairs alone."""
    pairs = store(pairs, f"{label}-pairs")
    wanted = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    least = store(nodes.join(wanted, "node", "left_semi").select("node", "least"), f"{label}-nodes")
    n = least.count()
    ids = least.select("least").distinct()
    found = rows.join(F.broadcast(ids) if n <= 500_000 else ids, F.col("doc_id").eqNullSafe(F.col("least")), "left_semi").select("text")
    # equal ids or none may bring other texts, and one set from several tasks
    sets = map_batches(found, partial(_sets, rules=rules), "node long, items binary").join(least.select("node"), "node", "left_semi").groupBy("node").agg(F.first("items").alias("items"))
    sets = store(sets, f"{label}-sets")
    whole = pairs.join(sets.select(F.col("node").alias("a"), F.col("items").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("items").alias("y")), "b")
    links = store(map_batches(whole.select("a", "b", "x", "y"), partial(_verified, rules=rules), "a long, b long"), f"{label}-links")
    discard(pairs, least, sets)
    return links


def similar_groups(docs: DataFrame, rules: SimilarityRules | None = None) -> DataFrame:
    """doc_id and component_id (the smallest doc_id of its group of similar documents) of every row.

    Groups are the components of all pairs whose sets of shingles have the similarity or more.  First candidates
    are nodes of fingerprints within ``max_bits`` by the deletion-variant index, and neighbours under a shingle
    of the prefixes; then all pairs that share a shingle of the prefixes and are not in one group yet, so that
    the pairs inside a large group of near copies need not be made.  Rows of one set are one node; null,
    empty and wordless texts are one group; repeated rows stay; rows without a doc_id have the smallest
    doc_id of their group, or none; an empty table gives an empty result; other columns are ignored.
    """
    rules = rules or SimilarityRules()
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    marked = store(map_batches(rows, partial(_marks, rules=rules), f"doc_id {kind}, node long, fp long, n long, bits binary"), "similar")
    nodes = marked.groupBy("node").agg(F.min("doc_id").alias("least"), F.first("fp", True).alias("fp"), F.first("n").alias("n"), F.first("bits", True).alias("bits"))
    nodes = store(nodes, "similar-nodes")
    size = nodes.count()
    by_print = fingerprint_links(nodes.where("n > 0").select("fp", "node"), rules.max_bits, size)

    hot = docs.sparkSession.sparkContext.broadcast(_frequent(rows, rules))
    posted = map_batches(rows.select("text"), partial(_postings, hot=hot, rules=rules), "key long, node long, n long")
    met = posted.repartition("key").sortWithinPartitions("key", "n", "node")
    shared = store(map_batches(met, partial(_shared, ratio=rules.ratio), "key long, node long, n long, before long, first long"), "similar-postings")
    close = shared.select(F.col("node").alias("b"), F.explode(F.array("before", "first")).alias("a")).where("a is not null")
    close = close.select("a", "b").union(by_print.select("a", "b")).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    first = _similar_links(rows, nodes, _possible_pairs(close, nodes, rules), rules, "similar-first")
    discard(by_print)
    roots = connected_components(first, rows=size)

    known = shared.select("key", "node", "n").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    known = store(known.select("key", "node", "n", "root"), "similar-known")
    discard(shared)
    keys = known.groupBy("key").agg(F.count(F.lit(1)).alias("m"), F.min("node").alias("crowd"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").drop("lo", "hi")
    mixed = store(known.join(keys, "key"), "similar-mixed")
    few = mixed.where(F.col("m") <= rules.crowd).select("key", "node", "n", "root").repartition("key").sortWithinPartitions("key")
    few = map_batches(few, partial(_few, ratio=rules.ratio), "a long, b long").distinct()
    many = _crowded_pairs(mixed.where(F.col("m") > rules.crowd), nodes, rules)
    second = _similar_links(rows, nodes, _possible_pairs(few, nodes, rules).union(many).distinct(), rules, "similar-second")
    discard(many, mixed)
    joined = roots.select(F.col("node").alias("a"), F.col("root").alias("b")).union(second)
    final = connected_components(joined, rows=size)
    discard(known, first, roots, second)
    tops = nodes.select("node", "least").join(final, "node", "left").select("node", "least", F.coalesce("root", "node").alias("root"))
    tops = store(tops, "similar-roots", size)
    discard(nodes, final)
    lowest = tops.groupBy("root").agg(F.min("least").alias("component_id"))
    return marked.select("doc_id", "node").join(tops.join(lowest, "root").select("node", "component_id"), "node").select("doc_id", "component_id")


def drop_near_duplicates(docs: DataFrame, rules: SimilarityRules | None = None) -> DataFrame:
    """The documents, of each group of similar ones the one of smallest doc_id, with the columns of ``docs``.

    Rows that repeat a doc_id stay or go together, and rows without one stay; of null, empty and wordless
    texts one stays; an empty table stays empty.
    """
    gone = similar_groups(docs, rules).where(F.col("doc_id") != F.col("component_id")).select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(docs.columns)
