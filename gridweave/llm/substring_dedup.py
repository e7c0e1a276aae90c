"""Exact removal of repeated substrings: windows of 100 bytes that also start earlier.

1. Texts are cut into pieces by anchors (substring_scan), so equal windows meet in one bucket.  Equal pieces of
   a batch, compared as bytes, are one, the others are covered; the rest meet by anchor in one shuffle.  An
   anchor of one piece has no repeat; of pieces with equal hashes, 128 bits of them, all but the first are
   covered whole, without text.
2. What is left are anchors with different pieces.  Their first pieces are fetched, and bucket by bucket
   shard transforms are built and merged by interleave refinement (bwt_merge); an interval that is still
   whole at 100 characters is a repeated string, and all of it but the earliest start is covered.
3. Covered stretches are united and cut from their texts.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.bwt_merge import repeated_intervals
from gridweave.llm.common import map_batches, store, with_end
from gridweave.llm.substring_scan import GRAM, WIDTH, blocks_of, mix, scan_block

COVER = 255  # in the place of an anchor's offset: the row is a covered stretch
HALF = (WIDTH - GRAM + 1) // 2


@dataclass(frozen=True)
class SubstringRules:
    """Bounds of what one task holds; all of them only choose between ways that give the same result."""

    #: Anchors of more pieces than this are given window by window, each under its own content, and aggregated in parts first.
    hot_pieces: int = 200_000
    hot_parts: int = 64
    #: One in so many texts is looked at to find such anchors.
    hot_sample: int = 64
    most_hot: int = 100_000
    #: Characters that are transformed together; a single anchor may need more.
    block_chars: int = 60_000
    #: Different pieces of one anchor above which those with the same bytes on one side of it are transformed at a time.
    most_pieces: int = 2_000


def _with_row_id(docs: DataFrame) -> DataFrame:
    """row, text and doc_id, where row is a whole number that orders rows as doc_id does.

    Unique whole-number ids serve as they are.  Otherwise rows are numbered in the order of doc_id and text,
    so that of rows with one id an equal or later text counts as later; rows without an id come last.
    """
    rows = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    if rows.schema["doc_id"].dataType.typeName() in ("byte", "short", "integer", "long"):
        odd = rows.groupBy("doc_id").count().where("count > 1 or doc_id is null").limit(1).count()
        if not odd:
            return rows.select(F.col("doc_id").cast("long").alias("row"), "text", "doc_id")
    order = [F.col("doc_id").asc_nulls_last(), F.col("text")]
    ranged = rows.repartitionByRange(*order).sortWithinPartitions(*order)
    return store(ranged.select(F.monotonically_increasing_id().alias("row"), "text", "doc_id"), "substring-rows")


def _united(row: np.ndarray, lo: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Unite runs of windows whose bytes touch, within a row; a run of windows lo..lo+n-1 covers n + WIDTH - 1 bytes."""
    if not len(row):
        return row, lo, n
    order = np.lexsort((lo, row))
    row, lo, hi = row[order], lo[order], (lo + n + WIDTH - 1)[order]
    text = np.concatenate([[0], np.cumsum(row[1:] != row[:-1])])
    reach = np.maximum.accumulate(hi + text * np.int64(1 << 40)) - text * np.int64(1 << 40)  # texts are under a terabyte
    new = np.concatenate([[True], (row[1:] != row[:-1]) | (lo[1:] > reach[:-1])])
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(lo)) - 1
    return row[at], lo[at], reach[last] - lo[at] - (WIDTH - 1)


PIECE = "anchor long, content long, row long, lo long, n int, rel int, part int"
_PIECE = pa.schema([("anchor", pa.int64()), ("content", pa.int64()), ("row", pa.int64()), ("lo", pa.int64()), ("n", pa.int32()), ("rel", pa.int32()), ("part", pa.int32())])


def _pieces(batches: Iterator[pa.RecordBatch], hot: np.ndarray, parts: int) -> Iterator[pa.RecordBatch]:
    """Pieces of the texts; those equal to an earlier one of the same batch are given as covered stretches.

    The windows of hot anchors have a part from 1 to ``parts``, all else part 0.
    """
    for batch in batches:
        ids = batch.column(0).to_numpy()
        found = [[] for _ in range(7)]
        raws = [t.as_py().encode("utf-8", "surrogatepass") for t in batch.column(1)]
        for text, off, data, edges in blocks_of(raws):
            one = scan_block(data, edges, hot)
            for to, part in zip(found, (text[one[0]], one[1] + off[one[0]], *one[2:]), strict=True):
                to.append(part)
        if not found[0]:
            continue
        text, lo, n, rel, anchor, content, split = (np.concatenate(x) for x in found)
        row = ids[text]
        order = np.lexsort((lo, row, content, anchor))
        text, row, lo, n, rel, anchor, content, split = (x[order] for x in (text, row, lo, n, rel, anchor, content, split))
        again = np.concatenate([[False], (anchor[1:] == anchor[:-1]) & (content[1:] == content[:-1])])
        first = np.maximum.accumulate(np.where(again, 0, np.arange(len(again))))
        for i in np.flatnonzero(again).tolist():  # hashes propose, bytes decide; what differs goes on as a piece of its own
            a, b, size = int(lo[i]), int(lo[first[i]]), int(n[i]) + WIDTH - 1
            again[i] = n[i] == n[first[i]] and raws[text[i]][a : a + size] == raws[text[first[i]]][b : b + size]
        crow, clo, cn = _united(row[again], lo[again], n[again])
        fresh = ~again
        part = np.where(split[fresh], 1 + mix(row[fresh].view(np.uint64)) % np.uint64(parts), 0)
        columns = [
            np.concatenate([anchor[fresh], mix(crow.view(np.uint64) + clo.view(np.uint64))]).view(np.int64),
            np.concatenate([content[fresh].view(np.int64), np.zeros(len(crow), np.int64)]),
            np.concatenate([row[fresh], crow]),
            np.concatenate([lo[fresh], clo]),
            np.concatenate([n[fresh], cn]).astype(np.int32),
            np.concatenate([rel[fresh], np.full(len(crow), COVER)]).astype(np.int32),
            np.concatenate([part, np.zeros(len(crow))]).astype(np.int32),
        ]
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], schema=_PIECE)


def _hot_anchors(rows: DataFrame, rules: SubstringRules) -> np.ndarray:
    """Anchors that seem to have more than hot_pieces pieces, from one text in hot_sample; only the route depends on them."""
    some = rows.where(F.pmod(F.xxhash64("row"), F.lit(rules.hot_sample)) == 0).select("row", "text")
    pieces = map_batches(some, lambda it: _pieces(it, np.zeros(0, np.uint64), 1), PIECE).where(F.col("rel") != COVER)
    counted = pieces.groupBy("anchor").count().where(F.col("count") * rules.hot_sample > rules.hot_pieces)
    found = counted.orderBy(F.desc("count"), "anchor").limit(rules.most_hot).collect()
    return np.sort(np.array([r["anchor"] for r in found], np.int64).view(np.uint64))


STRETCH = "row long, lo long, n int, anchor long, rel int"
_STRETCH = pa.schema([("row", pa.int64()), ("lo", pa.int64()), ("n", pa.int32()), ("anchor", pa.int64()), ("rel", pa.int32())])


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[list[np.ndarray]]:
    """Columns of whole anchors, or parts of them, of pieces that come sorted by anchor and part."""
    held = None
    for batch in with_end(batches):
        if batch is not None:
            now = [batch.column(i).to_numpy() for i in range(7)]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
        if held is None:
            return
        cut = len(held[0])
        if batch is not None:  # the last anchor may go on
            cut = int(np.searchsorted(held[0], held[0][-1]))
        if cut:
            yield [x[:cut] for x in held]
        held = [x[cut:] for x in held]


def _settled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From pieces sorted by anchor, part, content, row and lo: covered stretches (rel COVER), and first pieces of anchors with several contents.

    Of parts 1 and up the first pieces are not known to be first yet and are left to ``_firsts``.
    """
    for anchor, content, row, lo, n, rel, part in _groups(batches):
        new_anchor = np.concatenate([[True], (anchor[1:] != anchor[:-1]) | (part[1:] != part[:-1])])
        new = new_anchor | np.concatenate([[True], content[1:] != content[:-1]])
        group = np.cumsum(new_anchor) - 1
        several = np.bincount(group, new)[group] > 1
        cover = (rel == COVER) | ~new
        crow, clo, cn = _united(row[cover], lo[cover], n[cover].astype(np.int64))
        pick = np.flatnonzero(several & new & ~cover & (part == 0))
        none = len(crow)
        yield pa.RecordBatch.from_arrays(
            [
                pa.array(np.concatenate([crow, row[pick]])),
                pa.array(np.concatenate([clo, lo[pick]])),
                pa.array(np.concatenate([cn, n[pick]]).astype(np.int32)),
                pa.array(np.concatenate([np.zeros(none, np.int64), anchor[pick]])),
                pa.array(np.concatenate([np.full(none, COVER, np.int32), rel[pick]]).astype(np.int32)),
            ],
            schema=_STRETCH,
        )


def _firsts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The first piece of each content in each part of a hot anchor, now without a part: no more rows a content than parts."""
    for columns in _groups(batches):
        anchor, content, part = columns[0], columns[1], columns[6]
        new = np.concatenate([[True], (anchor[1:] != anchor[:-1]) | (content[1:] != content[:-1]) | (part[1:] != part[:-1])]) & (part > 0)
        yield pa.RecordBatch.from_arrays([*(pa.array(x[new]) for x in columns[:6]), pa.array(np.zeros(int(new.sum()), np.int32))], schema=_PIECE)


_TEXT = pa.schema([("anchor", pa.int64()), ("row", pa.int64()), ("lo", pa.int64()), ("n", pa.int32()), ("rel", pa.int32()), ("bytes", pa.binary())])
TEXT = "anchor long, row long, lo long, n int, rel int, bytes binary"


def _fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bytes of the open pieces of each text, and its covered stretches, united, to travel along."""
    for batch in batches:
        out = []
        for row, text, pieces in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(3).to_pylist(), strict=True):
            if pieces is None:
                continue
            open_ = [p for p in pieces if p["rel"] != COVER]
            if open_:
                raw = text.as_py().encode("utf-8", "surrogatepass")
                out += [(p["anchor"], row, p["lo"], p["n"], p["rel"], raw[p["lo"] : p["lo"] + p["n"] + WIDTH - 1]) for p in open_]
            covers = _union([p for p in pieces if p["rel"] == COVER])
            if covers:
                key = int(mix(np.array([row], np.int64).view(np.uint64)).view(np.int64)[0])
                out += [(key, row, a, b - a - WIDTH + 1, COVER, None) for a, b in covers]
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], f.type) for i, f in enumerate(_TEXT)], schema=_TEXT)


def _related(anchor: list, strings: list[bytes], rel: list[int]) -> np.ndarray:
    """Pieces that can share a window with another of their anchor.

    A window holds the anchor and more than HALF bytes on one side of it at least, so two pieces that share one
    agree on HALF bytes before the anchor or on HALF after it.
    """
    sides: tuple[dict, dict] = ({}, {})
    keys = []
    for i, (a, s, r) in enumerate(zip(anchor, strings, rel, strict=True)):
        left = (a, s[r - HALF : r]) if r >= HALF else None
        right = (a, s[r + GRAM : r + GRAM + HALF]) if len(s) - r - GRAM >= HALF else None
        keys.append((left, right))
        for seen, key in zip(sides, (left, right), strict=True):
            if key is not None:
                seen[key] = seen.get(key, 0) + 1
    return np.array([any(k is not None and seen[k] > 1 for seen, k in zip(sides, pair, strict=True)) for pair in keys], bool)


def _repeats(row: np.ndarray, lo: np.ndarray, strings: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Rows and starts of the windows of these pieces that also start earlier, by merged transforms."""
    text, order, block = repeated_intervals(strings)
    owner = text.owner[order]
    off = order - text.start[owner]
    sizes = np.bincount(block)
    keep = (sizes[block] > 1) & (text.size[owner] - 1 - off >= WIDTH)
    return _later(block[keep], row[owner[keep]], lo[owner[keep]] + off[keep])


def _later(group: np.ndarray, row: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All places of each group but its earliest."""
    order = np.lexsort((at, row, group))
    group, row, at = group[order], row[order], at[order]
    again = np.concatenate([[False], group[1:] == group[:-1]]) if len(group) else np.zeros(0, bool)
    return row[again], at[again]


def _repeats_by_side(row: np.ndarray, lo: np.ndarray, rel: np.ndarray, strings: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The same for one anchor with very many pieces: those that agree on HALF bytes before it, and those that agree on HALF bytes after it, at a time."""
    sides: dict[tuple, list[int]] = {}
    for i, (s, r) in enumerate(zip(strings, rel.tolist(), strict=True)):
        if r >= HALF:
            sides.setdefault((0, s[r - HALF : r]), []).append(i)
        if len(s) - r - GRAM >= HALF:
            sides.setdefault((1, s[r + GRAM : r + GRAM + HALF]), []).append(i)
    found = [_repeats(row[some], lo[some], [strings[i] for i in some]) for some in sides.values() if len(some) > 1]
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    both = np.unique(np.stack([np.concatenate(x) for x in zip(*found, strict=True)]), axis=1)
    return both[0], both[1]


def _compare(batches: Iterator[pa.RecordBatch], rules: SubstringRules) -> Iterator[pa.RecordBatch]:
    """Covered stretches from open pieces sorted by anchor: whole anchors are gathered to blocks and transformed.

    Stretches that are settled already pass.
    """
    held: list[tuple] = []  # of anchors that are complete, as (anchor, row, lo, rel, bytes)
    chars, last = 0, []

    def flush(rows: list[tuple]) -> pa.RecordBatch:
        anchor, row, lo, rel, strings = (list(x) for x in zip(*rows, strict=True))
        keep = np.flatnonzero(_related(anchor, strings, rel))
        r, a = np.zeros(0, np.int64), np.zeros(0, np.int64)
        if len(keep):
            row, lo, rel = (np.array(x, np.int64)[keep] for x in (row, lo, rel))
            strings = [strings[i] for i in keep.tolist()]
            single = len({anchor[i] for i in keep.tolist()}) == 1
            r, a = _repeats_by_side(row, lo, rel, strings) if single and len(keep) > rules.most_pieces else _repeats(row, lo, strings)
        r, a, n = _united(r, a, np.ones(len(r), np.int64))
        return pa.RecordBatch.from_arrays([pa.array(r), pa.array(a), pa.array(n.astype(np.int32)), pa.array(np.zeros(len(r), np.int64)), pa.array(np.full(len(r), COVER, np.int32))], schema=_STRETCH)

    for batch in with_end(batches):
        rows = []
        if batch is not None:
            passing = pc.equal(batch.column(4), COVER)
            done = batch.filter(passing)
            yield pa.RecordBatch.from_arrays([done.column(1), done.column(2), done.column(3), done.column(0), done.column(4)], schema=_STRETCH)
            rows = list(zip(*(batch.filter(pc.invert(passing)).column(i).to_pylist() for i in (0, 1, 2, 4, 5)), strict=True))
        for x in rows:
            if last and last[0][0] != x[0]:
                size = sum(len(y[4]) for y in last)
                if held and chars + size > rules.block_chars:
                    yield flush(held)
                    held, chars = [], 0
                held, chars, last = held + last, chars + size, []
            last.append(x)
    if held and chars + sum(len(y[4]) for y in last) > rules.block_chars:
        yield flush(held)
        held = []
    if held or last:
        yield flush(held + last)


def _removed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """What is cut from each text, and the digest of the rest."""
    for batch in batches:
        out = []
        for text, covers in zip(batch.column(1), batch.column(3).to_pylist(), strict=True):
            raw = text.as_py().encode("utf-8", "surrogatepass")
            spans = _union(covers)
            rest, at = hashlib.sha256(), 0
            for a, b in spans:
                rest.update(raw[at:a])
                at = b
            rest.update(raw[at:])
            out.append((len(raw), sum(b - a for a, b in spans), len(spans), [{"from": a, "to": b} for a, b in spans], rest.hexdigest()))
        yield pa.RecordBatch.from_arrays(
            [batch.column(2), *(pa.array([x[i] for x in out], pa.int64()) for i in range(3)), pa.array([x[3] for x in out], pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64())]))), pa.array([x[4] for x in out], pa.string())],
            ["doc_id", "n_bytes", "n_removed", "n_spans", "spans", "kept_sha256"],
        )


def _union(covers: list[dict] | None) -> list[tuple[int, int]]:
    """Maximal byte ranges of covered stretches."""
    out: list[tuple[int, int]] = []
    for a, b in sorted((c["lo"], c["lo"] + c["n"] + WIDTH - 1) for c in covers or []):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def covered_stretches(rows: DataFrame, rules: SubstringRules | None = None) -> DataFrame:
    """row, lo, n: runs of windows of rows(row, text, doc_id) that also start earlier, by row and then by place.

    The texts are dealt out by row once: this join and the one that cuts the texts read the same exchange.
    """
    rules = rules or SubstringRules()
    hot = _hot_anchors(rows, rules)
    shared = rows.sparkSession.sparkContext.broadcast(hot)
    pieces = map_batches(rows.select("row", "text"), lambda it: _pieces(it, shared.value, rules.hot_parts), PIECE)
    order = ("anchor", "part", "content", "row", "lo")
    met = pieces.repartition("anchor", "part").sortWithinPartitions(*order)
    settled = map_batches(met, _settled, STRETCH)
    if len(hot):
        firsts = map_batches(met, _firsts, PIECE).repartition("anchor").sortWithinPartitions(*order)
        settled = settled.union(map_batches(firsts, _settled, STRETCH))
    by_row = settled.groupBy("row").agg(F.collect_list(F.struct("anchor", "lo", "n", "rel")).alias("pieces"))
    texts = map_batches(rows.join(by_row, "row", "left").select("row", "text", "doc_id", "pieces"), _fetch, TEXT)
    found = map_batches(texts.repartition("anchor").sortWithinPartitions("anchor"), lambda it: _compare(it, rules), STRETCH)
    return found.select("row", "lo", "n")


def dedup_substrings(docs: DataFrame, rules: SubstringRules | None = None) -> DataFrame:
    """One row a document: doc_id, n_bytes, n_removed, n_spans, spans, kept_sha256.

    A byte goes if a 100-byte string that covers it also starts earlier: in a document of smaller doc_id, or
    earlier in the same one.  Strings are judged on the input and never cross documents.  Null text is empty;
    texts under 100 bytes stay whole; of rows with one doc_id the one of smaller text counts as earlier, of
    equal ones one; rows without a doc_id come last; an empty table gives an empty result; other columns are
    ignored.
    """
    rows = _with_row_id(docs)
    covers = covered_stretches(rows, rules).groupBy("row").agg(F.collect_list(F.struct("lo", "n")).alias("covers"))
    joined = rows.join(covers, "row", "left").select("row", "text", "doc_id", "covers")
    kind = rows.schema["doc_id"].dataType.simpleString()
    return map_batches(joined, _removed, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, spans array<struct<`from`: long, `to`: long>>, kept_sha256 string")
