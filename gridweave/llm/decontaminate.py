"""Benchmark decontamination: a hash set of normalised benchmark n-grams, scanned over token windows.

Words and windows are hashed by numpy, a bit table strikes out nearly all windows of clean texts, a sorted
array of window hashes proposes places in the benchmark, and the words themselves verify them.  The set is
broadcast behind a check of its size; a larger benchmark meets the windows that a bit table of fixed size lets
pass in a join by hash.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import map_batches, store
from gridweave.llm.words import LETTERS, hashed_words, mix

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_LOWER = {c: c + 32 for c in range(65, 91)}
#: Benchmark text in bytes up to which the window set is broadcast; the set takes some eight times that (a test holds it).
MAX_BROADCAST = 8 << 20
#: Bits, as a power of two, of the table that strikes out windows before the join of a larger benchmark: 16 MB.
TABLE_BITS = 27
#: Bits in a part of that table.
PART_BITS = 19
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: str | None) -> list[str]:
    """Words of a text with A-Z lower-cased."""
    if not text:
        return []
    return WORD.findall(text.lower() if text.isascii() else text.translate(_LOWER))


def normalised(text: str | None) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of a text with A-Z lower-cased, and hash, first byte and byte after the last of its words."""
    raw = (text or "").encode("utf-8", "surrogatepass").lower()
    return raw, *hashed_words(raw, LETTERS)


def window_hashes(words: np.ndarray, lengths: list[int]) -> Iterator[tuple[int, np.ndarray]]:
    """For each of the lengths, rising, the hashes of all windows of so many words."""
    h = np.zeros(len(words), np.uint64)
    for n in range(1, lengths[-1] + 1 if lengths else 0):
        if len(words) < n:
            return
        h = (h[: len(words) - n + 1] + words[n - 1 :]) * MULTIPLIER
        if n in lengths:
            yield n, mix(h)


class WindowSet:
    """The windows of all benchmark items, by length, as arrays; built on the driver, read by the executors."""

    def __init__(self, items: list[tuple], width: int):
        self.items: list[str] = []
        raws, words, first, past, owner, lengths, at = [], [], [], [], [], [], 0
        for item_id, text in items:
            raw, w, a, b = normalised(text)
            if not len(w):
                continue
            raws.append(raw)
            words.append(w)
            first.append(a + at)
            past.append(b + at)
            owner.append(np.full(len(w), len(self.items), np.int32))
            lengths.append(min(width, len(w)))
            self.items.append(str(item_id))
            at += len(raw)
        none = [np.zeros(0, np.int64)]
        self.raw = b"".join(raws)
        self.first, self.past = (np.concatenate(x or none).astype(np.uint32) for x in (first, past))
        self.owner = np.concatenate(owner or none).astype(np.int32)
        #: By length: sorted hashes, the word each window begins with, and a bit table over the hashes' upper bits.
        self.windows: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, int]] = {}
        starts = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)
        for n in sorted(set(lengths)):
            mine = [i for i, x in enumerate(lengths) if x == n]
            h = np.concatenate([dict(window_hashes(words[i], [n]))[n] for i in mine])
            where = np.concatenate([np.arange(starts[i], starts[i + 1] - n + 1, dtype=np.uint32) for i in mine])
            order = np.argsort(h, kind="stable")
            bits = max(10, int(len(h) - 1).bit_length() + 4)
            table = np.zeros(1 << (bits - 3), np.uint8)
            np.bitwise_or.at(table, (h >> np.uint64(64 - bits + 3)).astype(np.int64), np.left_shift(1, (h >> np.uint64(64 - bits)).astype(np.uint8) & 7).astype(np.uint8))
            self.windows[n] = h[order], where[order], table, bits

    def scan(self, text: str | None) -> tuple[np.ndarray, set[int]]:
        """For each word of a text whether any window covers it, and the numbers of the items that occur."""
        raw, words, first, past = normalised(text)
        covered, met = np.zeros(len(words) + 1, np.int64), set()
        for n, h in window_hashes(words, list(self.windows)):
            hashes, where, table, bits = self.windows[n]
            maybe = np.flatnonzero(passes(table, bits, h))
            lo = np.searchsorted(hashes, h[maybe], "left")
            hi = np.searchsorted(hashes, h[maybe], "right")
            for i, a, b in zip(maybe[hi > lo].tolist(), lo[hi > lo].tolist(), hi[hi > lo].tolist(), strict=True):
                mine = _line(raw, first, past, i, n)
                items = {int(self.owner[w]) for w in where[a:b].tolist() if _line(self.raw, self.first, self.past, w, n) == mine}
                if items:
                    met |= items
                    covered[i] += 1
                    covered[i + n] -= 1
        return np.cumsum(covered)[:-1] > 0, met


def passes(table: np.ndarray, bits: int, h: np.ndarray) -> np.ndarray:
    """Which hashes have their bit set in a table over their upper ``bits``."""
    at = h >> np.uint64(64 - bits)
    return (table[(at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1 > 0


def _line(raw: bytes, first: np.ndarray, past: np.ndarray, i: int, n: int) -> bytes:
    """The n words from the i-th on, space-joined."""
    return b" ".join(raw[a:b] for a, b in zip(first[i : i + n].tolist(), past[i : i + n].tolist(), strict=True))


def find_benchmark_windows(docs: DataFrame, benchmark: DataFrame, width: int = 10, max_broadcast_bytes: int = MAX_BROADCAST, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row a document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, items and spans.

    A window is ``width`` consecutive words of an item; an item of fewer words, but not none, is one
    window.  ``items`` are the ids of items with an occurring window, sorted as strings; ``spans`` are
    the maximal covered word ranges, from and to (exclusive).  Null text has no words; a null or
    wordless item has no window; repeated documents and items stay; empty tables give no hits or no
    rows; other columns are ignored.  A benchmark of up to ``max_broadcast_bytes`` of text is broadcast, a larger one is joined by its windows.
    """
    bench = _items(benchmark, item_id, item_text)
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    if _size(bench) > max_broadcast_bytes:
        return _joined(rows, bench, width)
    windows = WindowSet([tuple(r) for r in bench.collect()], width)
    shared = docs.sparkSession.sparkContext.broadcast(windows)
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have = shared.value
        for batch in batches:
            out = []
            for t in batch.column(1):
                hit, met = have.scan(t.as_py())
                out.append((len(hit), int(hit.sum()), sorted({have.items[i] for i in met}), [{"from": a, "to": b} for a, b in _edges(hit)]))
            yield _batch(batch.column(0), out)

    return map_batches(rows, run, f"doc_id {kind}, {SCHEMA}").withColumn("contaminated", F.col("n_hit") > 0)


SCHEMA = "n_words long, n_hit long, n_items long, items_sha256 string, items array<string>, spans array<struct<`from`: long, `to`: long>>"


def _batch(ids: pa.Array, out: list[tuple]) -> pa.RecordBatch:
    items = [x[2] for x in out]
    return pa.RecordBatch.from_arrays(
        [
            ids,
            pa.array([x[0] for x in out], pa.int64()),
            pa.array([x[1] for x in out], pa.int64()),
            pa.array([len(x) for x in items], pa.int64()),
            pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in items], pa.string()),
            pa.array(items, pa.list_(pa.string())),
            pa.array([x[3] for x in out], pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64())]))),
        ],
        ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "items", "spans"],
    )


def _item_windows(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    """n, hash, words and item of the windows of items; each window of an item once."""
    for batch in batches:
        out: set[tuple] = set()
        for item, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            raw, words, first, past = normalised(text)
            for n, h in window_hashes(words, [min(width, len(words))] if len(words) else []):
                out.update((n, x, _line(raw, first, past, i, n), item) for i, x in enumerate(h.view(np.int64).tolist()))
        rows = list(out)
        kinds = (pa.int32(), pa.int64(), pa.binary(), pa.string())
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], ["n", "h", "words", "item"])


def _bit_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Parts of a table with a bit for the upper TABLE_BITS of each hash; parts that meet are united."""
    parts: dict[int, np.ndarray] = {}
    for batch in batches:
        if batch.schema.names == ["h"]:
            at = batch.column(0).to_numpy().view(np.uint64) >> np.uint64(64 - TABLE_BITS)
            for part in np.unique(at >> np.uint64(PART_BITS)).tolist():
                mine = (at[at >> np.uint64(PART_BITS) == part] & np.uint64((1 << PART_BITS) - 1)).astype(np.int64)
                bits = np.zeros(1 << PART_BITS, np.uint8)
                bits[mine] = 1
                made = np.packbits(bits, bitorder="little")
                parts[part] = parts[part] | made if part in parts else made
        else:
            for part, made in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                made = np.frombuffer(made, np.uint8)
                parts[part] = parts[part] | made if part in parts else made
    yield pa.RecordBatch.from_arrays([pa.array(list(parts), pa.int32()), pa.array([x.tobytes() for x in parts.values()], pa.binary())], ["part", "bits"])


def _joined(rows: DataFrame, bench: DataFrame, width: int) -> DataFrame:
    """The way beyond the broadcast bound: window hashes of both sides meet in a shuffle join, words verify.

    Of the documents' windows only those that a bit table of TABLE_BITS, of the same size whatever the benchmark,
    lets pass are dealt out, as hashes.  Rows are told apart by an id of their own, as doc_id may repeat or be null.
    """
    rows = store(rows.withColumn("_gridweave_row", F.expr("uuid()")), "decon-rows")
    windows = map_batches(bench.select("item_id", "text"), partial(_item_windows, width=width), "n int, h long, words binary, item string")
    windows = store(windows.groupBy("n", "h", "words").agg(F.array_sort(F.collect_set("item")).alias("items")), "decon-grams")
    lengths = sorted(r[0] for r in windows.select("n").distinct().collect())  # at most ``width`` numbers
    parts = map_batches(windows.select("h"), _bit_parts, "part int, bits binary")
    parts = map_batches(parts.repartition("part"), _bit_parts, "part int, bits binary").collect()
    table = np.zeros(1 << (TABLE_BITS - 3), np.uint8)
    for r in parts:
        table[r["part"] << (PART_BITS - 3) : (r["part"] + 1) << (PART_BITS - 3)] = np.frombuffer(r["bits"], np.uint8)
    shared = rows.sparkSession.sparkContext.broadcast(table)

    def proposed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], [], [], []]
            for row, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                for n, h in window_hashes(normalised(text.as_py())[1], lengths):
                    at = np.flatnonzero(passes(shared.value, TABLE_BITS, h))
                    for to, part in zip(out, ([row] * len(at), [n] * len(at), h[at].view(np.int64).tolist(), at.tolist()), strict=True):
                        to += part
            kinds = (pa.string(), pa.int32(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds, strict=True)], ["_gridweave_row", "n", "h", "at"])

    found = map_batches(rows.select("_gridweave_row", "text"), proposed, "_gridweave_row string, n int, h long, at long").join(windows, ["n", "h"])
    hits = found.groupBy("_gridweave_row").agg(F.collect_list(F.struct("at", "n", "words", "items")).alias("hits"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = []
            for text, hits in zip(batch.column(1), batch.column(2).to_pylist(), strict=True):
                raw, words, first, past = normalised(text.as_py())
                cover, met = np.zeros(len(words) + 1, np.int64), set()
                for x in hits or []:
                    if _line(raw, first, past, x["at"], x["n"]) == x["words"]:
                        met.update(x["items"])
                        cover[x["at"]] += 1
                        cover[x["at"] + x["n"]] -= 1
                hit = np.cumsum(cover)[:-1] > 0
                made.append((len(words), int(hit.sum()), sorted(met), [{"from": a, "to": b} for a, b in _edges(hit)]))
            yield _batch(batch.column(0), made)

    out = rows.join(hits, "_gridweave_row", "left").select("doc_id", "text", "hits")
    return map_batches(out, verified, f"doc_id {kind}, {SCHEMA}").withColumn("contaminated", F.col("n_hit") > 0)


def _items(benchmark: DataFrame, item_id: str = "item_id", text: str = "text") -> DataFrame:
    return benchmark.select(F.col(item_id).cast("string").alias("item_id"), F.col(text).cast("string").alias("text")).where("item_id is not null and text is not null")


def _size(bench: DataFrame) -> int:
    return bench.agg(F.sum(F.octet_length("text") + 16)).first()[0] or 0


def remove_benchmark(docs: DataFrame, benchmark: DataFrame, width: int = 10, *, spans: bool = False, max_hit_fraction: float = 0.0, max_broadcast_bytes: int = MAX_BROADCAST) -> DataFrame:
    """The documents without benchmark text, with the columns of ``docs``.

    By default a document with more than ``max_hit_fraction`` of its words hit goes as a whole.  With
    ``spans`` no document goes, but every maximal covered span is cut from its text.  With a broadcast set
    the scan runs in one pass over the rows and no text is shuffled; a larger benchmark is joined.  Null, empty
    and wordless texts hold nothing and stay; rows are judged by their own text, whatever ids repeat; null and
    wordless items have no window; empty tables leave nothing or everything.
    """
    bench, place, columns = _items(benchmark), docs.columns.index("text"), docs.columns
    if _size(bench) > max_broadcast_bytes:
        rows = store(docs.withColumn("_gridweave_id", F.expr("uuid()")), "decon-docs")
        found = _joined(rows.select(F.col("_gridweave_id").alias("doc_id"), F.col("text").cast("string").alias("text")), bench, width)
        found = found.select(F.col("doc_id").alias("_gridweave_id"), "n_words", "n_hit", F.col("spans").alias("_gridweave_spans")).where("n_hit > 0")
        if not spans:
            return rows.join(found.where(F.col("n_hit") > max_hit_fraction * F.col("n_words")), "_gridweave_id", "left_anti").select(columns)
        hit = rows.join(found.select("_gridweave_id", "_gridweave_spans"), "_gridweave_id", "left").select(*columns, "_gridweave_spans")

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                out = list(batch.columns[:-1])
                texts = zip(out[place].to_pylist(), batch.column(len(out)).to_pylist(), strict=True)
                out[place] = pa.array([_cut(t, [(x["from"], x["to"]) for x in s]) if s else t for t, s in texts], batch.schema.field(place).type)
                yield pa.RecordBatch.from_arrays(out, names=columns)

        return map_batches(hit, cut, docs.schema)
    shared = docs.sparkSession.sparkContext.broadcast(WindowSet([tuple(r) for r in bench.collect()], width))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have = shared.value
        for batch in batches:
            keep, texts = [], []
            for t in batch.column(place):
                text = t.as_py()
                hit, _ = have.scan(text)
                keep.append(spans or int(hit.sum()) <= max_hit_fraction * len(hit))
                texts.append(_cut(text, _edges(hit)) if spans and hit.any() else text)
            out = list(batch.columns)
            out[place] = pa.array(texts, batch.schema.field(place).type)
            yield pa.RecordBatch.from_arrays(out, schema=batch.schema).filter(pa.array(keep, pa.bool_()))

    return map_batches(docs, run, docs.schema)


def _edges(hit: np.ndarray) -> list[tuple[int, int]]:
    """Maximal runs of hit words, from and to."""
    edge = np.flatnonzero(np.diff(np.concatenate([[0], hit.view(np.int8), [0]])))
    return [(a, b) for a, b in edge.reshape(-1, 2).tolist()]


def _cut(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without the stretches from the first to the last word of each span."""
    places = [m.span() for m in WORD.finditer(text.translate(_LOWER))]
    out, at = [], 0
    for a, b in spans:
        out.append(text[at : places[a][0]])
        at = places[b - 1][1]
    return "".join([*out, text[at:]])
