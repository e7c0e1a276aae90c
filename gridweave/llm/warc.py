"""WARC archives and their index: written and read by Spark's own file sources, merged by loser trees.

Archives are gzip files of records, written by the text writer, so they are committed like any other
output and lie wherever Spark can write.  A reader task parses whole files as a stream, sorts its captures by
URL key and time, on disk where memory is short, and writes them as a run.  Runs are cut into blocks at keys
that part the whole evenly; the blocks of a key range meet in a task, and a loser tree merges them, each read in
when the merge reaches its first key.
"""

from __future__ import annotations

import base64
import bisect
import hashlib
import uuid
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridweave.llm.common import discard, map_batches, shared_dir, store

# Fixed values of the archive format and of base32.
END = "\r\n"
MARK = "WARC/1."
VERSION = "WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
DIGITS32 = "0123456789ABCDEFGHIJKLMNOPQRSTUV"


@dataclass(frozen=True)
class ArchiveRules:
    """From how many payload bytes equal payloads become revisits, file sizes, and the capture time of page 0."""

    min_bytes: int = 0
    records_per_file: int = 20_000
    first_capture: str = "2020-01-01 00:00:00"
    broadcast_groups: int = 500_000
    captures_per_merge: int = 200_000
    captures_per_block: int = 2_000


def base32_sha1(payload: Column) -> Column:
    """Upper-case base32 SHA-1, by four groups of 40 bits."""
    h = F.sha1(payload)
    parts = [F.lpad(F.conv(F.substring(h, 1 + 10 * i, 10), 16, 32), 8, "0") for i in range(4)]
    return F.translate(F.concat(*parts), DIGITS32, BASE32)


def url_key(url: Column) -> Column:
    """Sort-friendly form: reversed host labels, then path and query; no scheme, port, user or fragment. Empty for null."""
    bare = F.regexp_replace(F.regexp_replace(url, r"#.*$", ""), r"^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(bare, r"^[^/?]*", 0)), r"^.*@|:\d*$", ""), r"^www\d*\.", "")
    rest = F.regexp_replace(bare, r"^[^/?]*", "")
    return F.coalesce(F.concat(F.array_join(F.reverse(F.split(host, r"\.")), ","), F.lit(")"), F.when(rest == "", "/").otherwise(rest)), F.lit(""))


def write_archives(pages: DataFrame, path: str, rules: ArchiveRules | None = None) -> None:
    """Write one record a row of pages(page_id, url, html) under ``path``.

    Of equal payloads (digest and length) of at least ``min_bytes`` bytes the smallest page_id is the
    response and the others revisit it; rows that repeat that id are all responses.  Null html is an
    empty payload, a null url gives a record without target, a null page_id ranks last.
    """
    rules = rules or ArchiveRules()
    payload = F.coalesce(F.col("html").cast("string"), F.lit(""))
    rows = pages.select("page_id", F.col("url").cast("string").alias("url"), payload.alias("html"))
    rows = rows.withColumns({"digest": base32_sha1(F.col("html").cast("binary")), "n": F.octet_length("html").cast("long")})
    groups = rows.where(F.col("n") >= rules.min_bytes).groupBy("digest", "n").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("copies")).where("copies > 1").drop("copies")
    groups = store(groups, "warc-groups")
    few = groups.count() <= rules.broadcast_groups
    rows = rows.join(F.broadcast(groups) if few else groups, ["digest", "n"], "left")
    again = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    date = F.date_format(F.timestamp_seconds(F.unix_timestamp(F.lit(rules.first_capture)) + F.coalesce(F.col("page_id"), F.lit(0))), "yyyy-MM-dd'T'HH:mm:ss'Z'")
    target = F.when(F.col("url").rlike(r"[\x00-\x20\x7f]"), F.url_encode("url")).otherwise(F.col("url"))
    name = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("-")), F.lit(">"))
    field = lambda k, v: F.concat(F.lit(f"{k}: "), v, F.lit(END))
    record = F.concat(
        F.lit(VERSION + END),
        field("WARC-Type", F.when(again, F.lit("revisit")).otherwise(F.lit("response"))),
        field("WARC-Record-ID", name(F.col("page_id"))),
        field("WARC-Date", date),
        F.coalesce(field("WARC-Target-URI", target), F.lit("")),
        field("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))),
        field("X-Payload-Length", F.col("n").cast("string")),
        F.when(again, F.concat(field("WARC-Refers-To", name(F.col("first"))), F.lit(f"WARC-Profile: {REVISIT_PROFILE}{END}"))).otherwise(F.lit(f"Content-Type: text/html; charset=utf-8{END}")),
        field("Content-Length", F.when(again, F.lit("0")).otherwise(F.col("n").cast("string"))),
        F.lit(END),
        F.when(again, F.lit("")).otherwise(F.col("html")),
    )
    rows.select(record.alias("value")).write.option("lineSep", END + END).option("compression", "gzip").option("maxRecordsPerFile", rules.records_per_file).text(path)
    discard(groups)


class RecordParser:
    """Puts the pieces of one archive, split at every MARK, together to records of the length they declare."""

    def __init__(self):
        self.head, self.body, self.want, self.offset, self.at = None, b"", 0, 0, 0

    def feed(self, piece: bytes, first: bool) -> Iterator[tuple[dict[str, str], bytes, int]]:
        """``first``: the piece stands before the first MARK of a file."""
        if first:
            self.__init__()
            self.at = len(piece)
            return
        piece = MARK.encode() + piece
        if self.head is not None:  # a MARK inside a payload
            self.body += piece
        else:
            self.offset = self.at
            self.body = self.body + piece
            cut = self.body.find(b"\r\n\r\n")
            if cut < 0:  # a MARK inside a header
                self.at += len(piece)
                return
            lines = self.body[:cut].decode("utf-8", "replace").split(END)
            self.head = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
            self.want = int(self.head.get("content-length", 0))
            self.offset = self.at + len(piece) - len(self.body)
            self.body = self.body[cut + 4 :]
        self.at += len(piece)
        if len(self.body) >= self.want:
            yield self.head, self.body[: self.want], self.offset
            self.head, self.body = None, b""


#: What the index has of a capture.
CAPTURE = "page_id long, target string, date string, record_type string, refers_to long, payload_digest string, payload_bytes long, intact boolean, file string, offset long"
FIELDS = [x.split()[0] for x in CAPTURE.split(", ")]
TYPES = {"long": pa.int64(), "string": pa.string(), "boolean": pa.bool_()}
ARROW = pa.schema([(k, TYPES[t]) for k, t in (x.split() for x in CAPTURE.split(", "))])


def _page(name: str | None) -> int | None:
    digits = (name or "").removeprefix("<urn:page:").removesuffix(">")
    return int(digits) if digits.lstrip("-").isdigit() else None


def _captures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Index rows of whole archives; digests and lengths of responses are taken from the payload as read."""
    parser, file = RecordParser(), None
    for batch in batches:
        out = []
        for piece, name in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
            first, file = name != file, name
            for head, payload, offset in parser.feed(piece.as_py(), first):
                kind = head.get("warc-type", "")
                said, n = head.get("warc-payload-digest", "").removeprefix("sha1:"), int(head.get("x-payload-length", -1))
                if kind == "revisit":
                    digest, size = said, n
                else:
                    digest, size = base64.b32encode(hashlib.sha1(payload).digest()).decode(), len(payload)
                out.append((_page(head.get("warc-record-id")), head.get("warc-target-uri"), head.get("warc-date"), kind, _page(head.get("warc-refers-to")), digest, size, digest == said and n in (-1, size), file, offset))
        yield pa.RecordBatch.from_pylist([dict(zip(FIELDS, x, strict=True)) for x in out], schema=ARROW)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """The captures of all gzip archives under ``path``, in the columns of CAPTURE.

    A gzip file is never split, so one task sees the pieces of a file in order; payloads may hold
    anything, the record mark included.
    """
    raw = spark.read.option("lineSep", MARK).text(path).select(F.col("value").cast("binary").alias("value"), F.col("_metadata.file_path").alias("file"))
    return map_batches(raw, _captures, CAPTURE)


class LoserTree:
    """k-way merge of sorted runs: each inner node holds the loser of its match, the winner is at the top."""

    def __init__(self, runs: Iterable[Iterator], key):
        self.key, self.runs, self.heads = key, [], []
        self.load(runs)

    def load(self, more: Iterable[Iterator]) -> None:
        """Take in further runs and leave out those that have ended; all matches are played anew."""
        live = [i for i, head in enumerate(self.heads) if head is not None]
        self.runs, self.heads = [self.runs[i] for i in live], [self.heads[i] for i in live]
        for run in more:
            self.runs.append(run)
            self.heads.append(next(run, None))
        self.k = len(self.runs)
        self.losers = [-1] * max(1, self.k)
        for i in range(self.k):
            self._play(i)

    def _beats(self, a: int, b: int) -> bool:
        """An ended run loses; equal keys go by the number of the run."""
        x, y = self.heads[a], self.heads[b]
        if x is None or y is None:
            return y is None and (x is not None or a < b)
        kx, ky = self.key(x), self.key(y)
        return (kx, a) < (ky, b)

    def _play(self, i: int) -> None:
        node = (i + self.k) // 2
        while node > 0:
            if self.losers[node] == -1:
                self.losers[node] = i
                return
            if self._beats(self.losers[node], i):
                i, self.losers[node] = self.losers[node], i
            node //= 2
        self.losers[0] = i

    def peek(self):
        """The least head of all runs, or None after the last."""
        return self.heads[self.losers[0]] if self.k else None

    def pop(self) -> None:
        """Take the least head off its run."""
        i = self.losers[0]
        self.heads[i] = next(self.runs[i], None)
        node = (i + self.k) // 2
        while node > 0:
            if self._beats(self.losers[node], i):
                i, self.losers[node] = self.losers[node], i
            node //= 2
        self.losers[0] = i

    def __iter__(self):
        while (head := self.peek()) is not None:
            yield head
            self.pop()


KEY = ("url_key", "date", "page_id")
BLOCK = "range int, first_url string, first_date string, first_page long, run long, rank long, captures binary"


def _keys(batch: pa.RecordBatch) -> list[tuple]:
    """Keys that compare as captures are ordered: no date first, no page last."""
    return [(a, b or "", c is None, c or 0) for a, b, c in zip(*[batch.column(k).to_pylist() for k in KEY], strict=True)]


def _cut(batches: Iterator[pa.RecordBatch], splits: list[tuple], most: int) -> Iterator[pa.RecordBatch]:
    """Blocks of sorted runs: up to ``most`` captures of one run and one key range, as they lie."""
    for batch in batches:
        if not batch.num_rows:
            continue
        keys, runs = _keys(batch), batch.column("run").to_numpy()
        edge = {0, batch.num_rows, *(np.flatnonzero(runs[1:] != runs[:-1]) + 1).tolist()}
        ordered = sorted(edge)
        for a, b in zip(ordered, ordered[1:], strict=False):
            at = bisect.bisect_right(splits, keys[a])
            edge.update(bisect.bisect_left(keys, x, a, b) for x in splits[at : bisect.bisect_right(splits, keys[b - 1])])
        ordered = sorted(edge)
        rows = []
        for a, b in zip(ordered, ordered[1:], strict=False):
            for at in range(a, b, most):
                part = batch.slice(at, min(most, b - at))
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, part.schema) as out:
                    out.write_batch(part)
                first = [part.column(k)[0].as_py() for k in (*KEY, "run", "rank")]
                rows.append((bisect.bisect_right(splits, keys[at]), *first, sink.getvalue().to_pybytes()))
        kinds = [pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], [x.split()[0] for x in BLOCK.split(", ")])


def _merged(batches: Iterator[pa.RecordBatch], names: list[str], most_rows: int = 10_000) -> Iterator[pa.RecordBatch]:
    """Merge the blocks of one key range, which come in the order of their first keys.

    A block is read in when the merge reaches its first key, with some that follow it, so only blocks that
    overlap are held.
    """

    def blocks() -> Iterator[tuple[tuple, pa.RecordBatch]]:
        for batch in batches:
            for raw in batch.column("captures"):
                block = pa.ipc.open_stream(raw.as_py()).read_next_batch()
                yield _keys(block), block

    def run(keys: list[tuple], block: pa.RecordBatch) -> Iterator[tuple]:
        return ((key, block, i) for i, key in enumerate(keys))

    def taken(rows: list[tuple]) -> pa.RecordBatch:
        held = {id(block): block for _, block, _ in rows}
        start, at = {}, 0
        for name, block in held.items():
            start[name], at = at, at + block.num_rows
        whole = pa.Table.from_batches(list(held.values())).select(names)
        return whole.take(pa.array([start[id(block)] + i for _, block, i in rows])).combine_chunks().to_batches()[0]

    coming = blocks()
    ahead, tree, out = next(coming, None), LoserTree([], lambda x: x[0]), []
    while ahead is not None or tree.peek() is not None:
        while ahead is not None and (tree.peek() is None or ahead[0][0] <= tree.peek()[0]):
            more = []
            while ahead is not None and len(more) < max(16, tree.k // 4):
                more.append(run(*ahead))
                ahead = next(coming, None)
            tree.load(more)
        out.append(tree.peek())
        tree.pop()
        if len(out) == most_rows:
            yield taken(out)
            out = []
    if out:
        yield taken(out)


def merge_index(captures: DataFrame, rules: ArchiveRules | None = None) -> DataFrame:
    """The captures in global order of url_key, date and page_id: partitions follow the ranges, rows the merge.

    Runs are sorted where they are read and stay as they are: they are cut at evenly spaced keys of theirs, some
    twenty a range of which reach the driver, and merged.  Equal keys of many captures are cut by date and
    page, so a hot address is no hot partition.  An empty table gives an empty index.
    """
    rules = rules or ArchiveRules()
    order = ["url_key", F.col("date").asc_nulls_first(), F.col("page_id").asc_nulls_last()]
    runs = captures.withColumn("url_key", url_key(F.col("target"))).sortWithinPartitions(*order, "file", "offset")
    runs = runs.withColumn("_at", F.monotonically_increasing_id())
    runs = store(runs.withColumns({"run": F.shiftright("_at", 33), "rank": F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))}).drop("_at"), "warc-runs")
    count = runs.count()
    ranges = max(runs.sparkSession.sparkContext.defaultParallelism, -(-count // rules.captures_per_merge))
    step = max(1, count // (20 * ranges))
    sample = runs.where(F.col("rank") % step == 0).select(*KEY).toArrow()
    keys = sorted(x for batch in sample.to_batches() for x in _keys(batch))
    splits = sorted({keys[len(keys) * i // ranges] for i in range(1, ranges)}) if keys else []
    names = [*FIELDS, "url_key"]
    blocks = map_batches(runs.select(*names, "run", "rank"), partial(_cut, splits=splits, most=rules.captures_per_block), BLOCK)
    met = blocks.repartitionById(len(splits) + 1, "range")
    met = met.sortWithinPartitions("first_url", F.col("first_date").asc_nulls_first(), F.col("first_page").asc_nulls_last(), "run", "rank")
    return map_batches(met, partial(_merged, names=names), f"{CAPTURE}, url_key string")


def archive_pages(pages: DataFrame, rules: ArchiveRules | None = None) -> DataFrame:
    """Write the pages as archives in the shared folder, read them back, and return the merged index.

    Columns: those of CAPTURE and url_key.  A null html is an empty payload, a null url has no target, a null page_id
    ranks last and is no response to others' revisits where one has an id; repeated rows are records of their own;
    very long payloads are records like any other; an empty table gives an empty index; other columns are ignored.
    """
    spark = pages.sparkSession
    path = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write_archives(pages, path, rules)
    return merge_index(read_archives(spark, path), rules)
