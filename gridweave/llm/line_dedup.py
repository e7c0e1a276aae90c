"""Cross-site line removal: HyperLogLog sketches of the sites of each line, exact counts near the threshold.

A line is known by 128 bits of hash.  Sketches merge in the partial aggregate, so a line of a third of
all documents reaches its reducer as one row a task; only lines whose estimate is too near the
threshold to trust are counted again, exactly.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import map_batches, store

BLANKS = " \t\n\x0b\x0c\r"
EDGES = r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$"
SECOND = 7


@dataclass(frozen=True)
class LineRules:
    """When a line counts as boilerplate, and what is kept of it."""

    min_sites: int = 10
    log_k: int = 12
    #: Standard errors around the threshold within which a sketch is not trusted.
    doubt: float = 6.0
    #: Keep a boilerplate line where it stands first (smallest doc_id, then line number), so that a text
    #: copied to many sites survives once; False removes it everywhere.
    keep_first: bool = True
    #: Up to so many boilerplate lines go to the executors by broadcast; more are joined.
    broadcast_lines: int = 200_000


def _keyed(docs: DataFrame) -> DataFrame:
    """doc_id, site, line number and the line's two hashes, for every line that is not blank; a null site is a site."""
    site = F.coalesce(F.concat(F.lit("1"), F.col("source").cast("string")), F.lit("0"))
    lines = docs.select("doc_id", site.alias("site"), F.posexplode(F.split(F.col("text"), "\n")).alias("at", "line"))
    lines = lines.select("doc_id", "site", "at", F.regexp_replace("line", EDGES, "").alias("line")).where("line <> ''")
    return lines.select("doc_id", "site", "at", F.xxhash64("line").alias("k1"), F.xxhash64(F.lit(SECOND), "line").alias("k2"))


def boilerplate_lines(docs: DataFrame, rules: LineRules | None = None) -> DataFrame:
    """k1, k2, doc_id and at (the first place) of every line that stands on ``min_sites`` sites or more."""
    rules = rules or LineRules()
    t, error = rules.min_sites, rules.doubt * 1.04 / 2 ** (rules.log_k / 2)
    keyed = _keyed(docs)
    spread = keyed.groupBy("k1", "k2").agg(F.hll_sketch_agg("site", rules.log_k).alias("sites"), F.count(F.lit(1)).alias("n"), F.min(F.struct("doc_id", "at")).alias("first"))
    spread = spread.where(F.col("n") >= t).select("k1", "k2", F.hll_sketch_estimate("sites").alias("sites"), "first.doc_id", "first.at")
    spread = store(spread.where(F.col("sites") >= np.floor(t * (1 - error))), "line-spread")
    sure = spread.where(F.col("sites") > np.ceil(t * (1 + error)))
    near = spread.where(F.col("sites") <= np.ceil(t * (1 + error)))
    keys, doubtful = near.select("k1", "k2"), near.count()
    if not doubtful:  # no second pass over the lines
        return sure.select("k1", "k2", "doc_id", "at")
    if doubtful <= rules.broadcast_lines:
        keys = F.broadcast(keys)
    exact = keyed.join(keys, ["k1", "k2"]).groupBy("k1", "k2").agg(F.countDistinct("site").alias("exact")).where(F.col("exact") >= t)
    held = near.join(exact, ["k1", "k2"], "left_semi")
    return store(sure.unionByName(held).select("k1", "k2", "doc_id", "at"), "line-boilerplate")


class _Table:
    """Boilerplate lines on an executor: sorted hashes and first places."""

    def __init__(self, rows: pa.Table, seed: int, keep_first: bool):
        first, second = (rows.column(i).to_numpy().astype(np.int64).view(np.uint64) for i in (0, 1))
        self.seed, self.keep_first = seed, keep_first
        self.places = dict(zip(zip(first.tolist(), second.tolist(), strict=True), zip(rows.column(2).to_pylist(), rows.column(3).to_pylist(), strict=True), strict=True))
        self.some = set(first.tolist())

    def cut(self, doc_id, text: str) -> tuple[int, list[int], str]:
        """Lines that are not blank, numbers of those removed, and the rest of the text."""
        lines = text.split("\n")
        n, gone = 0, []
        for i, line in enumerate(lines):
            if not (bare := line.strip(BLANKS)):
                continue
            n += 1
            raw = bare.encode("utf-8", "surrogatepass")
            if (k1 := xxhash.xxh64_intdigest(raw, 42)) in self.some:
                place = self.places.get((k1, xxhash.xxh64_intdigest(raw, self.seed)))
                if place is not None and not (self.keep_first and place == (doc_id, i)):
                    gone.append(i)
        if gone:
            out = set(gone)
            text = "\n".join(x for i, x in enumerate(lines) if i not in out)
        return n, gone, text


def _remover(docs: DataFrame, lines: DataFrame, rules: LineRules) -> _Table | None:
    """The broadcast table, or None where there are too many lines for one."""
    if lines.count() > rules.broadcast_lines:
        return None
    seed = docs.sparkSession.range(1).select(F.xxhash64(F.lit(SECOND))).first()[0] % (1 << 64)
    return _Table(lines.select("k1", "k2", "doc_id", "at").toArrow(), seed, rules.keep_first)


def _joined(docs: DataFrame, lines: DataFrame, rules: LineRules) -> DataFrame:
    """The way beyond the broadcast bound: docs with _gridweave_n (lines), _gridweave_gone (numbers of lines to remove)."""
    rows = store(docs.withColumn("_gridweave_row", F.expr("uuid()")), "line-rows")
    site = _keyed(rows.select(F.struct("_gridweave_row", "doc_id").alias("doc_id"), F.lit(None).alias("source"), "text"))
    found = site.join(lines.select("k1", "k2", F.col("doc_id").alias("first_doc"), F.col("at").alias("first_at")), ["k1", "k2"], "left")
    place = F.col("first_at").isNotNull()
    if rules.keep_first:
        place = place & ~(F.col("doc_id.doc_id").eqNullSafe(F.col("first_doc")) & (F.col("at") == F.col("first_at")))
    gone = found.groupBy(F.col("doc_id._gridweave_row").alias("_gridweave_row")).agg(F.count(F.lit(1)).alias("_gridweave_n"), F.collect_list(F.when(place, F.col("at"))).alias("_gridweave_gone"))
    return rows.join(gone, "_gridweave_row", "left").withColumns({"_gridweave_n": F.coalesce("_gridweave_n", F.lit(0)), "_gridweave_gone": F.coalesce("_gridweave_gone", F.array().cast("array<int>"))}).drop("_gridweave_row")


def dedup_lines(docs: DataFrame, rules: LineRules | None = None) -> DataFrame:
    """``docs`` with the cross-site lines cut from its texts; every row and column stays.

    Null text stays null and blank lines stay.  Rows that repeat a doc_id count as one place, so both
    keep a first line; a null source is a site of its own; texts of any length are cut whole.  An empty table
    gives an empty result.
    """
    rules = rules or LineRules()
    lines = boilerplate_lines(docs.select("doc_id", "source", F.col("text").cast("string").alias("text")), rules)
    table = _remover(docs, lines, rules)
    if table is None:
        kept = F.array_join(F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains("_gridweave_gone", i)), "\n")
        return _joined(docs, lines, rules).withColumn("text", kept).select(docs.columns)
    shared = docs.sparkSession.sparkContext.broadcast(table)
    ids, place = docs.columns.index("doc_id"), docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns = list(batch.columns)
            columns[place] = pa.array([None if (t := x.as_py()) is None else shared.value.cut(i, t)[2] for i, x in zip(columns[ids].to_pylist(), columns[place], strict=True)], batch.schema.field(place).type)
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema)

    return map_batches(docs, run, docs.schema)


def line_report(docs: DataFrame, rules: LineRules | None = None) -> DataFrame:
    """One row a document: doc_id, n_lines (not blank), n_removed, removed (line numbers), kept_sha256 of the rest.

    Null text counts as empty here.
    """
    rules = rules or LineRules()
    rows = docs.select("doc_id", F.col("source").cast("string").alias("source"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    lines = boilerplate_lines(rows, rules)
    table = _remover(docs, lines, rules)
    if table is None:
        kept = F.array_join(F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains("_gridweave_gone", i)), "\n")
        return _joined(rows, lines, rules).select("doc_id", F.col("_gridweave_n").alias("n_lines"), F.size("_gridweave_gone").cast("long").alias("n_removed"), F.array_sort("_gridweave_gone").alias("removed"), F.sha2(kept, 256).alias("kept_sha256"))
    shared = docs.sparkSession.sparkContext.broadcast(table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [shared.value.cut(i, t.as_py()) for i, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True)]
            digests = [hashlib.sha256(x[2].encode("utf-8", "surrogatepass")).hexdigest() for x in out]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x[0] for x in out], pa.int64()), pa.array([len(x[1]) for x in out], pa.int64()), pa.array([x[1] for x in out], pa.list_(pa.int32())), pa.array(digests, pa.string())], ["doc_id", "n_lines", "n_removed", "removed", "kept_sha256"])

    kind = rows.schema["doc_id"].dataType.simpleString()
    return map_batches(rows.select("doc_id", "text"), run, f"doc_id {kind}, n_lines long, n_removed long, removed array<int>, kept_sha256 string")
