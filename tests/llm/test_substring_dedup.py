"""op3 against brute force: transforms, pieces, and whole tables."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridweave.llm import bwt_merge, substring_scan
from gridweave.llm.substring_dedup import SubstringRules, _repeats_by_side, _union, _united, dedup_substrings

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def brute(rows):
    """(doc_id, n_bytes, n_removed, n_spans, digest) of rows in order."""
    seen, out = set(), []
    for i, text in rows:
        raw, mark = (text or "").encode(), bytearray(len((text or "").encode()))
        for s in range(len(raw) - 99):
            w = raw[s : s + 100]
            if w in seen:
                mark[s : s + 100] = b"\1" * 100
            seen.add(w)
        spans = sum(mark[k] and not (k and mark[k - 1]) for k in range(len(mark)))
        out.append((i, len(raw), sum(mark), spans, hashlib.sha256(bytes(b for b, m in zip(raw, mark) if not m)).hexdigest()))
    return Counter(out)


def got(frame, rules=None):
    return Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in dedup_substrings(frame, rules).collect())


@pytest.mark.parametrize("shard", [400, 3000, 1 << 20])
def test_merged_transforms_find_all_repeats(shard):
    rng = random.Random(shard)
    base = bytes(rng.choice(b"abcd ") for _ in range(600))
    strings = []
    for _ in range(60):
        a = rng.randint(0, 400)
        s = bytearray(base[a : a + rng.randint(100, 180)])
        if rng.random() < 0.6:
            s[rng.randrange(len(s))] = rng.randrange(256)
        strings.append(bytes(s))
    strings = list(dict.fromkeys([*strings, bytes(130), b"\xff" * 140]))
    text, order, block = bwt_merge.repeated_intervals(strings, shard)
    have, want = {}, {}
    for p, k in zip(order.tolist(), block.tolist(), strict=True):
        i, off = int(text.owner[p]), int(p - text.start[text.owner[p]])
        if len(strings[i]) - off >= 100:
            have.setdefault(k, set()).add((i, off))
    for i, s in enumerate(strings):
        for off in range(len(s) - 99):
            want.setdefault(s[off : off + 100], set()).add((i, off))
    assert sorted(map(sorted, have.values())) == sorted(map(sorted, want.values()))


def test_merge_gives_common_prefixes():
    text = bwt_merge.lay([b"banana" * 30, b"bandana" * 30])
    packed = text.grams(bwt_merge.PACK)
    ahead = packed >> (9 * (bwt_merge.PACK - bwt_merge.STEP))
    before = ahead[text.shift(np.arange(len(ahead)), -bwt_merge.STEP)]
    shards = [bwt_merge.Shard(o := bwt_merge.sort_rotations(text, i, i + 1, packed), before[o]) for i in range(2)]
    one, shared = bwt_merge.merge(*shards)
    ring = lambda p: bytes(int(text.chars[text.shift(np.array([p]), j)[0]]) & 255 for j in range(100))
    rings = [ring(p) for p in one.order.tolist()]
    for i in range(1, len(rings)):
        same = next((j for j in range(100) if rings[i][j] != rings[i - 1][j]), 100)
        assert shared[i] == min(100, same // bwt_merge.STEP * bwt_merge.STEP)


@pytest.mark.parametrize("limit", [400, 1 << 18])
def test_equal_windows_have_equal_anchors(limit):
    rng = random.Random(5)
    part = bytes(rng.choice(b"abc") for _ in range(350))
    texts = [bytes(rng.choice(b"abc") for _ in range(rng.randint(0, 900))) + part + bytes(rng.choice(b"xyz") for _ in range(rng.randint(0, 99))) for _ in range(12)] + [b"q" * 1000, b"", b"z" * 99, part]
    windows, where = set(), {}
    for num, off, data, edges in substring_scan.blocks_of(texts, limit):
        text, lo, n, rel, anchor, content, _ = substring_scan.scan_block(data, edges, np.zeros(0, np.uint64))
        for i, a, k, r, h, c in zip(num[text].tolist(), (lo + off[text]).tolist(), n.tolist(), rel.tolist(), anchor.tolist(), content.tolist(), strict=True):
            assert where.setdefault((h, c), (texts[i][a : a + k + 99], r)) == (texts[i][a : a + k + 99], r)
            for s in range(a, a + k):
                assert (i, s) not in windows
                windows.add((i, s))
                assert where.setdefault(texts[i][s : s + 100], (h, a + r - s)) == (h, a + r - s)
    assert windows == {(i, s) for i, t in enumerate(texts) for s in range(len(t) - 99)}


def test_hot_anchors_are_given_by_window():
    data = np.frombuffer(b"abcdefghij" * 30, np.uint8)
    edges = np.array([0, len(data)])
    plain = substring_scan.scan_block(data, edges, np.zeros(0, np.uint64))
    hot = substring_scan.scan_block(data, edges, np.unique(plain[4]))
    assert plain[2].sum() == len(hot[2]) == 201 and (hot[2] == 1).all() and len(np.unique(hot[4])) == 10


def test_unions():
    row, lo, n = _united(np.array([2, 1, 1, 1]), np.array([5, 300, 0, 50]), np.array([1, 1, 1, 200]))
    assert (row.tolist(), lo.tolist(), n.tolist()) == ([1, 2], [0, 5], [301, 1])
    assert _union([{"lo": 0, "n": 1}, {"lo": 100, "n": 1}, {"lo": 201, "n": 1}]) == [(0, 200), (201, 301)]
    assert _union(None) == []


def test_by_side_equals_whole_transforms():
    from gridweave.llm.substring_dedup import _repeats

    rng = random.Random(9)
    middle = bytes(rng.choice(b"abcd") for _ in range(32))
    sides = [bytes(rng.choice(b"ab") for _ in range(60)) for _ in range(4)]
    strings = list({rng.choice(sides) + middle + rng.choice(sides) + bytes([i % 256]) for i in range(40)})
    row, lo, rel = np.arange(len(strings)), np.zeros(len(strings), np.int64), np.full(len(strings), 60)
    one, two = _repeats(row, lo, strings), _repeats_by_side(row, lo, rel, strings)
    common = lambda x: {(r, a) for r, a in zip(x[0].tolist(), x[1].tolist(), strict=True) if 0 <= 60 - a and a + 100 >= 92}  # noqa: E731  windows that hold the anchor
    assert common(one) == common(two) and common(two)


def test_op3_on_the_smallest_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.orderBy("doc_id").collect()]
    want = brute(rows)
    frame = docs.withColumns({"row": F.lit("x"), "lo": F.lit(1), "anchor": F.lit(2)})
    assert got(frame) == want
    assert sum(k[2] > 0 for k in want) > 5
    assert got(frame.repartition(7), SubstringRules(hot_pieces=64, hot_sample=1, block_chars=2000)) == want
    assert got(frame.repartition(7), SubstringRules(hot_pieces=2, hot_sample=1, hot_parts=3)) == want
    assert got(frame, SubstringRules(most_pieces=1, block_chars=1)) == want


def test_op3_odd_rows(spark):
    rng = random.Random(4)
    word = lambda n: "".join(rng.choice("abcdefgh é") for _ in range(n))
    passage, edge = word(260), word(101)
    rows = [(1, None), (2, ""), (3, "x" * 99), (4, "x" * 100), (5, "x" * 250), (6, passage), (7, word(30) + passage + word(40)), (8, passage[:50] + "!" + passage[51:]), (9, "ab" * 5000), (10, edge), (11, word(5) + edge + word(7)), (12, passage + passage)]
    rows += [(100 + i, word(rng.randint(0, 80)) + passage[rng.randint(0, 60) : rng.randint(180, 260)] + word(rng.randint(0, 80))) for i in range(60)]
    rows += [(300, word(400_000)), (301, rows[5][1] + word(300))]
    frame = spark.createDataFrame([(i, t, None, None, 0) for i, t in rows], DOCS)
    assert got(frame.repartition(6)) == brute(rows)
    twice = [(1, passage), (1, passage), (1, "b" + passage), (None, passage), (2, passage)]
    order = sorted(twice, key=lambda x: (x[0] is None, x[0] or 0, x[1]))
    assert got(spark.createDataFrame([(i, t, None, None, 0) for i, t in twice], DOCS)) == brute(order)
    assert dedup_substrings(spark.createDataFrame([], DOCS)).count() == 0


def test_op3_equal_hashes_of_other_bytes(monkeypatch):
    """Within a batch hashes only propose: with all content hashes equal, only equal bytes are covered."""
    import pyarrow as pa

    from gridweave.llm import substring_dedup as sd

    real = sd.scan_block
    monkeypatch.setattr(sd, "scan_block", lambda *a: (*(x := real(*a))[:5], np.zeros_like(x[5]), x[6]))
    rng = random.Random(6)
    passage = "".join(rng.choice("abcd ") for _ in range(400))
    texts = [passage, passage[:200] + "!" + passage[201:], passage]
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2, 3], pa.int64()), pa.array(texts)], ["row", "text"])
    (out,) = sd._pieces(iter([batch]), np.zeros(0, np.uint64), 1)
    covered = [(r["row"], r["lo"], r["lo"] + r["n"] + 99) for r in out.to_pylist() if r["rel"] == sd.COVER]
    assert (3, 0, 400) in covered and covered
    for row, a, b in covered:
        assert texts[row - 1][a:b] in texts[0] or row == 3
