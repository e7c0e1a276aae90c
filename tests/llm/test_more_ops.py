"""op5, op6, op7, op9 and the pipeline against brute force, round trips and held-out accuracy."""

import base64
import hashlib
import heapq
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridweave.llm import language_id as lid
from gridweave.llm.license_scan import BASE, TemplateIndex, ScanRules, scan_licenses
from gridweave.llm.line_dedup import LineRules, dedup_lines, line_report
from gridweave.llm.warc import CAPTURE, ArchiveRules, LoserTree, RecordParser, archive_pages, merge_index, url_key

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def odd_docs(spark, rows):
    return spark.createDataFrame(rows, DOCS).withColumns({"n_lines": F.lit(1), "k1": F.lit("x"), "score": F.lit("y")})


# --- licence scan


def test_op5_base_columns_against_brute_force(spark):
    texts = [r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("text").collect()]
    texts += [None, "", " . ", "CC-BY cc by; General Public License all rights reserved", "all rights all rights reserved reserved", "cc", "by cc", "x " * 50_000 + "cc by", "Released under the MIT License.", "Released under the MIT"]
    got = {r.doc_id: r for r in scan_licenses(odd_docs(spark, [(i, t, None, None, 0) for i, t in enumerate(texts)])).collect()}
    for i, t in enumerate(texts):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        at, labels = [], set()
        for phrase, label in BASE.items():
            p = phrase.split()
            found = [k for k in range(len(w) - len(p) + 1) if w[k : k + len(p)] == p] if p[0] in w else []
            at += found
            labels |= {label} if found else set()
        r = got[i]
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == (len(w), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(labels)))
        assert labels <= set(r.labels.split(",")) and 0 <= r.score <= 1
    assert got[len(texts) - 2].labels == "mit" and got[len(texts) - 1].labels == ""
    assert scan_licenses(spark.createDataFrame([], DOCS)).count() == 0


def test_op5_positions_and_key_phrases(spark):
    index = TemplateIndex([("one", "alpha beta gamma delta epsilon zeta eta theta", ["gamma delta"])])
    index.weigh({}, 10)
    ids = lambda t: np.array([index.vocab.get(x, 0) for x in t.split()], np.int64)
    rules = ScanRules()
    assert index.matches(ids("x x alpha beta gamma delta epsilon zeta eta theta"), rules) == [("one", 2, 1.0, 8)]
    assert index.matches(ids("alpha beta gamma delta epsilon zeta eta other"), rules)[0][2] == 7 / 8
    assert index.matches(ids("alpha beta other delta epsilon zeta eta theta"), rules) == []  # its key phrase is missing
    assert index.matches(ids("theta eta zeta epsilon delta gamma beta alpha"), rules) == []


def test_op5_several_licences_against_full_comparison(spark):
    """Texts of two and three notices, and notices with as many words changed as the score allows, before and after prose."""
    from gridweave.llm.decontaminate import words_of
    from gridweave.llm.license_scan import TEMPLATES

    rng, bodies = random.Random(4), [words_of(t) for _, t, _ in TEMPLATES]
    prose = " the work is copy of any use and this file in the public version "
    texts = [prose.join(x) for x in [(TEMPLATES[i][1], TEMPLATES[j][1]) for i in range(len(TEMPLATES)) for j in range(i + 1)]]
    texts += [prose.join(x[1] for x in TEMPLATES), prose.join(x[1] for x in reversed(TEMPLATES))]
    texts += [prose.join(TEMPLATES[i][1] for i in rng.sample(range(len(TEMPLATES)), 3)) for _ in range(150)]
    for body in bodies * 4:
        w = list(body)
        for k in rng.sample(range(len(w)), len(w) // 5):
            w[k] = rng.choice(["other", "license", "the"])
        texts.append(f"{TEMPLATES[rng.randrange(len(TEMPLATES))][1]} {' '.join(w)} {prose}")
    texts.append(TEMPLATES[10][1] + " Licensed under CC BY 4.0")
    got = {r.doc_id: r for r in scan_licenses(odd_docs(spark, [(i, t, None, None, 0) for i, t in enumerate(texts)])).collect()}
    for i, text in enumerate(texts):
        w = words_of(text)
        have = lambda part, phrase: f" {phrase} " in f" {' '.join(part)} "
        labels = {label for phrase, label in BASE.items() if have(w, phrase)}
        best = 1.0 if labels else 0.0
        for (label, _, keys), body in zip(TEMPLATES, bodies, strict=True):
            n = len(body)
            for s in range(-n, len(w)):
                part = w[max(0, s) : max(0, s + n)]
                same = sum(x == y for x, y in zip(w[max(0, s) : s + n], body[max(0, -s) :])) if s + n > 0 else 0
                if same / n >= 0.8 and all(have(part, p) for p in keys):
                    labels.add(label)
                    best = max(best, same / n)
        assert set(got[i].labels.split(",")) - {""} == labels, text
        assert got[i].score == pytest.approx(best)
    assert {"mit", "cc-by-4.0"} <= set(got[len(texts) - 1].labels.split(","))


def test_op5_equal_hashes_of_other_words_are_struck_out():
    """A word that is taken for another by its hash is found out before anything is told."""
    index = TemplateIndex([("one", "alpha beta gamma delta epsilon zeta eta theta", ["gamma delta"])])
    index.weigh({}, 10)
    text = "x alpha beta gamma delta epsilon zeta eta theta x general public license"
    assert index.scan(text, ScanRules())[4:] == ("gpl", "gpl,one", 1.0)
    index.words[index.vocab["gamma"]] = b"other"
    assert index.scan(text, ScanRules())[4:] == ("gpl", "gpl", 1.0)
    index.words[index.vocab["public"]] = b"other"
    assert index.scan(text, ScanRules()) == (13, 0, None, None, "", "", 0.0)


# --- archives


def test_loser_tree_merges_like_heapq():
    rng = random.Random(2)
    for _ in range(200):
        runs = [sorted((rng.randint(0, 9), i) for _ in range(rng.randint(0, 12))) for i in range(rng.randint(0, 9))]
        assert list(LoserTree([iter(r) for r in runs], lambda x: x[0])) == list(heapq.merge(*runs, key=lambda x: x[0]))


@pytest.mark.parametrize("block", [1, 7, 2000])
def test_op6_runs_are_merged_not_sorted_again(spark, block):
    """After the exchange of ranges only blocks are sorted, by their first keys; nulls, ties and repeated captures keep their order."""
    rng = random.Random(block)
    rows = [(i, f"http://h{rng.randrange(4)}.org/{rng.randrange(6)}" if rng.random() < 0.9 else None, rng.choice(["2020", "2021", None]), f"file{i % 9}", i) for i in range(900)]
    rows += [(None, "http://h1.org/1", "2020", "file1", 5), (3, "http://h1.org/1", "2020", "file1", 6), (3, "http://h1.org/1", "2020", "file1", 6)]
    frame = spark.createDataFrame([(p, u, d, "response", None, "x", 0, True, f, o) for p, u, d, f, o in rows], CAPTURE)
    merged = merge_index(frame.repartition(7), ArchiveRules(captures_per_block=block))
    plan = merged._jdf.queryExecution().executedPlan().toString()
    key = lambda r: (r.url_key, r.date or "", r.page_id is None, r.page_id or 0)
    got = merged.collect()
    assert [key(r) for r in got] == sorted(key(r) for r in got)
    assert Counter((r.page_id, r.target, r.date, r.file, r.offset) for r in got) == Counter(rows)
    assert plan.count("Exchange") == 1 and plan.count("Sort [") == 1 and "Sort [first_url" in plan


def test_parser_survives_marks_anywhere():
    payload = b"a WARC/1.1\r\nWARC-Type: fake\r\n\r\nWARC/1.WARC/1."
    record = b"WARC/1.0\r\nWARC-Type: response\r\nWARC-Target-URI: http://x/WARC/1.\r\nContent-Length: %d\r\n\r\n" % len(payload) + payload + b"\r\n\r\n"
    stream, parser, got = record * 3, RecordParser(), []
    for i, piece in enumerate(stream.split(b"WARC/1.")):
        got += list(parser.feed(piece, i == 0))
    assert [(x[0]["warc-target-uri"], x[1], x[2]) for x in got] == [("http://x/WARC/1.", payload, i * len(record)) for i in range(3)]


@pytest.mark.parametrize("least", [0, 40])
def test_op6_round_trip(spark, least):
    pages = [tuple(r) for r in spark.read.parquet(f"{SF}/pages.parquet").select("page_id", "url", "html").collect()]
    pages += [(900, None, None), (901, "http://A.example.org:8080/x y\r\nz#f", ""), (902, "u", "same " * 20), (800, "https://www.b.org", "same " * 20), (903, "q", "same " * 20), (903, "q", "same " * 20), (904, "w", "x\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\nContent-Length: 3\r\n\r\nabc"), (905, "w", "é\U0001f600\x00\n" * 9), (906, "w", "WARC/1."), (907, "v", "short"), (908, "v", "short")]
    frame = spark.createDataFrame(pages, "page_id long, url string, html string").withColumns({"digest": F.lit(1), "n": F.lit("z"), "first": F.lit(0)})
    got = archive_pages(frame.repartition(5), ArchiveRules(min_bytes=least, records_per_file=17)).collect()
    groups = defaultdict(list)
    for i, _, h in pages:
        if len((h or "").encode()) >= least:
            groups[h or ""].append(i)
    want = Counter()
    for i, _, h in pages:
        raw = (h or "").encode()
        first = min(groups[h or ""]) if len(raw) >= least else i
        want[(i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "response" if i == first else "revisit", None if i == first else first)] += 1
    assert Counter((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in got) == want
    assert all(r.intact for r in got)
    order = [(r.url_key, r.date, r.page_id) for r in got]
    assert order == sorted(order) and len({r.file for r in got}) > 3
    empty = archive_pages(frame.limit(0))
    assert empty.count() == 0


def test_url_keys(spark):
    frame = spark.createDataFrame([(u,) for u in ("http://www.Example.org/a?b=C#d", "https://u:p@m.x.net:99", None, "", "x")], "u string")
    assert [r[0] for r in frame.select(url_key(F.col("u"))).collect()] == ["org,example)/a?b=C", "net,x,m)/", "", ")/", "x)/"]
    assert merge_index is not None


# --- language


def test_op7_gradients_by_differences():
    rng = np.random.default_rng(0)
    net = lid.BiGRU(["a", "b", "c"], hidden=3, seed=1)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    ids = rng.integers(0, 257, (7, 4))
    live = np.ones((7, 4))
    live[5:, 2] = 0
    label = np.array([0, 1, 2, 1])
    run = net._run

    def exact(*a):  # states in float64 for the differences
        real, np.float32 = np.float32, np.float64
        try:
            return run(*a)
        finally:
            np.float32 = real

    net._run = exact
    _, grad = net.gradients(ids, live, label)
    for k, v in net.p.items():
        for _ in range(6):
            at = tuple(rng.integers(0, n) for n in v.shape) if not k.startswith("x") else (ids[rng.integers(0, 5), rng.integers(0, 4)], rng.integers(0, v.shape[1]))
            keep = v[at]
            v[at] = keep + 1e-5
            up = net.gradients(ids, live, label)[0]
            v[at] = keep - 1e-5
            down = net.gradients(ids, live, label)[0]
            v[at] = keep
            assert grad[k][at] == pytest.approx((up - down) / 2e-5, abs=2e-6), k


def test_op7_held_out_accuracy_and_odd_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    net = lid.train(lid.draw_sample(docs))
    odd = odd_docs(spark, [(5001, None, "en", None, 0), (5002, "", None, None, 0), (5003, "123 .. !", None, None, 0), (None, "The and of the thing", None, None, 0), (5004, "the and " * 40_000, None, None, 0)])
    got = {r.doc_id: r for r in lid.identify_languages(docs.select("doc_id", "text").union(odd.select("doc_id", "text")), net).collect()}
    assert all((got[i].lang_pred, got[i].score) == ("und", 0.0) for i in (5001, 5002, 5003)) and got[5004].lang_pred == "en" and not got[None].held_out
    known = [(got[r.doc_id], r.lang) for r in docs.collect() if r.lang]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r, _ in known)
    held = [r.lang_pred == lang for r, lang in known if r.held_out]
    assert len(held) > 100 and np.mean(held) >= 0.97
    assert all(0 <= r.score <= 1 for r in got.values())
    assert lid.identify_languages(spark.createDataFrame([], DOCS)).count() == 0
    assert {r.lang_pred for r in lid.identify_languages(odd.where("lang is null")).collect()} == {"und"}  # nothing to learn from


def test_op7_rounds_do_not_change_predictions():
    net = lid.BiGRU(["a", "b"], seed=3)
    labels = net.label_bytes("déjà vu " * 30)
    assert len(labels) == len(("déjà vu " * 30).encode()) and net.label_bytes("") == []
    plain = "deja vu " * 30  # windows fall on characters
    assert net.label_bytes(plain)[: lid.WINDOW] == net.label_bytes(plain[: lid.WINDOW])
    texts = ["abc " * 100, None, "x" * 300_000, "déjà vu", "y" * (lid.WINDOW * lid.LANES)]
    alone = [lid.Labeller(net).predict([t])[0] for t in texts]
    assert [x[0] for x in alone] == [x[0] for x in lid.Labeller(net).predict(texts)]
    assert [x[1] for x in lid.Labeller(net).predict(texts)] == pytest.approx([x[1] for x in alone], abs=1e-5)


# --- lines


def brute_lines(rows, t, keep_first):
    sites, first = defaultdict(set), {}
    split = {}
    for n, (i, text, source) in enumerate(rows):
        split[n] = [(k, x.strip(" \t\n\x0b\x0c\r"), x) for k, x in enumerate((text or "").split("\n"))]
        for k, bare, _ in split[n]:
            if bare:
                sites[bare].add(source)
                first[bare] = min(first.get(bare, (i, k)), (i, k))
    out = Counter()
    for n, (i, _, _) in enumerate(rows):
        gone = {k for k, bare, _ in split[n] if bare and len(sites[bare]) >= t and not (keep_first and first[bare] == (i, k))}
        out[(i, sum(bool(b) for _, b, _ in split[n]), len(gone), hashlib.sha256("\n".join(x for k, _, x in split[n] if k not in gone).encode()).hexdigest())] += 1
    return out


@pytest.mark.parametrize("keep_first", [True, False])
@pytest.mark.parametrize("bound", [500_000, 0])
def test_op9_against_brute_force(spark, keep_first, bound):
    real = [(r.doc_id, r.text, r.source) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    rows = real + [(1000 + i, f"own {i}\n  Cookie notice \nshared\n\n{'many' if i < 29 else 'few'}", None if i == 3 else f"site{i % 12}") for i in range(30)]
    rows += [(2000, None, "a"), (2001, "", "b"), (2002, "shared\nshared", "site1"), (2002, "shared\nshared", "site1"), (2003, "\n".join(["Cookie notice"] * 5000), "z")]
    frame = odd_docs(spark, [(i, t, None, s, 0) for i, t, s in rows])
    rules = LineRules(min_sites=9, keep_first=keep_first, broadcast_lines=bound)
    want = brute_lines(rows, 9, keep_first)
    assert Counter((r.doc_id, r.n_lines, r.n_removed, r.kept_sha256) for r in line_report(frame, rules).collect()) == want
    assert sum(n for (_, _, gone, _), n in want.items() if gone) > 20
    kept = dedup_lines(frame, rules)
    assert kept.columns == frame.columns
    assert Counter((r.doc_id, hashlib.sha256((r.text or "").encode()).hexdigest()) for r in kept.collect()) == Counter({k: v for k, v in Counter((i, h) for (i, _, _, h), n in want.items() for _ in range(n)).items()})
    assert line_report(frame.limit(0), rules).count() == 0
