"""op1, op2, op4, op8 and op10 against brute force on small tables, odd rows included."""

import hashlib
import re
from collections import Counter
from itertools import combinations

import pytest
import xxhash
from pyspark.sql import functions as F

from gridweave.llm import mixing
from gridweave.llm.components import connected_components
from gridweave.llm.decontaminate import find_benchmark_windows, remove_benchmark
from gridweave.llm.quality_rules import WORD, apply_quality_rules, beta_prior
from gridweave.llm.simhash import _search, fingerprint, near_duplicates, segments
from gridweave.llm.similar import SimilarityRules, drop_near_duplicates, may_be_similar, parity, shingle_set, similar_groups
from gridweave.llm.token_counts import count_tokens

SF = "/root/testdata/sf0.001"
ODD = [None, "", " ", "\n\n", "a", "A b", "x " * 60, "Zürich ÄÖ <|endoftext|> it's  1234\n\n don't   \U0001f600 नमस्ते", "one two three one two three", "w%d " * 5, "tab\tsep\x0bvt\x0cff\rcr", "long " * 30000, "long " * 30000, "\x1c\x1d\x85　 x", "é ẞ İ"]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    """The smallest table and odd rows, one of them twice, with a column that clashes with working names."""
    real = spark.read.parquet(f"{SF}/documents.parquet")
    odd = spark.createDataFrame([(10_000 + i, t, None, None if i % 2 else "src1", 0) for i, t in enumerate(ODD)] + [(10_000, None, None, None, 0)], SCHEMA)
    return real.unionByName(odd).withColumn("words", F.lit(1)).withColumn("fp", F.lit("x")).withColumn("key", F.lit(2)).cache()


@pytest.fixture(scope="module")
def rows(docs):
    return [(r.doc_id, r.text, r.source) for r in docs.collect()]


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_op1_against_all_pairs(spark, docs, rows):
    got = {(r.doc_id, r.fingerprint, r.component_id) for r in near_duplicates(docs).collect()}

    def own(text):
        words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
        if not words:
            return 0
        n = min(4, len(words))
        h = [xxhash.xxh64_intdigest(" ".join(words[i : i + n]).encode(), 42) for i in range(len(words) - n + 1)]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    fp = {i: own(t) for i, t, _ in rows}
    top = {i: i for i in fp}

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    for a, b in combinations(sorted(fp), 2):
        if (fp[a] ^ fp[b]).bit_count() <= 4 and find(a) != find(b):
            top[max(find(a), find(b))] = min(find(a), find(b))
    assert got == {(i, f"{fp[i]:016x}", find(i)) for i in fp}
    assert near_duplicates(empty(spark)).count() == 0


def test_op1_dense_and_chained_fingerprints(spark):
    import numpy as np

    rng = np.random.default_rng(3)
    for bits in (2, 3, 4, 5):
        m = segments(bits)
        assert len(m) == bits // 2 + 1 and sum(n for _, n in m) == 64
    fps = np.unique(np.array([0x1234 ^ sum(1 << int(b) for b in rng.choice(64, 3, replace=False)) for _ in range(400)] + list(rng.integers(0, 1 << 63, 200)), np.uint64))
    from gridweave.llm.simhash import _dealt_links, _rule, variant_index

    table = spark.createDataFrame([(int(x),) for x in fps.view(np.int64)], "fp long")
    links = _dealt_links(variant_index(table, 4), _rule(4))
    got = {r.node: r.root for r in connected_components(links).collect()}
    top = {int(x): int(x) for x in fps}

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    for a, b in combinations(list(top), 2):
        if ((a ^ b) & (1 << 64) - 1).bit_count() <= 4:
            top[max(find(a), find(b))] = min(find(a), find(b))
    groups = lambda pairs: {frozenset(k for k, v in pairs if v == r) for r in {v for _, v in pairs}}
    mask = (1 << 64) - 1
    linked = groups([(k & mask, v) for k, v in got.items()])
    assert linked == {g for g in groups([(k, find(k)) for k in top]) if len(g) > 1}


def test_components(spark):
    links = [(i, i + 1) for i in range(300)] + [(1000, 2000), (2000, 1500)] + [(5000, 5000 + i) for i in range(1, 200)]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(links, "a long, b long").repartition(8)).collect()}
    assert got == {**{i: 0 for i in range(301)}, 1000: 1000, 2000: 1000, 1500: 1000, **{5000 + i: 5000 for i in range(200)}}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_near_duplicate_drop_keeps_one(spark, docs):
    kept = drop_near_duplicates(docs)
    assert kept.columns == docs.columns
    assert kept.where("text = ''").count() + kept.where("text is null").count() + kept.where("text = ' '").count() == 2  # the least id stands twice


def test_op2_against_library(spark, docs, rows):
    from gridweave import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    library = Tokenizer.from_file(path)
    got = Counter((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in count_tokens(docs, path).collect())
    assert got == Counter((i, len((t or "").encode()), n := len(library.encode(t or "", add_special_tokens=False).ids), n > 512) for i, t, _ in rows)
    assert count_tokens(empty(spark), path).count() == 0


def test_op2_random_strings():
    import random

    from gridweave import _tokenizer_assets
    from tokenizers import Tokenizer

    from gridweave.llm.token_counts import TokenCounter, prove_whole_tokens

    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    library, counter, rng = Tokenizer.from_file(path), TokenCounter(path, list(prove_whole_tokens(path))), random.Random(5)
    pools = ["abc XYZ 019 '\n\t.,", "éàüßñ çÆ ab 's 'll", "".join(map(chr, range(0x20, 0x3000, 7))), "аб Ωλ ‐“”€ x'", "".join(map(chr, range(0, 0x250)))]
    for _ in range(3000):
        t = "".join(rng.choice(rng.choice(pools)) for _ in range(rng.randint(0, 30)))
        assert counter.count(t) == len(library.encode(t, add_special_tokens=False).ids), repr(t)


def test_op2_long_texts_are_cut_without_effect():
    """Parts of a text that only the library may cut have the tokens of the whole."""
    import random

    from gridweave import _tokenizer_assets
    from tokenizers import Tokenizer

    from gridweave.llm import token_counts as tc

    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    library, counter, rng = Tokenizer.from_file(path), tc.TokenCounter(path, list(tc.prove_whole_tokens(path))), random.Random(9)
    for _ in range(200):
        t = "".join(rng.choice(["word", " ", "  ", "\n", "\n ", "12", "'s", "नमस्ते", "\u2003", "x\t", "!", "\xa0", "한국"]) for _ in range(120))
        parts = list(tc.parts_of(t, 15))
        assert "".join(parts) == t
        assert sum(sum(counter._library(p)) for p in parts) == len(library.encode(t, add_special_tokens=False).ids)
    assert len(list(tc.parts_of("é 한국 " * 1000, 15))) == 1 and len(list(tc.parts_of("word 한국 " * 1000, 15))) > 300


def test_op4_base_columns(spark, docs, rows):
    got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in apply_quality_rules(docs).collect())

    def own(i, t):
        t = t or ""
        w = re.findall(WORD, t)
        n = len(w)
        seen = Counter(tuple(w[k : k + 3]) for k in range(n - 2))
        hit = {k + j for k in range(n - 2) if seen[tuple(w[k : k + 3])] > 1 for j in range(3)}
        lines = [x for x in t.split("\n") if re.search(WORD, x)]
        return (i, n, sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(hit), n < 50 or 100 * len(hit) > 50 * n)

    assert got == Counter(own(i, t) for i, t, _ in rows)
    assert apply_quality_rules(empty(spark)).count() == 0


def test_op4_host_verdict(spark):
    good = " ".join(f"w{i}" for i in range(80))
    bad = "### *** $$$ " * 30 + good
    many = [(i, good, None, "good", 0) for i in range(60)] + [(100 + i, bad, None, "bad", 0) for i in range(60)] + [(300, good, None, "bad", 0), (301, bad, None, "one", 0)]
    got = {r.doc_id: (r.host_rejected, r.kept) for r in apply_quality_rules(spark.createDataFrame(many, SCHEMA)).collect()}
    assert got[0] == (False, True) and got[300] == (True, False)
    a, b = beta_prior(10, 1000, 100, 10.0)
    assert abs(a / (a + b) - 0.1) < 1e-9
    from gridweave.llm.quality_rules import QualityRules

    salted = {r.doc_id: (r.host_rejected, r.kept) for r in apply_quality_rules(spark.createDataFrame(many, SCHEMA), QualityRules(broadcast_hosts=0)).collect()}
    assert salted == got


def hits(text, items):
    low = {c: c + 32 for c in range(65, 91)}
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    w = word.findall((text or "").translate(low))
    hit, met = set(), set()
    for item, t in items:
        q = word.findall((t or "").translate(low))
        n = min(10, len(q))
        for k in range(len(q) - n + 1) if q else []:
            for j in range(len(w) - n + 1):
                if w[j : j + n] == q[k : k + n]:
                    hit |= set(range(j, j + n))
                    met.add(str(item))
    return len(w), len(hit), len(met), hashlib.sha256(",".join(sorted(met)).encode()).hexdigest()


def test_op8_both_ways(spark, docs):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()][:12] + [(900, None), (901, "one TWO three"), (902, ".. !"), (903, "zürich"), (904, "ZÜRICH ß"), (905, "one two three"), (905, None)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    small = docs.where("doc_id % 4 = 0 or doc_id >= 10000").union(spark.createDataFrame([(50_000, f"before {items[3][1]} after", None, None, 0, 1, "x", 2)], docs.schema))
    small = small.where("length(text) < 20000 or text is null").cache()
    want = Counter((r.doc_id, *hits(r.text, items)) for r in small.collect())
    pick = lambda d: Counter((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256) for r in d.collect())
    assert pick(find_benchmark_windows(small, bench)) == want
    assert pick(find_benchmark_windows(small, bench, max_broadcast_bytes=0)) == want
    assert any(k[2] for k in want)
    assert find_benchmark_windows(empty(spark), bench).count() == 0
    assert find_benchmark_windows(small, bench.limit(0)).where("contaminated").count() == 0
    clean = remove_benchmark(small, bench)
    assert clean.columns == small.columns and clean.count() == sum(n for k, n in want.items() if not k[2])
    cut = remove_benchmark(small, bench, spans=True)
    assert cut.count() == small.count() and cut.where("doc_id = 50000").first().text.startswith("before ")
    assert items[3][1][:40] not in cut.where("doc_id = 50000").first().text
    pairs = lambda d: Counter((r.doc_id, r.text) for r in d.collect())
    assert pairs(remove_benchmark(small, bench, max_broadcast_bytes=0)) == pairs(clean)
    assert pairs(remove_benchmark(small, bench, spans=True, max_broadcast_bytes=0)) == pairs(cut)


def test_op8_window_set_is_small_and_verifies_words():
    """8 MiB of benchmark, nearly all words different, in under 150 MB; equal hashes of other words are no hit."""
    import pickle

    from gridweave.llm import decontaminate as d

    rng = __import__("random").Random(2)
    items = [(i, " ".join(f"{rng.randrange(10**6):x}" for _ in range(12_000))) for i in range(110)]
    assert 7 << 20 < sum(len(t) for _, t in items) < 9 << 20
    have = d.WindowSet(items, 10)
    assert len(pickle.dumps(have)) < 100 << 20
    part = " ".join(items[7][1].split()[500:515])
    hit, met = have.scan(f"before {part} after")
    assert hit.tolist() == [False] + [True] * 15 + [False] and met == {7}
    n = 10
    hashes, where, table, bits = have.windows[n]
    where[:] = (where + 5) % (len(have.first) - n)  # every hash now names other words
    assert have.scan(part)[1] == set()


def highest_quotients(weights, seats, caps):
    got = [0] * len(weights)
    for _ in range(seats):
        open_ = [i for i in range(len(weights)) if got[i] < caps[i] and weights[i] > 0]
        if not open_:
            break
        best = max(open_, key=lambda i: (weights[i] / (2 * got[i] + 1), -i))
        got[best] += 1
    return got


def filled(sizes, weights, total, caps):
    """Targets of a list of sources, the one that reaches its cap first before the others."""
    out, left, weight = [0.0] * len(sizes), float(total), float(sum(weights))
    order = sorted(range(len(sizes)), key=lambda i: caps[i] / weights[i])
    for n, i in enumerate(order):
        if caps[i] * weight > left * weights[i]:
            for j in order[n:]:
                out[j] = left * weights[j] / weight
            break
        out[i] = float(caps[i])
        left, weight = left - caps[i], weight - weights[i]
    return out


def test_op10_sources_are_planned_without_a_list(spark):
    """Targets and quotas by passes over a table of sources against a list of them: ties, caps, empty and null sources."""
    rng = __import__("random").Random(11)
    cases = [[0], [5], [20] * 200, [10**12, 3, 0, 10**12], [rng.randrange(10 ** rng.randrange(1, 8)) for _ in range(300)], [rng.randrange(1, 5) for _ in range(400)]]
    for sizes in cases:
        names = [f"s{i:04d}" for i in range(len(sizes) - 1)] + [None]
        totals = spark.createDataFrame(list(zip(names, sizes, strict=True)), "source string, n long").repartition(3)
        for share in (0.3, 1.5, 2.5) if len(sizes) < 5 else (0.3, 1.5):
            plan = mixing.MixPlan(total_share=share)
            planned, block = mixing.source_plan(totals, plan)
            got = {r.source: r for r in planned.collect()}
            weights = [float(plan.weights[i % 3]) for i in range(len(sizes))]
            caps = [2 * n for n in sizes]
            want = filled(sizes, weights, share * sum(sizes), caps)
            assert [got[s].target for s in names] == pytest.approx(want)
            assert block == mixing.block_size(min((t for t in want if t > 0), default=0), plan)
            quotas = mixing.word_quotas(want, round(sum(want)), caps, block)
            mine = [got[s].quota // block for s in names]
            assert sum(mine) == sum(quotas) // block
            # no seat's quotient is below one left out, and among equal ones the earlier sources are seated
            seated = [(t / (2 * n - 1), i) for i, (t, n) in enumerate(zip(want, mine, strict=True)) if n]
            left_out = [(t / (2 * n + 1), i) for i, (t, n) in enumerate(zip(want, mine, strict=True)) if t and n < caps[i] // block]
            if seated and left_out:
                low, high = min(seated)[0], max(left_out)[0]
                assert low >= high * (1 - 1e-13)
                if low <= high * (1 + 1e-13):
                    assert max(i for q, i in seated if q <= low * (1 + 1e-13)) <= min(i for q, i in left_out if q >= high * (1 - 1e-13))
    planned, _ = mixing.source_plan(spark.createDataFrame([], "source string, n long"), mixing.MixPlan())
    assert planned.count() == 0


def test_sainte_lague_and_targets():
    import random

    rng = random.Random(1)
    for _ in range(300):
        n = rng.randint(1, 8)
        w = [rng.random() * 10 ** rng.randint(0, 3) for _ in range(n)]
        caps = [rng.randint(0, 40) if rng.random() < 0.3 else 10**9 for _ in range(n)]
        seats = rng.randint(0, 120)
        assert mixing.sainte_lague(w, seats, caps) == highest_quotients(w, seats, caps)
    got = filled([100, 10, 100], [3, 1, 2], 315, [200, 20, 200])
    assert sum(got) == pytest.approx(315) and got[1] == 20 and got[0] == pytest.approx(177) and got[2] == pytest.approx(118)


def test_op10_whole_mix(spark, docs, rows):
    got = [r.asDict() for r in mixing.mix_sources(docs).collect()]
    size = {(i, t): len(re.findall(WORD, t or "")) for i, t, _ in rows}
    assert Counter((r["doc_id"], r["size"]) for r in got) == Counter((i, size[i, t]) for i, t, _ in rows)
    assert all(0 <= r["taken"] <= 2 * r["size"] for r in got)
    taken, target = Counter(), {}
    for r in got:
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
        assert r["target"] <= 2 * r["source_size"] + 1e-6
    block = mixing.block_size(min(target.values()), mixing.MixPlan())
    assert all(abs(taken[s] - t) <= block + t / 64 for s, t in target.items())
    assert sum(target.values()) == pytest.approx(1.5 * sum(r["size"] for r in got))
    again = [r.asDict() for r in mixing.mix_sources(docs.repartition(5)).collect()]
    key = lambda r: (r["doc_id"], r["size"], r["taken"])
    assert sorted(map(key, got)) == sorted(map(key, again))
    assert mixing.mix_sources(empty(spark)).count() == 0
    some = mixing.mix_sources(docs, mixing.MixPlan(total_share=0.4, shard_words=500, block_words=16))
    sums = some.groupBy("source").agg(F.sum("taken").alias("t"), F.first("target").alias("g"), F.countDistinct("shard").alias("k")).collect()
    assert all(abs(r.t - r.g) <= 1 + r.g / 64 for r in sums) and max(r.k for r in sums) > 4


def drawn_words(line, quota, block, seeded):
    """How often each word of a line is taken, by laying out the cells and runs of the draw one by one."""
    full, rest = divmod(quota, line)
    some = min(rest, line - rest)
    r = max(1, -(-some // block))
    mark = [0] * line
    for i in range(r):
        a, b = i * line // r, (i + 1) * line // r
        run = (i + 1) * some // r - i * some // r
        assert run <= min(block, b - a)
        at = a + (b - a - run) * seeded // 1024
        mark[at : at + run] = [1] * run
    return [full + (m if rest == some else 1 - m) for m in mark]


def test_op10_against_a_drawn_line(spark):
    """Every document's words against the laid-out draw, for small sources, whole rounds and empty documents too."""
    rng = __import__("random").Random(7)
    rows = [(i, " ".join("w" * rng.choice([0, 1, 3, 40, 200])), None, f"s{i % 5}", 0) for i in range(400)]
    rows += [(1000 + i, " ".join("w" * 20), None, f"t{i:03d}", 0) for i in range(200)]
    frame = spark.createDataFrame(rows, SCHEMA)
    for plan in (mixing.MixPlan(), mixing.MixPlan(total_share=0.3, shard_words=300), mixing.MixPlan(total_share=1.97, block_words=7, shard_words=100)):
        got = [r.asDict() for r in mixing.mix_sources(frame, plan).collect()]
        sums = {}
        for r in got:
            a = sums.setdefault(r["source"], [r["target"], 0])
            a[1] += r["taken"]
        assert all(abs(t - n) <= 1 + t / 64 for t, n in sums.values())
        order = frame.select("doc_id", F.xxhash64(F.lit(plan.seed + 1), "doc_id").alias("o")).collect()
        place = {r.doc_id: (r.o, r.doc_id) for r in order}
        start = {(r.key, r.shard): r.seeded for r in spark.createDataFrame([(f"1{s}", k) for s, k in {(r["source"], r["shard"]) for r in got}], "key string, shard int").withColumn("seeded", F.pmod(F.xxhash64(F.lit(plan.seed + 2), "key", "shard"), F.lit(1025))).collect()}
        by = {}
        for r in got:
            by.setdefault((f"1{r['source']}", r["shard"]), []).append(r)
        for key, docs in by.items():
            docs.sort(key=lambda r: place[r["doc_id"]])
            line, quota = sum(r["size"] for r in docs), sum(r["taken"] for r in docs)
            if not line:
                assert quota == 0
                continue
            words, at = drawn_words(line, quota, plan.block_words, start[key]), 0
            for r in docs:
                assert r["taken"] == sum(words[at : at + r["size"]])
                at += r["size"]
    small = [r for r in mixing.mix_sources(frame).collect() if r.source.startswith("t")]
    assert all(r.taken > 0 for r in small)
    assert mixing.block_size(5000.0, mixing.MixPlan()) == 64 and mixing.block_size(1000.0, mixing.MixPlan()) == 8 and mixing.block_size(3.0, mixing.MixPlan()) == 1
    quotas = mixing.word_quotas([10_000.0, 5_000.0, 30.0], 15_030, [20_000] * 3, 1)
    assert quotas == [10_000, 5_000, 30] == highest_quotients([10_000.0, 5_000.0, 30.0], 15_030, [20_000] * 3)


def test_search_finds_all_components():
    import numpy as np

    from gridweave.llm.simhash import _rule

    fp = np.array([0, 1, 3, 7 << 40, (7 << 40) | 1, 1 << 63], np.uint64)
    a, b = _search([fp], np.array([0]), _rule(4))
    assert len(a) == len(b) and fingerprint("") == 0


def test_similar_groups_are_the_components_of_all_pairs(spark):
    """Linked at exactly 0.8 and above, scattered changes and added passages included, and nothing below it."""
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]
    rng = __import__("random").Random(3)
    base = [t.split() for _, t in rows if 60 < len(t.split()) < 600][:80]
    for i, words in enumerate(base):
        for k, share in enumerate((0.01, 0.02, 0.03, 0.04)):
            changed = list(words)
            for _ in range(max(1, round(share * len(words)))):
                changed[rng.randrange(len(words))] = f"changed{rng.randrange(10**6)}"
            rows.append((20_000 + 10 * i + k, " ".join(changed)))
        for k, share in enumerate((0.1, 0.17, 0.24, 0.3)):
            rows.append((20_005 + 10 * i + k, " ".join(words[:9] + [f"added{rng.randrange(10**6)}" for _ in range(round(share * len(words)))] + words[9:])))
    rows += [(30_000, " ".join(f"u{i}" for i in range(12))), (30_001, " ".join(f"u{i}" for i in range(14)))]  # 8 of 10: exactly 0.8
    rows += [(30_002, " ".join(f"v{i}" for i in range(11))), (30_003, " ".join(f"v{i}" for i in range(13)))]  # 7 of 9
    rows += [(30_010 + i, " ".join([f"n{i}", *(f"near{k}" for k in range(60)), f"m{i}"])) for i in range(200)]
    shingles, by = {}, {}
    for i, t in rows:
        w = t.lower().split()
        shingles[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
        for x in shingles[i]:
            by.setdefault(x, []).append(i)
    shared = Counter(p for ids in by.values() for p in combinations(sorted(ids), 2))
    parent = {i: i for i, _ in rows}

    def top(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for (a, b), n in shared.items():
        if 5 * n >= 4 * (len(shingles[a]) + len(shingles[b]) - n):
            a, b = sorted((top(a), top(b)))
            parent[b] = a
    wordless = [i for i, s in shingles.items() if not s]
    want = {i: min(wordless) if i in wordless else top(i) for i, _ in rows}
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    assert {r.doc_id: r.component_id for r in similar_groups(frame).collect()} == want
    assert want[30_001] == 30_000 and want[30_003] == 30_003 and want[30_150] == 30_010
    assert {r.doc_id: r.component_id for r in similar_groups(frame, SimilarityRules(hot_rows=3, most_hot=40)).collect()} == want


def test_documents_below_the_similarity_stay(spark):
    """Sixty pairs of 0.70 to 0.79, by changed words and by one added passage: none may go."""
    rows, rng = [], __import__("random").Random(5)
    for i in range(60):
        words = [f"w{rng.randrange(10**7)}" for _ in range(300)]
        other = list(words)
        if i % 2:
            other[100:100] = [f"x{rng.randrange(10**7)}" for _ in range(80 + i)]
        else:
            for k in range(8 + i % 4):
                other[10 + 25 * k] = f"y{rng.randrange(10**7)}"
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(other))]
    sets = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, t in rows}
    assert all(0.66 < len(sets[2 * i] & sets[2 * i + 1]) / len(sets[2 * i] | sets[2 * i + 1]) < 0.8 for i in range(60))
    assert drop_near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).count() == len(rows)


def test_word_hashes_follow_the_words():
    """Whatever white space parts them and wherever blocks end; A-Z lower-cased only."""
    from gridweave.llm import words as module

    def word_hashes(raw):
        hashes, first, past = module.hashed_words(raw)
        assert [raw[a:b] for a, b in zip(first, past, strict=True)] == raw.split()
        return hashes

    rng = __import__("random").Random(4)
    words = ["".join(rng.choice("abcÉé1.") for _ in range(rng.randint(1, 9))) for _ in range(500)] + ["z" * 700]
    of = {w: word_hashes(w.encode())[0] for w in words}
    assert len(set(of.values())) == len(of)
    text = "".join(w + rng.choice([" ", "\n\t", "\r ", "\x0b\x0c"]) for w in words)
    assert word_hashes(text.encode()).tolist() == [of[w] for w in words]
    keep, module.BLOCK = module.BLOCK, 300
    try:
        short = word_hashes(text.encode()).tolist()
        assert short[:-1] == [of[w] for w in words[:-1]] and len(short) == len(words)
        assert short[-1] == word_hashes(("q " * 149 + "z" * 700 + " end").encode())[149]
    finally:
        module.BLOCK = keep
    assert len(word_hashes(b"")) == len(word_hashes(b" \n ")) == 0
    rules = SimilarityRules()
    assert shingle_set("A b C d E f", rules).tolist() == shingle_set("a B c\nD e  f ", rules).tolist()
    assert len(shingle_set("one two", rules)) == 1 and len(shingle_set(None, rules)) == 0


def test_parities_never_strike_out_a_similar_pair():
    import numpy as np

    rng, struck = np.random.default_rng(6), 0
    for _ in range(400):
        n, gone, new = int(rng.integers(1, 900)), int(rng.integers(0, 120)), int(rng.integers(0, 120))
        a = np.unique(rng.integers(-(1 << 63), 1 << 63, n))
        b = np.unique(np.concatenate([a[min(gone, n - 1) :], rng.integers(-(1 << 63), 1 << 63, new)]))
        both = len(np.intersect1d(a, b))
        alike = 5 * both >= 4 * (len(a) + len(b) - both)
        ok = may_be_similar(len(a), parity(a), len(b), parity(b), (4, 5))
        assert ok or not alike
        struck += not ok
    assert struck > 100
