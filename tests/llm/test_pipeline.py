"""The stages of the pipeline against brute force, each on its own input, and on odd tables."""

import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gridweave.llm import language_id as lid
from gridweave.llm.line_dedup import LineRules

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
BLANKS = " \t\n\x0b\x0c\r"


def rows_of(df):
    return [(r.doc_id, r.text, r.source) for r in df.select("doc_id", "text", "source").collect()]


def language(spark, docs, rows):
    told = lid.Labeller(lid.train(lid.draw_sample(docs))).predict([t for _, t, _ in rows])
    return Counter(r for r, (lang, score) in zip(rows, told, strict=True) if lang != "und" and score >= 0.3)


def lines(spark, docs, rows):
    sites, first = defaultdict(set), {}
    for i, text, source in rows:
        for k, x in enumerate((text or "").split("\n")):
            if x := x.strip(BLANKS):
                sites[x].add(source)
                first[x] = min(first.get(x, (i, k)), (i, k))
    most = LineRules().min_sites
    gone = lambda i, k, x: len(sites.get(x, ())) >= most and first[x] != (i, k)
    return Counter((i, t and "\n".join(x for k, x in enumerate(t.split("\n")) if not gone(i, k, x.strip(BLANKS))), s) for i, t, s in rows)


def near(spark, docs, rows):
    sets = []
    for _, t, _ in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        sets.append({tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set())
    top = list(range(len(rows)))

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    by, nobody = defaultdict(list), [i for i, s in enumerate(sets) if not s]
    for i, s in enumerate(sets):
        for x in s:
            by[x].append(i)
    pairs = {(a, b) for ids in by.values() for n, a in enumerate(ids) for b in ids[n + 1 :]}
    pairs |= set(zip(nobody, nobody[1:], strict=False))
    for a, b in pairs:
        if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
            top[find(a)] = find(b)
    least = {}
    for i, (d, _, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    lost = {d for i, (d, _, _) in enumerate(rows) if d is not None and d != least[find(i)]}
    return Counter(r for r in rows if r[0] not in lost)


def benchmark(spark, docs, rows):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    of = lambda t: word.findall((t or "").translate({c: c + 32 for c in range(65, 91)}))
    windows = set()
    for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect():
        q = of(r.text)
        n = min(10, len(q))
        windows |= {tuple(q[k : k + n]) for k in range(len(q) - n + 1)} if q else set()
    sizes = {len(x) for x in windows}
    return Counter((i, t, s) for i, t, s in rows if not any(tuple(w[k : k + n]) in windows for w in [of(t)] for n in sizes for k in range(len(w) - n + 1)))


BRUTE = {"language_id": language, "line_dedup": lines, "simhash_near_dedup": near, "benchmark_decontamination": benchmark}


def odd(spark):
    real = spark.read.parquet(f"{SF}/documents.parquet")
    firsts = real.groupBy("text").agg(F.min("doc_id").alias("doc_id")).where("length(text) > 500 and instr(text, '\\n') = 0")
    plain = firsts.orderBy("doc_id").first().text
    words = plain.split()
    near_copy = " ".join([*words[:40], "other", *words[41:]])
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").first().text
    extra = [(10_000, None, "en", "src1", 0), (10_001, "12 34", "en", "src2", 0), (10_002, None, None, None, 0), (10_003, f"Some words before. {bench} And after.", "en", "src3", 0), (10_004, plain, "en", None, 0), (10_005, near_copy, "en", "src1", 0)]
    extra += [(10_006, plain, None, "src2", 0)] * 2 + [(None, "Another text of the nameless kind and more of it.", None, None, None), (10_007, "", None, None, None), (10_008, "the and of the " * 20_000, "en", "src9", 0)]
    extra += [(11_000 + i, f"Own words of text {i} that the others have not.\nAll rights to this line are common", "en", f"site{i}", 0) for i in range(12)]
    more = {"node": F.lit("x"), "key": F.lit(1), "_row": F.lit(2), "_n": F.lit(3), "size": F.lit(4), "component_id": F.lit(5), "n_hit": F.lit(6), "lang_pred": F.lit("y"), "_id": F.lit(None).cast("string")}
    return real.unionByName(spark.createDataFrame(extra, DOCS)).withColumns(more)


def test_stages_against_brute_force(spark):
    docs = odd(spark)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = rows_of(docs)
        want = BRUTE[name](spark, docs, before)
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns, name
        got = Counter(rows_of(out))
        assert got == want, name
        changed = sum((Counter(before) - got).values())
        assert changed > (10 if name == "line_dedup" else 0), name
        docs = spark.createDataFrame(out.collect(), out.schema)
    kept = {i for i, _, _ in rows_of(docs)}
    assert not kept & {10_000, 10_001, 10_002, 10_003, 10_004, 10_005, 10_006} and None in kept
    mixed = corpus_pipeline.STAGES[-1][1](spark, docs, SF).collect()
    assert Counter(r.doc_id for r in mixed) == Counter(i for i, _, _ in rows_of(docs))
    taken, target = Counter(), {}
    for r in mixed:
        assert 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
        target[r.source] = r.target
    assert all(abs(taken[s] - t) <= 1 + t / 64 for s, t in target.items())


@pytest.mark.parametrize("rows", [0, 1])
def test_stages_on_tiny_tables(spark, rows):
    """An empty table, and one row twice without a text: no stage fails, and each result is the defined one."""
    docs = odd(spark).where("doc_id = 10002").limit(rows)
    docs = spark.createDataFrame(docs.union(docs).collect(), docs.schema)
    kept = {"language_id": 0, "line_dedup": 2 * rows, "simhash_near_dedup": 2 * rows, "benchmark_decontamination": 2 * rows}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and out.count() == kept[name], name
    assert [r.taken for r in corpus_pipeline.STAGES[-1][1](spark, docs, SF).collect()] == [0] * 2 * rows


def test_run(spark):
    assert corpus_pipeline.run(spark, SF).count() > 100
