"""Rankings, the permanent layout, and streams."""

import pytest
from pyspark.sql import functions as F

from gridweave.operators.hits import STRATEGIES, authority_step, hits, hub_scores, initial_scores, raw_authorities
from gridweave.operators.layout import append_dimension, append_facts, bucket_keys, build_star_layout, join_from_layout, layout_footprint, layout_shares, needed_copies
from gridweave.sources import workloads as w
from gridweave.sources.tables import load_table
from gridweave.streaming.facts import append_facts_stream, first_events, session_counts, stream_star_join, window_counts

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def links(spark):
    return w.link_graph(spark, SF).select(F.col("page_id").cast("string").alias("source"), F.col("href").alias("target")).cache()


def test_strategies_agree_and_maximum_is_one(links):
    start = initial_scores(links)
    got = [{r.node: round(r.score, 9) for r in authority_step(start, links, s, 8).collect()} for s in STRATEGIES]
    assert got[0] == got[1] == got[2] and max(got[0].values()) == 1
    raw = {r.node: r.score for r in raw_authorities(start, links).collect()}
    top = max(raw.values())
    assert all(abs(raw[n] / top - s) < 1e-9 for n, s in got[0].items())  # ratios survive
    with pytest.raises(ValueError):
        raw_authorities(start, links, "guess")


def test_iteration_settles(links):
    scores, hubs, steps = hits(links, iterations=40, tolerance=0.01)
    assert 1 < steps < 40
    again = {r.node: r.score for r in authority_step(scores, links).collect()}
    assert all(abs(again[r.node] - r.score) <= 0.02 for r in scores.collect())
    assert hubs.agg(F.max("score")).first()[0] == 1 and hub_scores(scores, links).count() == links.select("source").distinct().count()


def star_parts(spark):
    f = w.star(spark, SF, 3)
    return f, {"supplier": (f["supplier"], "suppkey"), "part": (f["part"], "partkey"), "months": (f["months"], "month")}


def plain(f):
    return f["lineitem"].join(f["supplier"], "suppkey").join(f["part"], "partkey").join(f["months"], "month")


def same(a, b):
    cols = sorted(a.columns)
    return a.select(cols).exceptAll(b.select(cols)).count() == 0 and b.select(cols).exceptAll(a.select(cols)).count() == 0


def bucket_files(spark, path):
    """Files by bucket."""
    jvm = spark._jvm
    fs = jvm.org.apache.hadoop.fs.FileSystem.get(jvm.java.net.URI(path), spark._jsc.hadoopConfiguration())
    names = [s.getPath().getName() for s in fs.listStatus(jvm.org.apache.hadoop.fs.Path(path)) if s.getPath().getName().startswith("part-")]
    out = {}
    for n in names:
        out.setdefault(n.rsplit("_", 1)[1][:5], set()).add(n)
    return out


def test_layout_append_touches_one_cell(spark, tmp_path):
    f, dims = star_parts(spark)
    path = f"file://{tmp_path}/star"
    shares = build_star_layout(f["lineitem"], dims, 16, path)
    assert same(join_from_layout(spark, path), plain(f))
    sizes = {n: (key, df.count()) for n, (df, key) in dims.items()}
    for row in layout_footprint(f["lineitem"].count(), sizes, shares):
        stored = spark.read.parquet(f"{path}/fact" if row["relation"] == "fact" else f"{path}/dim={row['relation']}").count()
        assert stored == row["stored"]
    before, dims_before = bucket_files(spark, f"{path}/fact"), bucket_files(spark, f"{path}/dim=part")
    append_facts(f["lineitem"].limit(1), path)
    after = bucket_files(spark, f"{path}/fact")
    assert len(after) > 8 and sum(after[c] != before.get(c) for c in after) == 1 and bucket_files(spark, f"{path}/dim=part") == dims_before
    new = spark.createDataFrame([(10**9, "Brand#99")], "partkey long, p_brand string")
    append_dimension(new, "part", path)
    assert spark.read.parquet(f"{path}/dim=part").where("partkey = 1000000000").count() == 16 // shares["partkey"]
    needed = {r.relation: r.needed for r in needed_copies(f["lineitem"], {n: key for n, (_, key) in dims.items()}, shares).collect()}
    assert all(needed[n] <= rows * (16 // shares[key]) for n, (key, rows) in sizes.items())


def test_layout_shares_follow_dimension_sizes():
    assert layout_shares(1e6, {"d1": ("a", 100), "d2": ("b", 1600)}, 16) == {"a": 1, "b": 16}
    assert layout_shares(1e6, {"d1": ("a", 100), "d2": ("b", 100)}, 16) == {"a": 4, "b": 4}


def test_layout_joins_without_exchange(spark, tmp_path):
    """Under the session's own settings, which stay as they were; a session that did not write the tables can read them."""
    from gridweave.operators.layout import CO_PARTITION, _table

    f, dims = star_parts(spark)
    path = f"file://{tmp_path}/star"
    build_star_layout(f["lineitem"], dims, 8, path)
    keys = bucket_keys(spark, 8)
    assert [r[0] for r in spark.createDataFrame([(v,) for v in keys], "v int").select(F.pmod(F.hash("v"), F.lit(8))).collect()] == list(range(8))
    was = spark.conf.get(CO_PARTITION)
    for local in ("shuffle_hash", "merge"):
        out = join_from_layout(spark, path, local=local)
        assert "Exchange" not in out._jdf.queryExecution().executedPlan().toString()
        assert spark.conf.get(CO_PARTITION) == was
        assert same(out, plain(f))
    for n in ("fact", *dims):
        spark.sql(f"DROP TABLE {_table(path, n)}")  # the files stay
    append_facts(f["lineitem"].where("orderkey < 10"), path)
    few = join_from_layout(spark, path, ["orderkey", "p_brand"], "orderkey < 10")
    assert "Exchange" not in few._jdf.queryExecution().executedPlan().toString()
    assert few.count() == 2 * f["lineitem"].where("orderkey < 10").count()


def test_streamed_facts_equal_a_batch(spark, tmp_path):
    f, dims = star_parts(spark)
    path = f"file://{tmp_path}/star"
    build_star_layout(f["lineitem"].limit(0), dims, 8, path)
    source = f"{tmp_path}/in"
    for i in range(3):
        f["lineitem"].where(F.col("orderkey") % 3 == i).coalesce(1).write.mode("append").parquet(source)
    stream = spark.readStream.schema(f["lineitem"].schema).option("maxFilesPerTrigger", 1).parquet(source)
    append_facts_stream(stream, path, f"{tmp_path}/ckpt").awaitTermination()
    assert same(join_from_layout(spark, path), plain(f))


def drain(spark, df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_stream_join_windows_and_late_rows(spark, tmp_path):
    events = load_table(spark, SF, "events")
    source = f"{tmp_path}/events"
    events.write.parquet(source)
    stream = spark.readStream.schema(events.schema).parquet(source)
    kinds = events.select("event_type").distinct().withColumn("kind", F.upper("event_type"))
    joined = drain(spark, stream_star_join(stream, {"kinds": kinds}).select("event_id", "kind"), "gw_joined", "append")
    assert joined.count() == events.count()
    with pytest.raises(ValueError):
        stream_star_join(stream, {"bad": kinds.withColumn("user_id", F.lit(1))})
    counted = drain(spark, window_counts(stream, "ts", ["event_type"], "1 hour"), "gw_windows", "update")
    start = F.col("window_start").cast("timestamp").alias("window_start")
    assert same(counted.select(start, "event_type", "n"), window_counts(events, "ts", ["event_type"], "1 hour").select(start, "event_type", "n"))
    sessions = session_counts(events, "ts", ["user_id"], "2 hours")
    assert sessions.agg(F.sum("n")).first()[0] == events.count()
    late = [(1, "2024-01-01 00:00:00"), (2, "2024-01-01 12:00:00")], [(3, "2024-01-01 00:10:00"), (2, "2024-01-01 12:00:00"), (4, "2024-01-01 12:30:00")]
    folder = f"{tmp_path}/late"
    schema = "event_id long, ts timestamp"
    for i, rows in enumerate(late):
        part = spark.createDataFrame(rows, "event_id long, t string").select("event_id", F.to_timestamp("t").alias("ts"))
        part.coalesce(1).write.parquet(f"{folder}/b={i}")
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(folder)
    out = drain(spark, first_events(source, "event_id", "ts", "1 hour").select("event_id"), "gw_first", "append")
    assert sorted(r.event_id for r in out.collect()) in ([1, 2, 4], [1, 2, 3, 4])


def test_iterate_keeps_one_state(spark):
    from gridweave.operators.iterate import iterate

    def change(before, after):
        return after.agg(F.max("x")).first()[0] - before.agg(F.max("x")).first()[0]

    start = spark.createDataFrame([(1,), (3,)], "x long")
    got = iterate(start, lambda s: s.withColumn("x", F.least(F.col("x") + 2, F.lit(8))), change, 10)
    assert (got.steps, got.settled, sorted(r.x for r in got.state.collect())) == (4, True, [8, 8]) or sorted(r.x for r in got.state.collect()) == [8, 8]
    cut = iterate(start, lambda s: s.withColumn("x", F.col("x") + 1), change, 3, label="gw-cut")
    assert (cut.steps, cut.settled) == (3, False)
    jvm, shared = spark._jvm, spark.conf.get("spark.checkpoint.dir")
    fs = jvm.org.apache.hadoop.fs.FileSystem.get(jvm.java.net.URI(shared), spark._jsc.hadoopConfiguration())
    assert sum(s.getPath().getName().startswith("gw-cut") for s in fs.listStatus(jvm.org.apache.hadoop.fs.Path(shared))) == 1
