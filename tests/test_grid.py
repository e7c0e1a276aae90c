"""The grid join against the plain join: any shares, edge cases, plans, counters, variants."""

import math
import random
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from gridweave.functions.cells import base_cell, cell_of, coordinates, missing_offsets, offsets_column
from gridweave.operators.cascade import best_order, cascade_join, intermediate_sizes, left_deep_orders
from gridweave.operators.grid import bind, cell_load, count_rows, grid_join, grid_join_tagged, grid_join_with_heavy, heavy_values, join_order, plan_grid, replicate, semijoin_reduce, spec_of_frames, square_grid_join, two_way_join
from gridweave.plans.cost import cost_expression
from gridweave.plans.explain import explain_grid, multiway_sql
from gridweave.plans.planner import Process, ProcessGraph, choose_plan, k_sweep, smallest_k
from gridweave.plans.spec import spec_of
from gridweave.sources import workloads as w
from gridweave.sources.tables import load_tables, read_relation, relation, write_result

SF = "/root/testdata/sf0.001"


def bag(df):
    cols = sorted(df.columns)
    return Counter(tuple(r[c] for c in cols) for r in df.collect())


def exchanges(df) -> list[str]:
    plan = df._jdf.queryExecution().executedPlan().toString()
    return re.findall(r"(?<!Broadcast)Exchange [A-Za-z]+", plan)


@pytest.fixture(scope="module")
def chain(spark):
    return w.customer_order_line(spark, SF)


@pytest.fixture(scope="module")
def triangle(spark):
    rng = random.Random(3)
    make = lambda a, b: spark.createDataFrame([(rng.randint(0, 12), rng.randint(0, 12)) for _ in range(120)], f"{a} long, {b} long")
    return {"R": make("a", "b"), "S": make("b", "c"), "T": make("a", "c")}


def test_flagship_has_one_exchange_an_input(spark, chain):
    out = square_grid_join(chain["customer"], chain["orders"], chain["lineitem"], 4, local="merge")
    assert len(exchanges(out)) == 3
    plain = chain["customer"].join(chain["orders"], "custkey").join(chain["lineitem"], "orderkey").select(out.columns)
    assert out.exceptAll(plain).count() == 0 and plain.exceptAll(out).count() == 0
    hashed = grid_join(chain, {"custkey": 4, "orderkey": 4}, local="shuffle_hash")
    assert len(exchanges(hashed)) == 3
    grouped = out.groupBy("nationkey").count()
    assert len(exchanges(grouped)) == 4
    assert "partial_count" in grouped._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("bucket", ["xxhash64", "murmur3", "modulo"])
@pytest.mark.parametrize("shares", [{"a": 1, "b": 1, "c": 1}, {"a": 2, "b": 3, "c": 4}, {"b": 7}, {"a": 13, "c": 2}, {"a": 1, "b": 5, "c": 1}])
def test_any_shares_give_the_plain_join(triangle, shares, bucket):
    want = bag(triangle["R"].join(triangle["S"], "b").join(triangle["T"], ["a", "c"]))
    got = grid_join(triangle, shares, bucket=bucket, keep_cell=True)
    assert bag(got.drop("cell")) == want
    assert got.where((F.col("cell") < 0) | (F.col("cell") >= math.prod(shares.values()))).count() == 0


def test_variants_agree(spark, triangle):
    want = bag(triangle["R"].join(triangle["S"], "b").join(triangle["T"], ["a", "c"]))
    for local in ("auto", "merge", "shuffle_hash"):
        assert bag(grid_join(triangle, {"a": 2, "b": 2, "c": 2}, local=local)) == want
    assert bag(grid_join_tagged(triangle, {"a": 2, "b": 2, "c": 2})) == want
    assert bag(cascade_join(triangle, ["T", "R", "S"])) == want
    assert bag(grid_join(triangle, {"a": 2, "b": 2}, order=["S", "T", "R"])) == want
    assert bag(grid_join(semijoin_reduce(triangle), {"a": 2, "b": 2, "c": 2})) == want
    heavy = heavy_values(triangle["R"], "a", 11)
    assert heavy and bag(grid_join_with_heavy(triangle, 8, "a", heavy)) == want
    assert bag(grid_join_with_heavy(triangle, 8, "a", [])) == want
    unique = {n: df.distinct() for n, df in triangle.items()}
    assert bag(grid_join(triangle, {"a": 2, "b": 2}, early_distinct=True)) == bag(grid_join(unique, {"a": 2, "b": 2}))
    for n, df in triangle.items():
        df.createOrReplaceTempView(f"t_{n}")
    assert bag(multiway_sql(spark, "t_R(a, b), t_S(b, c), t_T(a, c)", 8)) == want
    with pytest.raises(ValueError):
        multiway_sql(spark, "t_R(a, b, c), t_S(b, c)", 8)


def test_edge_cases(spark):
    r = spark.createDataFrame([(1, "x"), (1, "x"), (None, "y"), (2, "z")], "k int, p string")
    s = spark.createDataFrame([(1, 10), (1, 11), (None, 12), (3, 13)], "k long, q long")
    want = Counter({(1, "x", 10): 2, (1, "x", 11): 2})
    assert bag(two_way_join(r, s, "k", 5)) == want  # int meets bigint, nulls don't meet, duplicates stay
    assert bag(grid_join({"r": r, "s": s}, {"k": 1})) == want
    assert grid_join({"r": r.limit(0), "s": s}, {"k": 4}).count() == 0
    assert grid_join({"r": r}, {"k": 4}).count() == 4  # one relation: nothing to agree with
    twin = r.withColumnRenamed("p", "q2")
    assert grid_join({"r": r, "t": twin}, {"k": 3}).count() == 5
    both = {"r": r.withColumn("j", F.lit(1)), "s": s.withColumn("j", F.lit(1))}
    assert grid_join(both, {"k": 2, "j": 2}).count() == 4
    a, b = spark.createDataFrame([(0.0,), (float("nan"),)], "v double"), spark.createDataFrame([(-0.0,), (float("nan"),)], "v double")
    assert two_way_join(a, b, "v", 7).count() == 2
    d = spark.createDataFrame([(1,), (2,)], "k int").select(F.col("k").cast("decimal(10,2)").alias("k"))
    assert two_way_join(r, d, "k", 4).count() == 3
    apart = grid_join({"x": r.select("p"), "y": s.select("q")}, {"p": 2, "q": 3})
    assert apart.count() == 16
    with pytest.raises(TypeError):
        bind({"r": r, "s": s.select(F.col("q").cast("string").alias("k"))})
    with pytest.raises(TypeError):
        bind({"r": spark.sql("select map(1, 2) as k"), "s": spark.sql("select map(1, 2) as k")})
    for bad in ({"zz": 2}, {"k": 0}, {"k": 1.5}):
        with pytest.raises(ValueError):
            grid_join({"r": r, "s": s}, bad)
    with pytest.raises(ValueError):
        grid_join({"r": r, "s": s}, {"k": 2}, local="left_outer")
    with pytest.raises(ValueError):
        grid_join({"r": r, "s": s}, {"k": 2}, order=["r"])
    with pytest.raises(ValueError):
        square_grid_join(r, s, s, 2)


def test_full_replication_becomes_a_broadcast(spark, chain):
    nation = relation(load_tables(spark, SF)["nation"], {"n_nationkey": "nationkey"}, ["n_name"])
    frames = {**chain, "nation": nation}
    out = grid_join(frames, {"custkey": 2, "orderkey": 4})
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and len(exchanges(out)) == 3
    same = grid_join(frames, {"custkey": 2, "orderkey": 4}, broadcast_full=False)
    assert bag(out) == bag(same)


def test_replication_counts_and_cells(spark, triangle):
    shares = {"a": 2, "b": 3, "c": 4}
    spec = spec_of_frames(triangle, count_rows(triangle))
    terms = cost_expression(spec, tuple(shares)).terms(shares)
    for name, df in triangle.items():
        assert replicate(df, shares).count() == terms[name]
    assert cell_load(triangle, shares).agg(F.sum("rows")).first()[0] == sum(terms.values())
    s = spark.range(1).select(F.lit(5).alias("b"), F.lit(6).alias("c"))
    assert replicate(s, {"b": 4, "c": 4}).count() == 1
    assert replicate(s.select("b"), {"b": 4, "c": 4}).count() == 4
    assert missing_offsets(["a"], shares) == sorted(2 * b + 6 * c for b in range(3) for c in range(4))
    long = s.select(F.sort_array(offsets_column(["a"], shares, literal_limit=1)).alias("o")).first()[0]
    assert long == missing_offsets(["a"], shares)
    at = s.withColumn("a", F.lit(9)).withColumn("cell", cell_of(shares, "modulo")).withColumn("x", coordinates("cell", shares)).first()
    assert (at.cell, at.x.a, at.x.b, at.x.c) == (1 + 2 * 2 + 6 * 2, 1, 2, 2)
    assert s.select(base_cell([], shares)).first()[0] == 0
    with pytest.raises(ValueError):
        cell_of(shares, "md5")


def test_equal_domains_are_dealt_independently(spark):
    rows = spark.range(2000).select(F.col("id").alias("a"), F.col("id").alias("b"))
    got = rows.withColumn("x", coordinates(cell_of({"a": 4, "b": 4}), {"a": 4, "b": 4})).groupBy("x").count().count()
    assert got == 16


def test_optimal_plan_beats_equal_shares(spark):
    frames = w.part_supplier_nation(spark, SF)
    plan = plan_grid(frames, 64)
    cost = cost_expression(plan.spec, ("part", "supp", "nation"))
    assert plan.cells == 64 and plan.shipped <= cost.evaluate({"part": 4, "supp": 4, "nation": 4})
    assert plan.shipped >= plan.real.cost * (1 - 1e-9)
    assert plan.local == "shuffle_hash" and plan_grid(frames, 64, {"ps": 1e9, "sn": 1e6, "pn": 1e9}).local == "merge"
    near = plan_grid(frames, 64, rounding="near")
    assert abs(near.cells - 64) <= 16
    assert set(count_rows(frames, "bytes")) == set(frames)
    assert "share of part" in explain_grid(plan.spec, 64) and "witness" in explain_grid(spec_of("P(A, C), Q(A, D), V(B, C), W(B, D), X(C, D)"), 64)


def test_cascade_counts(spark, triangle):
    order = ["R", "S", "T"]
    assert intermediate_sizes(triangle, order) == [triangle["R"].join(triangle["S"], "b").count()]
    best, costs = best_order(triangle, count_rows(triangle))
    assert len(costs) == 3 and costs[best] == min(costs.values())
    assert left_deep_orders({"x": ["a"], "y": ["a", "b"], "z": ["b"]}) == [("x", "y", "z"), ("y", "z", "x")]
    assert join_order({"x": ["a"], "y": ["a", "b"], "z": ["b"]}, {"x": 5, "y": 1, "z": 2}) == ["y", "z", "x"]
    four = w.path_frames(w.succession_graph(spark, SF), 4)
    between = intermediate_sizes(four, list(four))
    two = four["e1"].join(four["e2"], "v1")
    assert between == [two.count(), two.join(four["e3"], "v2").count()]


def test_process_graph():
    g = ProcessGraph([Process("a", 5), Process("b", 7), Process("c", 2, ("a", "b")), Process("d", 1, ("c",))])
    assert (g.total(), g.elapsed()) == (15, 10)
    with pytest.raises(ValueError):
        ProcessGraph([Process("a", 1, ("a",))]).elapsed()
    with pytest.raises(ValueError):
        ProcessGraph([Process("a", 1, ("zz",))])


def test_trade_off_exponents_and_choice():
    spec = spec_of("R(a, b), S(b, c), T(a, c)", [1e7] * 3)
    low, high = k_sweep(spec, [10, 10_000])
    assert math.log(high["total"] / low["total"]) / math.log(1000) == pytest.approx(1 / 3)
    assert math.log(high["elapsed"] / low["elapsed"]) / math.log(1000) == pytest.approx(-2 / 3)
    cascade = 3e7 + 1e7 * 15
    assert choose_plan(spec, 64, cascade).choice == "grid" and choose_plan(spec, 16**3 * 4, cascade).choice == "cascade"
    assert choose_plan(spec_of("R(a, b), S(b, c)", [1e7, 10]), 4, 1e7 + 10).choice == "broadcast"
    assert smallest_k(spec, 3e7) == 1 and smallest_k(spec, 1e6) > 64


def test_sources(spark, tmp_path):
    tables = load_tables(spark, SF)
    assert len(tables) == 14
    df = tables["nation"]
    for fmt in ("parquet", "orc", "json", "csv"):
        write_result(df, f"{tmp_path}/{fmt}", fmt)
        back = read_relation(spark, f"{tmp_path}/{fmt}", fmt, schema="n_nationkey int, n_name string, n_regionkey int" if fmt in ("csv", "json") else None)
        assert bag(back.select(df.columns)) == bag(df)
    with pytest.raises(ValueError):
        read_relation(spark, f"{tmp_path}/csv", "csv")
    write_result(df, f"{tmp_path}/parts", partition_by=["n_regionkey"])
    assert bag(read_relation(spark, f"{tmp_path}/parts").select(df.columns)) == bag(df)
    kept = relation(tables["orders"], {"o_orderkey": "orderkey"}, ["o_totalprice"], "o_totalprice > 100")
    assert kept.columns == ["orderkey", "o_totalprice"]
    assert "PushedFilters: [IsNotNull(o_totalprice), GreaterThan(o_totalprice" in kept._jdf.queryExecution().executedPlan().toString()


def test_filters_and_columns_reach_the_scan(spark):
    frames = w.customer_order_line(spark, SF)
    out = grid_join(frames, {"custkey": 2, "orderkey": 2}).select("custkey", "orderkey")
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint>" in plan and "PushedFilters: [IsNotNull(l_orderkey)]" in plan


def test_bucket_functions_of_the_user(spark, triangle):
    from gridweave.functions.pandas_cells import cell_by, load_skew

    shares = {"a": 3, "b": 4}
    by = {"a": lambda v: v * 7 + 1, "b": lambda v: v}
    got = triangle["R"].select("a", "b", cell_by(by, shares).alias("cell")).collect()
    assert all(r.cell == (r.a * 7 + 1) % 3 + 3 * (r.b % 4) for r in got)
    loads = cell_load(triangle, {"a": 2, "b": 2, "c": 2})
    want = loads.agg(F.max("rows") / F.avg("rows")).first()[0]
    assert loads.agg(load_skew("rows")).first()[0] == pytest.approx(want)


def test_sorted_aggregation_where_hashing_cannot(spark, triangle):
    """A buffer that is not of fixed width is aggregated by sorting, above the cells as elsewhere."""
    out = grid_join(triangle, {"a": 2, "b": 2, "c": 2}).groupBy("a").agg(F.max(F.col("b").cast("string")).alias("m"))
    assert "SortAggregate" in out._jdf.queryExecution().executedPlan().toString()
    assert out.count() > 0


def test_observed_shipment_is_the_predicted_one(spark, triangle):
    from gridweave.operators.verify import same_bag

    shares, seen = {"a": 2, "b": 3, "c": 4}, {}
    out = grid_join(triangle, shares, observe=seen)
    assert same_bag(out, cascade_join(triangle)) is True
    out.count()
    want = cost_expression(spec_of_frames(triangle, count_rows(triangle)), tuple(shares)).terms(shares)
    assert {n: o.get["rows"] for n, o in seen.items()} == want
    assert not same_bag(out, out.limit(3))
