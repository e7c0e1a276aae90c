"""What stands before and after a grid join: scans, filters, aggregates, windows, functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from gridweave.functions.cells import cell_of, coordinates, missing_offsets, offsets_column, register_replicate_cells
from gridweave.plans.cost import cost_expression
from gridweave.plans.rounding import round_exact
from gridweave.plans.solver import optimize_shares
from gridweave.queries.joins import STAR3_SQL, optimal
from gridweave.queries.shares import PSN_WHOLE_SQL, psn_spec
from gridweave.registry import query
from gridweave.sources import workloads as w
from gridweave.sources.tables import load_table, relation
from gridweave.streaming.facts import first_events, session_counts, window_counts


@query("scan_lineitem", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem")
def scan_lineitem(spark, sf_dir):
    return load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")


@query("project_orders", "SELECT o_orderkey AS orderkey, o_custkey AS custkey, o_totalprice FROM orders WHERE o_orderstatus <> 'X'")
def project_orders(spark, sf_dir):
    return relation(load_table(spark, sf_dir, "orders"), {"o_orderkey": "orderkey", "o_custkey": "custkey"}, ["o_totalprice"], "o_orderstatus <> 'X'")


@query("filter_lineitem", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_tax IS NOT NULL AND l_shipdate < TIMESTAMP '2000-01-01'")
def filter_lineitem(spark, sf_dir):
    line = load_table(spark, sf_dir, "lineitem")
    return line.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("F%") & F.col("l_tax").isNotNull() & (F.col("l_shipdate") < F.to_timestamp(F.lit("2000-01-01")))).select("l_orderkey", "l_partkey", "l_quantity")


@query("semi_customers", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def semi_customers(spark, sf_dir):
    orders = load_table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return load_table(spark, sf_dir, "customer").join(orders, "c_custkey", "left_semi").select("c_custkey")


@query("anti_customers", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F' AND o_orderpriority = '1-URGENT')")
def anti_customers(spark, sf_dir):
    """Customers without an urgent order that is filled: about half of them."""
    orders = load_table(spark, sf_dir, "orders").where("o_orderstatus = 'F' and o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"))
    return load_table(spark, sf_dir, "customer").join(orders, "c_custkey", "left_anti").select("c_custkey")


@query("cross_region_nation", "SELECT r_name, n_name FROM region, nation")
def cross_region_nation(spark, sf_dir):
    """Relations that share nothing: the grid ships each along the other's dimension, and the cells multiply."""
    f = {"region": load_table(spark, sf_dir, "region").select("r_name"), "nation": load_table(spark, sf_dir, "nation").select("n_name")}
    from gridweave.operators.grid import grid_join

    return grid_join(f, {"r_name": 2, "n_name": 4})


def _star(spark, sf_dir):
    return optimal(w.star(spark, sf_dir, 3))


@query("star_rollup", f"SELECT year, p_brand, count(*) AS n, sum(l_quantity)::BIGINT AS quantity FROM ({STAR3_SQL}) GROUP BY ROLLUP (year, p_brand)")
def star_rollup(spark, sf_dir):
    return _star(spark, sf_dir).rollup("year", "p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("star_cube", f"SELECT year, s_nationkey, count(*) AS n, count(DISTINCT partkey) AS parts FROM ({STAR3_SQL}) GROUP BY CUBE (year, s_nationkey)")
def star_cube(spark, sf_dir):
    return _star(spark, sf_dir).cube("year", "s_nationkey").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("partkey").alias("parts"))


@query("star_grouping_sets", f"SELECT year, p_brand, s_nationkey, count(*) AS n, grouping(year)::INTEGER AS no_year FROM ({STAR3_SQL}) GROUP BY GROUPING SETS ((year, p_brand), (s_nationkey), ())")
def star_grouping_sets(spark, sf_dir):
    _star(spark, sf_dir).createOrReplaceTempView("gridweave_star")
    return spark.sql("SELECT year, p_brand, s_nationkey, count(*) AS n, CAST(grouping(year) AS INT) AS no_year FROM gridweave_star GROUP BY GROUPING SETS ((year, p_brand), (s_nationkey), ())")


@query("star_having", f"SELECT p_brand, count(*) AS n, count(*) FILTER (WHERE l_quantity > 25) AS large, min(l_quantity) AS least, max(l_quantity) AS most, round(avg(l_quantity), 6) AS mean FROM ({STAR3_SQL}) GROUP BY p_brand HAVING count(*) FILTER (WHERE l_quantity > 25) * 2 > count(*) - 20")
def star_having(spark, sf_dir):
    large = F.sum(F.when(F.col("l_quantity") > 25, 1).otherwise(0))
    out = _star(spark, sf_dir).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), large.alias("large"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"), F.round(F.avg("l_quantity"), 6).alias("mean"))
    return out.where("large * 2 > n - 20")


@query("part_graph_edges", f"SELECT x, y FROM {w.PART_GRAPH_SQL}")
def part_graph_edges(spark, sf_dir):
    return w.part_graph(spark, sf_dir)


@query("succession_edges", f"SELECT x, y FROM {w.SUCCESSION_SQL}")
def succession_edges(spark, sf_dir):
    return w.succession_graph(spark, sf_dir)


@query("link_graph_edges", f"SELECT page_id, href FROM {w.LINK_GRAPH_SQL}")
def link_graph_edges(spark, sf_dir):
    return w.link_graph(spark, sf_dir)


@query("distinct_pairs", "SELECT DISTINCT l_partkey AS part, l_suppkey AS supp FROM lineitem")
def distinct_pairs(spark, sf_dir):
    return w.part_supplier_nation(spark, sf_dir)["ps"]


@query("set_operations", "(SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer WHERE c_nationkey < 12) UNION ALL (SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders)")
def set_operations(spark, sf_dir):
    placed = load_table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k"))
    customers = load_table(spark, sf_dir, "customer")
    some = customers.where("c_nationkey < 12").select(F.col("c_custkey").alias("k"))
    return placed.intersect(some).unionAll(customers.select(F.col("c_custkey").alias("k")).subtract(placed))


@query("events_props", "SELECT event_type, count(*) AS n, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM events GROUP BY event_type")
def events_props(spark, sf_dir):
    k = F.from_json("props", "k long")["k"]
    return load_table(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(k).alias("k"))


@query("month_dimension", "SELECT DISTINCT strftime(l_shipdate, '%Y-%m') AS month, CAST(year(l_shipdate) AS INTEGER) AS year, CAST(quarter(l_shipdate) AS INTEGER) AS quarter, CAST(date_diff('day', date_trunc('month', l_shipdate), date_trunc('month', l_shipdate) + INTERVAL 1 MONTH) AS INTEGER) AS days FROM lineitem")
def month_dimension(spark, sf_dir):
    day = F.trunc("l_shipdate", "month")
    return load_table(spark, sf_dir, "lineitem").select(F.date_format("l_shipdate", "yyyy-MM").alias("month"), F.year("l_shipdate").alias("year"), F.quarter("l_shipdate").alias("quarter"), F.datediff(F.add_months(day, 1), day).alias("days")).distinct()


@query("replication_offsets", "SELECT c_custkey AS custkey, count(*) AS copies, min(o)::BIGINT AS least, max(o)::BIGINT AS most FROM customer, (SELECT 2 * b + 16 * c AS o FROM range(0, 8) x(b), range(0, 3) y(c)) GROUP BY c_custkey")
def replication_offsets(spark, sf_dir):
    """Offsets of a relation with the first of three grid attributes, exploded and counted."""
    off = offsets_column(["custkey"], {"custkey": 2, "orderkey": 8, "suppkey": 3})
    rows = load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("custkey"), F.explode(off).alias("o"))
    return rows.groupBy("custkey").agg(F.count(F.lit(1)).alias("copies"), F.min("o").cast("long").alias("least"), F.max("o").cast("long").alias("most"))


@query("share_map", f"{PSN_WHOLE_SQL} SELECT part::INTEGER AS part, (part * supp * nation)::INTEGER AS cells FROM best")
def share_map(spark, sf_dir):
    """Shares as a map column: one looked up, all multiplied."""
    spec = psn_spec(spark, sf_dir)
    shares = round_exact(cost_expression(spec, ("part", "supp", "nation")), 64)
    m = F.create_map(*[F.lit(x) for kv in shares.items() for x in kv])
    one = spark.range(1).select(m.alias("shares"))
    return one.select(F.element_at("shares", "part").alias("part"), F.aggregate(F.map_values("shares"), F.lit(1), lambda a, b: a * b).alias("cells"))


@query("cell_coordinates", "SELECT o_orderkey, CAST(o_custkey % 2 AS INTEGER) AS custkey, CAST(o_orderkey % 8 AS INTEGER) AS orderkey, CAST(o_custkey % 2 + 2 * (o_orderkey % 8) AS INTEGER) AS cell FROM orders")
def cell_coordinates(spark, sf_dir):
    shares = {"custkey": 2, "orderkey": 8}
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("custkey"), F.col("o_orderkey").alias("orderkey"))
    return orders.withColumn("cell", cell_of(shares, "modulo")).withColumn("at", coordinates("cell", shares)).select("o_orderkey", F.col("at.custkey").alias("custkey"), F.col("at.orderkey").alias("orderkey"), "cell")


@query("events_tumbling", "SELECT time_bucket(INTERVAL '1 hour', ts, TIMESTAMP '2020-01-01') AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL")
def events_tumbling(spark, sf_dir):
    return window_counts(load_table(spark, sf_dir, "events"), "ts", ["event_type"], "1 hour")


@query("events_sliding", "SELECT time_bucket(INTERVAL '30 minutes', ts, TIMESTAMP '2020-01-01') - to_minutes(30 * i::INTEGER) AS window_start, event_type, count(*) AS n FROM events, range(0, 2) r(i) GROUP BY ALL")
def events_sliding(spark, sf_dir):
    return window_counts(load_table(spark, sf_dir, "events"), "ts", ["event_type"], "1 hour", "30 minutes")


@query("events_session", "WITH f AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL '2 hours' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM f) SELECT min(ts) AS session_start, user_id, count(*) AS n FROM g GROUP BY user_id, s")
def events_session(spark, sf_dir):
    return session_counts(load_table(spark, sf_dir, "events"), "ts", ["user_id"], "2 hours")


@query("events_first", "SELECT count(*) AS n FROM (SELECT DISTINCT event_id FROM events)")
def events_first(spark, sf_dir):
    return first_events(load_table(spark, sf_dir, "events"), "event_id", "ts").agg(F.count(F.lit(1)).alias("n"))


@query("udtf_replicate", "SELECT n_nationkey, CAST(n_nationkey % 2 + 2 * i AS INTEGER) AS cell FROM nation, range(0, 4) r(i)")
def udtf_replicate(spark, sf_dir):
    """Replication as a SQL table function."""
    register_replicate_cells(spark)
    load_table(spark, sf_dir, "nation").createOrReplaceTempView("gridweave_nation")
    offsets = ", ".join(map(str, missing_offsets(["k"], {"k": 2, "j": 4})))
    return spark.sql(f"SELECT n_nationkey, t.cell FROM gridweave_nation, LATERAL replicate_cells(CAST(n_nationkey % 2 AS INT), array({offsets})) t")


@query("shape_and_plan", "SELECT 'chain' AS shape, 'closed' AS method, 1.0::DOUBLE AS over_barrier")
def shape_and_plan(spark, sf_dir):
    """The shape found for customer-orders-lineitem-supplier sizes that need no clamping, and the plan against the barrier's."""
    from gridweave.plans.classify import classify
    from gridweave.plans.dominance import select_grid
    from gridweave.plans.solver import solve_convex
    from gridweave.plans.spec import spec_of

    spec = spec_of("R1(a, b), R2(b, c), R3(c, d), R4(d, e)", [1, 2, 2, 1])
    grid = tuple(select_grid(spec))
    plan = optimize_shares(spec, 64)
    cost = cost_expression(spec, grid)
    return spark.createDataFrame([(classify(spec, grid).kind, plan.method, round(plan.cost / cost.evaluate(solve_convex(cost, 64)), 6))], "shape string, method string, over_barrier double")
