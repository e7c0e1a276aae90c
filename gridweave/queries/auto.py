"""Joins that plan themselves, and measures taken on running joins."""

from __future__ import annotations

from pyspark.sql import functions as F

from gridweave.operators.auto import auto_join, profile, sampled_rows
from gridweave.operators.grid import grid_join, optimal_grid_join, spec_of_frames
from gridweave.operators.inputs import settle
from gridweave.plans.cost import cost_expression
from gridweave.plans.dominance import select_grid
from gridweave.plans.order import best_cascade
from gridweave.plans.planner import score_step_graph
from gridweave.plans.solver import optimize_shares, solve_convex
from gridweave.queries.costs import E_SIZE_SQL
from gridweave.queries.joins import CHAIN3_SQL, RUNNING_SQL, STAR3_SQL, TRIANGLE_SQL, triangle
from gridweave.queries.shares import r6, rows, table_rows
from gridweave.registry import query
from gridweave.sources import workloads as w
from gridweave.sources.tables import load_table


@query("auto_join_chain3", CHAIN3_SQL)
def auto_join_chain3(spark, sf_dir):
    return auto_join(w.customer_order_line(spark, sf_dir))


@query("auto_join_star3", STAR3_SQL)
def auto_join_star3(spark, sf_dir):
    return auto_join(w.star(spark, sf_dir, 3))


@query("auto_join_triangle", TRIANGLE_SQL)
def auto_join_triangle(spark, sf_dir):
    """The graph is written and counted once for its three copies."""
    return auto_join(triangle(spark, sf_dir))


@query("cascade_best_order", "WITH n AS (SELECT (SELECT count(*) FROM region) AS r, (SELECT count(*) FROM nation) AS n, (SELECT count(*) FROM customer) AS c, (SELECT count(*) FROM orders) AS o, (SELECT count(*) FROM lineitem) AS l, (SELECT count(*) FROM supplier) AS s) SELECT (r + n + n + c + c + o + o + l + l + s + l + n + l + r)::BIGINT AS received FROM n")
def cascade_best_order(spark, sf_dir):
    """What the best order of the chain of eight receives, found over connected sets."""
    frames, counted = settle(w.foreign_key_chain(spark, sf_dir))
    _, received = best_cascade(spec_of_frames(frames, counted), profile(frames, counted, exact=True).distinct)
    return rows(spark, [(round(received),)], "received long")


@query("relation_stats", " UNION ALL ".join(f"SELECT '{r}' AS relation, '{a}' AS attribute, (SELECT count(*) FROM {r}) AS rows, (SELECT count(DISTINCT {c}) FROM {r}) AS different" for r, a, c in (("customer", "custkey", "c_custkey"), ("orders", "custkey", "o_custkey"), ("orders", "orderkey", "o_orderkey"), ("lineitem", "orderkey", "l_orderkey"))))
def relation_stats(spark, sf_dir):
    """Rows from footers and different values of the join attributes, one pass over those columns."""
    frames, counted = settle(w.customer_order_line(spark, sf_dir))
    found = profile(frames, counted, exact=True)
    return rows(spark, [(r, a, int(counted[r]), int(n)) for r in frames for a, n in found.distinct[r].items()], "relation string, attribute string, rows long, different long")


@query("sampled_sizes", "SELECT 'orders' AS relation, (16 * count(*) FILTER (o_orderkey % 16 = 0))::BIGINT AS estimate FROM orders UNION ALL SELECT 'lineitem', (16 * count(*) FILTER (l_orderkey % 16 = 0))::BIGINT FROM lineitem")
def sampled_sizes(spark, sf_dir):
    """Sizes estimated from a sixteenth of the keys: the estimate is the feature."""
    found = [(n, int(sampled_rows(load_table(spark, sf_dir, n), k))) for n, k in (("orders", "o_orderkey"), ("lineitem", "l_orderkey"))]
    return rows(spark, found, "relation string, estimate long")


@query("measured_shipment", f"{E_SIZE_SQL} SELECT rel AS relation, (4 * r)::BIGINT AS shipped FROM n, (VALUES ('R'), ('S'), ('T')) v(rel)")
def measured_shipment(spark, sf_dir):
    """Rows that each input of the triangle sent to 64 cells, observed while the join ran to its end."""
    seen = {}
    frames, _ = settle(triangle(spark, sf_dir))
    grid_join(frames, {"a": 4, "b": 4, "c": 4}, observe=seen).write.format("noop").mode("overwrite").save()
    return rows(spark, [(n, int(o.get["rows"])) for n, o in seen.items()], "relation string, shipped long")


@query("hits_process_graph", f"WITH m AS {w.LINK_GRAPH_SQL}, n AS (SELECT (SELECT count(DISTINCT href) FROM m)::DOUBLE AS a, (SELECT count(*) FROM m)::DOUBLE AS l, (SELECT count(*) FROM (SELECT DISTINCT page_id % 4, href FROM m))::DOUBLE AS d) SELECT (a + 2 * l + 4 * a + 2 * l + d + 8 + a + 8)::BIGINT AS total, round((a + 2 * l) / 8 + (4 * a + 2 * l) / 4 + d / 8 + 8 + a / 8 + 1, 6) AS elapsed FROM n")
def hits_process_graph(spark, sf_dir):
    """Total and elapsed communication of an authority step: 8 mappers, 4 cells by source, 8 adders, one maximum.

    What leaves the cells is counted on the links: a page once in each cell that a link into it comes from.
    """
    m = w.link_graph(spark, sf_dir).withColumn("cell", F.pmod("page_id", F.lit(4)))
    n = m.agg(F.countDistinct("href").alias("a"), F.count(F.lit(1)).alias("l"), F.countDistinct("cell", "href").alias("d")).first()
    graph = score_step_graph(n["a"], n["l"], 4 * n["a"] + 2 * n["l"], n["d"], n["a"], 8, 4, 8)
    return rows(spark, [(round(graph.total()), r6(graph.elapsed()))], "total long, elapsed double")


RUNNING_SIZES_SQL = "WITH n AS (SELECT (SELECT count(*) FROM orders)::DOUBLE AS r, (SELECT count(*) FROM lineitem)::DOUBLE AS s, (SELECT count(*) FROM supplier)::DOUBLE AS u)"


def _running_spec(spark, sf_dir):
    r, line, u = table_rows(spark, sf_dir, "orders", "lineitem", "supplier")
    return spec_of_frames(w.running_example(spark, sf_dir), {"R": r, "S": line, "T": line, "U": u})


@query("shares_running_example_spread", f"{RUNNING_SIZES_SQL} SELECT 'A' AS attribute, round(sqrt(512 * r / u), 6) AS share FROM n UNION ALL SELECT 'D', round(sqrt(512 * u / r), 6) FROM n")
def shares_running_example_spread(spark, sf_dir):
    """With 512 cells both attributes keep a share above 1."""
    plan = optimize_shares(_running_spec(spark, sf_dir), 512)
    return rows(spark, [(a, r6(s)) for a, s in plan.shares.items()], "attribute string, share double")


@query("grid_running_example_spread", RUNNING_SQL)
def grid_running_example_spread(spark, sf_dir):
    """The same result from 512 cells along both attributes."""
    frames = w.running_example(spark, sf_dir)
    return optimal_grid_join(frames, 512, _running_spec(spark, sf_dir).sizes)


@query("cost_all_attributes", f"{RUNNING_SIZES_SQL} SELECT round(2 * s + 2 * sqrt(512 * r * u), 2) AS chosen, 1.0::DOUBLE AS all_over_chosen FROM n")
def cost_all_attributes(spark, sf_dir):
    """The optimum over the chosen grid attributes, and over all attributes: dominated ones don't lower it."""
    spec = _running_spec(spark, sf_dir)
    chosen, whole = optimize_shares(spec, 512).cost, cost_expression(spec)
    assert set(select_grid(spec)) < set(whole.grid)
    return rows(spark, [(round(chosen, 2), round(whole.evaluate(solve_convex(whole, 512)) / chosen, 3))], "chosen double, all_over_chosen double")


@query("grid_star_events", "WITH e AS (SELECT event_id, user_id AS custkey, event_type, CAST(ts AS DATE) AS day, value FROM events) SELECT event_id, custkey, event_type, strftime(day, '%Y-%m-%d') AS day, value, c_nationkey AS nationkey, upper(event_type) AS kind, CAST(month(day) AS INTEGER) AS month FROM e JOIN customer ON c_custkey = custkey")
def grid_star_events(spark, sf_dir):
    """A star over the events: customers, kinds and days."""
    events = load_table(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("custkey"), "event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"), "value")
    frames = {
        "events": events,
        "customer": load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("custkey"), F.col("c_nationkey").alias("nationkey")),
        "kinds": events.select("event_type").distinct().withColumn("kind", F.upper("event_type")),
        "days": events.select("day").distinct().withColumn("month", F.month(F.to_date("day"))),
    }
    frames, counted = settle(frames)
    return optimal_grid_join(frames, 16, counted)
