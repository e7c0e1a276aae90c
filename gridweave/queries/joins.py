"""Grid joins, their variants and the cascades, over the test tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridweave.operators.cascade import cascade_join
from gridweave.operators.grid import count_rows, grid_join_tagged, grid_join_with_heavy, heavy_values, optimal_grid_join, plan_grid, semijoin_reduce, square_grid_join, two_way_join
from gridweave.operators.verify import bag_difference
from gridweave.plans.explain import multiway_sql
from gridweave.registry import query
from gridweave.sources import workloads as w
from gridweave.sources.tables import load_table, relation

K = 64

TWO_WAY_SQL = "SELECT o_orderkey AS orderkey, o_custkey AS custkey, l_linenumber, l_quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
CHAIN3_SQL = "SELECT c_custkey AS custkey, c_nationkey AS nationkey, o_orderkey AS orderkey, l_linenumber, l_quantity FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey"
TRIANGLE_SQL = f"WITH e AS {w.PART_GRAPH_SQL} SELECT r.x AS a, r.y AS b, s.y AS c FROM e r JOIN e s ON r.y = s.x JOIN e t ON t.x = r.x AND t.y = s.y"
CYCLE3_SQL = f"WITH e AS {w.PART_GRAPH_SQL} SELECT r.x AS a, r.y AS b, s.y AS c FROM e r JOIN e s ON r.y = s.x JOIN e t ON t.x = s.y AND t.y = r.x"
PSN_COUNT_SQL = f"{w.PSN_SQL} SELECT sn.nation AS nation, count(*) AS n FROM ps JOIN sn ON ps.supp = sn.supp JOIN pn ON pn.part = ps.part AND pn.nation = sn.nation GROUP BY sn.nation"
CYCLE4_SQL = "SELECT c_custkey AS custkey, c_nationkey AS nationkey, o_orderkey AS orderkey, l_suppkey AS suppkey, l_linenumber, l_partkey FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON s_suppkey = l_suppkey AND s_nationkey = c_nationkey"


def _two_way(spark: SparkSession, sf_dir: str, local: str) -> DataFrame:
    left = relation(load_table(spark, sf_dir, "orders"), {"o_orderkey": "orderkey", "o_custkey": "custkey"})
    right = relation(load_table(spark, sf_dir, "lineitem"), {"l_orderkey": "orderkey"}, ["l_linenumber", "l_quantity"])
    return two_way_join(left, right, "orderkey", 16, local)


@query("two_way_hash", TWO_WAY_SQL)
def two_way_hash(spark, sf_dir):
    return _two_way(spark, sf_dir, "shuffle_hash")


@query("two_way_sort", TWO_WAY_SQL)
def two_way_sort(spark, sf_dir):
    return _two_way(spark, sf_dir, "merge")


@query("square_grid_chain3", CHAIN3_SQL)
def square_grid_chain3(spark, sf_dir):
    f = w.customer_order_line(spark, sf_dir)
    return square_grid_join(f["customer"], f["orders"], f["lineitem"], 4)


def optimal(frames, k=K, **how) -> DataFrame:
    return optimal_grid_join(frames, k, **how)


@query("grid_chain3", CHAIN3_SQL)
def grid_chain3(spark, sf_dir):
    return optimal(w.customer_order_line(spark, sf_dir), 16)


@query("grid_tagged_chain3", CHAIN3_SQL)
def grid_tagged_chain3(spark, sf_dir):
    f = w.customer_order_line(spark, sf_dir)
    return grid_join_tagged(f, plan_grid(f, 16).shares)


def triangle(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    e = w.part_graph(spark, sf_dir)
    return {"R": w.edges(e, "a", "b"), "S": w.edges(e, "b", "c"), "T": w.edges(e, "a", "c")}


def cycle3(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    e = w.part_graph(spark, sf_dir)
    return {"R": w.edges(e, "a", "b"), "S": w.edges(e, "b", "c"), "T": w.edges(e, "c", "a")}


@query("grid_triangle", TRIANGLE_SQL)
def grid_triangle(spark, sf_dir):
    return optimal(triangle(spark, sf_dir))


@query("grid_triangle_hash", TRIANGLE_SQL)
def grid_triangle_hash(spark, sf_dir):
    return optimal(triangle(spark, sf_dir), local="shuffle_hash")


@query("grid_triangle_sort", TRIANGLE_SQL)
def grid_triangle_sort(spark, sf_dir):
    return optimal(triangle(spark, sf_dir), local="merge")


@query("cascade_triangle", TRIANGLE_SQL)
def cascade_triangle(spark, sf_dir):
    return cascade_join(triangle(spark, sf_dir), ["R", "S", "T"])


@query("grid_cycle3", CYCLE3_SQL)
def grid_cycle3(spark, sf_dir):
    return optimal(cycle3(spark, sf_dir))


@query("cascade_cycle3", CYCLE3_SQL)
def cascade_cycle3(spark, sf_dir):
    return cascade_join(cycle3(spark, sf_dir), ["R", "S", "T"])


@query("grid_triangle_psn", PSN_COUNT_SQL)
def grid_triangle_psn(spark, sf_dir):
    return optimal(w.part_supplier_nation(spark, sf_dir)).groupBy("nation").agg(F.count(F.lit(1)).alias("n"))


@query("grid_cycle4", CYCLE4_SQL)
def grid_cycle4(spark, sf_dir):
    return optimal(w.four_cycle(spark, sf_dir))


@query("cascade_cycle4", CYCLE4_SQL)
def cascade_cycle4(spark, sf_dir):
    return cascade_join(w.four_cycle(spark, sf_dir), ["customer", "orders", "lineitem", "supplier"])


@query("grid_heavy_cycle4", CYCLE4_SQL)
def grid_heavy_cycle4(spark, sf_dir):
    f = w.four_cycle(spark, sf_dir)
    heavy = heavy_values(f["customer"], "nationkey", max(1, f["customer"].count() // 24))
    return grid_join_with_heavy(f, 16, "nationkey", heavy).select("custkey", "nationkey", "orderkey", "suppkey", "l_linenumber", "l_partkey")


RUNNING_SQL = """WITH r AS (SELECT o_orderkey AS A, o_custkey AS B, o_orderpriority AS C FROM orders),
s AS (SELECT o_orderkey AS A, o_custkey AS B, l_suppkey AS D FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
t AS (SELECT l_orderkey AS A, l_suppkey AS D, l_partkey AS E FROM lineitem), u AS (SELECT s_suppkey AS D, s_nationkey AS F FROM supplier)
SELECT r.A AS A, r.B AS B, r.C AS C, s.D AS D, t.E AS E, u.F AS F FROM r JOIN s ON r.A = s.A AND r.B = s.B JOIN t ON t.A = s.A AND t.D = s.D JOIN u ON u.D = t.D"""


@query("grid_running_example", RUNNING_SQL)
def grid_running_example(spark, sf_dir):
    return optimal(w.running_example(spark, sf_dir), 16)


DIAMOND_SQL = f"WITH e AS {w.PART_GRAPH_SQL} SELECT p.x AS A, v.x AS B, p.y AS C, q.y AS D FROM e p JOIN e q ON p.x = q.x JOIN e z ON z.x = p.y AND z.y = q.y JOIN e v ON v.y = p.y JOIN e u ON u.x = v.x AND u.y = q.y"


@query("grid_diamond", DIAMOND_SQL)
def grid_diamond(spark, sf_dir):
    e = w.part_graph(spark, sf_dir)
    f = {"CD": w.edges(e, "C", "D"), "AC": w.edges(e, "A", "C"), "AD": w.edges(e, "A", "D"), "BC": w.edges(e, "B", "C"), "BD": w.edges(e, "B", "D")}
    return optimal(f, order=["CD", "AC", "AD", "BC", "BD"]).select("A", "B", "C", "D")


STAR3_SQL = """WITH l AS (SELECT l_orderkey AS orderkey, l_partkey AS partkey, l_suppkey AS suppkey, strftime(l_shipdate, '%Y-%m') AS month, l_quantity FROM lineitem),
m AS (SELECT DISTINCT month, CAST(substr(month, 1, 4) AS INTEGER) AS year FROM l)
SELECT orderkey, partkey, suppkey, l.month AS month, l_quantity, s_nationkey, p_brand, year{more} FROM l JOIN supplier ON s_suppkey = suppkey JOIN part ON p_partkey = partkey JOIN m ON m.month = l.month{join}"""
STAR4_SQL = STAR3_SQL.format(more=", o_orderpriority", join=" JOIN orders ON o_orderkey = orderkey")
STAR3_SQL = STAR3_SQL.format(more="", join="")


@query("grid_star3", STAR3_SQL)
def grid_star3(spark, sf_dir):
    return optimal(w.star(spark, sf_dir, 3))


@query("grid_star4", STAR4_SQL)
def grid_star4(spark, sf_dir):
    return optimal(w.star(spark, sf_dir, 4))


@query("cascade_star3", STAR3_SQL)
def cascade_star3(spark, sf_dir):
    return cascade_join(w.star(spark, sf_dir, 3), ["lineitem", "supplier", "part", "months"])


@query("broadcast_star", STAR3_SQL)
def broadcast_star(spark, sf_dir):
    """Spark's own plan: it broadcasts the dimensions that its size threshold admits and shuffles for the others."""
    f = w.star(spark, sf_dir, 3)
    return f["lineitem"].join(f["supplier"], "suppkey").join(f["part"], "partkey").join(f["months"], "month")


_CHAIN = ["region", "nation", "customer", "orders", "lineitem", "supplier", "nation2", "region2"]
_PARTS = {
    "region": ("region r1", ["r1.r_regionkey AS regionkey"], ""),
    "nation": ("nation n1", ["n1.n_regionkey AS regionkey", "n1.n_nationkey AS nationkey"], "n1.n_regionkey = r1.r_regionkey"),
    "customer": ("customer", ["c_nationkey AS nationkey", "c_custkey AS custkey"], "c_nationkey = n1.n_nationkey"),
    "orders": ("orders", ["o_custkey AS custkey", "o_orderkey AS orderkey"], "o_custkey = c_custkey"),
    "lineitem": ("lineitem", ["l_orderkey AS orderkey", "l_suppkey AS suppkey", "l_linenumber"], "l_orderkey = o_orderkey"),
    "supplier": ("supplier", ["s_suppkey AS suppkey", "s_nationkey AS nationkey2"], "s_suppkey = l_suppkey"),
    "nation2": ("nation n2", ["n2.n_nationkey AS nationkey2", "n2.n_regionkey AS regionkey2"], "n2.n_nationkey = s_nationkey"),
    "region2": ("region r2", ["r2.r_regionkey AS regionkey2"], "r2.r_regionkey = n2.n_regionkey"),
}


def _chain_sql(names: list[str]) -> str:
    columns = {}
    for n in names:
        for c in _PARTS[n][1]:
            columns.setdefault(c.split(" AS ")[-1], c)
    joins = "".join(f" JOIN {_PARTS[n][0]} ON {_PARTS[n][2]}" for n in names[1:])
    return f"SELECT {', '.join(columns.values())} FROM {_PARTS[names[0]][0]}{joins}"


def _register_chain(n: int, first: int) -> None:
    names = _CHAIN[first : first + n]

    def grid_chain(spark, sf_dir):
        f = w.foreign_key_chain(spark, sf_dir)
        return optimal({name: f[name] for name in names})

    query(f"grid_chain{n}", _chain_sql(names))(grid_chain)


for _n, _first in ((4, 1), (5, 0), (6, 0), (7, 0), (8, 0)):
    _register_chain(_n, _first)


def _register_path(n: int) -> None:
    columns = ", ".join(["e1.x AS v0", *(f"e{i}.y AS v{i}" for i in range(1, n + 1))])
    joins = "".join(f" JOIN g e{i} ON e{i}.x = e{i - 1}.y" for i in range(2, n + 1))

    def grid_path(spark, sf_dir):
        return optimal(w.path_frames(w.succession_graph(spark, sf_dir), n))

    query(f"grid_path{n}", f"WITH g AS {w.SUCCESSION_SQL} SELECT {columns} FROM g e1{joins}")(grid_path)


for _n in (4, 5, 6, 7):
    _register_path(_n)


@query("cascade_chain3", CHAIN3_SQL)
def cascade_chain3(spark, sf_dir):
    return cascade_join(w.customer_order_line(spark, sf_dir), ["customer", "orders", "lineitem"])


@query("grid_composite_key", "WITH ps AS (SELECT l_partkey AS partkey, l_suppkey AS suppkey, count(*) AS lines FROM lineitem GROUP BY l_partkey, l_suppkey) SELECT l_partkey AS partkey, l_suppkey AS suppkey, l_orderkey AS orderkey, lines, o_custkey FROM lineitem JOIN ps ON partkey = l_partkey AND suppkey = l_suppkey JOIN orders ON o_orderkey = l_orderkey")
def grid_composite_key(spark, sf_dir):
    """Two attributes shared by the same relations count as one: the second has share 1, yet joins."""
    line = relation(load_table(spark, sf_dir, "lineitem"), {"l_partkey": "partkey", "l_suppkey": "suppkey", "l_orderkey": "orderkey"})
    pairs = line.groupBy("partkey", "suppkey").agg(F.count(F.lit(1)).alias("lines"))
    orders = relation(load_table(spark, sf_dir, "orders"), {"o_orderkey": "orderkey"}, ["o_custkey"])
    return optimal({"line": line, "pairs": pairs, "orders": orders})


@query("grid_with_range_filter", "SELECT c_custkey AS custkey, o_orderkey AS orderkey, l_linenumber, c_acctbal, o_totalprice, l_extendedprice FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey WHERE c_acctbal < l_extendedprice AND l_extendedprice * 4 < o_totalprice")
def grid_with_range_filter(spark, sf_dir):
    """Range conditions between relations hold inside the cell, after the equal keys."""
    t = lambda name: load_table(spark, sf_dir, name)
    f = {"customer": relation(t("customer"), {"c_custkey": "custkey"}, ["c_acctbal"]), "orders": relation(t("orders"), {"o_custkey": "custkey", "o_orderkey": "orderkey"}, ["o_totalprice"]), "lineitem": relation(t("lineitem"), {"l_orderkey": "orderkey"}, ["l_linenumber", "l_extendedprice"])}
    return optimal(f, 16).where("c_acctbal < l_extendedprice and l_extendedprice * 4 < o_totalprice")


@query("left_outer_after_grid", "SELECT p_partkey, count(l_partkey) AS lines FROM part LEFT JOIN (SELECT l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey) ON l_partkey = p_partkey GROUP BY p_partkey")
def left_outer_after_grid(spark, sf_dir):
    """An outer join is a plain join on the grid's result."""
    t = lambda name: load_table(spark, sf_dir, name)
    f = {"customer": relation(t("customer"), {"c_custkey": "custkey"}), "orders": relation(t("orders"), {"o_custkey": "custkey", "o_orderkey": "orderkey"}), "lineitem": relation(t("lineitem"), {"l_orderkey": "orderkey"}, ["l_partkey"])}
    joined = optimal(f, 16)
    return t("part").join(joined, F.col("p_partkey") == F.col("l_partkey"), "left").groupBy("p_partkey").agg(F.count("l_partkey").alias("lines"))


@query("grid_partial_agg", f"SELECT a, count(*) AS n FROM ({TRIANGLE_SQL}) GROUP BY a")
def grid_partial_agg(spark, sf_dir):
    """Grouped inside the cells before the next shuffle."""
    return optimal(triangle(spark, sf_dir)).groupBy("a").agg(F.count(F.lit(1)).alias("n"))


@query("semijoin_reduced", f"WITH e AS {w.PART_GRAPH_SQL}, r AS (SELECT x, y FROM e WHERE y IN (SELECT x FROM e) AND x IN (SELECT x FROM e)), s AS (SELECT x, y FROM e WHERE x IN (SELECT y FROM e) AND y IN (SELECT y FROM e)), t AS (SELECT x, y FROM e WHERE x IN (SELECT x FROM e) AND y IN (SELECT y FROM e)) SELECT 'R' AS relation, count(*) AS n FROM r UNION ALL SELECT 'S', count(*) FROM s UNION ALL SELECT 'T', count(*) FROM t")
def semijoin_reduced(spark, sf_dir):
    out = None
    for name, df in semijoin_reduce(triangle(spark, sf_dir)).items():
        one = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("relation"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("grid_triangle_reduced", TRIANGLE_SQL)
def grid_triangle_reduced(spark, sf_dir):
    return optimal(semijoin_reduce(triangle(spark, sf_dir)), early_distinct=True)


@query("verify_grid_equals_cascade", f"SELECT 0::BIGINT AS only_grid, 0::BIGINT AS only_cascade, count(*) AS rows FROM ({CYCLE4_SQL})")
def verify_grid_equals_cascade(spark, sf_dir):
    f = w.four_cycle(spark, sf_dir)
    return bag_difference(optimal(f), cascade_join(f)).withColumnsRenamed({"only_left": "only_grid", "only_right": "only_cascade"})


@query("sql_triangle", TRIANGLE_SQL)
def sql_triangle(spark, sf_dir):
    w.part_graph(spark, sf_dir).createOrReplaceTempView("gridweave_part_graph")
    return multiway_sql(spark, "R(a, b), S(b, c), T(a, c)", K, dict.fromkeys("RST", "gridweave_part_graph"))


@query("relation_sizes", "SELECT 'customer' AS relation, count(*) AS n FROM customer UNION ALL SELECT 'orders', count(*) FROM orders UNION ALL SELECT 'lineitem', count(*) FROM lineitem")
def relation_sizes(spark, sf_dir):
    sizes = count_rows(w.customer_order_line(spark, sf_dir))
    return spark.createDataFrame([(r, int(n)) for r, n in sizes.items()], "relation string, n long")
