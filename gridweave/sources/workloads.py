"""Join inputs made of the test tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridweave.sources.tables import load_table, relation


def part_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x, y: distinct consecutive parts of an order."""
    line = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
    following = F.lead("l_partkey").over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey"))
    return line.select(F.col("l_partkey").alias("x"), following.alias("y")).where("y is not null and x <> y").distinct()


PART_GRAPH_SQL = "(SELECT DISTINCT x, y FROM (SELECT l_partkey AS x, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) AS y FROM lineitem) WHERE y IS NOT NULL AND x <> y)"


def succession_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x, y: an order and the same customer's next order; a thin graph over all orders, for long paths."""
    orders = load_table(spark, sf_dir, "orders")
    following = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    return orders.select(F.col("o_orderkey").alias("x"), following.alias("y")).where("y is not null")


SUCCESSION_SQL = "(SELECT x, y FROM (SELECT o_orderkey AS x, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS y FROM orders) WHERE y IS NOT NULL)"


def link_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, href: distinct link targets of each page."""
    pages = load_table(spark, sf_dir, "pages")
    return pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).distinct()


LINK_GRAPH_SQL = "(SELECT DISTINCT page_id, href FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages))"


def edges(df: DataFrame, a: str, b: str) -> DataFrame:
    """A renamed copy of a graph, for self-joins."""
    return df.select(F.col("x").alias(a), F.col("y").alias(b))


def path_frames(df: DataFrame, n: int) -> dict[str, DataFrame]:
    return {f"e{i}": edges(df, f"v{i - 1}", f"v{i}") for i in range(1, n + 1)}


def foreign_key_chain(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """region - nation - customer - orders - lineitem - supplier - nation - region, in that order."""
    t = lambda name: load_table(spark, sf_dir, name)
    return {
        "region": relation(t("region"), {"r_regionkey": "regionkey"}),
        "nation": relation(t("nation"), {"n_regionkey": "regionkey", "n_nationkey": "nationkey"}),
        "customer": relation(t("customer"), {"c_nationkey": "nationkey", "c_custkey": "custkey"}),
        "orders": relation(t("orders"), {"o_custkey": "custkey", "o_orderkey": "orderkey"}),
        "lineitem": relation(t("lineitem"), {"l_orderkey": "orderkey", "l_suppkey": "suppkey"}, ["l_linenumber"]),
        "supplier": relation(t("supplier"), {"s_suppkey": "suppkey", "s_nationkey": "nationkey2"}),
        "nation2": relation(t("nation"), {"n_nationkey": "nationkey2", "n_regionkey": "regionkey2"}),
        "region2": relation(t("region"), {"r_regionkey": "regionkey2"}),
    }


def customer_order_line(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The chain of three that is the flagship."""
    t = lambda name: load_table(spark, sf_dir, name)
    return {
        "customer": relation(t("customer"), {"c_custkey": "custkey", "c_nationkey": "nationkey"}),
        "orders": relation(t("orders"), {"o_custkey": "custkey", "o_orderkey": "orderkey"}),
        "lineitem": relation(t("lineitem"), {"l_orderkey": "orderkey"}, ["l_linenumber", "l_quantity"]),
    }


def part_supplier_nation(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Triangle of unequal sizes: distinct (part, supplier), (supplier, nation), (part, nation) of the orders' customers."""
    t = lambda name: load_table(spark, sf_dir, name)
    orders = t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", F.col("c_nationkey").alias("nation"))
    line = t("lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("supp"))
    full = line.join(orders, "o_orderkey")
    return {"ps": line.select("part", "supp").distinct(), "sn": full.select("supp", "nation").distinct(), "pn": full.select("part", "nation").distinct()}


_FULL_SQL = "SELECT l_partkey AS part, l_suppkey AS supp, c_nationkey AS nation FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey"
PSN_SQL = f"WITH f AS ({_FULL_SQL}), ps AS (SELECT DISTINCT l_partkey AS part, l_suppkey AS supp FROM lineitem), sn AS (SELECT DISTINCT supp, nation FROM f), pn AS (SELECT DISTINCT part, nation FROM f)"


def four_cycle(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Orders whose line comes from a supplier in the customer's nation."""
    t = lambda name: load_table(spark, sf_dir, name)
    return {
        "customer": relation(t("customer"), {"c_custkey": "custkey", "c_nationkey": "nationkey"}),
        "orders": relation(t("orders"), {"o_custkey": "custkey", "o_orderkey": "orderkey"}),
        "lineitem": relation(t("lineitem"), {"l_orderkey": "orderkey", "l_suppkey": "suppkey"}, ["l_linenumber", "l_partkey"]),
        "supplier": relation(t("supplier"), {"s_suppkey": "suppkey", "s_nationkey": "nationkey"}),
    }


def star(spark: SparkSession, sf_dir: str, dims: int = 4) -> dict[str, DataFrame]:
    """lineitem with supplier, part and months (3), and orders too (4)."""
    t = lambda name: load_table(spark, sf_dir, name)
    month = F.date_format("l_shipdate", "yyyy-MM")
    line = t("lineitem").select(F.col("l_orderkey").alias("orderkey"), F.col("l_partkey").alias("partkey"), F.col("l_suppkey").alias("suppkey"), month.alias("month"), "l_quantity")
    out = {
        "lineitem": line,
        "supplier": relation(t("supplier"), {"s_suppkey": "suppkey"}, ["s_nationkey"]),
        "part": relation(t("part"), {"p_partkey": "partkey"}, ["p_brand"]),
        "months": t("lineitem").select(month.alias("month")).distinct().withColumn("year", F.substring("month", 1, 4).cast("int")),
    }
    if dims == 4:
        out["orders"] = relation(t("orders"), {"o_orderkey": "orderkey"}, ["o_orderpriority"])
    return out


def running_example(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Four relations with dominated attributes, over all orders and lines."""
    t = lambda name: load_table(spark, sf_dir, name)
    orders, line = t("orders"), t("lineitem")
    return {
        "R": orders.select(F.col("o_orderkey").alias("A"), F.col("o_custkey").alias("B"), F.col("o_orderpriority").alias("C")),
        "S": line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_orderkey").alias("A"), F.col("o_custkey").alias("B"), F.col("l_suppkey").alias("D")),
        "T": line.select(F.col("l_orderkey").alias("A"), F.col("l_suppkey").alias("D"), F.col("l_partkey").alias("E")),
        "U": t("supplier").select(F.col("s_suppkey").alias("D"), F.col("s_nationkey").alias("F")),
    }
