"""Hubs and authorities over the pages' links and over the part graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridweave.operators.hits import authority_step, hits, hub_scores, initial_scores
from gridweave.operators.inputs import settle
from gridweave.registry import query
from gridweave.sources import workloads as w


def page_links(spark, sf_dir) -> DataFrame:
    return w.link_graph(spark, sf_dir).select(F.col("page_id").cast("string").alias("source"), F.col("href").alias("target"))


def part_links(spark, sf_dir) -> DataFrame:
    return w.part_graph(spark, sf_dir).select(F.col("x").alias("source"), F.col("y").alias("target"))


def _step(n: int, links: str) -> str:
    """CTEs a1..an: normalised authorities after each step."""
    out = f"WITH l AS MATERIALIZED ({links}), a0 AS MATERIALIZED (SELECT DISTINCT t AS node, 1.0::DOUBLE AS score FROM l)"
    for i in range(1, n + 1):
        out += f", h{i} AS MATERIALIZED (SELECT s AS node, sum(score) AS score FROM l JOIN a{i - 1} ON t = node GROUP BY s), r{i} AS MATERIALIZED (SELECT t AS node, sum(score) AS score FROM l JOIN h{i} ON s = node GROUP BY t), a{i} AS MATERIALIZED (SELECT node, score / (SELECT max(score) FROM r{i}) AS score FROM r{i})"
    return out


PAGES = f"SELECT page_id::VARCHAR AS s, href AS t FROM {w.LINK_GRAPH_SQL}"
PARTS = f"SELECT x AS s, y AS t FROM {w.PART_GRAPH_SQL}"
STEP_SQL = f"{_step(1, PAGES)} SELECT node, round(score, 6) AS score FROM a1"
rounded = lambda df: df.select("node", F.round("score", 6).alias("score"))


@query("hits_step_grid", STEP_SQL)
def hits_step_grid(spark, sf_dir):
    links = page_links(spark, sf_dir)
    return rounded(authority_step(initial_scores(links), links, "grid", 4))


@query("hits_step_cascade", STEP_SQL)
def hits_step_cascade(spark, sf_dir):
    links = page_links(spark, sf_dir)
    return rounded(authority_step(initial_scores(links), links, "cascade"))


@query("hits_step_preagg", STEP_SQL)
def hits_step_preagg(spark, sf_dir):
    links = page_links(spark, sf_dir)
    return rounded(authority_step(initial_scores(links), links, "preagg"))


@query("hits_step_parts", f"{_step(1, PARTS)} SELECT node, round(score, 6) AS score FROM a1")
def hits_step_parts(spark, sf_dir):
    links = settle({"links": part_links(spark, sf_dir)})[0]["links"]
    return rounded(authority_step(initial_scores(links), links, "grid", 16))


@query("hits_hub", f"{_step(1, PAGES)}, g AS (SELECT s AS node, sum(score) AS score FROM l JOIN a1 ON t = node GROUP BY s) SELECT node, round(score / (SELECT max(score) FROM g), 6) AS score FROM g")
def hits_hub(spark, sf_dir):
    links = page_links(spark, sf_dir)
    return rounded(hub_scores(authority_step(initial_scores(links), links), links))


@query("hits_two_steps", f"{_step(2, PAGES)} SELECT node, round(score, 6) AS score FROM a2")
def hits_two_steps(spark, sf_dir):
    links = page_links(spark, sf_dir)
    return rounded(hits(links, iterations=2, tolerance=0.0)[0])


@query("hits_iterate", f"{_step(6, PARTS)} SELECT node, round(score, 6) AS score FROM a6")
def hits_iterate(spark, sf_dir):
    """Six steps over the part graph, whose links are written once for all of them."""
    links, _ = settle({"links": part_links(spark, sf_dir)})
    return rounded(hits(links["links"], iterations=6, tolerance=0.0)[0])


@query("top_authorities", f"{_step(1, PARTS)} SELECT node, round(score, 6) AS score FROM a1 ORDER BY round(score, 6) DESC, node LIMIT 10")
def top_authorities(spark, sf_dir):
    links = part_links(spark, sf_dir)
    return rounded(authority_step(initial_scores(links), links)).orderBy(F.desc("score"), "node").limit(10)


@query("rank_parts_by_authority", f"{_step(1, PARTS)}, q AS (SELECT p_brand, node, round(score, 6) AS score FROM a1 JOIN part ON p_partkey = node) SELECT p_brand, node, score, rank() OVER w AS rank, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY p_brand ORDER BY score DESC, node) AS row FROM q WINDOW w AS (PARTITION BY p_brand ORDER BY score DESC)")
def rank_parts_by_authority(spark, sf_dir):
    links = part_links(spark, sf_dir)
    scored = rounded(authority_step(initial_scores(links), links))
    part = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_brand", F.col("p_partkey").alias("node"))
    brand = Window.partitionBy("p_brand")
    by = brand.orderBy(F.desc("score"))
    out = part.join(scored, "node")
    return out.select("p_brand", "node", "score", F.rank().over(by).alias("rank"), F.dense_rank().over(by).alias("dense"), F.row_number().over(brand.orderBy(F.desc("score"), "node")).alias("row"))
