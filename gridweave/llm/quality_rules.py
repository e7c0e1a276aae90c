"""Host-level quality rules, built from DataFrame functions alone.

Each document gets its rule counts once, inside one projection.  The failures are summed by
host, every host's failure rates are shrunk towards the corpus by a beta prior that is fitted
to the spread of the hosts themselves, and the verdict of a host comes back to its documents.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import store

WORD = r"[^\x20\x09-\x0D]+"
RULES = ("short", "repeats", "symbols", "dup_lines", "word_length")


@dataclass(frozen=True)
class QualityRules:
    """Limits of the document rules and of the host verdict."""

    min_words: int = 50
    max_repeat_percent: int = 50
    max_symbol_percent: int = 10
    max_dup_line_percent: int = 30
    min_mean_word: float = 2.0
    max_mean_word: float = 15.0
    #: A host is turned away when the shrunk rate of any rule reaches this.
    host_rate: float = 0.5
    #: The verdicts of at most so many hosts are broadcast; more are joined by a salted shuffle.
    broadcast_hosts: int = 100_000
    salts: int = 32


def document_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add n_words, word_chars, n_symbols, n_lines, n_dup_lines and n_repeat_words; ``text`` is dropped.

    Null text counts as empty.  Repeated 3-word windows are found by sorting the windows' 64-bit
    hashes within the row, so nothing is exploded or shuffled.
    """
    x = docs.withColumn("_t", F.coalesce(F.col(text), F.lit(""))).drop(text)
    x = x.withColumn("_w", F.regexp_extract_all("_t", F.lit(WORD), F.lit(0)))
    x = x.withColumn("_l", F.filter(F.split("_t", "\n"), lambda s: s.rlike(WORD)))
    x = x.select(
        *[c for c in x.columns if c not in ("_t", "_l", "_w")],
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("_t", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        F.size("_l").cast("long").alias("n_lines"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        "_w",
    )
    at = lambda i: F.get("_w", i)
    windows = F.transform(F.sequence(F.lit(0), F.size("_w") - 3), lambda i: F.struct(F.xxhash64(at(i), at(i + 1), at(i + 2)).alias("h"), i.alias("p")))
    none = F.array().cast("array<struct<h:bigint,p:int>>")
    x = x.withColumn("_s", F.when(F.size("_w") >= 4, F.sort_array(windows)).otherwise(none)).drop("_w")
    twice = F.filter("_s", lambda s, i: F.coalesce((F.get("_s", i - 1)["h"] == s["h"]) | (F.get("_s", i + 1)["h"] == s["h"]), _either(s, i)))
    x = x.withColumn("_p", F.sort_array(F.transform(twice, lambda s: s["p"]))).drop("_s")
    reach = F.transform("_p", lambda p, i: F.least(F.get("_p", i + 1) - p, F.lit(3)).cast("long"))
    return x.withColumn("n_repeat_words", F.aggregate(reach, F.lit(0).cast("long"), lambda a, b: a + b)).drop("_p")


def _either(s: Column, i: Column) -> Column:
    """At the ends of the sorted windows one neighbour is missing; the other one decides."""
    return F.coalesce(F.get("_s", i + 1)["h"] == s["h"], F.get("_s", i - 1)["h"] == s["h"], F.lit(False))


def rule_failures(counts: DataFrame, rules: QualityRules) -> DataFrame:
    """Add base_failed and one 0/1 column fail_<rule> for each of RULES."""
    n = F.col("n_words")
    some = F.greatest(n, F.lit(1))
    short = n < rules.min_words
    repeats = 100 * F.col("n_repeat_words") > rules.max_repeat_percent * n
    mean = F.col("word_chars") / some
    fails = {
        "short": short,
        "repeats": repeats,
        "symbols": 100 * F.col("n_symbols") > rules.max_symbol_percent * F.col("word_chars"),
        "dup_lines": 100 * F.col("n_dup_lines") > rules.max_dup_line_percent * F.col("n_lines"),
        "word_length": (n > 0) & ((mean < rules.min_mean_word) | (mean > rules.max_mean_word)),
    }
    return counts.withColumns({"base_failed": short | repeats, **{f"fail_{k}": fails[k].cast("int") for k in RULES}})


def host_rates(failures: DataFrame, host: str) -> DataFrame:
    """One row a host: n_docs, and for each rule the failures and the shrunk rate.

    The prior of a rule is a beta distribution whose mean is the corpus rate and whose weight comes
    from the spread between hosts by moments: the between-host variance less the binomial part.
    With one host, or no spread, the weight is at its largest and every host gets the corpus rate.
    """
    by_host = failures.groupBy(host).agg(F.count(F.lit(1)).alias("n_docs"), *[F.sum(f"fail_{k}").alias(f"n_{k}") for k in RULES])
    n = F.col("n_docs")
    moments = by_host.agg(
        F.count(F.lit(1)).alias("hosts"),
        F.sum(n).alias("n"),
        *[F.sum(f"n_{k}").alias(f"f_{k}") for k in RULES],
        *[F.sum(F.col(f"n_{k}") * F.col(f"n_{k}") / n).alias(f"q_{k}") for k in RULES],
    ).first()  # one row: a few sums
    out = by_host
    for k in RULES:
        alpha, beta = beta_prior(moments["hosts"] or 0, moments["n"] or 0, moments[f"f_{k}"] or 0, moments[f"q_{k}"] or 0.0)
        out = out.withColumn(f"rate_{k}", (F.col(f"n_{k}") + F.lit(alpha)) / (n + F.lit(alpha + beta)))
    return out


def beta_prior(hosts: int, n: int, failed: int, squares: float, least: float = 1.0, most: float = 1e6) -> tuple[float, float]:
    """Alpha and beta by moments; ``squares`` is the sum over hosts of failures squared over documents."""
    if not n:
        return least / 2, least / 2
    mean = min(max(failed / n, 1e-9), 1 - 1e-9)
    spread = max(0.0, squares / n - mean * mean)  # variance of the hosts' rates, weighted by documents
    chance = mean * (1 - mean) * hosts / n  # what binomial noise alone would give
    between = spread - chance
    weight = most if between <= 0 else min(most, max(least, mean * (1 - mean) / between - 1))
    return mean * weight, (1 - mean) * weight


def apply_quality_rules(docs: DataFrame, rules: QualityRules | None = None, *, doc_id: str = "doc_id", text: str = "text", host: str = "source") -> DataFrame:
    """One row a document: its counts, base_failed, host_rejected and kept.

    Null text has no words, a null host is a host of its own, repeated ids stay repeated, an
    empty table gives an empty result; other columns are ignored.
    """
    rules = rules or QualityRules()
    named = docs.select(F.col(doc_id).alias("doc_id"), F.when(F.col(host).isNull(), F.lit("0")).otherwise(F.concat(F.lit("1"), F.col(host).cast("string"))).alias("host"), F.col(text).cast("string").alias("text"))
    failures = store(rule_failures(document_counts(named), rules), "quality")
    worst = F.greatest(*[F.col(f"rate_{k}") for k in RULES])
    rejected = store(host_rates(failures, "host").where(worst >= rules.host_rate).select("host", F.lit(True).alias("host_rejected")), "quality-hosts")
    if rejected.count() <= rules.broadcast_hosts:
        joined = failures.join(F.broadcast(rejected), "host", "left")
    else:
        salted = rejected.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(rules.salts - 1))))
        joined = failures.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(rules.salts)).cast("int")).join(salted, ["host", "salt"], "left").drop("salt")
    joined = joined.withColumn("host_rejected", F.coalesce("host_rejected", F.lit(False)))
    return joined.withColumn("kept", ~F.col("base_failed") & ~F.col("host_rejected"))
