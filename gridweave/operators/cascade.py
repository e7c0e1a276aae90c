"""The baseline: two-way joins one after another, each with its own shuffle."""

from __future__ import annotations

import itertools
from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.operators.grid import bind, join_order, shared_columns


def cascade_join(frames: Mapping[str, DataFrame], order: Sequence[str] | None = None, local: str = "merge") -> DataFrame:
    """Left-deep joins in the given order; both sides of every step are shuffled (``local`` forbids broadcasts)."""
    frames = bind(frames)
    joint = shared_columns(frames)
    order = list(order or join_order({n: [c for c in df.columns if c in joint] for n, df in frames.items()}))
    out = frames[order[0]]
    for name in order[1:]:
        keys = [c for c in frames[name].columns if c in out.columns]
        right = frames[name].hint(local) if local != "auto" else frames[name]
        out = out.join(right, keys) if keys else out.crossJoin(right)
    return out.select(*dict.fromkeys(c for df in frames.values() for c in df.columns))


def intermediate_sizes(frames: Mapping[str, DataFrame], order: Sequence[str]) -> list[int]:
    """Exact rows after each join but the last, counted by summed products of key counts, without making them.

    A step's input is the previous join grouped by the attributes that later joins need.
    """
    frames = bind(frames)
    joint = set(shared_columns(frames))
    sizes = []
    held = [c for c in frames[order[0]].columns if c in joint]
    now = frames[order[0]].groupBy(*held).agg(F.count(F.lit(1)).alias("_n"))
    for at, name in enumerate(order[1:-1], 1):
        own = [c for c in frames[name].columns if c in joint]
        right = frames[name].groupBy(*own).agg(F.count(F.lit(1)).alias("_m"))
        keys = [c for c in own if c in now.columns]
        both = now.join(right, keys) if keys else now.crossJoin(right)
        needed = {c for later in order[at + 1 :] for c in frames[later].columns}
        keep = [c for c in dict.fromkeys([*now.columns, *own]) if c in needed]
        now = both.withColumn("_n", F.col("_n") * F.col("_m")).groupBy(*keep).agg(F.sum("_n").alias("_n"))
        sizes.append(int(now.agg(F.sum("_n")).first()[0] or 0))
    return sizes


def cascade_cost(inputs: Mapping[str, float], order: Sequence[str], between: Sequence[float]) -> dict[str, float]:
    """Rows received by the reducers of all joins, and the same with what the mappers read."""
    received = inputs[order[0]] + inputs[order[1]]
    for n, name in zip(between, order[2:], strict=True):
        received += n + inputs[name]
    return {"received": received, "total": 2 * received}


def left_deep_orders(schemas: Mapping[str, Sequence[str]]) -> list[tuple[str, ...]]:
    """All left-deep orders without a cross product, the first two relations in either order counting once."""
    out = []
    for order in itertools.permutations(schemas):
        if len(order) > 1 and order[0] > order[1]:
            continue
        bound, ok = set(schemas[order[0]]), True
        for name in order[1:]:
            ok = ok and bool(bound & set(schemas[name]))
            bound |= set(schemas[name])
        if ok:
            out.append(order)
    return out


def best_order(frames: Mapping[str, DataFrame], inputs: Mapping[str, float]) -> tuple[tuple[str, ...], dict[tuple[str, ...], float]]:
    """The order that ships least, and the rows received in each order, by exact intermediate sizes; for few relations.

    ``plans.order.best_cascade`` finds the order of many by estimates.
    """
    joint = set(shared_columns(frames))
    orders = left_deep_orders({n: [c for c in df.columns if c in joint] for n, df in frames.items()})
    known: dict[tuple[str, ...], int] = {}
    costs = {}
    for order in orders:
        between = []
        for i in range(2, len(order)):
            part = tuple(sorted(order[:i]))  # a join's size doesn't depend on the order of its parts
            if part not in known:
                known[part] = intermediate_sizes(frames, [*order[:i], order[i]])[-1]
            between.append(known[part])
        costs[order] = cascade_cost(inputs, order, between)["received"]
    return min(costs, key=lambda o: (costs[o], o)), costs
