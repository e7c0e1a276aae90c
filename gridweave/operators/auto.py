"""Joins planned from statistics and carried out as planned: as a grid, in a cascade, or by broadcasts."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.operators.cascade import cascade_join
from gridweave.operators.grid import BROADCAST_BYTES, HASH_ROWS, bind, estimated_bytes, grid_join_with_heavy, heavy_values, plan_grid, grid_join, shared_columns, spec_of_frames
from gridweave.operators.inputs import settle
from gridweave.plans.dominance import select_grid
from gridweave.plans.order import best_cascade
from gridweave.plans.planner import choose_plan, smallest_k


@dataclass(frozen=True)
class Profile:
    """Rows of each relation and, by join attribute, its different values."""

    rows: dict[str, float]
    distinct: dict[str, dict[str, float]]


@dataclass(frozen=True)
class Decision:
    """How a join is carried out, and what each way was predicted to ship."""

    way: str
    cells: int
    order: tuple[str, ...]
    predicted: dict[str, float]
    heavy: dict[str, list] = field(default_factory=dict)


def profile(frames: Mapping[str, DataFrame], rows: Mapping[str, float], exact: bool = False) -> Profile:
    """Different values of the join attributes, one pass over those columns of each input; by sketches unless ``exact``."""
    joint, count = shared_columns(frames), F.countDistinct if exact else F.approx_count_distinct
    distinct, known = {}, []
    for name, df in frames.items():
        own = [c for c in df.columns if c in joint]
        only = df.select(*own)
        values = next((v for other, v in known if len(other.columns) == len(own) and only.sameSemantics(other)), None)
        if values is None:
            values = list(only.agg(*[count(c).alias(c) for c in own]).first()) if own else []
            known.append((only, values))
        distinct[name] = {c: float(max(1, v)) for c, v in zip(own, values, strict=True)}
    return Profile(dict(rows), distinct)


def sampled_rows(df: DataFrame, key: str, one_in: int = 16) -> float:
    """Rows estimated from those whose whole-number key is divisible by ``one_in``; keys must be spread evenly."""
    return float(one_in * df.where(F.col(key) % one_in == 0).count())


def decide(frames: Mapping[str, DataFrame], stats: Profile, cell_rows: int = HASH_ROWS, heavy_rows: int | None = None, broadcast_bytes: int = BROADCAST_BYTES, way: str | None = None) -> Decision:
    """The way that ships fewest rows, by the profile of the inputs, or the way named.

    A grid has the fewest cells whose parts are small enough, but work for every core.  A broadcast counts all
    inputs but the largest once a core.  Values of a grid attribute that more than ``heavy_rows`` rows of an
    input hold are told of, most of them first; they cost a pass only over inputs of more rows than that.
    """
    spark = next(iter(frames.values())).sparkSession
    spec = spec_of_frames(frames, stats.rows)
    cores = spark.sparkContext.defaultParallelism
    cells = max(cores, smallest_k(spec, cell_rows))
    order, received = best_cascade(spec, stats.distinct)
    largest = max(spec.relations, key=spec.size)
    small = sum(estimated_bytes(df) for n, df in frames.items() if n != largest)
    choice = choose_plan(spec, cells, received, float("inf") if small <= broadcast_bytes else 0, cores)
    heavy: dict[str, list] = {}
    way = way or choice.choice
    if way == "grid":
        least = heavy_rows or cell_rows
        for a in select_grid(spec):
            for n, df in frames.items():
                if a in df.columns and stats.rows[n] > least:
                    heavy.setdefault(a, []).extend(v for v in heavy_values(df, a, least) if v not in heavy.get(a, []))
    predicted = {"grid": choice.grid, "cascade": choice.cascade, "broadcast": choice.broadcast}
    return Decision(way, cells, order, predicted, {a: v for a, v in heavy.items() if v})


def broadcast_is_least(frames: Mapping[str, DataFrame], rows: Mapping[str, float], broadcast_bytes: int = BROADCAST_BYTES) -> bool:
    """Whether a copy of the smaller inputs for each core is less than any other way ships, which is every input at least once."""
    largest = max(rows, key=rows.__getitem__)
    small = sum(n for r, n in rows.items() if r != largest)
    cores = next(iter(frames.values())).sparkSession.sparkContext.defaultParallelism
    return cores * small <= rows[largest] + small and sum(estimated_bytes(df) for r, df in frames.items() if r != largest) <= broadcast_bytes


def auto_join(frames: Mapping[str, DataFrame], *, cell_rows: int = HASH_ROWS, heavy_rows: int | None = None, broadcast_bytes: int = BROADCAST_BYTES, way: str | None = None) -> DataFrame:
    """Natural join of the frames in the way that ships least, or in the way named.

    Derived inputs are written once, copies of one input counted once.  In a grid, the heavy values of the
    attribute that has most of them get a grid of their own.
    """
    frames, rows = settle(bind(frames))
    if way is None and broadcast_is_least(frames, rows, broadcast_bytes):
        found = Decision("broadcast", 0, tuple(sorted(rows, key=rows.__getitem__)), {})
    else:
        found = decide(frames, profile(frames, rows), cell_rows, heavy_rows, broadcast_bytes, way)
    if found.way == "grid":
        attribute = max(found.heavy, key=lambda a: len(found.heavy[a]), default=None)
        if attribute:
            return grid_join_with_heavy(frames, found.cells, attribute, found.heavy[attribute])
        plan = plan_grid(frames, found.cells, rows)
        return grid_join(frames, plan.shares, local=plan.local)
    if found.way == "broadcast":
        largest = max(rows, key=rows.__getitem__)
        order = (largest, *(n for n in found.order if n != largest))
        frames = {n: df if n == largest else F.broadcast(df) for n, df in frames.items()}
        return cascade_join(frames, _connected(frames, order), local="auto")
    return cascade_join(frames, found.order, local="auto")


def _connected(frames: Mapping[str, DataFrame], order: tuple[str, ...]) -> list[str]:
    """The same order, but each relation after one that it shares a column with, where there is one."""
    out, left = [order[0]], list(order[1:])
    while left:
        bound = {c for n in out for c in frames[n].columns}
        out.append(next((n for n in left if bound & set(frames[n].columns)), left[0]))
        left.remove(out[-1])
    return out
