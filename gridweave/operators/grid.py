"""The grid join: any natural join in one shuffle of each input.

Every row goes to the cells that agree with its own grid attributes, so all partners of a result row meet
in exactly one cell.  The cell is the first key of every local join: Spark keeps the one exchange of each
input and puts none between the joins.
"""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridweave.functions.cells import base_cell, missing_offsets, offsets_column
from gridweave.operators.inputs import settle
from gridweave.plans.cost import cost_expression
from gridweave.plans.dominance import select_grid
from gridweave.plans.rounding import round_exact, round_near
from gridweave.plans.solver import SharePlan, optimize_shares
from gridweave.plans.spec import JoinSpec

LOCAL = {"merge": "merge", "shuffle_hash": "shuffle_hash", "auto": None}
#: A relation without a grid attribute goes to every cell; up to this estimated size it is broadcast instead.
BROADCAST_BYTES = 64 << 20
#: Up to so many predicted rows of any input in a cell, hash tables are built; beyond, cells are sorted, which spills.
HASH_ROWS = 500_000


def shared_columns(frames: Mapping[str, DataFrame]) -> list[str]:
    """Columns of two relations or more: the join attributes."""
    seen: dict[str, int] = {}
    for df in frames.values():
        for c in df.columns:
            seen[c] = seen.get(c, 0) + 1
    return [c for c, n in seen.items() if n > 1]


def spec_of_frames(frames: Mapping[str, DataFrame], sizes: Mapping[str, float] | None = None) -> JoinSpec:
    """Schemas by column names; a relation's private columns are attributes that stay out of the grid anyway."""
    return JoinSpec({name: tuple(df.columns) for name, df in frames.items()}, dict(sizes or {}))


def estimated_bytes(df: DataFrame) -> int:
    """The optimizer's own estimate."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def count_rows(frames: Mapping[str, DataFrame], weights: str = "rows") -> dict[str, float]:
    """Sizes for the optimizer: exact rows, or the planner's estimated bytes, which need no scan."""
    if weights == "bytes":
        return {name: float(estimated_bytes(df)) for name, df in frames.items()}
    counts = None
    for name, df in frames.items():
        one = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("relation"), "n")
        counts = one if counts is None else counts.unionByName(one)
    return {r["relation"]: float(r["n"]) for r in counts.collect()}  # one row a relation


def _common_type(types: Sequence[T.DataType]) -> T.DataType:
    """A type in which equal values have equal hashes."""
    first = types[0]
    if all(t == first for t in types):
        return first
    whole = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
    if all(isinstance(t, whole) for t in types):
        return T.LongType()
    if all(isinstance(t, (*whole, T.FloatType, T.DoubleType)) for t in types):
        return T.DoubleType()
    if all(isinstance(t, (*whole, T.DecimalType)) for t in types):
        places = max(t.scale for t in types if isinstance(t, T.DecimalType))
        return T.DecimalType(38, places)
    if all(isinstance(t, (T.DateType, T.TimestampType)) for t in types):
        return T.TimestampType()
    raise TypeError(f"cannot join on values of types {[t.simpleString() for t in types]}")


def bind(frames: Mapping[str, DataFrame]) -> dict[str, DataFrame]:
    """Give join attributes one type, and drop the rows that cannot join: those with a null attribute."""
    joint = shared_columns(frames)
    types = {}
    for a in joint:
        kinds = [df.schema[a].dataType for df in frames.values() if a in df.columns]
        if any(isinstance(t, (T.MapType, T.VariantType)) for t in kinds):
            raise TypeError(f"{a}: maps and variants have no equality to join on")
        types[a] = _common_type(kinds)
    out = {}
    for name, df in frames.items():
        own = [a for a in joint if a in df.columns]
        for a in own:
            if df.schema[a].dataType != types[a]:
                df = df.withColumn(a, F.col(a).cast(types[a]))
            if isinstance(types[a], (T.FloatType, T.DoubleType)):
                df = df.withColumn(a, F.col(a) + F.lit(0.0))  # -0.0 is 0.0
            df = df.where(F.col(a).isNotNull())
        out[name] = df
    return out


def join_order(schemas: Mapping[str, Sequence[str]], sizes: Mapping[str, float] | None = None) -> list[str]:
    """Smallest first, then always a relation that shares most attributes with what is joined already."""
    sizes = sizes or {}
    left = list(schemas)
    out = [min(left, key=lambda r: (sizes.get(r, 0), left.index(r)))]
    bound = set(schemas[out[0]])
    while len(out) < len(left):
        rest = [r for r in left if r not in out]
        nxt = max(rest, key=lambda r: (len(bound & set(schemas[r])) > 0, len(bound & set(schemas[r])), -sizes.get(r, 0), -left.index(r)))
        out.append(nxt)
        bound |= set(schemas[nxt])
    return out


def replicate(df: DataFrame, shares: Mapping[str, int], bucket: str = "xxhash64", present: Sequence[str] | None = None) -> DataFrame:
    """Add ``cell``: one copy of each row for every cell it belongs to. No shuffle."""
    own = [a for a in shares if a in (df.columns if present is None else present)]
    base = base_cell(own, shares, bucket)
    if len(missing_offsets(own, {a: min(s, 2) for a, s in shares.items()})) == 1:
        return df.withColumn("cell", base)
    return df.withColumn("_base", base).withColumn("_off", F.explode(offsets_column(own, shares))).withColumn("cell", (F.col("_base") + F.col("_off")).cast("int")).drop("_base", "_off")


@dataclass(frozen=True)
class GridPlan:
    """Whole shares for a grid join, and where they come from."""

    shares: dict[str, int]
    real: SharePlan
    spec: JoinSpec

    @property
    def cells(self) -> int:
        return math.prod(self.shares.values())

    @property
    def shipped(self) -> float:
        return cost_expression(self.spec, tuple(self.shares)).evaluate(self.shares)

    @property
    def local(self) -> str:
        """How to join inside the cells, by the largest predicted part of an input in one of them."""
        terms = cost_expression(self.spec, tuple(self.shares)).terms(self.shares)
        return "shuffle_hash" if max(terms.values()) <= HASH_ROWS * self.cells else "merge"


def plan_grid(frames: Mapping[str, DataFrame], k: int, sizes: Mapping[str, float] | None = None, rounding: str = "exact", weights: str = "rows") -> GridPlan:
    """Optimise the shares for these inputs and round them."""
    spec = spec_of_frames(frames, sizes or count_rows(frames, weights))
    real = optimize_shares(spec, k)
    cost = cost_expression(spec, select_grid(spec))
    shares = round_exact(cost, k) if rounding == "exact" else round_near(cost, real.shares, k)
    return GridPlan(shares, real, spec)


def grid_join(
    frames: Mapping[str, DataFrame],
    shares: Mapping[str, int],
    *,
    local: str = "merge",
    bucket: str = "xxhash64",
    broadcast_full: bool = True,
    order: Sequence[str] | None = None,
    keep_cell: bool = False,
    early_distinct: bool = False,
    observe: dict[str, Observation] | None = None,
) -> DataFrame:
    """Natural join of the frames on the columns they share, in a grid of prod(shares) cells.

    The result is a bag like that of the plain join: each combination of rows that agree appears once.
    ``local`` chooses sorting, which spills, or hashing inside the cells, or leaves it to Spark (``auto``),
    which may broadcast an input that has been dealt out already; ``early_distinct`` removes duplicates from each
    input first, for results that are sets.  ``observe`` is filled with an Observation for each input that is
    dealt out, whose ``rows`` after an action are the rows shipped.  Only inner joins are offered: an outer or as-of join would
    repeat unmatched rows in every copy's cell.
    """
    if local not in LOCAL:
        raise ValueError(f"local must be one of {sorted(LOCAL)}")
    frames = bind(frames)
    joint = shared_columns(frames)
    for a, s in shares.items():
        if s < 1 or s != int(s):
            raise ValueError(f"share of {a} must be a whole number of 1 or more")
        if not any(a in df.columns for df in frames.values()):
            raise ValueError(f"no relation has the grid attribute {a}")
    shares = {a: int(s) for a, s in shares.items()}
    cells = math.prod(shares.values())
    schemas = {name: [c for c in df.columns if c in joint] for name, df in frames.items()}
    order = list(order or join_order(schemas))
    if sorted(order) != sorted(frames):
        raise ValueError("the order must name every relation once")
    dealt, whole = {}, set()
    for name, df in frames.items():
        if early_distinct:
            df = df.dropDuplicates()
        own = [a for a in shares if a in df.columns and shares[a] > 1]
        if broadcast_full and not own and cells > 1 and len(frames) > 1 and estimated_bytes(df) <= BROADCAST_BYTES:
            whole.add(name)
            dealt[name] = F.broadcast(df)
            continue
        copies = replicate(df, shares, bucket)
        if observe is not None:
            observe[name] = Observation()
            copies = copies.observe(observe[name], F.count(F.lit(1)).alias("rows"))
        dealt[name] = copies.repartitionById(cells, "cell")
    order = [r for r in order if r not in whole] + [r for r in order if r in whole]
    if len(whole) == len(frames):
        raise ValueError("a grid needs a relation that holds one of its attributes")
    out, bound = dealt[order[0]], set(schemas[order[0]])
    for name in order[1:]:
        keys = [a for a in schemas[name] if a in bound]
        right = dealt[name]
        if name not in whole:
            keys = ["cell", *keys]
            if LOCAL[local]:
                right = right.hint(LOCAL[local])
        out = out.join(right, keys) if keys else out.crossJoin(right)
        bound |= set(schemas[name])
    columns = list(dict.fromkeys(c for df in frames.values() for c in df.columns))
    return out.select(*(["cell"] if keep_cell else []), *columns)


def optimal_grid_join(frames: Mapping[str, DataFrame], k: int, sizes: Mapping[str, float] | None = None, **how) -> DataFrame:
    """Grid join with optimised shares, hashing or sorting inside the cells as their predicted sizes allow.

    ``sizes`` must be rows.  Where they are left out, derived inputs are written once and counted by that write,
    copies of one input share both, and plain scans are counted.
    """
    if sizes is None:
        frames, sizes = settle(frames)
    plan = plan_grid(frames, k, sizes)
    return grid_join(frames, plan.shares, **{"local": plan.local, **how})


def two_way_join(left: DataFrame, right: DataFrame, on: str, k: int, local: str = "shuffle_hash") -> DataFrame:
    """Both inputs dealt into k buckets of one attribute; the grid join with one dimension."""
    return grid_join({"left": left, "right": right}, {on: k}, local=local)


def square_grid_join(r: DataFrame, s: DataFrame, t: DataFrame, m: int, **how) -> DataFrame:
    """Chain of three with the same number of buckets on both links, without optimisation."""
    first = [c for c in s.columns if c in r.columns]
    second = [c for c in s.columns if c in t.columns]
    if len(first) != 1 or len(second) != 1:
        raise ValueError("a chain shares one column between neighbours")
    return grid_join({"r": r, "s": s, "t": t}, {first[0]: m, second[0]: m}, **how)


def heavy_values(df: DataFrame, attribute: str, min_rows: int, most: int = 1000) -> list:
    """Values of at least ``min_rows`` rows; there can be no more than rows / min_rows of them."""
    found = df.groupBy(attribute).count().where(F.col("count") >= min_rows).limit(most + 1).collect()
    if len(found) > most:
        raise ValueError(f"more than {most} values are that heavy; raise min_rows")
    return [r[0] for r in found if r[0] is not None]


def grid_join_with_heavy(frames: Mapping[str, DataFrame], k: int, attribute: str, heavy: Sequence, **how) -> DataFrame:
    """Give the heavy values of one attribute a grid of their own in which that attribute has no dimension.

    Their rows are then spread along the other attributes, and the light rest keeps the optimum.  The two
    results don't overlap, as every result row has one value of the attribute.
    """
    if not heavy:
        return optimal_grid_join(frames, k, **how)
    frames, _ = settle(frames)
    value = F.col(attribute).isin(list(heavy))
    light = {n: df.where(~value) if attribute in df.columns else df for n, df in frames.items()}
    hot = {n: df.where(value) if attribute in df.columns else df for n, df in frames.items()}
    spec = spec_of_frames(hot, count_rows(hot))
    without = JoinSpec({n: tuple(a for a in s if a != attribute) or (f"_{n}",) for n, s in spec.schemas.items()}, spec.sizes)
    rest = select_grid(without)
    shares = round_exact(cost_expression(without, rest), k)
    shares = {a: s for a, s in shares.items() if not a.startswith("_")}
    return optimal_grid_join(light, k, **how).unionByName(grid_join(hot, shares, broadcast_full=False, **how))


def grid_join_tagged(frames: Mapping[str, DataFrame], shares: Mapping[str, int], bucket: str = "xxhash64") -> DataFrame:
    """All relations in one tagged union and one shuffle, joined n ways in each cell by Arrow.

    A cell is held in memory; this is the variant to compare with, not the default.
    """
    import pyarrow as pa

    frames = bind(frames)
    cells = math.prod(shares.values())
    union = None
    for name, df in frames.items():
        one = replicate(df, shares, bucket).withColumn("_tag", F.lit(name))
        union = one if union is None else union.unionByName(one, allowMissingColumns=True)
    schemas = {name: df.columns for name, df in frames.items()}
    order = join_order({n: [c for c in s if c in shared_columns(frames)] for n, s in schemas.items()})
    columns = list(dict.fromkeys(c for df in frames.values() for c in df.columns))
    types = T.StructType([T.StructField(c, next(df.schema[c].dataType for df in frames.values() if c in df.columns)) for c in columns])

    def run(table: pa.Table) -> pa.Table:
        tags = table.column("_tag")
        import pyarrow.compute as pc

        parts = {n: table.filter(pc.equal(tags, n)).select(s) for n, s in schemas.items()}
        out = parts[order[0]]
        for n in order[1:]:
            keys = [c for c in parts[n].column_names if c in out.column_names]
            if keys:
                out = out.join(parts[n], keys=keys, join_type="inner")
            else:
                one = lambda t: t.append_column("_one", pa.array([1] * t.num_rows, pa.int8()))
                out = one(out).join(one(parts[n]), keys=["_one"], join_type="inner").drop_columns(["_one"])
        return out.select(columns)

    return union.repartitionById(cells, "cell").groupBy("cell").applyInArrow(run, types)


def cell_load(frames: Mapping[str, DataFrame], shares: Mapping[str, int], bucket: str = "xxhash64") -> DataFrame:
    """Rows received by each cell that receives any: cell, rows."""
    frames = bind(frames)
    cells = None
    for df in frames.values():
        one = replicate(df.select(*[c for c in df.columns if c in shares]), shares, bucket, df.columns).select("cell")
        cells = one if cells is None else cells.unionAll(one)
    return cells.groupBy("cell").agg(F.count(F.lit(1)).alias("rows"))


def semijoin_reduce(frames: Mapping[str, DataFrame], rounds: int = 1) -> dict[str, DataFrame]:
    """Drop rows without a partner in each neighbouring relation before they are replicated."""
    frames = bind(frames)
    joint = shared_columns(frames)
    for _ in range(rounds):
        reduced = {}
        for name, df in frames.items():
            for other, right in frames.items():
                keys = [c for c in df.columns if c in joint and c in right.columns]
                if other != name and keys:
                    df = df.join(right.select(*keys).distinct(), keys, "left_semi")
            reduced[name] = df
        frames = reduced
    return frames

