"""Why a grid looks as it does, and joins written as text."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, SparkSession

from gridweave.operators.grid import grid_join, plan_grid
from gridweave.plans.cost import cost_expression
from gridweave.plans.dominance import select_grid
from gridweave.plans.rounding import round_exact
from gridweave.plans.solver import optimize_shares
from gridweave.plans.spec import JoinSpec, spec_of
from gridweave.plans.witness import vanishing_witness


def explain_grid(spec: JoinSpec, k: int) -> str:
    """Terms, dropped attributes and why, witness, shares before and after rounding, predicted communication."""
    plan = optimize_shares(spec, k)
    cost = cost_expression(spec, select_grid(spec))
    whole = round_exact(cost, k)
    found = vanishing_witness(cost)
    lines = [
        f"cells: {k}",
        f"cost: {cost.pretty()}",
        *(f"share 1: {a} ({why})" for a, why in plan.dropped.items()),
        f"witness: {found.left} = {found.right}, terms {', '.join(found.surplus)} would vanish" if found else "witness: none",
        f"method: {plan.method}, optimality gap {plan.gap:.1e}",
        *(f"share of {a}: {plan.shares[a]:.3f} -> {whole[a]}" for a in cost.grid),
        *(f"{r}: {spec.size(r):.0f} rows, {cost.replication(r, whole):.0f} copies, ships {t:.0f}" for r, t in cost.terms(whole).items()),
        f"total: {plan.cost:.0f} real, {cost.evaluate(whole):.0f} whole; elapsed: {cost.evaluate(whole) / k:.0f} a cell",
    ]
    return "\n".join(lines)


def explain_rows(spec: JoinSpec, k: int) -> list[dict]:
    """One row a relation: size, copies and rows shipped at whole shares."""
    cost = cost_expression(spec, select_grid(spec))
    whole = round_exact(cost, k)
    return [{"relation": r, "size": int(spec.size(r)), "copies": int(cost.replication(r, whole)), "shipped": int(t)} for r, t in cost.terms(whole).items()]


def multiway_sql(spark: SparkSession, text: str, k: int, views: Mapping[str, str] | None = None, **how) -> DataFrame:
    """Natural join written as ``R(a, b), S(b, c)``: each name is a view whose columns take the given names in order."""
    spec = spec_of(text)
    frames = {}
    for name, attrs in spec.schemas.items():
        df = spark.table((views or {}).get(name, name))
        if len(df.columns) != len(attrs):
            raise ValueError(f"{name} has {len(df.columns)} columns, not {len(attrs)}")
        frames[name] = df.toDF(*attrs)
    return grid_join(frames, plan_grid(frames, k).shares, **how)
