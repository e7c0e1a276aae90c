"""Which attributes deserve a grid dimension: the others are dominated and keep share 1."""

from __future__ import annotations

from collections.abc import Mapping

from gridweave.plans.spec import JoinSpec


def dominates(spec: JoinSpec, x: str, y: str) -> bool:
    """Every schema that has y has x too."""
    return x != y and spec.holders(y) <= spec.holders(x)


def dominated_attributes(spec: JoinSpec) -> dict[str, str]:
    """Dominated attribute -> one that dominates it.

    Of attributes in exactly the same schemas the first by name stays; the dominator named is one that stays.
    """
    attrs = spec.attributes
    out = {}
    for y in attrs:
        for x in sorted(attrs):
            if dominates(spec, x, y) and (spec.holders(x) > spec.holders(y) or x < y):
                out[y] = x
                break
    for y in out:
        while out[y] in out:
            out[y] = out[out[y]]
    return out


def select_grid(spec: JoinSpec) -> list[str]:
    """The attributes that are not dominated, in order of appearance."""
    gone = dominated_attributes(spec)
    return [a for a in spec.attributes if a not in gone]


def absorb_share(shares: Mapping[str, float], dominator: str, dominated: str) -> dict[str, float]:
    """Give the dominated attribute's share to its dominator; no term of the cost rises by that."""
    out = dict(shares)
    out[dominator] = shares.get(dominator, 1) * shares.get(dominated, 1)
    out[dominated] = 1
    return out
