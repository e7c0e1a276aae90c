"""A natural join as a hypergraph: relations are schemas, equal attribute names join."""

from __future__ import annotations

from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field


@dataclass(frozen=True)
class JoinSpec:
    """Schemas by relation name, and the rows (or bytes) of each relation."""

    schemas: Mapping[str, tuple[str, ...]]
    sizes: Mapping[str, float] = field(default_factory=dict)

    def __post_init__(self):
        if not self.schemas:
            raise ValueError("a join needs a relation")
        for name, attrs in self.schemas.items():
            if len(set(attrs)) != len(attrs):
                raise ValueError(f"{name} names an attribute twice")
        if unknown := set(self.sizes) - set(self.schemas):
            raise ValueError(f"sizes of unknown relations: {sorted(unknown)}")

    @property
    def relations(self) -> list[str]:
        return list(self.schemas)

    @property
    def attributes(self) -> list[str]:
        """All attributes, in the order of first appearance."""
        return list(dict.fromkeys(a for s in self.schemas.values() for a in s))

    def size(self, relation: str) -> float:
        return float(self.sizes.get(relation, 1))

    def holders(self, attribute: str) -> frozenset[str]:
        """Relations whose schema has the attribute."""
        return frozenset(r for r, s in self.schemas.items() if attribute in s)

    def join_attributes(self) -> list[str]:
        """Attributes of two relations or more."""
        return [a for a in self.attributes if len(self.holders(a)) > 1]

    def with_sizes(self, sizes: Mapping[str, float]) -> JoinSpec:
        return JoinSpec(self.schemas, dict(sizes))

    def components(self) -> list[list[str]]:
        """Relations that hang together by shared attributes."""
        left, out = self.relations, []
        while left:
            group, seen = [left.pop(0)], set()
            seen |= set(self.schemas[group[0]])
            grown = True
            while grown:
                grown = False
                for r in list(left):
                    if seen & set(self.schemas[r]):
                        group.append(r)
                        seen |= set(self.schemas[r])
                        left.remove(r)
                        grown = True
            out.append(group)
        return out


def spec_of(text: str, sizes: Iterable[float] | Mapping[str, float] | None = None) -> JoinSpec:
    """Read ``R(a, b), S(b, c)``: names with attribute lists, parted by commas."""
    schemas: dict[str, tuple[str, ...]] = {}
    rest = text.strip()
    while rest:
        name, found, tail = rest.partition("(")
        inner, closed, rest = tail.partition(")")
        name = name.strip().lstrip(",").strip()
        attrs = tuple(a.strip() for a in inner.split(",") if a.strip())
        if not found or not closed or not name.isidentifier() or not attrs or not all(a.isidentifier() for a in attrs):
            raise ValueError(f"not a join: {text!r}")
        if name in schemas:
            raise ValueError(f"{name} stands twice in {text!r}")
        schemas[name] = attrs
        rest = rest.strip()
        if rest and not rest.startswith(","):
            raise ValueError(f"a comma is missing in {text!r}")
    if sizes is None:
        sizes = {}
    elif not isinstance(sizes, Mapping):
        sizes = dict(zip(schemas, sizes, strict=True))
    return JoinSpec(schemas, dict(sizes))
