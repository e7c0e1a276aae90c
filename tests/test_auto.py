"""Joins that plan themselves: what is chosen, what is computed once, and that all ways agree."""

import random
from itertools import permutations

import pytest

from gridweave.operators.auto import auto_join, broadcast_is_least, decide, profile
from gridweave.operators.cascade import cascade_join
from gridweave.operators.inputs import is_derived, settle
from gridweave.plans.order import best_cascade, estimate_rows
from gridweave.plans.spec import JoinSpec
from gridweave.queries.joins import triangle
from gridweave.sources import workloads as w

SF = "/root/testdata/sf0.001"


def same(a, b):
    cols = sorted(a.columns)
    return a.select(cols).exceptAll(b.select(cols)).count() == 0 and b.select(cols).exceptAll(a.select(cols)).count() == 0


def test_copies_of_an_input_are_settled_once(spark):
    frames = triangle(spark, SF)
    settled, rows = settle(frames)
    assert len({str(df.inputFiles()) for df in settled.values()}) == 1 and len(set(rows.values())) == 1
    assert rows["R"] == frames["R"].count() and settled["T"].columns == ["a", "c"] and not any(map(is_derived, settled.values()))
    chain = w.customer_order_line(spark, SF)
    assert not any(map(is_derived, chain.values()))
    assert settle(chain)[1] == {n: df.count() for n, df in chain.items()}


@pytest.mark.parametrize("way", ["grid", "cascade", "broadcast"])
def test_all_ways_agree(spark, way):
    for frames in (w.customer_order_line(spark, SF), triangle(spark, SF), w.star(spark, SF, 3)):
        assert same(auto_join(frames, way=way), cascade_join(frames))


def test_choices_follow_the_sizes(spark):
    star = w.star(spark, SF, 3)
    star, rows = settle(star)
    rows = {**rows, "lineitem": 1e9}
    assert decide(star, profile(star, rows)).way == "broadcast" and broadcast_is_least(star, rows)
    assert not broadcast_is_least(star, {**rows, "lineitem": 1.0}) and not broadcast_is_least(star, rows, 0)
    assert "BroadcastHashJoin" in auto_join(w.star(spark, SF, 3))._jdf.queryExecution().executedPlan().toString()
    assert decide(star, profile(star, rows), broadcast_bytes=0).way in ("grid", "cascade")
    graph, rows = settle(triangle(spark, SF))
    stats = profile(graph, rows)
    assert decide(graph, stats, broadcast_bytes=0).way == "grid"
    assert decide(graph, stats, cell_rows=10, broadcast_bytes=0).cells > decide(graph, stats, cell_rows=10**6, broadcast_bytes=0).cells


def test_heavy_values_are_split_by_default(spark):
    rng = random.Random(3)
    edge = lambda hot: [(rng.randrange(60), rng.randrange(60)) for _ in range(300)] + [(0, rng.randrange(500)) if hot else (rng.randrange(500), 0) for _ in range(200)]
    frames = {"R": spark.createDataFrame(edge(False), "a long, b long"), "S": spark.createDataFrame(edge(True), "b long, c long"), "T": spark.createDataFrame(edge(False), "a long, c long")}
    stats = profile(frames, {n: 500.0 for n in frames})
    found = decide(frames, stats, cell_rows=100, heavy_rows=100, broadcast_bytes=0, way="grid")
    assert found.heavy.get("b") == [0]
    assert same(auto_join(frames, heavy_rows=100, way="grid"), cascade_join(frames))


def test_best_cascade_equals_enumeration():
    rng = random.Random(1)
    for _ in range(60):
        n = rng.randint(2, 5)
        names = [f"r{i}" for i in range(n)]
        schemas = {r: tuple(sorted({rng.choice("abcd") for _ in range(2)} | {"abcd"[i % 4]})) for i, r in enumerate(names)}
        sizes = {r: float(rng.randint(1, 1000)) for r in names}
        distinct = {r: {a: float(rng.randint(1, 50)) for a in schemas[r]} for r in names}
        spec = JoinSpec(schemas, sizes)

        def received(order):
            out, bound = 0.0, set(schemas[order[0]])
            for i, r in enumerate(order[1:], 1):
                if not bound & set(schemas[r]) and any(bound & set(schemas[x]) for x in order[i:]):
                    return None
                out += estimate_rows(spec, distinct, frozenset(order[:i])) + sizes[r]
                bound |= set(schemas[r])
            return out

        want = min(x for x in map(received, permutations(names)) if x is not None)
        assert best_cascade(spec, distinct)[1] == pytest.approx(want)


def test_spec_of_one_relation():
    assert best_cascade(JoinSpec({"r": ("a",)}, {"r": 5.0}), {"r": {"a": 5.0}}) == (("r",), 5.0)
