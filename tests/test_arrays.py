"""Levels as arrays give what the joins give."""

from dataclasses import replace

import numpy as np
import pytest

from graphcarve.baselines.multilevel import multilevel_partition
from graphcarve.coarsen import arrays, hierarchy
from graphcarve.coarsen.contract import capped, contract
from graphcarve.coarsen.hierarchy import build_hierarchy
from graphcarve.coarsen.matching import heavy_matching, siblings
from graphcarve.coarsen.propagate import propagate
from graphcarve.graph import model
from graphcarve.graph.generate import attachment_graph
from graphcarve.specs import CoarsenSpec


@pytest.fixture(scope="module")
def heavy(spark):
    """Sizes and weights so large that scores take decimals, and a vertex without edges."""
    rng = np.random.default_rng(3)
    edges = [(int(a), int(b), int(w)) for a, b, w in zip(rng.integers(0, 60, 240), rng.integers(0, 60, 240), rng.integers(1, 9, 240) * 10**5, strict=True)]
    return model.from_lists(spark, edges, {**{i: 1 + i * 997 for i in range(60)}, 99: 5})


@pytest.fixture(scope="module")
def light(spark):
    rng = np.random.default_rng(4)
    return model.from_lists(spark, [(int(a) * 7 - 90, int(b) * 7 - 90) for a, b in rng.integers(0, 80, (200, 2))])


SPECS = [CoarsenSpec(), CoarsenSpec(update="sync", tie="min"), CoarsenSpec(tie="hash", affinity="receiver"), CoarsenSpec(affinity="unit", damping=False)]


@pytest.mark.parametrize("spec", SPECS)
@pytest.mark.parametrize("name", ["heavy", "light"])
def test_rounds_cap_and_contraction(request, name, spec):
    graph, spec = request.getfixturevalue(name), replace(spec, max_rounds=3, stable_fraction=1.1)
    g = arrays.read(graph)
    if name == "heavy" and spec.affinity != "unit":
        assert len(arrays.scores(g, spec)) == 2
    label, was, stats = arrays.propagated(g, spec)
    labels, of_joins = propagate(graph, spec)
    want = {r["id"]: (r["label"], r["was"]) for r in labels.collect()}
    assert {int(i): (int(g.ids[a]), int(g.ids[b])) for i, a, b in zip(g.ids, label, was, strict=True)} == want
    assert [(s.changed, s.unsettled) for s in stats] == [(s.changed, s.unsettled) for s in of_joins]
    most = float(g.sizes.sum()) / 12
    groups = arrays.capped(g, label, was, most)
    upper, up = arrays.contracted(g, groups)
    want_graph, want_up = contract(graph, capped(graph, labels, most))
    assert dict(zip(g.ids.tolist(), upper.ids[up].tolist(), strict=True)) == {r["id"]: r["parent"] for r in want_up.collect()}
    assert sorted(zip(upper.ids.tolist(), upper.sizes.tolist(), upper.inner.tolist(), strict=True)) == sorted(map(tuple, want_graph.vertices.collect()))
    assert sorted(zip(upper.ids[upper.rows].tolist(), upper.ids[upper.near].tolist(), upper.w.tolist(), strict=True)) == sorted(map(tuple, want_graph.edges.collect()))


@pytest.mark.parametrize("name", ["heavy", "light"])
def test_matching_and_siblings(request, name):
    graph = request.getfixturevalue(name)
    g, most = arrays.read(graph), 150_000.0
    got = arrays.siblings(g, *arrays.matched(g, most), most)
    want = {r["id"]: r["label"] for r in siblings(graph, heavy_matching(graph, most=most), most).collect()}
    assert dict(zip(g.ids.tolist(), g.ids[got].tolist(), strict=True)) == want


def test_hierarchy_of_arrays_is_that_of_joins(spark, monkeypatch):
    g = attachment_graph(spark, 300, 2)
    spec = CoarsenSpec(top_vertices=60, max_rounds=4)
    of_arrays = build_hierarchy(g, 3, spec)
    monkeypatch.setattr(hierarchy.arrays, "MOST_LEVEL_EDGES", 0)
    of_joins = build_hierarchy(g, 3, spec)
    assert [x.vertices for x in of_arrays.levels] == [x.vertices for x in of_joins.levels]
    assert sorted(map(tuple, of_arrays.top.edges.collect())) == sorted(map(tuple, of_joins.top.edges.collect()))
    assert sorted(map(tuple, of_arrays.levels[1].graph.vertices.collect())) == sorted(map(tuple, of_joins.levels[1].graph.vertices.collect()))


def test_a_star_coarsens_to_the_threshold(spark):
    """Communities of a star are over the cap and a matching takes one edge of it."""
    g = model.from_lists(spark, [(0, i) for i in range(1, 2001)])
    assert build_hierarchy(g, 4).levels[-1].vertices <= 200


@pytest.mark.parametrize("edges", [0, 1000])
def test_multilevel_of_a_star_fits_the_bound(spark, monkeypatch, edges):
    """Of a connected graph that a matching hardly shrinks; the top used to stay above the bound. By joins and as arrays."""
    g = model.from_lists(spark, [(0, i) for i in range(1, 61)])
    monkeypatch.setattr(arrays, "MOST_LEVEL_EDGES", edges)
    at = multilevel_partition(g, 2, stop_at=30, most=40).collect()
    assert len(at) == 61 and {r["part"] for r in at} == {0, 1}
