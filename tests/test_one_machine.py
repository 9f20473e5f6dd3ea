"""Baselines as arrays give what joins give, and the measures of an experiment come from one pass."""

import numpy as np
import pytest

from graphcarve.baselines import multilevel, refine
from graphcarve.baselines.simple import hash_partition, label_propagation
from graphcarve.baselines.streaming import place, stream_greedy
from graphcarve.carve.topgraph import to_csr
from graphcarve.coarsen import arrays
from graphcarve.graph.generate import attachment_graph, ring_graph
from graphcarve.graph.model import Graph, adjacency, from_lists
from graphcarve.measures.balance import imbalance
from graphcarve.measures.cut import cross_messages, cut_fraction, snc, summary
from graphcarve.session import cut_lineage


@pytest.fixture(scope="module")
def ring(spark):
    g = ring_graph(200, spark=spark)
    return Graph(cut_lineage(g.vertices, "v"), cut_lineage(g.edges, "e"))


def parts_of(df):
    return {r[0]: r[1] for r in df.collect()}


def no_write(df, name):
    raise AssertionError(f"wrote {name}")


def test_swap_rounds_as_arrays(spark, ring, monkeypatch):
    at = cut_lineage(hash_partition(ring.vertices, 3), "at")
    want = parts_of(refine.refine_relational(ring, at, 3, rounds=2, most_edges=0))
    assert want != parts_of(at)
    monkeypatch.setattr(refine, "cut_lineage", no_write)
    assert parts_of(refine.refine_relational(ring, at, 3, rounds=2)) == want


def test_multilevel_as_arrays(spark, monkeypatch):
    g = attachment_graph(spark, 150, 2)
    g = Graph(cut_lineage(g.vertices, "v"), cut_lineage(g.edges, "e"))
    with monkeypatch.context() as m:
        m.setattr(arrays, "MOST_LEVEL_EDGES", 0)
        want = parts_of(multilevel.multilevel_partition(g, 3, stop_at=60))
    names, written = [], multilevel.cut_lineage
    monkeypatch.setattr(multilevel, "cut_lineage", lambda df, name: names.append(name) or written(df, name))
    assert parts_of(multilevel.multilevel_partition(g, 3, stop_at=60)) == want
    assert names == ["ml-v", "ml-e"]  # the graph itself, not its levels


def test_multilevel_as_arrays_bundles_components(spark):
    pairs = from_lists(spark, [(2 * i, 2 * i + 1) for i in range(600)])
    at = parts_of(multilevel.multilevel_partition(pairs, 3, stop_at=20, most=250))
    assert len(at) == 1200 and all(at[2 * i] == at[2 * i + 1] for i in range(600))
    assert max(list(at.values()).count(p) for p in range(3)) <= 410


def test_label_propagation_as_arrays(ring, monkeypatch):
    got = parts_of(label_propagation(ring, 6))
    monkeypatch.setattr(arrays, "MOST_LEVEL_EDGES", 0)
    assert got == parts_of(label_propagation(ring, 6))


def test_one_pass_places_as_it_should(ring):
    sizes, placed = [0] * 3, {}
    for r in adjacency(ring).orderBy("id").collect():
        p = place([x["dst"] for x in r["neighbours"]], placed, sizes, 67)
        placed[r["id"]] = p
        sizes[p] += 1
    assert parts_of(stream_greedy(ring, 3)) == placed


@pytest.mark.parametrize("k", [1, 5])
def test_summary_is_the_single_measures(spark, ring, k):
    empty = Graph(ring.vertices, ring.edges.where("false"))
    at = cut_lineage(hash_partition(ring.vertices, min(k, 4)), "at")
    for g in (ring, empty):
        m = cross_messages(g, at).first()
        assert summary(g, at, k) == (cut_fraction(g, at), snc(g, at, k), imbalance(g, at, k), m["messages"], m["combined"])


def plain_moves(top, part, k, cap):
    sizes = np.bincount(part, weights=top.sizes, minlength=k)
    for v in range(len(top)):
        near, w = top.neighbours(v)
        ties = np.bincount(part[near], weights=w, minlength=k)
        ties[sizes + top.sizes[v] > cap] = -1
        best, own = int(np.argmax(ties)), w[part[near] == part[v]].sum()
        if best != part[v] and ties[best] > own and sizes[part[v]] > top.sizes[v]:
            sizes[part[v]] -= top.sizes[v]
            sizes[best] += top.sizes[v]
            part[v] = best


def test_moves_look_at_the_border_only(ring):
    top = to_csr(ring)
    for seed in range(4):
        part = np.random.default_rng(seed).integers(0, 3, len(top)) if seed else np.arange(len(top)) * 3 // len(top)
        got, want = part.copy(), part.copy()
        refine.refine_moves(top, got, 3, 75.0)
        plain_moves(top, want, 3, 75.0)
        assert got.tolist() == want.tolist()
    looked = []
    part = np.arange(len(top)) * 3 // len(top)
    neighbours = type(top).neighbours
    try:
        type(top).neighbours = lambda self, i: looked.append(i) or neighbours(self, i)
        refine.refine_moves(top, part, 3, 75.0)
    finally:
        type(top).neighbours = neighbours
    assert 0 < len(looked) < len(top)


def test_every_level_is_refined_whatever_its_size(spark, ring, monkeypatch):
    seen, whole = [], multilevel.refine
    monkeypatch.setattr(multilevel, "MOST_VERTICES", 100)
    monkeypatch.setattr(multilevel, "refine", lambda top, *rest: seen.append(len(top)) or whole(top, *rest))
    multilevel.multilevel_partition(ring, 3, stop_at=60)
    assert max(seen) == 200


def test_cells_are_refined_alike_as_arrays_and_by_joins(ring, monkeypatch):
    """Passes over cells go on where rounds of swaps have ended, and leave nothing that another pass would mend."""
    at = cut_lineage(hash_partition(ring.vertices, 3), "at")
    got = parts_of(refine.kl_refine(ring, at, 3, passes=20, most=40))
    top = to_csr(ring)
    part = np.array([got[i] for i in top.ids.tolist()])
    assert got != parts_of(refine.refine_relational(ring, at, 3))
    assert refine.refine(top, part, 3, 0.01, 1, 40).tolist() == part.tolist()
    two = parts_of(refine.kl_refine(ring, at, 3, passes=2, most=100))
    monkeypatch.setattr(arrays, "MOST_LEVEL_EDGES", 0)
    assert parts_of(refine.kl_refine(ring, at, 3, passes=2, most=100)) == two


def test_swaps_do_not_depend_on_how_many_candidates_are_kept_sorted(ring, monkeypatch):
    top = to_csr(ring)
    start = np.random.default_rng(3).integers(0, 3, len(top))
    want = refine.refine(top, start, 3, 0.02)
    monkeypatch.setattr(refine, "HELD", refine.LOOK)
    assert refine.refine(top, start, 3, 0.02).tolist() == want.tolist() != start.tolist()
