"""Growing, carving and the whole partitioner."""

from dataclasses import replace
from fractions import Fraction

import numpy as np
import pytest

from graphcarve.api import partition
from graphcarve.carve.bruteforce import min_cut, optimal_part, random_top
from graphcarve.carve.driver import carve
from graphcarve.carve.frame import best_start, grow_frame
from graphcarve.carve.grow import alive_degrees, grow, size_cap
from graphcarve.carve.project import rebalance
from graphcarve.carve.topgraph import from_arrays, to_csr
from graphcarve.graph import model
from graphcarve.graph.derive import customer_ring, nation_trade
from graphcarve.graph.generate import ring_graph
from graphcarve.measures.balance import check_partition, imbalance
from graphcarve.measures.cut import cut, cut_fraction
from graphcarve.specs import CarveSpec, CoarsenSpec


def top_of(edges, sizes):
    src = [e[0] for e in edges] + [e[1] for e in edges]
    dst = [e[1] for e in edges] + [e[0] for e in edges]
    w = [e[2] if len(e) > 2 else 1 for e in edges] * 2
    return from_arrays(np.arange(len(sizes)), np.array(sizes), np.array(src), np.array(dst), np.array(w))


TRIANGLES = top_of([(0, 1), (1, 2), (0, 2), (3, 4), (4, 5), (3, 5), (2, 3)], [1] * 6)


def test_trace_falls_rises_falls():
    r = grow(TRIANGLES, 6, 0, 0.01)
    assert [Fraction(c, s) for _, c, s in r.trace] == [2, 1, Fraction(1, 3), Fraction(1, 2), Fraction(2, 5), 0]
    assert r.members == [0, 1, 2, 3, 4, 5]


@pytest.mark.parametrize("score", ["gain", "per_size", "exact"])
@pytest.mark.parametrize("seed", range(6))
def test_cut_is_kept_incrementally(score, seed):
    top = random_top(12, seed)
    r = grow(top, float(top.sizes.sum()) / 2, 0, 0.5, CarveSpec(score=score))
    for i in range(1, len(r.trace) + 1):
        inside = {v for v, _, _ in r.trace[:i]}
        want = sum(int(w) for v in inside for u, w in zip(*top.neighbours(v), strict=True) if u not in inside)
        assert r.trace[i - 1][1:] == (want, int(top.sizes[list(inside)].sum()))


@pytest.mark.parametrize("seed", range(4))
def test_scores_agree_for_unit_sizes(seed):
    top = replace(random_top(12, seed), sizes=np.ones(12, np.int64))
    a, b = (grow(top, 5, 3, 0.01, CarveSpec(score=s)).members for s in ("gain", "per_size"))
    assert a == b


def test_alpha_cap():
    assert size_cap(37.5, 0.01) == 38
    top = top_of([(0, 1, 5), (1, 2, 1), (2, 3, 1)], [5, 5, 1, 1])
    r = grow(top, 6, 0, 0.01)  # vertex 1 would overshoot, so the part goes on elsewhere
    assert r.size == 6 and 1 not in r.members
    assert grow(top, 3, 0, 0.01).too_heavy


@pytest.mark.parametrize("seed", range(4))
def test_greedy_is_not_better_than_the_optimum(spark, seed):
    top = random_top(10, seed)
    target = float(top.sizes.sum()) / 3
    _, best = optimal_part(spark, top, target, 0.3)
    found = [r.psnc for r in (grow(top, target, v, 0.3) for v in range(10)) if target <= r.size <= size_cap(target, 0.3)]
    assert all(best <= f for f in found)


def test_minimum_cut_splits_off_a_vertex(spark):
    top = top_of([(0, 1, 9), (1, 2, 9), (0, 2, 9), (2, 3, 1)], [1] * 4)
    mask, weight = min_cut(spark, top)
    assert weight == 1 and mask in (0b0111, 0b1000)


def test_kernel_equals_relations(spark, tiny):
    g = nation_trade(spark, tiny)
    top = to_csr(g)
    frame = {}
    for r in grow_frame(g, 6.25, 0.01, 8).collect():
        frame.setdefault(r["start"], []).append((r["step"], r["id"], r["cut"], r["size"]))
    for v in range(len(top)):
        r = grow(top, 6.25, v, 0.01, CarveSpec(disconnected="stop"))
        assert [(i, int(top.ids[x]), c, s) for i, (x, c, s) in enumerate(r.trace)] == sorted(frame[int(top.ids[v])])
    best = best_start(grow_frame(g, 6.25, 0.01, 8)).first()
    mine = min((grow(top, 6.25, v, 0.01, CarveSpec(disconnected="stop")) for v in range(len(top))), key=lambda r: (r.psnc, r.start))
    assert (best["start"], best["cut"], best["size"]) == (int(top.ids[mine.start]), mine.cut, mine.size)


@pytest.mark.parametrize("seed", range(3))
def test_reuse_changes_nothing(seed):
    top = random_top(40, seed, 0.12)
    for retarget in (True, False):
        a, b = (carve(top, 5, 0.05, CarveSpec(reuse=x, retarget=retarget, disconnected="stop")) for x in (True, False))
        assert a == b


def test_spark_and_local_carving_agree(spark):
    top = random_top(24, 3, 0.25)
    assert carve(top, 4, 0.05, spark=spark, local=False) == carve(top, 4, 0.05, local=True)


def test_start_sampling_is_no_better_at_the_first_step():
    top = random_top(40, 1, 0.2)
    degrees = alive_degrees(top, np.ones(40, bool))
    every = min(grow(top, 20, v, 0.1, degrees=degrees).psnc for v in range(40))
    some = carve(top, 4, 0.1, CarveSpec(start_limit=5))
    assert grow(top, 20, some[0][0], 0.1, degrees=degrees).psnc >= every


def test_retargeting_feeds_the_remainder():
    top = top_of([(i, (i + 1) % 400) for i in range(400)], [3] * 400)
    sizes = {r: [int(top.sizes[p].sum()) for p in carve(top, 20, 0.05, CarveSpec(retarget=r, start_limit=4))] for r in (True, False)}
    assert min(sizes[True]) >= min(sizes[False])


def test_last_part_choices():
    top = random_top(12, 2)
    for last in ("remainder", "carve"):
        parts = carve(top, 3, 0.1, CarveSpec(last=last))
        assert sorted(v for p in parts for v in p) == list(range(12))
    assert carve(top, 1) == [list(range(12))]
    with pytest.raises(ValueError):
        carve(top, 13)


@pytest.mark.parametrize("k", [3, 5, 7])
def test_partition_axioms(spark, small, k):
    g = customer_ring(spark, small)
    a = partition(g, k).assignment
    assert tuple(check_partition(g, a, k).first()) == (0, 0, 0, 0)
    assert imbalance(g, a, k) <= 0.0101 + 1 / (1500 / k)
    assert cut_fraction(g, a) < 0.1


def test_cut_of_the_top_is_the_cut_of_its_projection(spark):
    g = ring_graph(1500, spark=spark)
    p = partition(g, 3, coarsen=CoarsenSpec(top_vertices=200))
    top = p.hierarchy.top
    at = spark.createDataFrame([(int(i), n) for n, members in enumerate(p.parts) for i in to_csr(top).ids[members]], "id long, part int")
    assert cut(top, at).first()["cut_sum"] == cut(g, p.assignment).first()["cut_sum"]


def test_printed_variant_and_repair(spark, small):
    g = customer_ring(spark, small)
    a = partition(g, 4, 0.01, replace(CoarsenSpec.as_printed(), max_levels=3), CarveSpec.as_printed()).assignment
    assert tuple(check_partition(g, a, 4).first()) == (0, 0, 0, 0)
    lopsided = g.vertices.selectExpr("id", "CAST(CASE WHEN id < 700 THEN 0 ELSE id % 4 END AS INT) AS part")
    fixed = rebalance(g, lopsided, 4, 0.05)
    assert tuple(check_partition(g, fixed, 4).first()) == (0, 0, 0, 0)
    assert imbalance(g, fixed, 4) < imbalance(g, lopsided, 4)


def test_special_graphs(spark):
    star = model.from_lists(spark, [(0, i) for i in range(1, 9)])
    assert partition(star, 3, 0.5).assignment.count() == 9
    lonely = model.from_lists(spark, [], {5: 1, 6: 1, 7: 1})
    assert {r["part"] for r in partition(lonely, 3).assignment.collect()} == {0, 1, 2}
    empty = model.from_lists(spark, [])
    assert partition(empty, 1).assignment.count() == 0
    pair = model.from_lists(spark, [(1, 2), (2, 3), (7, 8), (8, 9)])
    assert cut_fraction(pair, partition(pair, 2).assignment) == 0
