"""Affinity, propagation, contraction, levels."""

import pytest
from pyspark.sql import functions as F

from graphcarve.coarsen.affinity import affinity, factors, scale_for
from graphcarve.coarsen.contract import capped, contract, dense_subgraphs, split_disconnected
from graphcarve.coarsen.hierarchy import build_hierarchy
from graphcarve.coarsen.propagate import initial_labels, membership, membership_map, propagate, propagate_round
from graphcarve.graph import model
from graphcarve.graph.derive import customer_ring
from graphcarve.plans.inspect import python_nodes
from graphcarve.specs import CoarsenSpec

TRIANGLES = [(1, 2), (2, 3), (1, 3), (4, 5), (5, 6), (4, 6), (3, 4)]


@pytest.fixture(scope="module")
def triangles(spark):
    return model.from_lists(spark, TRIANGLES)


@pytest.mark.parametrize(("mode", "want"), [("sender", [1 / 2, 1 / 2, 1 / 3]), ("receiver", [1 / 3] * 3), ("common", [1, 1, 0]), ("unit", [1, 1, 1])])
def test_affinity_to_c(triangles, mode, want):
    got = {r["src"]: r["affinity"] for r in affinity(triangles, mode).where("dst = 3").collect()}
    assert [got[i] for i in (1, 2, 4)] == pytest.approx(want)


def test_membership_of_c(triangles):
    got = {r["label"]: r["degree"] for r in membership(triangles, initial_labels(triangles)).where("id = 3").collect()}
    assert got == pytest.approx({1: 3 / 8, 2: 3 / 8, 4: 1 / 4}, abs=1e-6)
    assert membership_map(membership(triangles, initial_labels(triangles))).where("id = 3").first()["degrees"].keys() == {1, 2, 4}


def test_two_cliques(spark):
    k4 = [(a + o, b + o) for o in (0, 10) for a in range(1, 5) for b in range(1, a)]
    g = model.from_lists(spark, [(a, b, 5) for a, b in k4] + [(4, 11, 1)])
    labels, stats = propagate(g)
    assert labels.select("label").distinct().count() == 2
    assert stats[-1].changed == 0
    upper, up = contract(g, labels)
    assert sorted((r["size"], r["internal_w"]) for r in upper.vertices.collect()) == [(4, 30), (4, 30)]
    assert {r["w"] for r in upper.edges.collect()} == {1}
    assert {r["parent"] for r in up.collect()} == {1, 11}
    assert dense_subgraphs(g, labels).where("dense").count() == 2


def test_pair_oscillates_unless_halves_alternate(spark):
    g = model.from_lists(spark, [(1, 2)])
    _, sync = propagate(g, CoarsenSpec(update="sync", max_rounds=6))
    assert len(sync) == 6 and all(s.changed == 2 for s in sync)
    labels, alternating = propagate(g, CoarsenSpec(max_rounds=20))
    assert alternating[-1].changed == 0
    assert labels.select("label").distinct().count() == 1


def test_ties(spark):
    g = model.from_lists(spark, [(1, 5), (1, 9)])
    fixed = factors(g)
    at = spark.createDataFrame([(1, 9), (5, 5), (9, 9)], "id long, label long")
    pick = lambda tie: propagate_round(at, fixed, 1, tie, "sync").where("id = 1").first()["label"]
    assert pick("keep") == 9 and pick("min") == 5 and pick("hash") in (5, 9)


def test_conservation_over_levels(spark, small):
    g = customer_ring(spark, small)
    h = build_hierarchy(g, 4, CoarsenSpec(top_vertices=100))
    assert len(h.levels) >= 2
    weight = lambda x: x.edges.agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0] // 2 + x.vertices.agg(F.sum("internal_w")).first()[0]
    for level in h.levels:
        assert level.graph.vertices.agg(F.sum("size")).first()[0] == 1500
        assert weight(level.graph) == weight(g)
        assert model.validate(level.graph) == []


def test_cap_dissolves_heavy_groups_apart(spark):
    g = model.from_lists(spark, [(1, 2), (2, 3), (3, 4), (4, 5), (5, 6)])
    labels = spark.createDataFrame([(1, 7, 1), (2, 7, 1), (3, 7, 7), (4, 7, 7), (5, 1, 1), (6, 1, 1)], "id long, label long, was long")
    out = capped(g, labels, 3)
    groups = {}
    for r in out.collect():
        groups.setdefault(r["label"], set()).add(r["id"])
    # the heavy group 7 falls back to {1, 2} and {3, 4}; group 1 stays apart from the part that was once called 1
    assert sorted(map(sorted, groups.values())) == [[1, 2], [3, 4], [5, 6]]
    assert capped(g, labels, 1).select("label").distinct().count() == 6


def test_split_disconnected(spark):
    g = model.from_lists(spark, [(1, 2), (3, 4)])
    labels = spark.createDataFrame([(i, 1) for i in range(1, 5)], "id long, label long")
    assert split_disconnected(g, labels).select("label").distinct().count() == 2


def test_rounds_have_no_python(triangles):
    fixed = factors(triangles)
    assert python_nodes(propagate_round(initial_labels(triangles), fixed, 1)) == 0


def test_partition_counts_dont_change_labels(spark, small):
    g = customer_ring(spark, small)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    seen = []
    for n in ("1", "7"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        seen.append(sorted((r["id"], r["label"]) for r in propagate(g, CoarsenSpec(max_rounds=3))[0].collect()))
    spark.conf.set("spark.sql.shuffle.partitions", before)
    assert seen[0] == seen[1]


def test_scale(spark, triangles):
    scale, kind = scale_for(triangles)
    assert scale >= 3 * 10**6 and kind == "long"
    heavy = model.from_lists(spark, [(1, 2, 10**13)], {1: 10**4, 2: 1})
    assert scale_for(heavy)[1] != "long"
    assert factors(heavy).where("score > 0").count() == 2
