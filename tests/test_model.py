"""Graphs, measures and worked examples."""

from fractions import Fraction

import pytest

from graphcarve.graph import model
from graphcarve.graph.derive import GRAPHS
from graphcarve.measures import balance as bal
from graphcarve.measures import cut as cuts
from graphcarve.measures import quality as qual

A, B, C, D, E, F_ = range(1, 7)
TWO_TRIANGLES = [(A, B), (B, C), (A, C), (D, E), (E, F_), (D, F_), (C, D)]


@pytest.fixture(scope="module")
def triangles(spark):
    return model.from_lists(spark, TWO_TRIANGLES)


@pytest.fixture(scope="module")
def halves(spark):
    return spark.createDataFrame([(i, int(i > 3)) for i in range(1, 7)], "id long, part int")


def ids(spark, *values):
    return spark.createDataFrame([(v,) for v in values], "id long")


def test_validate(spark, triangles):
    assert model.validate(triangles) == []
    bad = model.Graph(triangles.vertices, triangles.edges.where("src <> 1"))
    assert model.validate(bad) == ["one-way pairs"]


def test_canonical_pairs(spark):
    df = spark.createDataFrame([(1, 2, 3), (2, 1, 4), (1, 1, 5), (None, 2, 1), (3, 4, 0), (3, 5, -1)], "u long, v long, w long")
    assert [tuple(r) for r in model.canonical_pairs(df, w="w").collect()] == [(1, 2, 7)]


def test_cut_of_halves(spark, triangles, halves):
    r = cuts.cut(triangles, halves).first()
    assert (r["cut_edges"], r["cut_sum"], r["edges"], r["fraction"]) == (1, 2, 7, 1 / 7)
    assert cuts.snc(triangles, halves, 2) == pytest.approx(2 / 3)
    assert bal.imbalance(triangles, halves, 2) == 0
    assert cuts.between_weight(triangles, ids(spark, A, B, C), ids(spark, D, E, F_)) == 1
    assert cuts.psnc(triangles, ids(spark, A, B)) == (2, 2)
    assert tuple(cuts.cross_messages(triangles, halves).first()) == (2, 2)
    assert tuple(bal.check_partition(triangles, halves, 2).first()) == (0, 0, 0, 0)


def test_check_partition_finds_faults(spark, triangles):
    bad = spark.createDataFrame([(1, 0), (1, 1), (2, 7), (99, 0)], "id long, part int")
    assert tuple(bal.check_partition(triangles, bad, 2).first()) == (4, 1, 1, 1)


@pytest.mark.parametrize(("members", "vertex", "sign"), [((A,), B, -1), ((A, B), C, -1), ((A, B, C), D, 1), ((A, B, C, D), E, -1)])
def test_psnc_delta(spark, triangles, members, vertex, sign):
    """The size-normalised cut runs 2, 1, 1/3, 1/2, 2/5, 0 along the chain: it isn't monotone."""
    assert cuts.psnc_delta(triangles, ids(spark, *members), vertex) == sign


def test_empty_parts_are_reported(spark, triangles, halves):
    r = {x["part"]: x["cut"] for x in cuts.part_cut(triangles, halves, 4).collect()}
    assert r == {0: 1, 1: 1, 2: 0, 3: 0}
    assert bal.balance(triangles, halves, 4).first()["parts"] == 2


def test_clustering_and_stats(triangles):
    assert qual.avg_clustering(triangles) == pytest.approx((4 * 1 + 2 * 1 / 3) / 6)
    assert tuple(qual.graph_stats(triangles).first()) == (6, 7, 7, 0, 3)


def test_agreement(spark, halves):
    truth = spark.createDataFrame([(i, "ab"[i > 3]) for i in range(1, 7)], "id long, group string")
    r = qual.agreement(halves, truth).first()
    assert r["purity"] == 1 and r["nmi"] == pytest.approx(1)


def test_renumber_and_subgraphs(spark):
    g = model.from_lists(spark, [(10**9, 5), (5, 7), (7, 10**12)])
    h, names = model.renumber(g)
    assert sorted(r["rank"] for r in names.collect()) == [0, 1, 2, 3]
    assert model.validate(h) == []
    assert model.induced(g, ids(spark, 5, 7)).edges.count() == 2
    assert model.remove(g, ids(spark, 5)).edges.count() == 2
    assert model.filter_degree(g, 2).vertices.count() == 2
    assert model.filter_edges(g, "dst > 100").edges.count() == 4


@pytest.mark.parametrize("name", sorted(GRAPHS))
def test_derived_graphs_are_sound(spark, tiny, name):
    g = GRAPHS[name](spark, tiny)
    assert model.validate(g) == []
    assert g.vertices.limit(1).count() == 1


def test_fraction_is_exact():
    assert Fraction(2, 6) == Fraction(1, 3)


def test_joins_of_derived_graphs_are_not_broadcast_by_estimate(spark, tiny, same):
    """Estimates don't see the rows of explode(): at 60 times sf0.1 they sent nine million edges through the driver."""
    from graphcarve.queries import ORACLE_SQL, QUERIES

    planned, measured = "spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"
    spark.conf.set(planned, "10485760")
    spark.conf.unset(measured)
    for name in ("affinity_common", "clustering", "cross_messages", "kl_gain"):
        df = QUERIES[f"{name}_customer_ring"](spark, tiny)
        assert "BroadcastHashJoin" not in df._jdf.queryExecution().executedPlan().toString()
        same(df, tiny, ORACLE_SQL[f"{name}_customer_ring"])
    assert (spark.conf.get(planned), spark.conf.get(measured)) == ("-1", "10485760")
