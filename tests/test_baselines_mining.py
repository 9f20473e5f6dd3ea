"""Baselines, generators, mining and layouts."""

import pytest
from pyspark.sql import functions as F

from graphcarve.api import partition
from graphcarve.baselines.multilevel import heavy_matching, multilevel_partition
from graphcarve.baselines.refine import gains, kl_refine
from graphcarve.baselines.simple import hash_partition, label_partition, min_cut_singleton, random_partition, range_partition
from graphcarve.baselines.spectral import bisect_recursive, laplacian_vector, spectral_frame, spectral_partition
from graphcarve.baselines.streaming import stream_greedy
from graphcarve.carve.topgraph import to_csr
from graphcarve.functions.hashing import PRIME, mix, mix_int
from graphcarve.graph import model
from graphcarve.graph.generate import attachment_graph, ring_graph
from graphcarve.layout.relocate import per_part, relocate
from graphcarve.measures.balance import check_partition, imbalance
from graphcarve.measures.cut import cut, cut_fraction
from graphcarve.measures.quality import avg_clustering, graph_stats
from graphcarve.mining.cliques import clique_percolation
from graphcarve.mining.components import bfs, components, neighbourhood
from graphcarve.mining.modularity import greedy_modularity, modularity
from graphcarve.mining.pagerank import MASS, pagerank
from graphcarve.mining.triangles import triangles
from graphcarve.plans import experiments


@pytest.fixture(scope="module")
def ring(spark):
    g = ring_graph(1200, spark=spark)
    return model.Graph(g.vertices.persist(), g.edges.persist())


@pytest.fixture(scope="module")
def houses(spark):
    """Two squares with a diagonal, joined by an edge, and a lonely vertex."""
    edges = [(1, 2), (2, 3), (3, 4), (4, 1), (1, 3), (11, 12), (12, 13), (13, 14), (14, 11), (11, 13), (4, 11)]
    return model.from_lists(spark, edges, {i: 1 for i in (1, 2, 3, 4, 11, 12, 13, 14, 99)})


def test_mix_is_the_same_everywhere(spark, duck, small):
    from graphcarve.functions.hashing import mix_sql

    got = [r[0] for r in spark.range(2000, 2100).select(mix("id", 5)).collect()]
    assert got == [mix_int(i, 5) for i in range(2000, 2100)] == [r[0] for r in duck(small, f"SELECT {mix_sql('i', 5)} FROM range(2000, 2100) t(i)")[1]]
    assert all(0 <= x < PRIME for x in got)


@pytest.mark.parametrize("k", [4, 7])
def test_hash_cuts_as_chance_does(ring, k):
    e = ring.edges.count() / 2
    want, spread = 1 - 1 / k, ((1 - 1 / k) / k / e) ** 0.5
    assert abs(cut_fraction(ring, hash_partition(ring.vertices, k)) - want) < 4 * spread + 0.02
    assert abs(cut_fraction(ring, random_partition(ring.vertices, k, 3)) - want) < 4 * spread + 0.02


def test_range_blocks(spark):
    v = model.unit_vertices(spark.range(100, 110))
    sizes = [r["count"] for r in range_partition(v, 4).groupBy("part").count().orderBy("part").collect()]
    assert sizes == [3, 3, 2, 2]


def test_methods_beat_hashing(ring):
    chance = cut_fraction(ring, hash_partition(ring.vertices, 4))
    made = {
        "carve": partition(ring, 4).assignment, "multilevel": multilevel_partition(ring, 4), "spectral": spectral_partition(ring, 4),
        "plain": spectral_partition(ring, 4, refined=False), "stream": stream_greedy(ring, 4), "labels": label_partition(ring, 4),
    }
    fractions = {}
    for name, a in made.items():
        assert tuple(check_partition(ring, a, 4).first()) == (0, 0, 0, 0), name
        fractions[name] = cut_fraction(ring, a)
        assert fractions[name] < chance / 2, name
    assert fractions["spectral"] <= fractions["plain"]
    assert imbalance(ring, made["carve"], 4) <= 0.011


def test_powers_of_two_only(ring):
    with pytest.raises(ValueError):
        spectral_partition(ring, 3)
    assert set(bisect_recursive(to_csr(ring), 4)) == {0, 1, 2, 3}


def test_spectral_forms_agree(spark):
    g = model.from_lists(spark, [(i, i + 1) for i in range(7)] + [(0, 2), (5, 7)])
    dense = laplacian_vector(to_csr(g))
    frame = {r["id"]: r["x"] for r in spectral_frame(g, 40).collect()}
    same_side = [(dense[i] > 0) == (frame[i] > 0) for i in range(8)]
    assert all(same_side) or not any(same_side)


def test_refinement_never_raises_the_cut(houses):
    start = hash_partition(houses.vertices, 2)
    before = cut(houses, start).first()["cut_sum"]
    after = kl_refine(houses, start, 2, 0.2)
    assert cut(houses, after).first()["cut_sum"] <= before
    assert {r["id"]: r["gain"] for r in gains(houses, houses.vertices.select("id", (F.col("id") > 9).cast("int").alias("part"))).collect()}[4] == -1


def test_matching_is_a_matching(ring):
    sizes = heavy_matching(ring).groupBy("label").count().groupBy("count").count().collect()
    assert {r[0] for r in sizes} <= {1, 2} and max(r[0] for r in sizes) == 2


def test_least_degree_vertex(houses):
    assert tuple(min_cut_singleton(houses).first()) == (2, 2)


def test_generators(spark):
    g = ring_graph(1000, spark=spark)
    assert model.validate(g) == []
    assert 4950 <= graph_stats(g).first()["edges"] <= 5000
    assert 5400 <= graph_stats(ring_graph(1000, mode="shortcut", spark=spark)).first()["edges"] <= 5550
    flat, triads = attachment_graph(spark, 3000, 3), attachment_graph(spark, 3000, 3, triad_p=0.6)
    for x in (flat, triads):
        assert model.validate(x) == []
        assert 0.97 * 3 * 2997 <= graph_stats(x).first()["edges"] <= 3 * 2997
        assert graph_stats(x).first()["max_degree"] > 60
    assert avg_clustering(triads) > 3 * avg_clustering(flat)


def test_neighbourhoods_and_components(spark, houses):
    at = spark.createDataFrame([(1,), (2,)], "id long")
    assert {r["id"] for r in neighbourhood(houses, at).collect()} == {3, 4}
    assert {r["id"]: r["hop"] for r in bfs(houses, at, 2).collect()} == {1: 0, 2: 0, 3: 1, 4: 1, 11: 2}
    assert {r["id"]: r["component"] for r in components(houses).collect()} == {i: 99 if i == 99 else 1 for i in (1, 2, 3, 4, 11, 12, 13, 14, 99)}
    path = model.from_lists(spark, [(i, i + 1) for i in range(300)])
    assert {r["component"] for r in components(path).collect()} == {0}


def test_triangles_cliques_modularity(spark, houses):
    assert triangles(houses).count() == 4
    found = {}
    for r in clique_percolation(houses).collect():
        found.setdefault(r["community"], set()).add(r["id"])
    assert sorted(map(sorted, found.values())) == [[1, 2, 3, 4], [11, 12, 13, 14]]
    halves = houses.vertices.select("id", (F.col("id") > 9).cast("int").alias("part"))
    assert modularity(houses, halves) == pytest.approx(2 * (10 / 22 - (11 / 22) ** 2))
    groups = {r["id"]: r["part"] for r in greedy_modularity(houses).collect()}
    assert len({groups[i] for i in (1, 2, 3, 4)}) == 1 and groups[1] != groups[11] != groups[99]


def test_pagerank(spark, houses):
    plain = pagerank(houses, 10)
    assert abs(plain.agg(F.sum("rank")).first()[0] / MASS - 1) < 1e-6
    laid = pagerank(houses, 10, assignment=hash_partition(houses.vertices, 3), k=3)
    assert sorted(plain.collect()) == sorted(laid.collect())
    real = {r["id"]: r["rank"] for r in pagerank(houses, 10, exact=False).collect()}
    assert sum(real.values()) == pytest.approx(1, abs=1e-9)
    assert all(abs(r["rank"] / MASS - real[r["id"]]) < 1e-6 for r in plain.collect())
    assert pagerank(model.from_lists(spark, [])).count() == 0


def test_relocation(spark, ring):
    a = hash_partition(ring.vertices, 4)
    laid = relocate(ring, a, 4)
    assert laid.rdd.getNumPartitions() == 4
    spread = laid.groupBy(F.spark_partition_id().alias("p"), "part").count().collect()
    assert sorted((r["p"], r["part"]) for r in spread) == [(i, i) for i in range(4)]

    def count(pdf):
        import pandas as pd

        return pd.DataFrame({"part": [int(pdf["part"].iloc[0])], "n": [len(pdf)]})

    inner = sum(r["n"] for r in per_part(ring, a, count, "part int, n long").collect())
    assert inner == laid.where("part = dst_part").count()


def test_experiments(spark, tiny):
    q = experiments.x1_quality(spark, tiny, ["customer_ring", "ring"], ["carve", "hash"]).collect()
    best = {(r["graph"], r["algorithm"]): r["fraction"] for r in q}
    assert all(best[g, "carve"] < best[g, "hash"] for g in ("customer_ring", "ring"))
    r = {x["layout"]: x for x in experiments.x6_rank(spark, tiny, 4, 2, 1, graphs=("customer_ring_wired",)).collect()}
    assert r["carve"]["messages"] < r["hash"]["messages"]
    assert experiments.x7_stats(spark, tiny, ["nation_trade"]).first()["vertices"] == 25


def test_swaps_are_made_above_five_thousand_vertices():
    """Full parts allow no single move, so only swaps can mend the two misplaced vertices."""
    import numpy as np

    from graphcarve.baselines.refine import refine
    from graphcarve.carve.topgraph import from_arrays

    n = 6000
    v = np.arange(n)
    src = np.concatenate([v] * 4)
    dst = np.concatenate([(v + d) % n for d in (1, -1, 2, -2)])
    top = from_arrays(v, np.ones(n, np.int64), src, dst, np.ones(len(src), np.int64))
    part = (v >= n // 2).astype(np.int64)
    part[1000], part[4000] = 1, 0
    got = refine(top, part, 2, 0.0)
    assert got[1000] == got[999] and got[4000] == got[4001] and (np.bincount(got) == n // 2).all()


def test_swaps_of_a_graph_beyond_one_machine(spark, tiny):
    """With a bound of ten vertices the graph is refined by joins: the cut falls, parts stay within their bound, no vertex is lost."""
    from graphcarve.baselines.refine import kl_refine
    from graphcarve.baselines.simple import hash_partition
    from graphcarve.graph.derive import customer_ring
    from graphcarve.graph.model import Graph
    from graphcarve.measures.balance import balance, check_partition
    from graphcarve.measures.cut import cut
    from graphcarve.session import cut_lineage

    g = customer_ring(spark, tiny)
    g = Graph(cut_lineage(g.vertices, "v"), cut_lineage(g.edges, "e"))
    before = cut_lineage(hash_partition(g.vertices, 3), "hash")
    after = kl_refine(g, before, 3, most=10)
    assert cut(g, after).first()["fraction"] < 0.8 * cut(g, before).first()["fraction"]
    assert set(check_partition(g, after, 3).first()) == {0}
    assert balance(g, after, 3).first()["most"] <= max(balance(g, before, 3).first()["most"], -(-balance(g, before, 3).first()["total"] // 3), 1.01 * balance(g, before, 3).first()["total"] / 3)


def test_spectral_of_a_graph_beyond_one_machine(spark):
    """With a bound of 220 vertices, 300 pairs and a ring of 90: pairs can't shrink below 300 and are tied together."""
    from graphcarve.baselines.spectral import spectral_partition
    from graphcarve.carve.pack import bundles
    from graphcarve.graph.model import Graph, from_lists
    from graphcarve.measures.balance import check_partition
    from graphcarve.measures.cut import cut
    from graphcarve.session import cut_lineage

    g = from_lists(spark, [(1000 + 2 * i, 1001 + 2 * i) for i in range(300)] + [(i, (i + j) % 90) for i in range(90) for j in (1, 2)])
    g = Graph(cut_lineage(g.vertices, "v"), cut_lineage(g.edges, "e"))
    tied = bundles(g, 2)
    assert tied.where("id >= 1000").select("label").distinct().count() <= 130
    assert tied.where("id < 90 AND id <> label").count() == 0
    at = spectral_partition(g, 2, most=220)
    assert set(check_partition(g, at, 2).first()) == {0}
    assert cut(g, at).first()["fraction"] <= 0.25


def test_triangles_keep_one_row_an_edge(spark):
    """Two hubs with 200 common neighbours: wedges would be some 20,000 rows."""
    from itertools import combinations

    from graphcarve.graph.model import from_lists
    from graphcarve.mining.triangles import closed, triangle_count, triangles

    edges = [(0, 1)] + [(h, i) for h in (0, 1) for i in range(2, 202)] + [(i, i + 1) for i in range(2, 30)]
    near = {frozenset(e) for e in edges}
    want = {frozenset((a, b, c)) for a, b in edges for c in range(202) if frozenset((a, c)) in near and frozenset((b, c)) in near}
    g = from_lists(spark, edges)
    got = [frozenset((r["a"], r["b"], r["c"])) for r in triangles(g).collect()]
    assert set(got) == want and len(got) == len(want) == triangle_count(g).first()["triangles"]
    assert closed(g).count() <= len(edges)
    assert triangle_count(from_lists(spark, [(0, 1)])).first()["triangles"] == 0


def test_ranks_are_not_broadcast(spark):
    from graphcarve.mining.pagerank import subset_of_keys

    names = ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold")
    before = [spark.conf.get(n, None) for n in names]
    with subset_of_keys(spark):
        left = spark.range(100).repartition(4, "id")
        both = left.join(spark.range(50), "id")
        both.collect()
        assert "BroadcastHashJoin" not in both._jdf.queryExecution().executedPlan().toString()
    assert [spark.conf.get(n, None) for n in names] == before
