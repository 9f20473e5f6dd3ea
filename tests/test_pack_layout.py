"""Tops of many components, ranks on a layout, and where intermediate tables go."""

from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from graphcarve.api import partition
from graphcarve.baselines.simple import hash_partition
from graphcarve.carve.pack import prefix_sums
from graphcarve.coarsen.contract import split_disconnected
from graphcarve.graph.derive import GRAPHS
from graphcarve.graph.model import graph_from
from graphcarve.measures.balance import balance, check_partition
from graphcarve.measures.cut import cut
from graphcarve.mining import pagerank as ranking
from graphcarve.session import cut_lineage, shared_folder
from graphcarve.specs import CoarsenSpec


def test_prefix_sums(spark):
    rows = [(i * 7 % 101, i % 5) for i in range(101)]
    got = {r["a"]: r["before"] for r in prefix_sums(spark.createDataFrame(rows, "a int, x int"), "a", "x").collect()}
    assert got == {a: sum(x for b, x in rows if b < a) for a, _ in rows}
    assert prefix_sums(spark.createDataFrame([], "a int, x int"), "a", "x").count() == 0


@pytest.mark.parametrize("k", [4, 300])
def test_many_components_are_packed_whole(spark, k):
    g = graph_from(spark.range(600).select((F.col("id") * 2).alias("u"), (F.col("id") * 2 + 1).alias("v")), "u", "v")
    p = partition(g, k, 0.01, CoarsenSpec(top_vertices=k)).assignment
    assert cut(g, p).first()["cut_edges"] == 0 and not any(check_partition(g, p, k).first())
    assert balance(g, p, k).first()["most"] == 1200 // k


def test_large_components_are_carved_and_small_ones_fill(spark):
    """A path of 300 vertices that fills one part and a half, 80 single vertices and 60 pairs, in four parts."""
    rows = [(i, i + 1) for i in range(299)] + [(1000 + 2 * i, 1001 + 2 * i) for i in range(60)]
    g = graph_from(spark.createDataFrame(rows, "u long, v long"), "u", "v", vertices=spark.range(2000, 2080).unionByName(spark.createDataFrame([(x,) for r in rows for x in r], "id long")))
    p = partition(g, 4, 0.04, CoarsenSpec(top_vertices=4, max_levels=0)).assignment
    assert not any(check_partition(g, p, 4).first())
    b = balance(g, p, 4).first()
    assert b["total"] == 500 and b["most"] <= 131
    assert cut(g, p).first()["cut_edges"] <= 4


def test_split_components_of_any_diameter(spark):
    g = graph_from(spark.range(200).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v")), "u", "v")
    labels = g.vertices.select("id", F.when(F.col("id") == 120, 1).otherwise(0).cast("long").alias("label"))
    got = {r["label"]: r["n"] for r in split_disconnected(g, labels).groupBy("label").agg(F.count("*").alias("n")).collect()}
    assert got == {0: 120, 120: 1, 121: 80}


def outside_caches(plan: str) -> list[str]:
    """The lines of a plan that aren't below a cached relation."""
    out, below = [], None
    for line in plan.split("\n"):
        depth = len(line) - len(line.lstrip(" :+-*"))
        if below is not None and depth > below:
            continue
        below = depth if "InMemoryRelation" in line else None
        out.append(line)
    return out


def test_laid_out_ranks_leave_the_edges_where_they_are(spark, small, monkeypatch):
    g = GRAPHS["order_part"](spark, small)
    plans = []

    def seen(df, name):
        if name.startswith("ranks"):
            plans.append(df._jdf.queryExecution().executedPlan().toString())
        return cut_lineage(df, name)

    monkeypatch.setattr(ranking, "cut_lineage", seen)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        laid = ranking.pagerank(g, 3, assignment=cut_lineage(hash_partition(g.vertices, 4), "a"), k=4, cut_every=1)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    exchanges = [x for x in outside_caches(plans[1]) if "Exchange" in x]
    # sums by the receiver's part, and the few ranks read back from their table
    assert len(exchanges) == 2 and any("dp" in x for x in exchanges)
    plain = ranking.pagerank(g, 3)
    assert laid.exceptAll(plain).count() == 0 and laid.count() == plain.count()


def test_intermediate_tables_need_a_shared_folder_on_a_cluster():
    def session(master, folder=None):
        return SimpleNamespace(conf=SimpleNamespace(get=lambda name, default: folder), sparkContext=SimpleNamespace(master=master))

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        shared_folder(session("spark://host:7077"))
    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        shared_folder(session("local-cluster[2,1,1024]"))
    assert shared_folder(session("yarn", "hdfs://x/y/")) == "hdfs://x/y"
    assert shared_folder(session("local[2]")).startswith("file:")
