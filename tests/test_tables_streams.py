"""Sources, sinks, relational operators, streams, the SQL surface, and the registered queries."""

import json

import pytest
from pyspark.sql import functions as F

from graphcarve.baselines.simple import hash_partition
from graphcarve.carve.frame import grow_frame
from graphcarve.functions import surface
from graphcarve.graph import model
from graphcarve.graph.derive import customer_ring, nation_trade, user_key
from graphcarve.graph.model import adjacency
from graphcarve.operators import joins, tables
from graphcarve.plans.inspect import exchanges, operators, pushed_filters, read_columns
from graphcarve.sources import edges as sources
from graphcarve.sources import sinks
from graphcarve.sources.tables import load_table
from graphcarve.streaming import ingest
from graphcarve.streaming.placement import place_stream

ADJACENCY = "% a comment\n4 3\n2\n1 3\n2 4\n3\n"
WEIGHTED = "3 2 1\n2 5\n1 5 3 7\n2 7\n"


def test_edge_list(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# head\n1\t2\n2\t3\n# more\n3\t1\n")
    assert sorted(map(tuple, sources.read_edge_list(spark, str(tmp_path / "e.txt")).collect())) == [(1, 2), (2, 3), (3, 1)]
    assert sources.read_edges(spark, str(tmp_path / "e.txt"), "csv", "x string").count() == 5


def test_adjacency_forms_agree(spark, tmp_path):
    spark.dataSource.register(sources.AdjacencySource)
    for name, text in (("plain", ADJACENCY), ("weighted", WEIGHTED)):
        path = tmp_path / f"{name}.graph"
        path.write_text(text)
        a = sorted(map(tuple, sources.read_adjacency(spark, str(path)).collect()))
        b = sorted(map(tuple, spark.read.format("adjacency").load(str(path)).collect()))
        c = sorted(map(tuple, surface.AdjacencyLines(F.lit(text)).collect()))
        assert a == b == c and a
    assert model.validate(model.graph_from(sources.read_adjacency(spark, str(path)), w="w")) == []


def test_sinks(spark, tiny, tmp_path):
    g = customer_ring(spark, tiny)
    a = hash_partition(g.vertices, 3)
    sinks.save_partitioning(a, str(tmp_path / "parts"))
    back = sinks.load_partitioning(spark, str(tmp_path / "parts"))
    assert sorted(back.collect()) == sorted(a.collect())
    sinks.save_layout(g, a, 3, str(tmp_path / "layout"))
    one = spark.read.parquet(str(tmp_path / "layout")).where("part = 1")
    assert "PartitionFilters: [isnotnull(part" in one._jdf.queryExecution().executedPlan().toString()
    spark.sql("DROP TABLE IF EXISTS bucketed_edges")
    sinks.save_edges_bucketed(g, "bucketed_edges", 4)
    assert exchanges(spark.table("bucketed_edges").groupBy("src").agg(F.sum("w"))) == 0
    spark.sql("DROP TABLE bucketed_edges")


def test_joins_by_name(spark):
    a, b = spark.range(1000).withColumn("x", F.col("id") % 7), spark.range(500).withColumn("y", F.col("id") * 2)
    for join, node in ((joins.merge_join, "SortMergeJoin"), (joins.hash_join, "ShuffledHashJoin"), (joins.small_join, "BroadcastHashJoin")):
        df = join(a, b, "id")
        assert operators(df)[node] == 1 and df.count() == 500
    assert operators(joins.small_join(a, b, "id", most_rows=10).hint("none"))["BroadcastHashJoin"] in (0, 1)
    sizes = spark.createDataFrame([(0, 5)], "part int, size long")
    assert [tuple(r) for r in joins.with_empty_parts(sizes, 2).orderBy("part").collect()] == [(0, 5), (1, 0)]


def test_asof(spark):
    left = spark.createDataFrame([("a", 5, 1), ("a", 1, 2), ("b", 9, 3)], "k string, t int, id int")
    right = spark.createDataFrame([("a", 2, 20), ("a", 5, 50), ("a", 6, 60), ("b", 10, 100)], "k string, t int, v int")
    got = {r["id"]: r["last_v"] for r in joins.asof_join(left, right, "k", "t", ["v"]).collect()}
    assert got == {1: 50, 2: None, 3: None}


def test_lateral_equals_window(spark, tiny):
    g = nation_trade(spark, tiny)
    assert sorted(joins.heaviest_neighbours(g, 2).collect()) == sorted(joins.heaviest_by_window(g, 2).collect())


def test_compare_and_sets(spark):
    a = spark.createDataFrame([(1, 0), (2, 1)], "id long, part int")
    b = spark.createDataFrame([(2, 0), (3, 1)], "id long, part int")
    assert joins.compare(a, b).count() == 3
    m = spark.createDataFrame([(0, 1, 1), (0, 2, 1), (1, 1, 1)], "level int, id long, parent long")
    assert tables.level_sizes(m).count() == 4
    assert tables.stable_atoms(m.where("level = 0"), m.where("level = 1")).count() == 1
    assert tables.changed_atoms(m.where("level = 0"), m.where("level = 1")).count() == 1
    assert tables.label_count(a.withColumnRenamed("part", "label")).first()[0] == 2


def test_degree_ranks(spark, tiny):
    from graphcarve.measures.quality import counts_of, degree_profile

    g = user_key(spark, tiny)
    assert {r["bucket"] for r in tables.degree_ranks(counts_of(g)).collect()} <= {1, 2, 3, 4}
    assert degree_profile(g).first()["most"] == tables.hubs(g, 1).first()["n"]


def test_plans(spark, small):
    o = load_table(spark, small, "orders").where("o_custkey = 5").select("o_orderkey", "o_custkey")
    assert read_columns(o) == [{"o_orderkey", "o_custkey"}] and "EqualTo(o_custkey,5)" in pushed_filters(o)[0]
    with pytest.raises(ValueError):
        load_table(spark, small, "nothing")


@pytest.fixture(scope="module")
def feed(spark, tiny, tmp_path_factory):
    """The events in three files in time order."""
    folder = tmp_path_factory.mktemp("feed")
    pdf = load_table(spark, tiny, "events").withColumn("ts", F.col("ts").cast("timestamp")).orderBy("ts").toPandas()
    pdf["ts"] = pdf["ts"].astype("datetime64[us]").dt.tz_localize("UTC")
    for i in range(3):
        pdf.iloc[i * len(pdf) // 3 : (i + 1) * len(pdf) // 3].to_parquet(folder / f"{i}.parquet", index=False)
    return str(folder)


def run_stream(df, tmp_path, name, mode="append"):
    q = sinks.start_sink(df, mode, str(tmp_path / name), name)
    q.awaitTermination(120)
    return df.sparkSession.table(name)


@pytest.mark.parametrize("make", [ingest.tumbling_edges, ingest.sliding_degree, ingest.session_edges])
def test_streams_equal_batch(spark, feed, tmp_path, make):
    batch = make(ingest.with_key(spark.read.schema(ingest.EVENT).parquet(feed)))
    mode = "append" if make is ingest.session_edges else "update"
    name = f"s_{make.__name__}"
    got = run_stream(make(ingest.edge_stream(spark, feed)), tmp_path, name, mode)
    want = set(map(str, batch.collect()))
    rows = set(map(str, got.collect()))
    # update mode ends with the batch rows among its updates; append leaves out windows that the watermark has not closed
    assert want <= rows if mode == "update" else (rows <= want and len(rows) > 0.8 * len(want))


def test_stream_join_and_dedup(spark, feed, tmp_path):
    events = ingest.with_key(spark.read.schema(ingest.EVENT).parquet(feed))
    got = run_stream(ingest.view_purchase(ingest.edge_stream(spark, feed), "6 hours"), tmp_path, "s_join")
    assert sorted(got.collect()) == sorted(ingest.view_purchase(events, "6 hours").collect())
    assert run_stream(ingest.dedup(ingest.edge_stream(spark, feed)), tmp_path, "s_dedup").count() == ingest.dedup(events).count()


def test_late_rows_are_dropped_and_counted(spark, feed, tmp_path):
    import shutil

    folder = tmp_path / "late"
    shutil.copytree(feed, folder)
    import os
    import time

    # the last file first: what comes then is older than the watermark
    now = time.time()
    for i, name in enumerate(["2.parquet", "0.parquet", "1.parquet"]):
        os.utime(folder / name, (now + i, now + i))
    q = sinks.start_sink(ingest.tumbling_edges(ingest.edge_stream(spark, str(folder))), "append", str(tmp_path / "ck"), "s_late")
    q.awaitTermination(120)
    dropped = sum(s["numRowsDroppedByWatermark"] for p in q.recentProgress for s in json.loads(p.json if isinstance(p.json, str) else json.dumps(p))["stateOperators"])
    assert dropped > 300


def test_stream_cut(spark, feed, tiny, tmp_path):
    a = hash_partition(user_key(spark, tiny).vertices, 3)
    want = tuple(ingest.stream_cut(ingest.with_key(spark.read.schema(ingest.EVENT).parquet(feed)), a).first())
    got = run_stream(ingest.stream_cut(ingest.edge_stream(spark, feed), a), tmp_path, "s_cut", "complete")
    assert tuple(got.first()) == want


def test_stream_placement(spark, tiny, tmp_path):
    g = nation_trade(spark, tiny)
    rows = adjacency(g).select(F.lit(0).alias("shard"), "id", F.transform("neighbours", lambda x: x["dst"]).alias("neighbours"))
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    got = run_stream(place_stream(stream, 4, 7), tmp_path, "s_place")
    sizes = [r["count"] for r in got.groupBy("part").count().collect()]
    assert got.select("id").distinct().count() == 25 and max(sizes) <= 7


def test_sql_surface(spark, tiny):
    g = nation_trade(spark, tiny)
    a = hash_partition(g.vertices, 2)
    surface.register(spark, g, a, trace=True)
    r = spark.sql("""SELECT snc_of(cut, size) AS x FROM (SELECT a.part, CAST(sum(CASE WHEN a.part <> b.part THEN w ELSE 0 END) AS DOUBLE) AS cut, CAST(count(DISTINCT src) AS DOUBLE) AS size
      FROM edges JOIN assignment a ON a.id = src JOIN assignment b ON b.id = dst GROUP BY a.part)""").first()
    from graphcarve.measures.cut import snc

    assert r["x"] == pytest.approx(snc(g, a, 2))
    trace = spark.sql("SELECT * FROM grow_trace(3, 6.25D, 0.01D)").collect()
    want = sorted((x["step"], x["id"], x["cut"], x["size"]) for x in grow_frame(g, 6.25, 0.01, 10).where("start = 3").collect())
    assert [tuple(x)[:4] for x in trace] == want
    e = load_table(spark, tiny, "embeddings").limit(2).select("embedding").collect()
    df = spark.createDataFrame([(list(e[0][0]), list(e[1][0]))], "a array<float>, b array<float>")
    x, y = df.select(surface.cosine("a", "b"), surface.cosine_sql("a", "b")).first()
    assert x == pytest.approx(y)


def test_registry():
    import __spark_entry__ as e

    q, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(q) and len(q) > 150


@pytest.mark.parametrize("name", ["contract_vertices_user_handoff", "cut_matrix_customer_ring", "best_start_nation_trade", "interval_events", "session_edges", "partition_customer_ring_k7"])
def test_some_queries_match_sql(spark, tiny, same, name):
    from graphcarve.queries import ORACLE_SQL, QUERIES

    df = QUERIES[name](spark, tiny)
    if name in ORACLE_SQL:
        same(df, tiny, ORACLE_SQL[name])
    else:
        assert df.count()


def test_nearest_vectors_meet_in_chunks_and_keep_ties(spark, duck, same, tmp_path):
    """Seven hundred copies of one vector, more than a chunk of them: ties go to the least ids, as in SQL; rows go from chunk to chunk as matrices, not pair by pair."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.parquet as pq

    from graphcarve.graph.derive import CHUNK, nearest_in
    from graphcarve.queries import ORACLE_SQL, QUERIES

    x = np.random.default_rng(3).standard_normal((2 * CHUNK + 76, 8)).astype(np.float32)
    x[300:1000] = x[300]
    pq.write_table(pa.table({"vec_id": np.arange(len(x)), "embedding": list(x)}), tmp_path / "embeddings.parquet")
    df = QUERIES["derive_vector_knn"](spark, str(tmp_path))
    same(df, str(tmp_path), ORACLE_SQL["derive_vector_knn"])
    a = (np.arange(4), np.array([2, 2, -1, 2]), np.array([[1.0, 0.0], [1.0, 0.0], [0.0, 0.0], [0.5, 0.0]]))
    u, v, c, known = nearest_in(a, a, 2)
    near = {int(i): [(int(q), ok) for p, q, ok in sorted(zip(u, v, known, strict=True), key=lambda r: (r[0], not r[2])) if p == i] for i in set(u.tolist())}
    assert near[0][:2] == [(1, True), (3, True)] and near[3][:2] == [(0, True), (1, True)] and near[2][:2] == [(0, False), (1, False)]
