"""Every method, variant, baseline and measure as a query on the given tables, with its DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.api import partition
from graphcarve.baselines.multilevel import heavy_matching, multilevel_partition
from graphcarve.baselines.refine import gains, kl_refine
from graphcarve.baselines.simple import hash_partition, label_partition, min_cut_singleton, random_partition, range_partition
from graphcarve.baselines.spectral import spectral_frame, spectral_partition
from graphcarve.baselines.streaming import stream_greedy
from graphcarve.carve.frame import best_start, grow_frame, sql_trace
from graphcarve.coarsen.affinity import degrees, factors
from graphcarve.coarsen.contract import contract, dense_subgraphs
from graphcarve.coarsen.hierarchy import build_hierarchy, level_stats
from graphcarve.coarsen.propagate import initial_labels, membership, propagate, propagate_round, round_stats_frame
from graphcarve.graph.derive import GRAPHS
from graphcarve.graph.generate import attachment_graph, ring_edges
from graphcarve.graph.model import Graph, adjacency, undirected
from graphcarve.layout.relocate import per_part, relocate
from graphcarve.measures.balance import balance, check_partition, part_report
from graphcarve.measures.cut import cross_messages, cut, cut_matrix, part_cut
from graphcarve.measures.quality import agreement, degree_distribution, graph_stats, local_clustering
from graphcarve.mining.cliques import clique_percolation
from graphcarve.mining.components import bfs, components, neighbourhood
from graphcarve.mining.modularity import greedy_modularity, modularity_terms
from graphcarve.mining.pagerank import pagerank, rank_sql
from graphcarve.mining.triangles import triangle_count
from graphcarve.operators import joins, tables
from graphcarve.plans import experiments
from graphcarve.plans.oracle import CUT, ENDS, PAIRS, TRIANGLES, factors_ctes, graph_ctes, hash_parts, parent_ctes, part_cut_body, range_parts, ring_sql, round_ctes, statement
from graphcarve.session import cut_lineage
from graphcarve.sources.tables import load_table
from graphcarve.specs import CarveSpec, CoarsenSpec
from graphcarve.streaming import ingest

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
#: One fixed scale for the unrolled oracles: above a million times any weighted degree matters only for heavy graphs, and both engines use it.
SCALE = 10**9
K = 4
SMALL = ("nation_trade", "customer_ring", "user_handoff")
MIDDLE = (*SMALL, "customer_ring_wired", "order_part", "customer_supplier", "user_key")


def add(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"two queries named {name}")
    QUERIES[name] = query
    if sql is not None:
        ORACLE_SQL[name] = sql


def on(g: str, f: Callable[[Graph], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(GRAPHS[g](spark, sf_dir))


def unrolled(graph: Graph, rounds: int, update: str = "alternating", mode: str = "sender") -> DataFrame:
    """(id, label) after so many rounds; a round reads the labels twice, so those between rounds are written."""
    fixed, labels = cut_lineage(factors(graph, mode, True, SCALE), "factors") if rounds > 1 else factors(graph, mode, True, SCALE), initial_labels(graph)
    for t in range(1, rounds + 1):
        labels = propagate_round(labels, fixed, t, "keep", update).select("id", "label")
        if t < rounds:
            labels = cut_lineage(labels, "labels")
    return labels


for g in PAIRS:
    c = graph_ctes(g)
    add(f"derive_{g}", on(g, undirected), statement(c, "SELECT u, v, w FROM p"))
    add(
        f"graph_stats_{g}", on(g, graph_stats),
        statement([*c, "d AS (SELECT x.id, count(e.src) AS n FROM x LEFT JOIN e ON e.src = x.id GROUP BY x.id)"], "SELECT count(*) AS vertices, (SELECT count(*) FROM p) AS edges, (SELECT CAST(coalesce(sum(w), 0) AS BIGINT) FROM p) AS weight, CAST(count(*) FILTER (n = 0) AS BIGINT) AS isolated, max(n) AS max_degree FROM d"),
    )

for g in MIDDLE:
    c = graph_ctes(g)
    add(f"degree_{g}", on(g, degrees), statement(c, "SELECT x.id, CAST(coalesce(sum(w), 0) AS BIGINT) AS deg FROM x LEFT JOIN e ON e.src = x.id GROUP BY x.id"))
    add(f"affinity_sender_{g}", on(g, lambda x: factors(x, "sender", True, SCALE)), statement([*c, *factors_ctes("sender", SCALE)], "SELECT * FROM f"))
    add(f"hash_cut_{g}", on(g, lambda x: cut(x, hash_partition(x.vertices, K))), statement([*c, hash_parts(K), ENDS], CUT))
    add(f"range_cut_{g}", on(g, lambda x: cut(x, range_partition(x.vertices, K))), statement([*c, range_parts(K), ENDS], CUT))
    for r in (1, 2, 3):
        add(f"propagate_r{r}_{g}", on(g, lambda x, r=r: unrolled(x, r)), statement([*c, *factors_ctes("sender", SCALE), *round_ctes(r)], f"SELECT id, label FROM l{r}"))

for g in SMALL:
    c = graph_ctes(g)
    two = [*c, *factors_ctes("sender", SCALE), *round_ctes(2)]
    add(f"affinity_receiver_{g}", on(g, lambda x: factors(x, "receiver", True, SCALE)), statement([*c, *factors_ctes("receiver", SCALE)], "SELECT * FROM f"))
    add(f"affinity_common_{g}", on(g, lambda x: factors(x, "common", True, SCALE)), statement([*c, *factors_ctes("common", SCALE)], "SELECT * FROM f"))
    add(f"propagate_sync_{g}", on(g, lambda x: unrolled(x, 2, "sync")), statement([*c, *factors_ctes("sender", SCALE), *round_ctes(2, "sync")], "SELECT id, label FROM l2"))
    add(f"propagate_unit_{g}", on(g, lambda x: unrolled(x, 2, "alternating", "unit")), statement([*c, *factors_ctes("unit", SCALE), *round_ctes(2)], "SELECT id, label FROM l2"))
    add(
        f"membership_{g}", on(g, lambda x: membership(x, unrolled(x, 1), "sender", True, SCALE)),
        statement([*c, *factors_ctes("sender", SCALE), *round_ctes(2)], "SELECT id, label, CAST(score AS BIGINT) AS score, CAST(score AS DOUBLE) / CAST(sum(score) OVER (PARTITION BY id) AS DOUBLE) AS degree FROM m2"),
    )
    add(
        f"contract_{g}", on(g, lambda x: contract(x, unrolled(x, 2))[0].edges),
        statement([*two, *parent_ctes("l2")], "SELECT s.parent AS src, d.parent AS dst, CAST(sum(w) AS BIGINT) AS w FROM e JOIN u s ON s.id = e.src JOIN u d ON d.id = e.dst WHERE s.parent <> d.parent GROUP BY ALL"),
    )
    add(
        f"contract_vertices_{g}", on(g, lambda x: contract(x, unrolled(x, 2))[0].vertices),
        statement([*two, *parent_ctes("l2")], "SELECT u.parent AS id, count(*) AS size, CAST(coalesce(any_value(i.w), 0) AS BIGINT) AS internal_w FROM u LEFT JOIN (SELECT s.parent, sum(w) // 2 AS w FROM e JOIN u s ON s.id = e.src JOIN u d ON d.id = e.dst WHERE s.parent = d.parent GROUP BY ALL) i ON i.parent = u.parent GROUP BY u.parent"),
    )
    add(
        f"dense_subgraphs_{g}", on(g, lambda x: dense_subgraphs(x, unrolled(x, 2))),
        statement(two, "SELECT *, inside > outside AS dense FROM (SELECT n.label, n.vertices, CAST(coalesce(t.twice, 0) // 2 AS BIGINT) AS inside, CAST(coalesce(t.outside, 0) AS BIGINT) AS outside FROM (SELECT label, count(*) AS vertices FROM l2 GROUP BY label) n LEFT JOIN (SELECT s.label, sum(CASE WHEN s.label = d.label THEN w ELSE 0 END) AS twice, sum(CASE WHEN s.label <> d.label THEN w ELSE 0 END) AS outside FROM e JOIN l2 s ON s.id = e.src JOIN l2 d ON d.id = e.dst GROUP BY s.label) t ON t.label = n.label)"),
    )
    a = [*c, hash_parts(K), ENDS]
    add(f"part_cut_{g}", on(g, lambda x: part_cut(x, hash_partition(x.vertices, K), K)), statement(a, part_cut_body(K)))
    add(
        f"snc_hash_{g}", on(g, lambda x: part_cut(x, hash_partition(x.vertices, K), K).agg(F.round(F.sum(F.when(F.col("size") > 0, F.col("cut") / F.col("size"))), 6).alias("snc"))),
        statement(a, f"SELECT round(sum(CASE WHEN size > 0 THEN CAST(cut AS DOUBLE) / size END), 6) AS snc FROM ({part_cut_body(K)})"),
    )
    add(
        f"balance_hash_{g}", on(g, lambda x: balance(x, hash_partition(x.vertices, K), K)),
        statement(a, f"SELECT CAST(count(*) FILTER (size > 0) AS BIGINT) AS parts, min(size) AS least, max(size) AS most, CAST(sum(size) AS BIGINT) AS total, CAST(max(size) * {K} AS DOUBLE) / CAST(sum(size) AS DOUBLE) - 1 AS imbalance FROM ({part_cut_body(K)})"),
    )
    add(
        f"cross_messages_{g}", on(g, lambda x: cross_messages(x, hash_partition(x.vertices, K))),
        statement(a, "SELECT CAST(coalesce(sum(n), 0) AS BIGINT) AS messages, count(*) AS combined FROM (SELECT ps, dst, count(*) AS n FROM q WHERE ps <> pd GROUP BY ALL)"),
    )
    add(
        f"cut_matrix_{g}", on(g, lambda x: cut_matrix(x, hash_partition(x.vertices, K))),
        statement(a, "SELECT ps, pd, CAST(sum(w) AS BIGINT) AS weight, CAST(grouping(ps, pd) AS BIGINT) AS level FROM q GROUP BY ROLLUP (ps, pd)"),
    )
    add(
        f"modularity_{g}", on(g, lambda x: modularity_terms(x, hash_partition(x.vertices, K))),
        statement(a, "SELECT ps AS part, CAST(sum(CASE WHEN ps = pd THEN w ELSE 0 END) AS BIGINT) AS inside, CAST(sum(w) AS BIGINT) AS degree FROM q GROUP BY ps"),
    )
    add(
        f"kl_gain_{g}", on(g, lambda x: gains(x, hash_partition(x.vertices, K))),
        statement(a, "SELECT x.id, CAST(coalesce(sum(CASE WHEN ps <> pd THEN w ELSE -w END), 0) AS BIGINT) AS gain FROM x LEFT JOIN q ON q.src = x.id GROUP BY x.id"),
    )
    add(
        f"matching_{g}", on(g, lambda x: heavy_matching(x, 1)),
        statement([*c, "h AS MATERIALIZED (SELECT src, dst FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS place FROM e) WHERE place = 1)"], "SELECT x.id, coalesce(least(h.src, h.dst), x.id) AS label FROM x LEFT JOIN (h JOIN h b ON b.src = h.dst AND b.dst = h.src) ON h.src = x.id"),
    )
    add(
        f"min_cut_singleton_{g}", on(g, min_cut_singleton),
        statement(c, "SELECT src AS id, CAST(sum(w) AS BIGINT) AS cut FROM e GROUP BY src ORDER BY 2, 1 LIMIT 1"),
    )
    add(
        f"clustering_{g}", on(g, local_clustering),
        statement([*c, TRIANGLES], "SELECT x.id, coalesce(d.n, 0) AS n, coalesce(k.closed, 0) AS closed, CASE WHEN coalesce(d.n, 0) >= 2 THEN CAST(2 * coalesce(k.closed, 0) AS DOUBLE) / (d.n * (d.n - 1)) ELSE 0 END AS clustering FROM x LEFT JOIN (SELECT src, count(*) AS n FROM e GROUP BY src) d ON d.src = x.id LEFT JOIN (SELECT id, count(*) AS closed FROM (SELECT unnest([a, b, c]) AS id FROM t) GROUP BY id) k ON k.id = x.id"),
    )
    add(f"triangles_{g}", on(g, triangle_count), statement([*c, TRIANGLES], "SELECT count(*) AS triangles FROM t"))
    add(f"degree_distribution_{g}", on(g, degree_distribution), statement([*c, "d AS (SELECT x.id, count(e.src) AS n FROM x LEFT JOIN e ON e.src = x.id GROUP BY x.id)"], "SELECT n AS degree, count(*) AS vertices FROM d GROUP BY n"))
    nested = f"WITH {', '.join(c)} SELECT"
    add(f"pagerank10_{g}", on(g, pagerank), rank_sql(f"{nested} src, dst FROM e", f"{nested} id FROM x"))
    add(f"pagerank10_laid_out_{g}", on(g, lambda x: pagerank(x, assignment=hash_partition(x.vertices, K), k=K)), ORACLE_SQL[f"pagerank10_{g}"])
    add(
        f"components_{g}", on(g, components),
        statement([*c, "r(id, c) AS (SELECT id, id FROM x UNION SELECT e.dst, r.c FROM r JOIN e ON e.src = r.id WHERE r.c < e.dst)"], "SELECT id, min(c) AS component FROM r GROUP BY id", recursive=True),
    )
    add(f"heaviest_neighbours_{g}", on(g, lambda x: joins.heaviest_by_window(x, 2)), statement(c, "SELECT src AS id, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS place FROM e) WHERE place <= 2"))
    add(f"hubs_{g}", on(g, tables.hubs), statement(c, "SELECT src AS id, count(*) AS n FROM e GROUP BY src ORDER BY n DESC, id LIMIT 10"))
    add(
        f"adjacency_{g}", on(g, lambda x: adjacency(x).select("id", F.size("neighbours").cast("long").alias("n"), F.coalesce(F.aggregate("neighbours", F.lit(0).cast("long"), lambda s, y: s + y["w"]), F.lit(0)).alias("w"))),
        statement(c, "SELECT x.id, count(e.src) AS n, CAST(coalesce(sum(e.w), 0) AS BIGINT) AS w FROM x LEFT JOIN e ON e.src = x.id GROUP BY x.id"),
    )

# Heavier graphs for the one-join measures.
c = graph_ctes("order_part")
add("pagerank10_order_part", on("order_part", pagerank), rank_sql(f"WITH {', '.join(c)} SELECT src, dst FROM e", f"WITH {', '.join(c)} SELECT id FROM x"))
add("triangles_copurchase", on("copurchase", triangle_count), statement([*graph_ctes("copurchase"), TRIANGLES], "SELECT count(*) AS triangles FROM t"))

# Growing on the smallest graph: relations against a recursive query.
c = graph_ctes("nation_trade")
_TRACE = sql_trace(f"WITH {', '.join(c)} SELECT src, dst, w FROM e", f"WITH {', '.join(c)} SELECT id, 1 AS size FROM x", 6.25, 7, 6)
add("grow_nation_trade", on("nation_trade", lambda x: grow_frame(x, 6.25, 0.01, 6)), f"{_TRACE} SELECT start, step, id, cut, size FROM t")
add(
    "best_start_nation_trade", on("nation_trade", lambda x: best_start(grow_frame(x, 6.25, 0.01, 6))),
    f"{_TRACE} SELECT start, cut, size FROM (SELECT start, arg_max(cut, step) AS cut, arg_max(size, step) AS size FROM t GROUP BY start) ORDER BY CAST(cut AS DOUBLE) / size, start LIMIT 1",
)
add("running_psnc_nation_trade", on("nation_trade", lambda x: tables.running_psnc(grow_frame(x, 6.25, 0.01, 6))), f"{_TRACE} SELECT start, step, id, cut, size, CAST(cut AS DOUBLE) / size AS psnc, min(CAST(cut AS DOUBLE) / size) OVER (PARTITION BY start ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS least FROM t")

for mode in ("rewire", "shortcut"):
    add(f"ring_edges_{mode}", lambda spark, sf_dir, mode=mode: ring_edges(load_table(spark, sf_dir, "orders"), 10, 0.1, mode)[0], ring_sql(10, 0.1, mode, 1))


def invariants(graph: Graph, assignment: DataFrame, k: int, alpha: float) -> DataFrame:
    """One row: parts, vertices, and whether the assignment is a partition within the bound."""
    b = balance(graph, assignment, k).select("parts", F.col("total").alias("vertices"), (F.col("most") <= F.greatest(F.lit((1 + alpha)) * F.col("total") / k, F.ceil(F.col("total") / k))).alias("max_ok"))
    bad = check_partition(graph, assignment, k).select((F.col("uncovered") + F.col("repeated") + F.col("out_of_range") + F.col("unknown")).alias("faults"))
    return b.crossJoin(bad)  # rows of one


for g, k in (("customer_ring", 4), ("customer_ring", 7), ("nation_trade", 3), ("customer_ring_wired", 5)):
    add(
        f"partition_{g}_k{k}", on(g, lambda x, k=k: invariants(x, partition(x, k).assignment, k, 0.01)),
        statement(graph_ctes(g), f"SELECT CAST({k} AS BIGINT) AS parts, count(*) AS vertices, true AS max_ok, CAST(0 AS BIGINT) AS faults FROM x"),
    )

for g, k in (("turn_chain", 4), ("near_copy", 4)):  # thousands of components
    add(
        f"partition_{g}", on(g, lambda x, k=k: invariants(x, partition(x, k).assignment, k, 0.01)),
        statement(graph_ctes(g), f"SELECT CAST({k} AS BIGINT) AS parts, count(*) AS vertices, true AS max_ok, CAST(0 AS BIGINT) AS faults FROM x"),
    )


def quality(graph: Graph, assignment: DataFrame, k: int, of_hash: float) -> DataFrame:
    """One row: vertices, faults, and whether the fraction of edges cut is at most a share of what hashing is expected to cut."""
    faults = check_partition(graph, assignment, k).select((F.col("uncovered") + F.col("repeated") + F.col("out_of_range") + F.col("unknown")).alias("faults"))
    better = cut(graph, assignment).select((F.col("fraction") <= of_hash * (1 - 1 / k)).alias("better"))
    return graph.vertices.agg(F.count("*").alias("vertices")).crossJoin(faults).crossJoin(better)  # rows of one


METHODS: dict[str, tuple[str, float, Callable[[Graph], DataFrame]]] = {
    "partition_order_part": ("order_part", 0.9, lambda x: partition(x, K).assignment),
    "partition_quality_customer_ring": ("customer_ring", 0.1, lambda x: partition(x, K).assignment),
    "partition_printed_customer_ring": ("customer_ring", 0.5, lambda x: partition(x, K, 0.01, CoarsenSpec.as_printed(), CarveSpec.as_printed()).assignment),
    "multilevel_customer_ring": ("customer_ring", 0.25, lambda x: multilevel_partition(x, K)),
    "spectral_customer_ring": ("customer_ring", 0.5, lambda x: spectral_partition(x, K)),
    "spectral_plain_customer_ring": ("customer_ring", 0.9, lambda x: spectral_partition(x, K, refined=False)),
    "kl_refined_hash_customer_ring": ("customer_ring", 0.9, lambda x: kl_refine(x, hash_partition(x.vertices, K), K)),
    "stream_greedy_customer_ring": ("customer_ring", 0.5, lambda x: stream_greedy(x, K)),
    "label_partition_customer_ring": ("customer_ring", 0.5, lambda x: label_partition(x, K)),
    "random_customer_ring": ("customer_ring", 1.05, lambda x: random_partition(x.vertices, K)),
}
for name, (g, of_hash, make) in METHODS.items():
    add(
        name, on(g, lambda x, make=make, of_hash=of_hash: quality(x, cut_lineage(make(x), "method"), K, of_hash)),
        statement(graph_ctes(g), "SELECT count(*) AS vertices, CAST(0 AS BIGINT) AS faults, true AS better FROM x"),
    )

# Whole methods and loops that SQL can't follow: rows only.
add("partition_report_customer_ring", on("customer_ring", lambda x: part_report(x, partition(x, K).assignment, K)))
add("propagate_rounds_customer_ring", lambda spark, sf_dir: round_stats_frame(spark, propagate(GRAPHS["customer_ring"](spark, sf_dir), count_messages=True)[1]))
add("levels_order_part", on("order_part", lambda x: level_stats(build_hierarchy(x, K))))
add("spectral_frame_nation_trade", on("nation_trade", lambda x: spectral_frame(x, 20)))
for name, p in (("attachment_stats", 0.0), ("attachment_triads_stats", 0.5)):  # as many vertices as orders, and nearly three edges each
    add(
        name, lambda spark, sf_dir, p=p: graph_stats(attachment_graph(spark, experiments.order_ids(spark, sf_dir), 3, triad_p=p)).select("vertices", F.col("edges").between(F.col("vertices") * 2.9, F.col("vertices") * 3.0).alias("edges_ok"), "isolated"),
        "SELECT count(*) AS vertices, true AS edges_ok, CAST(0 AS BIGINT) AS isolated FROM orders",
    )
add("planted_agreement", lambda spark, sf_dir: agreement(label_partition(GRAPHS["planted"](spark, sf_dir), 10), load_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("label").alias("group"))))
add("clique_percolation_customer_ring", on("customer_ring", clique_percolation))
add("greedy_modularity_nation_trade", on("nation_trade", greedy_modularity))
add(
    "relocate_order_part", on("order_part", lambda x: relocate(x, hash_partition(x.vertices, K), K)),
    statement([*graph_ctes("order_part"), hash_parts(K)], "SELECT src, dst, w, s.part, d.part AS dst_part FROM e JOIN a s ON s.id = src JOIN a d ON d.id = dst"),
)


def _edges_of_part(pdf):
    import pandas as pd

    return pd.DataFrame({"part": [int(pdf["part"].iloc[0])], "edges": [len(pdf)], "weight": [int(pdf["w"].sum())]})


add(
    "per_part_customer_ring", on("customer_ring", lambda x: per_part(x, hash_partition(x.vertices, K), _edges_of_part, "part int, edges long, weight long")),
    statement([*graph_ctes("customer_ring"), hash_parts(K), ENDS], "SELECT ps AS part, count(*) AS edges, CAST(sum(w) AS BIGINT) AS weight FROM q WHERE ps = pd GROUP BY ps"),
)
c = graph_ctes("customer_ring")
add(
    "neighbourhood_customer_ring", lambda spark, sf_dir: neighbourhood(GRAPHS["customer_ring"](spark, sf_dir), load_table(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("id"))),
    statement([*c, "s AS (SELECT c_custkey AS id FROM customer WHERE c_mktsegment = 'BUILDING')"], "SELECT DISTINCT dst AS id FROM e WHERE src IN (SELECT id FROM s) AND dst NOT IN (SELECT id FROM s)"),
)
add(
    "bfs_customer_ring", lambda spark, sf_dir: bfs(GRAPHS["customer_ring"](spark, sf_dir), spark.createDataFrame([(1,)], "id long"), 3),
    statement([*c, "r(id, hop) AS (SELECT 1::BIGINT, 0 UNION SELECT e.dst, hop + 1 FROM r JOIN e ON e.src = r.id WHERE hop < 3)"], "SELECT id, CAST(min(hop) AS INTEGER) AS hop FROM r GROUP BY id", recursive=True),
)


# Relational operators around the methods, on the event tables.
def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ingest.with_key(load_table(spark, sf_dir, "events"))


add("tumbling_edges", lambda s, d: ingest.tumbling_edges(events(s, d)), "SELECT date_trunc('day', ts) AS start, user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS w FROM events GROUP BY ALL")
add("sliding_degree", lambda s, d: ingest.sliding_degree(events(s, d)), "SELECT to_timestamp(((epoch_us(ts) // 21600000000) - o.o) * 21600)::TIMESTAMP AS start, user_id, count(*) AS n FROM events, range(4) o(o) GROUP BY ALL")
add(
    "session_edges", lambda s, d: ingest.session_edges(events(s, d)),
    """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS finish, count(*) AS n FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM (
      SELECT *, coalesce(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE, true) AS gap FROM events)) GROUP BY user_id, session""",
)
add("view_purchase", lambda s, d: ingest.view_purchase(events(s, d)), "SELECT a.user_id, a.event_id AS view_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
add("recent_events", lambda s, d: tables.recent_events(load_table(s, d, "events").select("event_id", "user_id", "ts")).select("event_id", "recent"), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS recent FROM events")
add(
    "asof_orders_of_customer",
    lambda s, d: joins.asof_join(load_table(s, d, "orders").select("o_orderkey", "o_custkey", F.col("o_orderdate").alias("at")), load_table(s, d, "orders").select(F.col("o_custkey"), F.expr("o_orderdate + INTERVAL 1 SECOND").alias("at"), F.col("o_totalprice").alias("price")), "o_custkey", "at", ["price"]).select("o_orderkey", F.col("last_price").isNotNull().alias("has_before")),
    "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN UNBOUNDED PRECEDING AND INTERVAL 1 SECOND PRECEDING) > 0 AS has_before FROM orders",
)
add(
    "interval_events",
    lambda s, d: joins.interval_join(load_table(s, d, "events").where("event_type = 'view'").select("user_id", "ts", "event_id"), load_table(s, d, "events").where("event_type = 'purchase'").select("user_id", "ts", "event_id"), "user_id", "ts", 0, 3600).select("l_event_id", "r_event_id"),
    "SELECT a.event_id AS l_event_id, b.event_id AS r_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 3600 SECOND WHERE a.event_type = 'view' AND b.event_type = 'purchase'",
)
add(
    "part_profile_lang", lambda s, d: tables.part_profile(hash_partition(load_table(s, d, "documents").select(F.col("doc_id").alias("id")), K), load_table(s, d, "documents"), "doc_id", "lang", ["en", "de", "fr", "es"]),
    f"SELECT a.part, {', '.join(f'count(*) FILTER (lang = {x!r}) AS {x}' for x in ('en', 'de', 'fr', 'es'))} FROM (SELECT *, doc_id AS id FROM documents) x JOIN ({'WITH x AS (SELECT doc_id AS id FROM documents), ' + hash_parts(K) + ' SELECT * FROM a'}) a ON a.id = x.id GROUP BY a.part",
)
add(
    "type_by_part", lambda s, d: tables.type_by_part(load_table(s, d, "events"), hash_partition(GRAPHS["user_key"](s, d).vertices, K)),
    statement([*graph_ctes("user_key"), hash_parts(K)], "SELECT event_type, part, count(*) AS n, CAST(grouping(event_type, part) AS BIGINT) AS level FROM events JOIN a ON a.id = 2 * user_id GROUP BY CUBE (event_type, part)"),
)

# Experiments, one query a graph where a configuration is long.
for g in experiments.X1_GRAPHS:
    add(f"x1_quality_{g}", lambda s, d, g=g: experiments.x1_quality(s, d, [g]))
add("x2_scale_size", experiments.x2_scale_size)
add("x3_scale_k", experiments.x3_scale_k)
add("x4_time_size", experiments.x4_time_size)
add("x5_time_workers", experiments.x5_time_workers)
for g in ("customer_ring_wired", "order_part"):
    add(f"x6_rank_{g}", lambda s, d, g=g: experiments.x6_rank(s, d, graphs=(g,)))
add("x7_stats", experiments.x7_stats)
add("x8_clustering_effect", lambda s, d: experiments.x8_clustering_effect(experiments.x1_quality(s, d, algos=["carve"]), experiments.x7_stats(s, d, experiments.X1_GRAPHS)))
for g in ("customer_ring", "ring"):
    add(f"x9_ablation_{g}", lambda s, d, g=g: experiments.x9_ablation(s, d, graphs=(g,)))
