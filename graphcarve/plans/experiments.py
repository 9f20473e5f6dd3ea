"""The experiments: quality by graph and method, over size and over k, run time over size and workers, PageRank on two layouts, graph characteristics, and ablations. Each returns one row for a
configuration."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.api import partition
from graphcarve.baselines.multilevel import multilevel_partition
from graphcarve.baselines.simple import hash_partition, label_partition, random_partition, range_partition
from graphcarve.baselines.spectral import spectral_partition
from graphcarve.baselines.streaming import stream_greedy
from graphcarve.graph.derive import GRAPHS
from graphcarve.graph.generate import attachment_graph, ring_graph
from graphcarve.graph.model import Graph
from graphcarve.measures.balance import imbalance
from graphcarve.measures.cut import cross_messages, cut_fraction, summary
from graphcarve.measures.quality import avg_clustering, graph_stats
from graphcarve.mining.pagerank import pagerank
from graphcarve.session import cut_lineage
from graphcarve.sources.tables import load_table
from graphcarve.specs import CarveSpec, CoarsenSpec

ALGORITHMS = {
    "carve": lambda g, k, a: partition(g, k, a).assignment,
    "carve_printed": lambda g, k, a: partition(g, k, a, replace(CoarsenSpec.as_printed(), max_levels=6), CarveSpec.as_printed()).assignment,
    "hash": lambda g, k, a: hash_partition(g.vertices, k),
    "random": lambda g, k, a: random_partition(g.vertices, k),
    "range": lambda g, k, a: range_partition(g.vertices, k),
    "multilevel": lambda g, k, a: multilevel_partition(g, k, a),
    "spectral_refined": lambda g, k, a: spectral_partition(g, k, a),
    "spectral": lambda g, k, a: spectral_partition(g, k, a, refined=False),
    "stream": lambda g, k, a: stream_greedy(g, k),
    "labels": lambda g, k, a: label_partition(g, k),
}


X1_GRAPHS = ["nation_trade", "customer_ring", "customer_ring_wired", "order_part", "user_handoff", "page_links", "vector_knn", "near_copy", "turn_chain", "ring", "ring_shortcut", "attachment", "attachment_triads"]
X1_ALGORITHMS = ["carve", "hash", "range", "multilevel", "spectral_refined", "spectral", "stream", "labels"]


def order_ids(spark: SparkSession, sf_dir: str) -> int:
    """Generated graphs have as many vertices as there are orders, so they grow with the tables."""
    return load_table(spark, sf_dir, "orders").count()


def synthetic(spark: SparkSession, sf_dir: str) -> dict[str, Graph]:
    n = max(200, order_ids(spark, sf_dir) // 10)
    return {"ring": ring_graph(n, spark=spark), "ring_shortcut": ring_graph(n, mode="shortcut", spark=spark), "attachment": attachment_graph(spark, n, 3), "attachment_triads": attachment_graph(spark, n, 3, triad_p=0.5)}


def load_graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    g = GRAPHS[name](spark, sf_dir) if name in GRAPHS else synthetic(spark, sf_dir)[name]
    return Graph(cut_lineage(g.vertices, f"{name}-v"), cut_lineage(g.edges, f"{name}-e"))


def measured(graph: Graph, k: int, make) -> tuple:
    """(cut fraction, size-normalised cut, imbalance, crossing messages, combined messages, seconds)."""
    began = time.perf_counter()
    a = cut_lineage(make(), "assignment")
    seconds = time.perf_counter() - began
    return *summary(graph, a, k), seconds


ROW = "fraction double, snc double, imbalance double, messages long, combined long, seconds double"


def x1_quality(spark: SparkSession, sf_dir: str, graphs: list[str] | None = None, algos: list[str] | None = None, k: int = 4, alpha: float = 0.01) -> DataFrame:
    rows = []
    for name in graphs or X1_GRAPHS:
        g = load_graph(spark, sf_dir, name)
        for algo in algos or X1_ALGORITHMS:
            rows.append((name, algo, k, *measured(g, k, lambda g=g, algo=algo: ALGORITHMS[algo](g, k, alpha))))
    return spark.createDataFrame(rows, f"graph string, algorithm string, k int, {ROW}")


def x2_scale_size(spark: SparkSession, sf_dir: str, steps: int = 10, k: int = 4, alpha: float = 0.01) -> DataFrame:
    """Ring graphs of a tenth, two tenths, ... of the orders."""
    n = order_ids(spark, sf_dir)
    rows = []
    for i in range(1, steps + 1):
        g = ring_graph(n * i // steps, spark=spark).persist()
        rows.append((n * i // steps, k, *measured(g, k, lambda g=g: partition(g, k, alpha).assignment)))
        g.unpersist()
    return spark.createDataFrame(rows, f"vertices long, k int, {ROW}")


def x3_scale_k(spark: SparkSession, sf_dir: str, ks: tuple[int, ...] = (2, 3, 4, 5, 8, 16, 32, 64), alpha: float = 0.01, algos: tuple[str, ...] = ("carve",)) -> DataFrame:
    n = max(2000, order_ids(spark, sf_dir) // 2)
    g = ring_graph(n, spark=spark).persist()
    rows = []
    for k in ks:
        for algo in algos:
            if algo.startswith("spectral") and k & (k - 1):
                continue
            rows.append((n, k, algo, *measured(g, k, lambda k=k, algo=algo: ALGORITHMS[algo](g, k, alpha))))
    return spark.createDataFrame(rows, f"vertices long, k int, algorithm string, {ROW}")


def x4_time_size(spark: SparkSession, sf_dir: str, steps: int = 10, partitions: int = 32) -> DataFrame:
    return _with_partitions(spark, partitions, lambda: x2_scale_size(spark, sf_dir, steps))


def x5_time_workers(spark: SparkSession, sf_dir: str, ps: tuple[int, ...] = (2, 4, 8, 16, 32, 64), k: int = 4) -> DataFrame:
    n = max(2000, order_ids(spark, sf_dir) // 2)
    rows = []
    for p in ps:
        g = ring_graph(n, spark=spark)
        row = _with_partitions(spark, p, lambda g=g: measured(g, k, lambda: partition(g, k).assignment))
        rows.append((p, spark.sparkContext.defaultParallelism, n, *row))
    return spark.createDataFrame(rows, f"partitions int, cores int, vertices long, {ROW}")


def _with_partitions(spark: SparkSession, n: int, run):
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(n))
    try:
        return run()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def rank_time(graph: Graph, assignment: DataFrame | None, k: int, iters: int, repeats: int) -> float:
    """Mean seconds of an iteration."""
    total = 0.0
    for _ in range(repeats):
        began = time.perf_counter()
        pagerank(graph, iters, assignment=assignment, k=k).agg(F.sum("rank")).collect()
        total += time.perf_counter() - began
    return total / repeats / iters


def x6_rank(spark: SparkSession, sf_dir: str, k: int = 16, iters: int = 10, repeats: int = 5, alpha: float = 0.02, graphs: tuple[str, ...] = ("customer_ring_wired", "order_part")) -> DataFrame:
    """PageRank on the carved and on the hashed layout: seconds an iteration, and the messages that cross parts, which don't depend on the machine."""
    rows = []
    for name in graphs:
        g = load_graph(spark, sf_dir, name)
        for layout in ("carve", "hash"):
            a = cut_lineage(ALGORITHMS[layout](g, k, alpha), "layout")
            m = cross_messages(g, a).first()
            rows.append((name, layout, k, cut_fraction(g, a), imbalance(g, a, k), m["messages"], m["combined"], rank_time(g, a, k, iters, repeats)))
    return spark.createDataFrame(rows, "graph string, layout string, k int, fraction double, imbalance double, messages long, combined long, seconds_per_iteration double")


def x7_stats(spark: SparkSession, sf_dir: str, graphs: list[str] | None = None) -> DataFrame:
    rows = []
    for name in graphs or [*GRAPHS, "ring", "ring_shortcut", "attachment", "attachment_triads"]:
        g = load_graph(spark, sf_dir, name)
        rows.append((name, *graph_stats(g).first(), avg_clustering(g)))
    return spark.createDataFrame(rows, "graph string, vertices long, edges long, weight long, isolated long, max_degree long, clustering double")


def x8_clustering_effect(quality: DataFrame, stats: DataFrame, algorithm: str = "carve") -> DataFrame:
    """One row: correlation of clustering and fraction of edges cut over graphs; negative if clustered graphs cut better."""
    both = quality.where(F.col("algorithm") == algorithm).join(stats.select("graph", "clustering"), "graph")
    return both.agg(F.corr("clustering", "fraction").alias("correlation"), F.count("*").alias("graphs"))


ABLATIONS = {
    "default": (CoarsenSpec(), CarveSpec()),
    "sync": (CoarsenSpec(update="sync"), CarveSpec()),
    "receiver": (CoarsenSpec(affinity="receiver"), CarveSpec()),
    "unit": (CoarsenSpec(affinity="unit"), CarveSpec()),
    "no_damping": (CoarsenSpec(damping=False), CarveSpec()),
    "tie_min": (CoarsenSpec(tie="min"), CarveSpec()),
    "no_cap": (CoarsenSpec(atom_cap=None), CarveSpec()),
    "gain": (CoarsenSpec(), CarveSpec(score="gain")),
    "exact": (CoarsenSpec(), CarveSpec(score="exact")),
    "best_prefix": (CoarsenSpec(), CarveSpec(prefix="best")),
    "stop_lower": (CoarsenSpec(), CarveSpec(stop="lower")),
    "no_retarget": (CoarsenSpec(), CarveSpec(retarget=False)),
    "sampled_starts": (CoarsenSpec(), CarveSpec(start_limit=16)),
    "printed": (CoarsenSpec.as_printed(), CarveSpec.as_printed()),
}


def x9_ablation(spark: SparkSession, sf_dir: str, grid: list[str] | None = None, graphs: tuple[str, ...] = ("ring",), k: int = 4, alphas: tuple[float, ...] = (0.01,)) -> DataFrame:
    rows = []
    for name in graphs:
        g = load_graph(spark, sf_dir, name)
        for choice in grid or list(ABLATIONS):
            for alpha in alphas:
                coarsen, carving = ABLATIONS[choice]
                rows.append((name, choice, alpha, k, *measured(g, k, lambda g=g, c=coarsen, s=carving, a=alpha: partition(g, k, a, c, s).assignment)))
    return spark.createDataFrame(rows, f"graph string, choice string, alpha double, k int, {ROW}")
