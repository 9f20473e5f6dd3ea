"""Undirected graphs that the given tables carry. Each reads only the key columns it needs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphcarve.functions.hashing import mix
from graphcarve.graph.model import Graph, encode_sides, graph_from
from graphcarve.session import cut_lineage
from graphcarve.sources.tables import load_table

#: A line, shingle or target shared by more documents than this links them through a vertex of its own, never as a clique.
HUB_IDS = 1 << 40


def nation_trade(spark: SparkSession, sf_dir: str) -> Graph:
    """Nations of customers and of the suppliers they bought from; weight: line items."""
    c, o, li, s = (load_table(spark, sf_dir, t) for t in ("customer", "orders", "lineitem", "supplier"))
    trade = (
        li.select("l_orderkey", "l_suppkey")
        .join(o.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(c.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(s.select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    )
    nations = load_table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("id"))
    return graph_from(trade, "c_nationkey", "s_nationkey", vertices=nations)


def rank_neighbours(df: DataFrame, part_by: str, order_by: list[str], key: str, width: int) -> DataFrame:
    """(u, v): rows of a group whose ranks differ by 1 to width. Leads of one window, no range join."""
    w = Window.partitionBy(part_by).orderBy(*order_by)
    leads = df.select(F.col(key).alias("u"), F.array(*[F.lead(key, i).over(w) for i in range(1, width + 1)]).alias("next"))
    return leads.select("u", F.explode("next").alias("v")).where("v IS NOT NULL")


def customer_ring(spark: SparkSession, sf_dir: str, width: int = 5) -> Graph:
    """Customers next to each other by balance within their nation."""
    c = load_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal")
    return graph_from(rank_neighbours(c, "c_nationkey", ["c_acctbal", "c_custkey"], "c_custkey", width), vertices=c.select(F.col("c_custkey").alias("id")))


def customer_ring_wired(spark: SparkSession, sf_dir: str, width: int = 5, one_in: int = 10) -> Graph:
    """And shortcuts between the customers of orders that follow each other on a day of the week, one in ten kept."""
    c = load_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal")
    near = rank_neighbours(c, "c_nationkey", ["c_acctbal", "c_custkey"], "c_custkey", width)
    o = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    w = Window.partitionBy(F.to_date("o_orderdate")).orderBy("o_orderdate", "o_orderkey")
    far = o.select(F.col("o_custkey").alias("u"), F.lead("o_custkey").over(w).alias("v"), "o_orderkey").where((mix("o_orderkey") % one_in == 0) & F.col("v").isNotNull())
    both = near.unionByName(far.select("u", "v")).distinct()
    return graph_from(both, vertices=c.select(F.col("c_custkey").alias("id")))


def copurchase(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts in one order; weight: orders that hold both. An order holds few parts, so its pairs are bounded by the basket."""
    li = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    baskets = li.groupBy("l_orderkey").agg(F.sort_array(F.collect_list("l_partkey")).alias("parts"))
    firsts = baskets.select("parts", F.posexplode("parts").alias("at", "u"))
    pairs = firsts.select("u", F.explode(F.slice("parts", F.col("at") + 2, F.size("parts"))).alias("v"))
    return graph_from(pairs, vertices=load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id")))


def order_part(spark: SparkSession, sf_dir: str) -> Graph:
    li = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return graph_from(encode_sides(li, "l_orderkey", "l_partkey"))


def customer_supplier(spark: SparkSession, sf_dir: str) -> Graph:
    li = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    o = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return graph_from(encode_sides(li.join(o, li.l_orderkey == o.o_orderkey), "o_custkey", "l_suppkey"))


def user_handoff(spark: SparkSession, sf_dir: str) -> Graph:
    """Users of events that follow each other; days are the window's groups, so no task holds the whole table, and the last event of a day meets the first of the next day that has any."""
    e = load_table(spark, sf_dir, "events").select("user_id", "ts", "event_id").withColumn("day", F.to_date("ts"))
    inside = e.select(F.col("user_id").alias("u"), F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id")).alias("v"))
    at = F.struct("ts", "event_id")
    days = e.groupBy("day").agg(F.min_by("user_id", at).alias("first"), F.max_by("user_id", at).alias("last"))  # one row a day
    across = days.select(F.col("last").alias("u"), F.lead("first").over(Window.orderBy("day")).alias("v"))
    return graph_from(inside.unionByName(across), vertices=e.select(F.col("user_id").alias("id")))


def user_key(spark: SparkSession, sf_dir: str) -> Graph:
    e = load_table(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return graph_from(encode_sides(e.where("k IS NOT NULL"), "user_id", "k"))


def page_links(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages and the targets they link to, a target's id a hash of its text above all page ids."""
    p = load_table(spark, sf_dir, "pages").select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"')))).alias("href"))
    target = F.conv(F.substring(F.md5("href"), 1, 12), 16, 10).cast("long") + HUB_IDS * 1024
    return graph_from(p.select(F.col("page_id").alias("u"), target.alias("v")).distinct())


#: Vectors in a chunk; two chunks of 64 dimensions are half a MB.
CHUNK = 512
#: More than rounding to nine digits and the order of a sum can move a cosine.
SLIP = 2e-9


def vector_chunks(e: DataFrame) -> DataFrame:
    """(ids, sizes, xs): so many rows in one, as bytes; a vector that is null or holds a null has size -1."""

    def pack(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, CHUNK):
                part = batch.slice(at, CHUNK)
                xs = [x if x is not None and None not in x else None for x in part.column(1).to_pylist()]
                sizes = np.array([-1 if x is None else len(x) for x in xs], np.int64)
                flat = np.array([v for x in xs if x is not None for v in x], np.float64)
                yield pa.RecordBatch.from_pylist([{"ids": part.column(0).to_numpy(zero_copy_only=False).astype(np.int64).tobytes(), "sizes": sizes.tobytes(), "xs": flat.tobytes()}])

    return e.mapInArrow(pack, "ids binary, sizes binary, xs binary")


def unpacked(ids: bytes, sizes: bytes, xs: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, sizes and the vectors as rows filled up with zeros."""
    ids, sizes = np.frombuffer(ids, np.int64), np.frombuffer(sizes, np.int64)
    out = np.zeros((len(ids), max(1, int(sizes.max()))))
    out[np.arange(out.shape[1]) < sizes[:, None]] = np.frombuffer(xs, np.float64)
    return ids, sizes, out


def nearest_in(a: tuple, b: tuple, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(u, v, c, known): for each row of a all rows of b that can be among its k nearest there, c added up in the order of the dimensions. Of equal c the k least ids are enough. Vectors of
    unlike sizes have no cosine; they come last."""
    (u, m, x), (v, n, y) = a, b
    width = min(x.shape[1], y.shape[1])
    x, y = x[:, :width], y[:, :width]
    with np.errstate(all="ignore"):
        c = x @ y.T
    c[(m[:, None] != n) | (m[:, None] < 0)] = -np.inf
    itself = u[:, None] == v
    c[itself] = -np.inf
    low = np.partition(c, max(0, len(v) - k), axis=1)[:, max(0, len(v) - k)] if len(v) > k else np.full(len(u), -np.inf)
    i, j = np.nonzero(((c >= low[:, None] - SLIP) | np.isnan(c)) & ~itself)
    known = (m[i] == n[j]) & (m[i] >= 0)
    exact = np.zeros(len(i))
    for d in range(width):
        exact += x[i, d] * y[j, d]
    exact = np.where(known, exact, -np.inf)
    order = np.lexsort((v[j], -exact, i))
    i, j, exact, known = i[order], j[order], exact[order], known[order]
    first = np.ones(len(i), bool)
    first[1:] = (i[1:] != i[:-1]) | (exact[1:] != exact[:-1])
    place = np.arange(len(i)) - np.maximum.accumulate(np.where(first, np.arange(len(i)), 0))
    keep = place < k
    return u[i[keep]], v[j[keep]], exact[keep], known[keep]


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 10) -> Graph:
    """Mutual or one-way k nearest by cosine, exact: every chunk of vectors meets every other as two matrices, and only what can be among the k nearest of a query there goes on to the
    window that keeps its k."""
    e = load_table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    chunks = cut_lineage(vector_chunks(e.where("vec_id IS NOT NULL")), "vector-chunks")
    a, b = (chunks.select(*[F.col(c).alias(f"{s}_{c}") for c in chunks.columns]) for s in "ab")

    def nearest(batches):
        for batch in batches:
            for r in batch.to_pylist():
                u, v, c, known = nearest_in(unpacked(r["a_ids"], r["a_sizes"], r["a_xs"]), unpacked(r["b_ids"], r["b_sizes"], r["b_xs"]), k)
                yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v), pa.array(c, mask=~known)], names=["u", "v", "c"])

    cores = spark.sparkContext.defaultParallelism
    met = a.repartition(cores).crossJoin(b.repartition(1)) if chunks.count() > 1 else a.crossJoin(b)
    near = met.mapInArrow(nearest, "u long, v long, c double").select("u", "v", F.round("c", 9).alias("c"))
    best = near.withColumn("place", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("c"), "v"))).where(F.col("place") <= k)
    return graph_from(best.select("u", "v").distinct(), vertices=e.select(F.col("vec_id").alias("id")))


def near_copy(spark: SparkSession, sf_dir: str, least: int = 30) -> Graph:
    """Documents and benchmark passages linked through the vertices of lines they share."""
    def lines(df: DataFrame, key: F.Column) -> DataFrame:
        rows = df.select(key.alias("u"), F.explode(F.split("text", "\n")).alias("line"))
        return rows.select("u", F.lower(F.trim("line")).alias("line")).where(F.length("line") >= least)

    d, b = load_table(spark, sf_dir, "documents"), load_table(spark, sf_dir, "benchmark")
    doc = d.select("doc_id", "text")
    item = b.select("item_id", "text")
    all_lines = lines(doc, F.col("doc_id")).unionByName(lines(item, F.col("item_id") + HUB_IDS)).distinct()
    line_id = F.conv(F.substring(F.md5("line"), 1, 12), 16, 10).cast("long") + HUB_IDS * 1024
    keyed = all_lines.select("u", line_id.alias("v"))
    shared = keyed.groupBy("v").count().where("count > 1").select("v")
    ids = doc.select(F.col("doc_id").alias("id")).unionByName(item.select((F.col("item_id") + HUB_IDS).alias("id")))
    return graph_from(keyed.join(shared, "v", "left_semi"), vertices=ids)


def turn_chain(spark: SparkSession, sf_dir: str) -> Graph:
    t = load_table(spark, sf_dir, "conversations").select((F.col("conv_id") * 16 + F.col("turn")).alias("u"), "conv_id", "turn")
    w = Window.partitionBy("conv_id").orderBy("turn")
    return graph_from(t.select("u", F.lead("u").over(w).alias("v")), vertices=t.select(F.col("u").alias("id")))


def planted(spark: SparkSession, sf_dir: str, inside: int = 8, outside: int = 2) -> Graph:
    """Ground truth by label: each vector is linked to `inside` vectors of its label and `outside` of any, at hash-drawn ranks."""
    e = load_table(spark, sf_dir, "embeddings").select("vec_id", "label")
    w = Window.partitionBy("label").orderBy("vec_id")
    ranks = e.select("vec_id", "label", (F.row_number().over(w) - 1).alias("rank"), F.count("*").over(Window.partitionBy("label")).alias("n"))
    draws = ranks.withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(inside + outside))))
    other = F.when(F.col("i") <= inside, F.col("label")).otherwise(mix(F.col("vec_id") * 64 + F.col("i"), 17) % 10)
    draws = draws.select(F.col("vec_id").alias("u"), other.cast("int").alias("to_label"), (mix(F.col("vec_id") * 64 + F.col("i"), 5) % F.col("n")).alias("to_rank"))
    ends = ranks.select(F.col("vec_id").alias("v"), F.col("label").alias("to_label"), F.col("rank").cast("long").alias("to_rank"))
    return graph_from(draws.join(ends, ["to_label", "to_rank"]).select("u", "v").distinct(), vertices=e.select(F.col("vec_id").alias("id")))


GRAPHS = {f.__name__: f for f in (nation_trade, customer_ring, customer_ring_wired, copurchase, order_part, customer_supplier, user_handoff, user_key, page_links, vector_knn, near_copy, turn_chain, planted)}
