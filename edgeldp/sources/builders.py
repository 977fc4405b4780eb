"""Graphs from the given tables."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import LdpGraph, build, canonicalize, clustered, densify
from ..session import cut

#: Documents that a line may occur in at most (longer lists are boilerplate), and the least length of a line.
LINE_DOCS, LINE_CHARS = 50, 20
BUCKET_SECONDS = 600
LEAST_COSINE = 0.35


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pairs(groups: DataFrame, keys: list[str], node: str) -> DataFrame:
    """Pairs (a < b) of different nodes that share a group."""
    one = groups.select(*keys, F.col(node).alias("a")).distinct()
    return one.join(one.withColumnRenamed("a", "b"), keys).where("a < b").select("a", "b")


def supplier_clearance(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """Suppliers with returned lines at a discount of at least 0.08 in the same order."""
    lines = table(spark, sf_dir, "lineitem").where("l_returnflag = 'R' AND l_discount >= 0.08").select("l_orderkey", "l_suppkey")
    ids = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("node_id"))
    return build(ids, _pairs(lines, ["l_orderkey"], "l_suppkey"))


def customer_affinity(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """Customers who bought the same part in the same ship month, or share nation and segment."""
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", F.date_trunc("month", "l_shipdate").alias("month"))
    buys = lines.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    nodes = densify(customers.select(F.col("c_custkey").alias("node_id")))
    known = customers.distinct().join(nodes, F.col("c_custkey") == F.col("node_id"))
    cliques = known.where("c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL").select("rank", F.concat_ws("/", F.col("c_nationkey").cast("string"), "c_mktsegment").alias("clique"))
    own = known.select("c_custkey", "rank", "c_nationkey", "c_mktsegment")
    pairs = canonicalize(_pairs(buys, ["l_partkey", "month"], "o_custkey"), "a", "b")
    end = lambda c, r, n, m: own.toDF(c, r, n, m)
    ends = pairs.join(end("u", "ru", "nu", "mu"), "u").join(end("v", "rv", "nv", "mv"), "v").where("NOT coalesce(nu = nv AND mu = mv, false)")
    return clustered(nodes, cliques, ends.select(F.col("ru").alias("u"), F.col("rv").alias("v")))


def user_cooccurrence(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """Users with the same type of event in the same ten minutes."""
    events = table(spark, sf_dir, "events").select("user_id", "event_type", F.floor(F.unix_timestamp("ts") / BUCKET_SECONDS).alias("slot"))
    return build(events.select(F.col("user_id").alias("node_id")), _pairs(events, ["event_type", "slot"], "user_id"))


def document_overlap(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """Documents that share a line of at least 20 characters that 2 to 50 documents have."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.char_length("line") >= LINE_CHARS).select("doc_id", F.md5("line").alias("line")).distinct()
    some = lines.groupBy("line").agg(F.count(F.lit(1)).alias("c")).where(F.col("c").between(2, LINE_DOCS)).select("line")
    return build(docs.select(F.col("doc_id").alias("node_id")), _pairs(lines.join(some, "line"), ["line"], "doc_id"))


def line_graph(docs: DataFrame) -> LdpGraph:
    """Documents (doc_id, text) that share any line of at least 20 characters, however many have it.

    Documents with the same set of shared lines are one class, and lines meet by class.
    """
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.char_length("line") >= LINE_CHARS).select("doc_id", F.md5("line").alias("line")).distinct()
    some = lines.groupBy("line").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("line")
    classes = cut(lines.join(some, "line").groupBy("doc_id").agg(F.sort_array(F.collect_set("line")).alias("lines")).withColumn("class", F.md5(F.concat_ws(",", "lines"))))
    meet = _pairs(classes.dropDuplicates(["class"]).select("class", F.explode("lines").alias("line")), ["line"], "class").distinct()
    one = classes.select("class", "doc_id")
    across = meet.join(one.toDF("a", "x"), "a").join(one.toDF("b", "y"), "b").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    return build(docs.select(F.col("doc_id").alias("node_id")), across.union(_pairs(one, ["class"], "doc_id")))


def document_overlap_all(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """As document_overlap, with lines that more than 50 documents have."""
    return line_graph(table(spark, sf_dir, "documents").select("doc_id", "text"))


def _shared_sets(docs: DataFrame) -> DataFrame:
    """doc_id, class, and the lines shared with others in two sorted lists: those of more than LINE_DOCS documents, and the rest."""
    lines = docs.where("doc_id IS NOT NULL").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.char_length("line") >= LINE_CHARS).select("doc_id", F.md5("line").alias("line")).distinct()
    some = lines.groupBy("line").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("line", (F.col("c") > LINE_DOCS).alias("often"))
    kind = lambda often: F.sort_array(F.collect_set(F.when(F.col("often") == often, F.col("line"))))
    sets = lines.join(some, "line").groupBy("doc_id").agg(kind(True).alias("wide"), kind(False).alias("narrow"))
    return sets.select("doc_id", "wide", "narrow", F.md5(F.concat_ws("|", F.concat_ws(",", "wide"), F.concat_ws(",", "narrow"))).alias("class"))


def line_degrees(docs: DataFrame) -> DataFrame:
    """node_id, rank and degree of the nodes of ``line_graph``, without its edges.

    Documents with the same shared lines are one class.  Those that share a line of many documents are
    added up by sets of such lines, of which there are few; a line of few documents joins classes,
    and counts where the two share none of the others.
    """
    members = cut(_shared_sets(docs))
    classes = cut(members.groupBy("class").agg(F.first("wide").alias("wide"), F.first("narrow").alias("narrow"), F.count(F.lit(1)).alias("docs")).withColumn("set", F.md5(F.concat_ws(",", "wide"))))
    sets = classes.where(F.size("wide") > 0).groupBy("set").agg(F.first("wide").alias("wide"), F.sum("docs").alias("docs")).select("set", "docs", F.explode("wide").alias("line"))
    met = sets.select("set", "line").join(sets.toDF("other", "docs", "line"), "line").select("set", "other", "docs").distinct()
    near = met.groupBy("set").agg(F.sum("docs").alias("near"))
    ends = classes.select("class", "wide", "docs", F.explode("narrow").alias("line"))
    apart = ends.select("class", "wide", "line").join(ends.toDF("other", "theirs", "docs", "line"), "line").where(~F.arrays_overlap("wide", "theirs"))
    far = apart.select("class", "other", "docs").distinct().groupBy("class").agg(F.sum("docs").alias("far"))
    both = classes.select("class", "set").join(near, "set", "left").join(far, "class", "left")
    found = members.select("doc_id", "class").join(both, "class").select(F.col("doc_id").cast("long").alias("node_id"), (F.coalesce("near", F.lit(0)) + F.coalesce("far", F.lit(0)) - 1).alias("d"))  # itself is among them
    nodes = densify(docs.select(F.col("doc_id").alias("node_id")))
    return nodes.join(found, "node_id", "left").select("node_id", "rank", F.coalesce("d", F.lit(0)).cast("long").alias("d"))


def part_copurchase(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """Parts in the same order."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return build(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("node_id")), _pairs(lines, ["l_orderkey"], "l_partkey"))


#: Vectors of one block, and blocks that one task holds while all others pass.
BLOCK_VECTORS, HELD_BLOCKS = 2048, 16
_BLOCK = "dim int, block int, ranks binary, x binary"


def _ordered_dot(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Inner products of rows, added up from the first component to the last."""
    out = np.zeros(len(x))
    for k in range(x.shape[1]):
        out = out + x[:, k] * y[:, k]
    return out


def similar_vectors(vectors: DataFrame, n: int, least: float) -> DataFrame:
    """u, v of all pairs of vectors (rank 1..n, e) with a cosine of at least ``least``.

    Blocks of vectors stay in a task while all blocks pass it; two blocks meet in one task.  A
    matrix product finds the pairs that may reach the bound, and these are added up anew in order.
    """
    blocks = max(1, -(-n // BLOCK_VECTORS))
    groups = max(1, -(-blocks // HELD_BLOCKS))
    kind = "<f4" if vectors.schema["e"].dataType.elementType.typeName() == "float" else "<f8"

    def packed(pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.array(pdf["e"].tolist(), kind).reshape(len(pdf), int(pdf["dim"].iloc[0]))
        return pd.DataFrame([[int(pdf["dim"].iloc[0]), int(pdf["block"].iloc[0]), pdf["rank"].to_numpy(np.int64).tobytes(), x.tobytes()]], columns=["dim", "block", "ranks", "x"])

    def unpacked(row) -> tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        ranks = np.frombuffer(row.ranks, np.int64)
        x = np.frombuffer(row.x, kind).astype(np.float64).reshape(len(ranks), row.dim)
        with np.errstate(all="ignore"):
            norm = np.sqrt(_ordered_dot(x, x))
            usual = (norm > 1e-100) & (norm < 1e100)
            unit = np.where(usual[:, None], x / norm[:, None], np.nan).astype(np.float32)  # others are all added up
        return row.block, ranks, x, norm, unit

    def meet(pdfs):
        held: dict[int, list] = {}
        for pdf in pdfs:
            for row in pdf.itertuples():
                if not row.passing:
                    held.setdefault(row.dim, []).append(unpacked(row))
                    continue
                b, vs, y, ny, ey = unpacked(row)
                for a, us, x, nx, ex in held.get(row.dim, ()):
                    gap = (b - a) % blocks
                    if 2 * gap > blocks or (2 * gap == blocks and a > b):
                        continue  # they meet in the other's task
                    with np.errstate(all="ignore"):
                        i, j = np.divmod(np.flatnonzero(~(ex @ ey.T < np.float32(least - 1e-4))), len(y))
                        dots = _ordered_dot(x[i], y[j])
                        on = ((dots >= least * nx[i] * ny[j]) | np.isnan(dots)) & ((us[i] < vs[j]) if a == b else (us[i] != vs[j]))
                    u, v = us[i[on]], vs[j[on]]
                    yield pd.DataFrame({"u": np.minimum(u, v), "v": np.maximum(u, v)})

    keyed = vectors.select("rank", "e", F.size("e").alias("dim"), F.floor((F.col("rank") - 1) / BLOCK_VECTORS).cast("int").alias("block"))
    rows = cut(keyed.groupBy("dim", "block").applyInPandas(packed, _BLOCK))
    own = rows.select("*", (F.col("block") % groups).alias("group"), F.lit(False).alias("passing"))
    others = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("group"), F.lit(True).alias("passing"))
    return own.union(others).repartitionById(groups, F.col("group")).sortWithinPartitions("passing", "block").mapInPandas(meet, "u long, v long")


def embedding_cosine(spark: SparkSession, sf_dir: str, least: float = LEAST_COSINE) -> LdpGraph:
    """Vectors with a cosine of at least 0.35, from all pairs."""
    rows = table(spark, sf_dir, "embeddings").where("embedding IS NOT NULL AND vec_id IS NOT NULL").select(F.col("vec_id").alias("node_id"), F.col("embedding").alias("e"))
    nodes = densify(rows.select("node_id"))
    n = nodes.count()
    edges = similar_vectors(rows.where(~F.exists("e", lambda c: c.isNull())).join(nodes, "node_id").select("rank", "e"), n, least)
    return LdpGraph(nodes, edges if rows.count() == n else edges.distinct())


def nation_trade(spark: SparkSession, sf_dir: str) -> LdpGraph:
    """Nations of which one's customer bought from the other's supplier."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey").distinct()
    orders, customers, suppliers = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), table(spark, sf_dir, "customer"), table(spark, sf_dir, "supplier")
    trades = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers.select("c_custkey", F.col("c_nationkey").alias("a")), F.col("o_custkey") == F.col("c_custkey")).join(suppliers.select("s_suppkey", F.col("s_nationkey").alias("b")), F.col("l_suppkey") == F.col("s_suppkey"))
    return build(table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("node_id")), trades.select("a", "b").distinct())


def page_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """host and how many pages and links (href attributes) it has."""
    pages = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^[a-z]+://([^/:]+)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("links"))
    return pages.groupBy("host").agg(F.count(F.lit(1)).alias("pages"), F.sum("links").cast("long").alias("links"))


REGISTRY: dict[str, Callable[[SparkSession, str], LdpGraph]] = {
    f.__name__: f for f in (supplier_clearance, customer_affinity, user_cooccurrence, document_overlap, part_copurchase, embedding_cosine, nation_trade)
}


def planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """node_id and community of the customers: nation and segment."""
    segments = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    return segments.select(F.col("c_custkey").alias("node_id"), F.concat_ws("/", F.col("c_nationkey").cast("string"), "c_mktsegment").alias("community"))
