"""The graphs of all workloads, derived from the given tables: edges (src, dst, w, kind)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Ids of suppliers and of link targets start here, so that two kinds of vertices don't meet.
OFFSET = 1_000_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pairs(items: DataFrame, group: list[str], item: str, kind: Column | None = None) -> DataFrame:
    """Ordered pairs of distinct items that share a group, with the number of groups shared."""
    left = items.select(*group, F.col(item).alias("src"))
    right = items.select(*group, F.col(item).alias("dst"))
    by = ["src", "dst", *(["kind"] if kind is not None else [])]
    both = left.join(right, group).where("src != dst")
    if kind is not None:
        both = both.withColumn("kind", kind)
    out = both.groupBy(*by).agg(F.count(F.lit(1)).cast("double").alias("w"))
    return out.select("src", "dst", "w", (F.col("kind") if kind is not None else F.lit(None).cast("string")).alias("kind"))


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts bought in one order; weight: orders shared."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    return _pairs(items, ["l_orderkey"], "l_partkey")


def copurchase_by_priority(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As copurchase, one kind of edge for each order priority."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderpriority")
    return _pairs(items.join(orders, "l_orderkey"), ["l_orderkey", "o_orderpriority"], "l_partkey", F.col("o_orderpriority"))


def cosupply_by_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers of one part; one kind for each brand; weight: parts shared."""
    items = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct()
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    return _pairs(items.join(part, "l_partkey"), ["l_partkey", "p_brand"], "l_suppkey", F.col("p_brand"))


def _revenue() -> Column:
    """Exact, so that sums don't depend on their order."""
    return F.sum((F.col("l_extendedprice") * (1 - F.col("l_discount"))).cast("decimal(18,4)")).cast("double").alias("w")


def customer_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Revenue from customer to supplier."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice", "l_discount")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + OFFSET).alias("dst")).agg(_revenue()).withColumn("kind", F.lit(None).cast("string"))


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Revenue from a supplier's nation to a customer's."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice", "l_discount")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customer = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("dst"))
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("src"))
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return joined.groupBy("src", "dst").agg(_revenue()).withColumn("kind", F.lit(None).cast("string"))


def user_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From each event's user to the next event's; kind: type of the event, weight: its value. Events are numbered in
    the order of time, so the next one is found by its number and no window spans the table."""
    e = table(spark, sf_dir, "events")
    after = e.select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    return e.join(after, "event_id").select(F.col("user_id").alias("src"), "dst", F.col("value").alias("w"), F.col("event_type").alias("kind"))


def user_flow_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_flow with kinds merged and self loops dropped."""
    merged = user_flow(spark, sf_dir).where("src != dst").groupBy("src", "dst").agg(F.sum(F.col("w").cast("decimal(18,4)")).cast("double").alias("w"))
    return merged.withColumn("kind", F.lit(None).cast("string"))


def shared_lines(spark: SparkSession, sf_dir: str, kind: str = "lang", least: int = 40) -> DataFrame:
    """Documents that share a trimmed line of at least `least` characters, as lines and their members: an edge from the
    document to a vertex of the line, for every line that two documents or more have, however many. Pairs of
    documents are not spelt out: a line that n documents share stands for n * (n - 1) of them (see `classify_lines`)."""
    d = table(spark, sf_dir, "documents").select("doc_id", F.col(kind).alias("kind"), F.explode(F.split("text", "\n")).alias("line"))
    lines = d.select("doc_id", "kind", F.trim("line").alias("line")).where(F.length("line") >= least).select("doc_id", "kind", text_id(F.col("line")).alias("line")).distinct()
    often = lines.groupBy("line").agg(F.count_distinct("doc_id").alias("n")).where("n > 1").select("line")
    return lines.join(often, "line").select(F.col("doc_id").alias("src"), F.col("line").alias("dst"), F.lit(1.0).alias("w"), "kind")


def text_id(text: Column) -> Column:
    """A 52-bit id of a string, beyond the ids of rows."""
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") + OFFSET


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages to the distinct link targets in their HTML."""
    href = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))))
    p = table(spark, sf_dir, "pages").select("page_id", href.alias("href"))
    return p.select(F.col("page_id").alias("src"), text_id(F.col("href")).alias("dst"), F.lit(1.0).alias("w"), F.lit(None).cast("string").alias("kind"))


def similarity(spark: SparkSession, sf_dir: str, least: float = 0.3, block: int = 512) -> DataFrame:
    """Pairs of embeddings with cosine of at least `least`, in both directions: each pair of blocks is one product.

    Rows go to the block pairs they belong to (a key, not a cross join); a task holds two blocks of `block` rows.
    """
    import numpy as np
    import pyarrow as pa

    v = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    n = max(1, -(-v.count() // block))
    mine = F.pmod(F.col("vec_id"), F.lit(n)).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = v.select("vec_id", "embedding", mine.alias("a"), other.alias("b")).where("a <= b")
    right = v.select(F.col("vec_id").alias("other_id"), F.col("embedding").alias("other_embedding"), other.alias("a"), mine.alias("b")).where("a <= b")

    def unit(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        x = np.array(t.column(1).to_pylist(), np.float64)
        return np.array(t.column(0).to_pylist()), x / np.linalg.norm(x, axis=1, keepdims=True)

    def product(x: pa.Table, y: pa.Table) -> pa.Table:
        out = {"src": [], "dst": [], "w": []}
        if x.num_rows and y.num_rows:
            (i, p), (j, q) = unit(x), unit(y)
            cos = p @ q.T
            r, c = np.nonzero((cos >= least) & (i[:, None] != j[None, :]))
            same = x.column("a")[0].as_py() == x.column("b")[0].as_py()
            out = {"src": i[r], "dst": j[c], "w": cos[r, c]}
            if not same:
                out = {k: np.concatenate([out[k], out[m]]) for k, m in (("src", "dst"), ("dst", "src"), ("w", "w"))}
        return pa.table(out, pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("w", pa.float64())]))

    edges = left.groupBy("a", "b").cogroup(right.groupBy("a", "b")).applyInArrow(product, "src long, dst long, w double")
    return edges.withColumn("kind", F.lit(None).cast("string"))


GRAPHS = {
    "copurchase": copurchase,
    "copurchase_priority": copurchase_by_priority,
    "cosupply_brand": cosupply_by_brand,
    "customer_supplier": customer_supplier,
    "nation_trade": nation_trade,
    "user_flow": user_flow,
    "user_flow_merged": user_flow_merged,
    "similarity": similarity,
    "shared_lines": shared_lines,
    "page_links": page_links,
}
