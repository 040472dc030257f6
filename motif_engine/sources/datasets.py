"""Graph views over the given tables, a random labelled graph, and the worked example."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import GraphCollection, attrs, no_attrs, symmetric


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _nodes(df: DataFrame, node: Column | str, labels: Column, tag: str, attributes: Column | None = None, graph: Column | None = None) -> DataFrame:
    node = F.col(node) if isinstance(node, str) else node
    return df.select(
        (F.lit(0).cast("long") if graph is None else graph).alias("graph_id"), node.alias("node_id"), F.lit(tag).alias("tag"), labels.alias("labels"),
        (no_attrs() if attributes is None else attributes).alias("attrs"),
    )


def _edges(df: DataFrame, src: Column, dst: Column, tag: str, attributes: Column | None = None, graph: Column | None = None) -> DataFrame:
    return df.select(
        (F.lit(0).cast("long") if graph is None else graph).alias("graph_id"), src.alias("src"), dst.alias("dst"), F.lit(tag).alias("tag"),
        (no_attrs() if attributes is None else attributes).alias("attrs"),
    )


def basket_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different (o, p) of urgent, finished orders."""
    orders = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT' and o_orderstatus = 'F'").select(F.col("o_orderkey").alias("o"))
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p"))
    return lines.join(orders, "o").distinct()


def copurchase_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different (src, dst), src < dst, of parts in one such order."""
    items = basket_items(spark, sf_dir)
    return items.join(items.withColumnRenamed("p", "q"), "o").where("p < q").select(F.col("p").alias("src"), F.col("q").alias("dst")).distinct()


def copurchase(spark: SparkSession, sf_dir: str, label: str = "type") -> GraphCollection:
    """Parts bought together; labels: "type", "brand", or "both" for a set of two."""
    part = table(spark, sf_dir, "part")
    labels = {"type": F.array("p_type"), "brand": F.array("p_brand"), "both": F.array("p_brand", "p_type")}[label]
    nodes = _nodes(part, "p_partkey", labels, "item", attrs(brand="p_brand", type="p_type", size="p_size", price="p_retailprice"))
    edges = _edges(symmetric(copurchase_pairs(spark, sf_dir)), F.col("src"), F.col("dst"), "bought_together")
    return GraphCollection(nodes, edges, single_label=label != "both")


ZIPF_SCALE = 1_000_000


def zipf_bounds(labels: int = 100) -> list[tuple[str, int, int]]:
    """(label, from, to) of integer weights floor(scale / x), end to end."""
    out, at = [], 0
    for x in range(1, labels + 1):
        out.append((f"L{x}", at, at := at + ZIPF_SCALE // x))
    return out


def _draw(prefix: str, i: Column, n: int) -> Column:
    return F.conv(F.substring(F.md5(F.concat(F.lit(prefix), i.cast("string")).cast("binary")), 1, 8), 16, 10).cast("long") % n


def random_graph(spark: SparkSession, n: int, per_node: int = 5, labels: int = 100) -> GraphCollection:
    """``n`` nodes with labels of frequency 1/x and ``per_node`` * n random end pairs; loops and repeats go."""
    bounds = zipf_bounds(labels)
    total = bounds[-1][2]
    ranges = F.broadcast(spark.createDataFrame(bounds, "label string, lo long, hi long"))
    ids = spark.range(n).select(F.col("id").alias("node_id"), _draw("l", F.col("id"), total).alias("r"))
    nodes = ids.join(ranges, (F.col("lo") <= F.col("r")) & (F.col("r") < F.col("hi"))).select("node_id", "label")
    drawn = spark.range(per_node * n).select(_draw("s", F.col("id"), n).alias("src"), _draw("d", F.col("id"), n).alias("dst")).where("src <> dst")
    return GraphCollection(_nodes(nodes, "node_id", F.array("label"), "node"), _edges(symmetric(drawn), F.col("src"), F.col("dst"), "edge"))


def order_baskets(spark: SparkSession, sf_dir: str) -> GraphCollection:
    """One edgeless graph for each order, its items as nodes."""
    orders = table(spark, sf_dir, "orders")
    graphs = orders.select(
        F.col("o_orderkey").alias("graph_id"),
        attrs(priority="o_orderpriority", status="o_orderstatus", custkey="o_custkey", date=F.date_format("o_orderdate", "yyyy-MM-dd")).alias("attrs"),
    )
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    rows = lines.join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    nodes = _nodes(rows, "l_partkey", F.array("p_type"), "item", attrs(key="l_partkey", brand="p_brand", type="p_type", name="p_name"), F.col("l_orderkey"))
    return GraphCollection(nodes, _edges(nodes.where("false"), F.col("node_id"), F.col("node_id"), "none"), graphs)


def dialogs(spark: SparkSession, sf_dir: str) -> GraphCollection:
    """One directed path for each conversation; labels are roles."""
    turns = table(spark, sf_dir, "conversations")
    nodes = _nodes(turns, "turn", F.array("role"), "turn", attrs(n_chars=F.length("text")), F.col("conv_id"))
    follows = turns.select("conv_id", F.col("turn").alias("a")).join(turns.select("conv_id", (F.col("turn") - 1).alias("a"), F.col("turn").alias("b")), ["conv_id", "a"])
    edges = _edges(follows, F.col("a"), F.col("b"), "next", graph=F.col("conv_id"))
    graphs = turns.groupBy(F.col("conv_id").alias("graph_id")).agg(attrs(turns=F.count(F.lit(1))).alias("attrs"))
    return GraphCollection(nodes, edges, graphs, directed=True)


TRADE = ("region", "nation", "customer", "supplier", "part", "orders")


def trade(spark: SparkSession, sf_dir: str) -> GraphCollection:
    """Regions, nations, customers, suppliers, parts and orders as one directed graph. Node ids are 10 * key + the table's number."""
    t = {n: table(spark, sf_dir, n) for n in (*TRADE, "lineitem")}
    node = lambda kind, key: (F.col(key).cast("long") * 10 + TRADE.index(kind)).cast("long")
    keys = dict(zip(TRADE, ("r_regionkey", "n_nationkey", "c_custkey", "s_suppkey", "p_partkey", "o_orderkey")))
    more = {"region": {"name": "r_name"}, "nation": {"name": "n_name"}, "customer": {"segment": "c_mktsegment"}, "orders": {"status": "o_orderstatus", "priority": "o_orderpriority"}, "part": {"type": "p_type"}, "supplier": {}}
    nodes = None
    for kind, key in keys.items():
        own = _nodes(t[kind], node(kind, key), F.array(F.lit(kind)), kind, attrs(key=key, **more[kind]))
        nodes = own if nodes is None else nodes.unionByName(own)
    lines = t["lineitem"]
    edges = _edges(t["nation"], node("nation", "n_nationkey"), node("region", "n_regionkey"), "in_region")
    for own in (
        _edges(t["customer"], node("customer", "c_custkey"), node("nation", "c_nationkey"), "in_nation"),
        _edges(t["supplier"], node("supplier", "s_suppkey"), node("nation", "s_nationkey"), "in_nation"),
        _edges(t["orders"], node("orders", "o_orderkey"), node("customer", "o_custkey"), "placed_by"),
        _edges(lines.select("l_orderkey", "l_partkey", "l_quantity"), node("orders", "l_orderkey"), node("part", "l_partkey"), "contains", attrs(qty="l_quantity")),
        _edges(lines.select("l_orderkey", "l_suppkey").distinct(), node("orders", "l_orderkey"), node("supplier", "l_suppkey"), "shipped_by"),
        _edges(lines.select("l_suppkey", "l_partkey").distinct(), node("supplier", "l_suppkey"), node("part", "l_partkey"), "supplies"),
    ):
        edges = edges.unionByName(own)
    ends = {
        "in_region": {("nation", "region")}, "in_nation": {("customer", "nation"), ("supplier", "nation")}, "placed_by": {("orders", "customer")},
        "contains": {("orders", "part")}, "shipped_by": {("orders", "supplier")}, "supplies": {("supplier", "part")},
    }
    return GraphCollection(nodes, edges, directed=True, ends=ends)


#: Vectors whose cosines with as many others a task holds at once. Blocks have up to ``DENSE`` times that many once there are ``MANY`` blocks.
BLOCK, DENSE, MANY = 2048, 4, 8


def proximity_pairs(spark: SparkSession, sf_dir: str, tau: float) -> DataFrame:
    """(src, dst, cosine), src < dst, over ``tau``. A theta join of one table with itself, as the graph's definition asks.

    Blocks of vectors meet in pairs, so a vector is sent once for each block, as the numbers of the table. Matrix products give all
    cosines between two blocks. Those nearer to ``tau`` than
    rounding of a product can shift them are computed again term by term, in the vectors' own order.
    """
    import numpy as np
    import pyarrow as pa

    v = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").alias("v"))
    v = v.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & ~F.exists("v", lambda x: x.isNull()))
    rows = v.count()
    n = max(1, -(-rows // (BLOCK * DENSE)), min(MANY, -(-rows // BLOCK)))
    v = v.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int"))
    ends = F.sequence(F.lit(0), F.lit(n - 1))
    both = v.withColumn("o", F.explode(ends)).select(F.least("b", "o").alias("p"), F.greatest("b", "o").alias("q"), "b", "vec_id", "v")

    def near(block: pa.Table) -> pa.Table:
        ids, vectors = block["vec_id"].to_numpy(), block["v"].combine_chunks()
        own, p, q = block["b"].to_numpy(), block["p"][0].as_py(), block["q"][0].as_py()
        # Numbers stay in Arrow's own memory: a Python object for each of them costs more than all products.
        flat, lengths = vectors.flatten().to_numpy(zero_copy_only=False), vectors.value_lengths().to_numpy(zero_copy_only=False)
        starts = np.cumsum(lengths, dtype=np.int64) - lengths
        src, dst, value = [], [], []
        for size in np.unique(lengths):  # vectors of unlike lengths have no cosine
            at = np.flatnonzero(lengths == size)
            m = flat[starts[at][:, None] + np.arange(size)].astype(np.float64, copy=False)
            norm = np.sqrt(np.cumsum(m * m, axis=1)[:, -1]) if size else np.zeros(len(at))
            left, right = np.flatnonzero(own[at] == p), np.flatnonzero(own[at] == q)
            for x, y in ((left[k : k + BLOCK], right[l : l + BLOCK]) for k in range(0, len(left), BLOCK) for l in range(0, len(right), BLOCK)):
                with np.errstate(all="ignore"):
                    cosine = (m[x] @ m[y].T) / (norm[x][:, None] * norm[y][None, :])
                    i, j = np.nonzero(cosine > tau - 1e-9)
                    cosine, i, j = cosine[i, j], x[i], y[j]
                    close = np.flatnonzero(np.abs(cosine - tau) <= 1e-9)
                    if len(close):
                        cosine[close] = np.cumsum(m[i[close]] * m[j[close]], axis=1)[:, -1] / (norm[i[close]] * norm[j[close]])
                a, b = ids[at[i]], ids[at[j]]
                keep = (cosine > tau) & ((a < b) if p == q else (a != b))
                src.append(np.minimum(a, b)[keep])
                dst.append(np.maximum(a, b)[keep])
                value.append(cosine[keep])
        if not src:
            src, dst, value = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        return pa.table({"src": pa.array(np.concatenate(src), pa.int64()), "dst": pa.array(np.concatenate(dst), pa.int64()), "cosine": pa.array(np.concatenate(value), pa.float64())})

    return both.groupBy("p", "q").applyInArrow(near, "src long, dst long, cosine double")


def proximity(spark: SparkSession, sf_dir: str, tau: float = 0.3) -> GraphCollection:
    rows = table(spark, sf_dir, "embeddings")
    nodes = _nodes(rows, "vec_id", F.array(F.col("label").cast("string")), "vector")
    return GraphCollection(nodes, _edges(symmetric(proximity_pairs(spark, sf_dir, tau).select("src", "dst")), F.col("src"), F.col("dst"), "near"))


def links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different (page_id, path) of hyperlinks in raw pages."""
    hrefs = F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))
    return table(spark, sf_dir, "pages").select("page_id", F.explode(hrefs).alias("path")).distinct()


def document_lines(spark: SparkSession, sf_dir: str, least: int = 20) -> DataFrame:
    """Different (doc_id, line) of trimmed lines of at least ``least`` characters."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).withColumn("line", F.trim("line"))
    return lines.where(F.length("line") >= least).distinct()


WORKED_EDGES = [("A1", "B1"), ("A1", "C2"), ("B1", "C1"), ("B1", "C2"), ("A2", "B2"), ("B2", "C2")]


def worked(spark: SparkSession) -> GraphCollection:
    """The six-node example; nodes are numbered in the order A1 A2 B1 B2 C1 C2."""
    names = ["A1", "A2", "B1", "B2", "C1", "C2"]
    rows = spark.createDataFrame([(i, n, n[0]) for i, n in enumerate(names)], "id long, name string, label string")
    edges = spark.createDataFrame([(names.index(a), names.index(b)) for a, b in WORKED_EDGES], "src long, dst long")
    return GraphCollection(_nodes(rows, "id", F.array("label"), "node", attrs(name="name")), _edges(symmetric(edges), F.col("src"), F.col("dst"), "edge"))
