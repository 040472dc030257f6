"""Files: tables, edge lists, packed graphs, saved graph stores, sinks, and checkpoints that cut lineage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import GraphCollection, no_attrs, symmetric

_own_dir: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; in local mode, where unset, one of our own."""
    global _own_dir
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        at = _own_dir = _own_dir or "file://" + tempfile.mkdtemp(prefix="graph-checkpoints-")
    return at.rstrip("/")


def checkpointed(df: DataFrame) -> DataFrame:
    """Writes ``df`` as Parquet below ``shared_dir`` and reads it from there: one job, and a lineage that ends at shared files."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/graph-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Rows up to which Spark may choose to broadcast a table of ids. Their files are several times smaller than their hash table on the driver.
MOST_SENT = 500_000


def sent(df: DataFrame, rows: int) -> DataFrame:
    """``df`` as a side of a join that Spark may broadcast only where its counted ``rows`` are few."""
    return df if rows <= MOST_SENT else df.hint("merge")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", schema: str = "src long, dst long") -> DataFrame:
    """An edge list without schema inference."""
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True) if fmt == "csv" else reader.format(fmt).load(path)


PACKED = (
    "graph_id long, attrs map<string,string>, nodes array<struct<node_id:bigint,tag:string,labels:array<string>,attrs:map<string,string>>>, "
    "edges array<struct<src:bigint,dst:bigint,tag:string,attrs:map<string,string>>>"
)


def read_packed(spark: SparkSession, path: str, directed: bool = False) -> GraphCollection:
    """One JSON object a line for each graph."""
    return unpack(spark.read.schema(PACKED).json(path), directed)


def pack(g: GraphCollection) -> DataFrame:
    """One row for each graph, nodes and edges as arrays; for collections of small graphs."""
    nodes = g.nodes.groupBy("graph_id").agg(F.sort_array(F.collect_list(F.struct("node_id", "tag", "labels", F.map_entries("attrs").alias("a")))).alias("n"))
    nodes = nodes.select("graph_id", F.transform("n", lambda x: F.struct(x["node_id"], x["tag"], x["labels"], F.map_from_entries(x["a"]).alias("attrs"))).alias("nodes"))
    edges = g.edges.groupBy("graph_id").agg(F.sort_array(F.collect_list(F.struct("src", "dst", "tag", F.map_entries("attrs").alias("a")))).alias("e"))
    edges = edges.select("graph_id", F.transform("e", lambda x: F.struct(x["src"], x["dst"], x["tag"], F.map_from_entries(x["a"]).alias("attrs"))).alias("edges"))
    return g.graphs.join(nodes, "graph_id", "left").join(edges, "graph_id", "left")


def unpack(packed: DataFrame, directed: bool = False) -> GraphCollection:
    return GraphCollection(packed.select("graph_id", F.inline("nodes")), packed.select("graph_id", F.inline("edges")), packed.select("graph_id", "attrs"), directed)


def from_edges(edges: DataFrame, labels: DataFrame, directed: bool = False) -> GraphCollection:
    """One large graph from (src, dst) and (id, label)."""
    nodes = labels.select(F.lit(0).cast("long").alias("graph_id"), F.col("id").alias("node_id"), F.lit("node").alias("tag"), F.array("label").alias("labels"), no_attrs().alias("attrs"))
    ends = edges.select("src", "dst") if directed else symmetric(edges.select("src", "dst"))
    return GraphCollection(nodes, ends.select(F.lit(0).cast("long").alias("graph_id"), "src", "dst", F.lit("edge").alias("tag"), no_attrs().alias("attrs")), directed=directed)


def save(g: GraphCollection, path: str, profiles: bool = True, label_buckets: int = 16) -> None:
    """Nodes in folders by label hash and sorted by label, edges sorted by source, profiles beside them.

    A label predicate then reads one folder, and row groups whose range of labels or sources does not match are skipped.
    """
    from ..operators.retrieve import profiles as build

    bucket = F.pmod(F.xxhash64(F.element_at("labels", 1)), F.lit(label_buckets)).cast("int")
    nodes = g.nodes.withColumn("label", F.try_element_at("labels", F.lit(1))).withColumn("bucket", bucket)
    nodes.repartition("bucket").sortWithinPartitions("bucket", "label", "node_id").write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/nodes")
    g.edges.repartition("src").sortWithinPartitions("src", "dst").write.mode("overwrite").parquet(f"{path}/edges")
    if g.graphs is not None:
        g.graphs.write.mode("overwrite").parquet(f"{path}/graphs")
    if profiles:
        build(g).write.mode("overwrite").parquet(f"{path}/profiles")


def open_store(spark: SparkSession, path: str, directed: bool = False, collection: bool = False, profiles: bool = True) -> GraphCollection:
    g = GraphCollection(
        spark.read.parquet(f"{path}/nodes").drop("bucket", "label"), spark.read.parquet(f"{path}/edges"),
        spark.read.parquet(f"{path}/graphs") if collection else None, directed,
    )
    if profiles:
        g.stored["profile", 1] = spark.read.parquet(f"{path}/profiles")
    return g


def write_matches(matches: DataFrame, path: str) -> None:
    matches.write.mode("overwrite").parquet(path)
