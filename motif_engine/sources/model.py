"""Collections of graphs as three DataFrames, and the catalog of named ones.

graphs (graph_id, attrs), nodes (graph_id, node_id, tag, labels, attrs), edges (graph_id, src, dst, tag, attrs). A single
large graph is a collection of one. Edges of undirected graphs are stored in both directions.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class GraphCollection:
    nodes: DataFrame
    edges: DataFrame
    graphs: DataFrame | None = None
    directed: bool = False
    single_label: bool = True
    stored: dict = field(default_factory=dict)  # profiles and statistics built once
    ends: dict[str, set[tuple[str, str]]] | None = None  # where known, the tags of the nodes that edges of a tag join

    @property
    def single(self) -> bool:
        """Whether all nodes are in one graph, so that joins need no graph_id."""
        return self.graphs is None

    @property
    def keys(self) -> list[str]:
        return [] if self.single else ["graph_id"]

    def pairs(self) -> DataFrame:
        """Different (src, dst) without loops, as stored."""
        return self.edges.where("src <> dst").select(*self.keys, "src", "dst").distinct()

    def adjacency(self) -> DataFrame:
        """(src, dst, way): one row for each ordered pair of neighbours; way holds 1 for an edge src to dst, 2 for dst to src."""
        forth = self.pairs()
        if not self.directed:
            return forth.withColumn("way", F.lit(3))
        back = forth.select(*self.keys, F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(2).alias("way"))
        return forth.withColumn("way", F.lit(1)).unionByName(back).groupBy(*self.keys, "src", "dst").agg(F.bit_or("way").alias("way"))


def attrs(**columns: Column | str) -> Column:
    """A map of attributes from columns."""
    return F.create_map(*[x for k, c in columns.items() for x in (F.lit(k), (F.col(c) if isinstance(c, str) else c).cast("string"))])


def no_attrs() -> Column:
    return F.create_map().cast("map<string,string>")


def symmetric(edges: DataFrame) -> DataFrame:
    """An undirected edge list in both directions."""
    flipped = edges.select(*[F.col({"src": "dst", "dst": "src"}.get(c, c)).alias(c) for c in edges.columns])
    return edges.unionByName(flipped).distinct()


class Catalog(dict):
    """Collections by name, as a query's doc("name") finds them."""

    def doc(self, name: str) -> GraphCollection:
        if name not in self:
            raise KeyError(f"no collection {name!r}; there are {sorted(self)}")
        return self[name]

    def register(self, name: str, g: GraphCollection) -> None:
        self[name] = g
        g.nodes.createOrReplaceTempView(f"{name}_nodes")
        g.edges.createOrReplaceTempView(f"{name}_edges")
        if g.graphs is not None:
            g.graphs.createOrReplaceTempView(f"{name}_graphs")
