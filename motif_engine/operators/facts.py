"""Graphs as facts, patterns as one conjunctive rule over them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.patterns import Pattern
from ..plans.predicates import Lit, Name, Op, conjuncts
from ..sources.model import GraphCollection


def encode(g: GraphCollection) -> dict[str, DataFrame]:
    """fact_graph(g), fact_node(g, n), fact_edge(g, a, b), fact_attr(owner, name, value); an undirected edge stands twice."""
    node = F.concat_ws(".", F.col("graph_id").cast("string"), F.col("node_id").cast("string"))
    ids = g.nodes.select("graph_id").distinct() if g.graphs is None else g.graphs.select("graph_id")
    own = g.nodes.select(node.alias("owner"), F.explode(F.map_concat("attrs", F.create_map(F.lit("label"), F.coalesce(F.try_element_at("labels", F.lit(1)), F.lit(""))))).alias("name", "value"))
    if g.graphs is not None:
        own = own.unionByName(g.graphs.select(F.col("graph_id").cast("string").alias("owner"), F.explode("attrs").alias("name", "value")))
    end = lambda c: F.concat_ws(".", F.col("graph_id").cast("string"), F.col(c).cast("string"))
    return {
        "fact_graph": ids.select(F.col("graph_id").cast("string").alias("g")),
        "fact_node": g.nodes.select(F.col("graph_id").cast("string").alias("g"), node.alias("n")),
        "fact_edge": g.edges.select(F.col("graph_id").cast("string").alias("g"), end("src").alias("a"), end("dst").alias("b")).distinct(),
        "fact_attr": own,
    }


def rule_sql(p: Pattern, prefix: str = "") -> str:
    """The rule's body as one conjunctive query: a relation for each node, edge and attribute that the pattern mentions.

    Atoms stand in an order where each shares a node with those before, wherever the pattern allows that: the graph's
    name alone joins any two nodes of a graph, so an optimiser that keeps the written order would build their product.
    """
    froms = [f"{prefix}fact_graph AS g"]
    where: list[str] = []
    count = 0

    def place(u: str) -> None:
        """The node's atom and those of its attributes, right after what first binds it."""
        nonlocal count
        n = f"n{p.nodes.index(u)}"
        bound = [f"e{k}.{'a' if a == u else 'b'}" for k, (_, a, b) in enumerate(p.edges) if k in used and u in (a, b)]
        froms.append(f"JOIN {prefix}fact_node AS {n} ON {n}.g = g.g" + "".join(f" AND {n}.n = {x}" for x in bound))
        for t in [c for e in p.node_where.get(u, []) for c in conjuncts(e)]:
            if not (isinstance(t, Op) and isinstance(t.left, Name) and isinstance(t.right, Lit)):
                raise ValueError("rules take comparisons of an attribute with a constant")
            value = f"'{t.right.value}'" if isinstance(t.right.value, str) else f"{t.right.value}"
            given = f"a{count}.value" if isinstance(t.right.value, str) else f"TRY_CAST(a{count}.value AS DOUBLE)"
            froms.append(f"JOIN {prefix}fact_attr AS a{count} ON a{count}.owner = {n}.n AND a{count}.name = '{t.left.parts[-1]}' AND {given} {'=' if t.op == '==' else t.op} {value}")
            count += 1
        placed.append(u)

    placed: list[str] = []
    used: set[int] = set()
    while len(placed) < len(p.nodes):
        near = [k for k, (_, a, b) in enumerate(p.edges) if k not in used and (a in placed or b in placed)]
        if not near:
            place(next(u for u in p.nodes if u not in placed))
            continue
        # An edge between placed nodes only narrows, so it goes first.
        k = min(near, key=lambda k: (not {p.edges[k][1], p.edges[k][2]} <= set(placed), k))
        _edge(p, prefix, k, placed, froms)
        used.add(k)
        for u in p.edges[k][1:]:
            if u not in placed:
                place(u)
    for k in range(len(p.edges)):
        if k not in used:
            _edge(p, prefix, k, placed, froms)
    where += [f"n{i}.n <> n{j}.n" for i in range(len(p.nodes)) for j in range(i + 1, len(p.nodes))]
    columns = ", ".join(f"n{i}.n AS {u}" for i, u in enumerate(p.nodes))
    return f"SELECT DISTINCT {columns} FROM {' '.join(froms)}" + (f" WHERE {' AND '.join(where)}" if where else "")


def _edge(p: Pattern, prefix: str, k: int, placed: list[str], froms: list[str]) -> None:
    _, a, b = p.edges[k]
    ends = [f"e{k}.{c} = n{p.nodes.index(u)}.n" for c, u in (("a", a), ("b", b)) if u in placed]
    froms.append(f"JOIN {prefix}fact_edge AS e{k} ON e{k}.g = g.g AND {' AND '.join(ends)}")


def run(g: GraphCollection, p: Pattern) -> DataFrame:
    spark = g.nodes.sparkSession
    for name, df in encode(g).items():
        df.createOrReplaceTempView(name)
    return spark.sql(rule_sql(p))
