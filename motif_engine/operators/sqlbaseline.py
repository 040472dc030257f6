"""The many-join baseline: a pattern as one SQL statement over a node table v(vid, label) and an edge table e(vid1, vid2)."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.patterns import Pattern
from ..sources.model import GraphCollection
from ..sources.storage import checkpointed


def literal(value) -> str:
    """A text as standard SQL has it, with quotes doubled."""
    return "'" + str(value).replace("'", "''") + "'"


def sql(p: Pattern, v: str = "v", e: str = "e", injective: bool = True, quoted=literal) -> str:
    """Each pattern node is an alias of v, each pattern edge an alias of e with a condition on both ends."""
    names = {u: f"n{i}" for i, u in enumerate(p.nodes)}
    text, placed = f"{v} AS {names[p.nodes[0]]}", [p.nodes[0]]
    where = [f"{names[u]}.label = {quoted(p.label(u))}" for u in p.nodes if p.label(u) is not None]
    left = list(enumerate(p.edges))
    while left or len(placed) < len(p.nodes):
        ready = next(((k, x) for k, x in left if x[1] in placed or x[2] in placed), None)
        if ready is None:
            u = next(u for u in p.nodes if u not in placed)
            text += f" CROSS JOIN {v} AS {names[u]}"
            placed.append(u)
            continue
        left.remove(ready)
        k, (_, a, b) = ready
        known, fresh = (a, b) if a in placed else (b, a)
        near, far = ("vid1", "vid2") if known == a else ("vid2", "vid1")
        if fresh in placed:
            text += f" JOIN {e} AS r{k} ON r{k}.{near} = {names[known]}.vid AND r{k}.{far} = {names[fresh]}.vid"
        else:
            text += f" JOIN {e} AS r{k} ON r{k}.{near} = {names[known]}.vid JOIN {v} AS {names[fresh]} ON r{k}.{far} = {names[fresh]}.vid"
            placed.append(fresh)
    if injective:
        where += [f"{names[a]}.vid <> {names[b]}.vid" for i, a in enumerate(p.nodes) for b in p.nodes[i + 1 :]]
    columns = ", ".join(f"{names[u]}.vid AS {u}_id" for u in p.nodes)
    return f"SELECT DISTINCT {columns} FROM {text}" + (f" WHERE {' AND '.join(where)}" if where else "")


def join_count(p: Pattern) -> int:
    """Joins between nodes and edges: two for each pattern edge."""
    return 2 * len(p.edges)


def only_labels(p: Pattern) -> bool:
    """Whether the statement says all that the pattern does: labels of nodes, edges, and what is checked on whole mappings."""
    one = all(len(cs) <= 1 and (not cs or p.label(u) is not None) for u, cs in p.node_where.items())
    return one and not any(p.edge_where.values()) and not p.graph_where


def run(g: GraphCollection, p: Pattern, cbo: bool = False) -> DataFrame:
    """Runs the statement on views of a single large graph. Labels go in as parameters, so no text of theirs is read as SQL.

    With ``cbo`` both tables are saved with statistics, as a database would have them, and the statement runs while the optimiser
    may reorder joins by these. Patterns with other predicates, and collections of graphs, are refused.
    """
    if not g.single or not only_labels(p):
        raise ValueError("the SQL plan takes one large graph, and patterns whose own predicates are single labels")
    spark = g.nodes.sparkSession
    v = g.nodes.select(F.col("node_id").alias("vid"), F.explode("labels").alias("label"))
    e = g.pairs().select(F.col("src").alias("vid1"), F.col("dst").alias("vid2"))
    given: dict[str, str] = {}

    def parameter(value) -> str:
        given[f"label{len(given)}"] = value
        return f":label{len(given) - 1}"

    if not cbo:
        v.createOrReplaceTempView("baseline_v")
        e.createOrReplaceTempView("baseline_e")
        return spark.sql(sql(p, "baseline_v", "baseline_e", quoted=parameter), args=given)
    tag = uuid.uuid4().hex
    names = {"spark.sql.cbo.enabled": "true", "spark.sql.cbo.joinReorder.enabled": "true"}
    before = {k: spark.conf.get(k) for k in names}
    tables = {f"baseline_v_{tag}": v, f"baseline_e_{tag}": e}
    try:
        for name, df in tables.items():
            df.write.saveAsTable(name)
            spark.sql(f"ANALYZE TABLE {name} COMPUTE STATISTICS FOR ALL COLUMNS")
        for k, x in names.items():
            spark.conf.set(k, x)
        return checkpointed(spark.sql(sql(p, *tables, quoted=parameter), args=given))
    finally:
        for k, x in before.items():
            spark.conf.set(k, x)
        for name in tables:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
