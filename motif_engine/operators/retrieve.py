"""Candidate retrieval: which data nodes each pattern node may map to.

Candidates are one row for each data node, with a bit mask: bit i is set if the node may stand for pattern node i. One
scan serves all pattern nodes, nothing is exploded, and masks combine by bit operations. Patterns have at most 63 nodes.
"""

from __future__ import annotations

from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.patterns import Pattern
from ..plans.predicates import Name, conjunction, to_column
from ..sources.model import GraphCollection


def attribute(name: Name, attrs: str = "attrs", tag: str = "tag", labels: str | None = "labels", id_: str | None = None) -> Column:
    """A node's or edge's attribute by the last part of a dotted name; a missing one is null."""
    last = name.parts[-1]
    if last == "label" and labels:
        return F.col(labels)
    if last == "tag":
        return F.col(tag)
    if last == "id" and id_:
        return F.col(id_)
    return F.try_element_at(F.col(attrs), F.lit(last))


def _mask(tests: list[Column]) -> Column:
    out = F.lit(0).cast("long")
    for i, test in enumerate(tests):
        out = out + F.when(test, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long"))
    return out


def _node_test(p: Pattern, u: str) -> Column:
    e = conjunction(p.node_where.get(u, []))
    return F.lit(True) if e is None else to_column(e, lambda n: attribute(n, id_="node_id"))


def by_attributes(g: GraphCollection, p: Pattern) -> DataFrame:
    """(v, mask) of nodes that satisfy some pattern node's own predicate."""
    if len(p.nodes) > 63:
        raise ValueError("patterns have at most 63 nodes")
    return g.nodes.select(*g.keys, F.col("node_id").alias("v"), _mask([_node_test(p, u) for u in p.nodes]).alias("mask")).where("mask <> 0")


def fitting(g: GraphCollection, p: Pattern) -> DataFrame:
    """The nodes that satisfy some pattern node's own predicate, with all their columns."""
    return g.nodes.where(_mask([_node_test(p, u) for u in p.nodes]) != 0)


def reach(g: GraphCollection, radius: int) -> DataFrame:
    """Different (v, w): w within ``radius`` hops of v, v included."""
    near = g.adjacency().select(*g.keys, "src", "dst")
    out = g.nodes.select(*g.keys, F.col("node_id").alias("v"), F.col("node_id").alias("w"))
    frontier = out
    for _ in range(radius):
        step = frontier.join(near.withColumnRenamed("src", "w"), [*g.keys, "w"]).select(*g.keys, "v", F.col("dst").alias("w"))
        out = out.unionByName(step).distinct()
        frontier = out
    return out


def profiles(g: GraphCollection, radius: int = 1, of: DataFrame | None = None) -> DataFrame:
    """(v, profile, size): how often each label occurs within ``radius`` hops, and how many nodes there are.

    Profiles that were stored with the graph are read. Else, at radius 1, only those of the nodes ``of`` (v) are made.
    """
    if ("profile", radius) not in g.stored:
        if radius == 1:
            near = g.adjacency().select(*g.keys, F.col("src").alias("v"), F.col("dst").alias("w"))
            near = near.unionByName(g.nodes.select(*g.keys, F.col("node_id").alias("v"), F.col("node_id").alias("w")))
            if of is not None:
                near = near.join(of.select(*g.keys, "v"), [*g.keys, "v"], "left_semi")
        else:
            near = reach(g, radius)
        labels = g.nodes.select(*g.keys, F.col("node_id").alias("w"), "labels")
        rows = near.join(labels, [*g.keys, "w"])
        sizes = rows.groupBy(*g.keys, "v").agg(F.count(F.lit(1)).cast("int").alias("size"))
        counts = rows.select(*g.keys, "v", F.explode("labels").alias("label")).groupBy(*g.keys, "v", "label").agg(F.count(F.lit(1)).cast("int").alias("n"))
        maps = counts.groupBy(*g.keys, "v").agg(F.map_from_entries(F.collect_list(F.struct("label", "n"))).alias("profile"))
        return sizes.join(maps, [*g.keys, "v"], "left")
    return g.stored["profile", radius]


def _needs(p: Pattern, u: str, radius: int) -> tuple[Counter, int]:
    ball = p.motif.ball(u, radius).nodes
    return Counter(x for x in map(p.label, ball) if x is not None), len(ball)


def by_profiles(g: GraphCollection, p: Pattern, radius: int = 1, mode: str = "labels") -> DataFrame:
    """Candidates by attributes whose profile contains the pattern node's. Nodes without a required label count for the size only.

    mode "degree" compares sizes alone. Radius 0 is retrieval by attributes.
    """
    if radius == 0:
        return by_attributes(g, p)
    tests = []
    for u in p.nodes:
        labels, size = _needs(p, u, radius)
        test = _node_test(p, u) & (F.col("size") >= size)
        if mode == "labels":
            for label, n in sorted(labels.items()):
                test = test & (F.coalesce(F.try_element_at("profile", F.lit(label)), F.lit(0)) >= n)
        tests.append(test)
    rows = g.nodes.withColumnRenamed("node_id", "v").join(profiles(g, radius, by_attributes(g, p)), [*g.keys, "v"]).withColumn("node_id", F.col("v"))
    return rows.select(*g.keys, "v", _mask(tests).alias("mask")).where("mask <> 0")


def by_subgraphs(g: GraphCollection, p: Pattern, radius: int = 1, start: DataFrame | None = None) -> DataFrame:
    """Candidates v of u such that the ball of u embeds in the ball of v with u at v.

    An embedding that keeps edges cannot leave v's ball, so the ball's pattern is searched in the graph, anchored at u; only
    profile candidates are tried.
    """
    from .search import left_deep

    start = by_profiles(g, p, radius) if start is None else start
    if radius == 0:
        return start
    out = None
    for i, u in enumerate(p.nodes):
        ball = p.part(p.motif.ball(u, radius))
        order = [u]  # from the anchor outwards, so that no step is a product
        while len(order) < len(ball.nodes):
            order.append(next(w for w in ball.nodes if w not in order and any(x in order for x in ball.motif.neighbours(w))))
        found = left_deep(g, ball, remask(start, p, ball), order, injective=True).select(*g.keys, F.col(f"{u}_id").alias("v")).distinct()
        found = found.withColumn("mask", F.lit(1 << i).cast("long"))
        out = found if out is None else out.unionByName(found)
    return out.groupBy(*g.keys, "v").agg(F.sum("mask").alias("mask"))


def remask(cand: DataFrame, p: Pattern, part: Pattern) -> DataFrame:
    """Masks over ``p``'s nodes read as masks over ``part``'s."""
    bits = [p.nodes.index(u) for u in part.nodes]
    mask = F.lit(0).cast("long")
    for new, old in enumerate(bits):
        mask = mask + F.shiftleft(F.shiftright("mask", old).bitwiseAND(F.lit(1).cast("long")), new)
    keep = [c for c in cand.columns if c != "mask"]
    return cand.select(*keep, mask.alias("mask")).where("mask <> 0")


def exploded(cand: DataFrame, p: Pattern) -> DataFrame:
    """(u, v) pairs, for reports and measures."""
    options = F.array(*[F.when(F.shiftright("mask", i).bitwiseAND(F.lit(1).cast("long")) == 1, F.lit(u)) for i, u in enumerate(p.nodes)])
    keep = [c for c in cand.columns if c not in ("mask", "v")]
    return cand.select(*keep, F.explode(F.array_compact(options)).alias("u"), "v")


def sizes(cand: DataFrame, p: Pattern) -> dict[str, int]:
    """How many candidates each pattern node has: one row to the driver."""
    bit = lambda i: F.shiftright("mask", i).bitwiseAND(F.lit(1).cast("long"))
    row = cand.agg(*[F.coalesce(F.sum(bit(i)), F.lit(0)).alias(f"n{i}") for i in range(len(p.nodes))]).first()
    return {u: int(row[i]) for i, u in enumerate(p.nodes)}
