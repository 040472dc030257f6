"""Search: joins a pattern's nodes one after the other onto partial mappings.

Step i joins the partial mappings with the edges whose far end is a candidate of the i-th node; further edges back to
nodes already placed become semi-joins on the end pair. A path that is left between two placed nodes is joined as a whole. Edges are cut down to candidate ends first, so what
is shuffled has the size of the query's part of the graph.
"""

from __future__ import annotations

import warnings
from itertools import permutations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.patterns import MatchOptions, Pattern, automorphisms
from ..plans.predicates import conjunction, owner, to_column
from ..sources.model import GraphCollection
from ..sources.storage import sent
from .retrieve import attribute


def _bit(i: int) -> Column:
    return F.col("mask").bitwiseAND(F.lit(1 << i).cast("long")) != 0


def edge_view(g: GraphCollection, p: Pattern, name: str) -> DataFrame:
    """Different (src, dst) of data edges that satisfy the predicate of pattern edge ``name``; evaluated once for each edge."""
    e = conjunction(p.edge_where.get(name, []))
    if e is None:
        return g.pairs()
    test = to_column(e, lambda n: attribute(n, labels=None))
    return g.edges.where(test).where("src <> dst").select(*g.keys, "src", "dst").distinct()


def around(p: Pattern, order: list[str]) -> list[str]:
    """The order, but once around from its first node where the pattern is one cycle: ``left_deep`` then joins it from two halves."""
    near = {u: [w for w in order if w in p.motif.neighbours(u)] for u in order}
    if len(p.edges) != len(order) or any(len(x) != 2 or u in x for u, x in near.items()):
        return order
    out = [order[0]]
    while more := [w for w in near[out[-1]] if w not in out]:
        out.append(more[0])
    return out if len(out) == len(order) else order


def bridge(p: Pattern, placed: list[str], w: str) -> list[str]:
    """The path of at least two nodes, w among them, that joins two different placed nodes, these included; none where it is longer than what is placed.

    Its mappings are found on their own and joined by both ends at once. Placed one by one, each would meet all that
    hangs on the near end, before the far end tells what belongs together.
    """
    grown = [w]
    for u in grown:
        grown += [x for x in p.motif.neighbours(u) if x not in placed and x not in grown]
    own = [(a, b) for _, a, b in p.edges if a in grown or b in grown]
    ends = [x for e in own for x in e if x in placed]
    if len(ends) != 2 or ends[0] == ends[1] or not 2 <= len(grown) <= len(placed) - 2 or any(sum(u in e for e in own) != 2 for u in grown) or any(a == b for a, b in own):
        return []
    out = [ends[0]]
    while len(out) < len(grown) + 1:
        out.append(next(x for e in own if out[-1] in e for x in e if x in grown and x not in out))
    return [*out, ends[1]]


def left_deep(g: GraphCollection, p: Pattern, cand: DataFrame, order: list[str], injective: bool = True, sizes: dict[str, int] | None = None) -> DataFrame:
    """One row for each mapping, with columns <node>_id; the graph-wide predicate is not applied here. ``sizes``: the numbers of candidates, if counted."""
    keys = g.keys
    placed = [order[0]]
    rows = cand.where(_bit(p.nodes.index(order[0]))).select(*keys, F.col("v").alias(f"{order[0]}_id"))
    views: dict[tuple, DataFrame] = {}

    def ends(name: str, near: str, far: str) -> DataFrame:
        key = tuple(map(str, p.edge_where.get(name, [])))
        if key not in views:
            views[key] = edge_view(g, p, name)
        return views[key].select(*keys, F.col("src").alias(near), F.col("dst").alias(far))

    found = sum((sizes or {}).values())

    def mine_of(w: str) -> DataFrame:
        return sent(cand.where(_bit(p.nodes.index(w))).select(*keys, F.col("v").alias(f"{w}_id")), (sizes or {}).get(w, 0))

    def apart(rows: DataFrame, w: str, others: list[str]) -> DataFrame:
        for u in others if injective else []:
            if not (g.single_label and p.label(u) is not None and p.label(w) is not None and p.label(u) != p.label(w)):
                rows = rows.where(F.col(f"{u}_id") != F.col(f"{w}_id"))
        return rows

    for w in order[1:]:
        if w in placed:
            continue
        if path := bridge(p, placed, w):
            half = None
            for u, x in zip(path, path[1:]):
                e, a, b = next(e for e in p.edges if {u, x} == {*e[1:]})
                pair = ends(e, f"{a}_id", f"{b}_id")
                pair = pair if x in placed else pair.join(mine_of(x), [*keys, f"{x}_id"], "left_semi")
                half = pair if half is None else half.join(sent(pair, found), [*keys, f"{u}_id"])
            rows = rows.join(sent(half, found), [*keys, f"{path[0]}_id", f"{path[-1]}_id"])
            for x in path[1:-1]:
                rows = apart(rows, x, placed)
                placed.append(x)
            continue
        mine = mine_of(w)
        back = [(e, a, b) for e, a, b in p.edges if (a == w and b in placed) or (b == w and a in placed)]
        if not back:
            if len(p.nodes) > 1 and p.edges:
                warnings.warn(f"node {w} has no edge to the nodes before it; the product of both sides is searched", stacklevel=2)
            rows = rows.join(mine, keys) if keys else rows.crossJoin(mine)
        for i, (e, a, b) in enumerate(back):
            pair = ends(e, f"{a}_id", f"{b}_id")
            if i == 0:
                rows = rows.join(sent(pair.join(mine, [*keys, f"{w}_id"], "left_semi"), found), [*keys, f"{b if a == w else a}_id"])
            else:
                rows = rows.join(sent(pair, found), [*keys, f"{a}_id", f"{b}_id"], "left_semi")
        rows = apart(rows, w, placed)
        placed.append(w)
    return rows.select(*keys, *[f"{u}_id" for u in p.nodes])


def with_attributes(g: GraphCollection, rows: DataFrame, nodes: list[str]) -> DataFrame:
    """Adds <node>_labels, <node>_attrs and <node>_tag for the named pattern nodes."""
    for u in nodes:
        own = g.nodes.select(*g.keys, F.col("node_id").alias(f"{u}_id"), *[F.col(c).alias(f"{u}_{c}") for c in ("labels", "attrs", "tag")])
        rows = rows.join(own, [*g.keys, f"{u}_id"])
    return rows


def finish(g: GraphCollection, p: Pattern, rows: DataFrame, options: MatchOptions) -> DataFrame:
    """Graph-wide predicate, induced matches, and one mapping of each symmetric set."""
    columns = [*g.keys, *[f"{u}_id" for u in p.nodes]]
    if p.where:
        names = sorted({owner(n, p.nodes) for c in p.where for n in _names(c)} - {None})
        test = to_column(conjunction(p.where), lambda n: _bound(n, p))
        rows = with_attributes(g, rows, names).where(test).select(*columns)
    if options.induced:
        linked = {frozenset(e[1:]) for e in p.edges}
        for i, a in enumerate(p.nodes):
            for b in p.nodes[i + 1 :]:
                if frozenset((a, b)) not in linked:
                    pair = g.adjacency().select(*g.keys, F.col("src").alias(f"{a}_id"), F.col("dst").alias(f"{b}_id"))
                    rows = rows.join(pair, [*g.keys, f"{a}_id", f"{b}_id"], "left_anti")
    if options.dedup == "automorphism":
        ids = [F.col(f"{u}_id") for u in p.nodes]
        for order in automorphisms(p):
            if order != tuple(range(len(ids))):
                rows = rows.where(F.struct(*[x.alias(f"c{k}") for k, x in enumerate(ids)]) <= F.struct(*[ids[j].alias(f"c{k}") for k, j in enumerate(order)]))
    return rows.select(*columns)


def _names(e):
    from ..plans.predicates import names_in

    return names_in(e)


def _bound(n, p: Pattern) -> Column:
    u = owner(n, p.nodes)
    return attribute(n, f"{u}_attrs", f"{u}_tag", f"{u}_labels", f"{u}_id")


def first_per_graph(g: GraphCollection, p: Pattern, rows: DataFrame) -> DataFrame:
    """The mapping of least ids in each graph."""
    ids = [f"{u}_id" for u in p.nodes]
    if g.single:
        return rows.orderBy(*ids).limit(1)
    rank = F.row_number().over(Window.partitionBy("graph_id").orderBy(*ids))
    return rows.withColumn("_rank", rank).where("_rank = 1").drop("_rank")


def brute_force(nodes: list[tuple], edges: set[tuple], p: Pattern, fits) -> list[tuple]:
    """Every injective mapping by trying all, in plain Python: for fixtures. ``fits(u, node)`` tests a node; edges are end pairs."""
    ids = [n[0] for n in nodes]
    by_id = dict(zip(ids, nodes))
    out = []
    for pick in permutations(ids, len(p.nodes)):
        to = dict(zip(p.nodes, pick))
        if all(fits(u, by_id[to[u]]) for u in p.nodes) and all((to[a], to[b]) in edges for _, a, b in p.edges):
            out.append(pick)
    return sorted(out)
