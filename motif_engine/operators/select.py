"""Selection by pattern: retrieval, joint reduction, order and search put together."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import measures
from ..plans import orders
from ..plans.patterns import MatchOptions, Pattern
from ..plans.predicates import conjunction, to_column
from ..sources.model import GraphCollection
from ..sources.storage import checkpointed, sent
from . import refine, retrieve, search, sqlbaseline


@dataclass
class MatchedCollection:
    """Mappings as rows, with the graphs and the pattern they come from."""

    rows: DataFrame
    pattern: Pattern
    source: GraphCollection
    order: list[str] = field(default_factory=list)

    def as_graphs(self) -> GraphCollection:
        """Each mapping as a graph of its own, so that it can be matched again. Nodes get their pattern names as attribute ``var``."""
        p, g = self.pattern, self.source
        ids = F.concat_ws("|", *[F.col(c).cast("string") for c in self.rows.columns])
        rows = self.rows.withColumn("_match", ids)
        picked = rows.select(*g.keys, "_match", F.explode(F.array(*[F.struct(F.lit(u).alias("var"), F.col(f"{u}_id").alias("node_id")) for u in p.nodes])).alias("n"))
        picked = picked.select(*g.keys, "_match", "n.var", "n.node_id")
        nodes = picked.join(g.nodes, [*g.keys, "node_id"]).select(
            F.col("_match").alias("graph_id"), "node_id", "tag", "labels", F.map_concat("attrs", F.create_map(F.lit("var"), "var")).alias("attrs")
        )
        pairs = [F.struct(F.col(f"{x}_id").alias("src"), F.col(f"{y}_id").alias("dst")) for _, a, b in p.edges for x, y in ([(a, b)] if g.directed else [(a, b), (b, a)])]
        empty = F.array().cast("array<struct<src:bigint,dst:bigint>>")
        edges = rows.select(F.col("_match").alias("graph_id"), F.inline(F.array(*pairs) if pairs else empty))
        edges = edges.withColumn("tag", F.lit("matched")).withColumn("attrs", F.create_map().cast("map<string,string>"))
        return GraphCollection(nodes, edges, rows.select(F.col("_match").alias("graph_id"), F.create_map().cast("map<string,string>").alias("attrs")), g.directed, g.single_label)


def materialised(g: GraphCollection) -> GraphCollection:
    """``g`` with its edges written once, however they are derived; later calls on the same collection reuse them."""
    if "edges" not in g.stored:
        g.stored["edges"] = checkpointed(g.edges)
    return GraphCollection(g.nodes, g.stored["edges"], g.graphs, g.directed, g.single_label, g.stored)


def statistics(g: GraphCollection, labels: set[str] | None = None) -> tuple[dict, dict, int]:
    """Label frequencies, ordered label-pair frequencies over edges, and the number of nodes; sizes of the label set squared reach the driver.

    With ``labels`` only these are counted, unless all are known already.
    """
    if "statistics" in g.stored:
        return g.stored["statistics"]
    labelled = g.nodes.select(*g.keys, "node_id", F.explode("labels").alias("label"))
    if labels is not None:
        labelled = labelled.where(F.col("label").isin(*labels))
    freq = {r[0]: r[1] for r in labelled.groupBy("label").count().collect()}
    a = labelled.select(*g.keys, F.col("node_id").alias("src"), F.col("label").alias("la"))
    b = labelled.select(*g.keys, F.col("node_id").alias("dst"), F.col("label").alias("lb"))
    pairs = g.adjacency().join(a, [*g.keys, "src"]).join(b, [*g.keys, "dst"]).groupBy("la", "lb").count().collect()
    found = freq, {(r[0], r[1]): r[2] for r in pairs}, g.nodes.count() if labels is None else sum(freq.values())
    if labels is None:
        g.stored["statistics"] = found
    return found


def edge_probability(g: GraphCollection, p: Pattern, sizes: dict[str, int]):
    """P(edge between u and v): label-pair frequency over label frequencies; the overall density where a node has no required label."""
    own = [p.label(u) for u in p.nodes]
    freq, pairs, n = statistics(g, None if None in own else set(own))
    density = sum(pairs.values()) / max(1, n * n)

    def probability(u: str, v: str) -> float:
        a, b = p.label(u), p.label(v)
        if a is None or b is None or not freq.get(a) or not freq.get(b):
            return density
        return pairs.get((a, b), 0) / (freq[a] * freq[b])

    return probability


def find_order(g: GraphCollection, p: Pattern, sizes: dict[str, int], order: str, gamma) -> list[str]:
    if order == "as_written":
        return list(p.nodes)
    if order.startswith("random"):
        return orders.seeded(p.nodes, int(order.partition(":")[2] or 0))
    reduction = orders.constant(gamma) if isinstance(gamma, float) else orders.by_edges(p.edges, edge_probability(g, p, sizes))
    if order == "greedy_size":
        return orders.greedy_size(p.nodes, p.edges, sizes, reduction)
    if order == "dp":
        return orders.dp_left_deep(p.nodes, sizes, reduction)
    if order == "enumerate":
        return list(orders.enumerate_orders(p.nodes, sizes, reduction)[0][1])
    return connected_first(p, orders.greedy_cost(p.nodes, sizes, reduction))


def connected_first(p: Pattern, order: list[str]) -> list[str]:
    """The same preference, but a node waits until an edge joins it to the nodes before, wherever the pattern allows that.

    The cost of a join counts both inputs only, so the literal rule may pick a node that makes a product; a shuffled join cannot
    afford one.
    """
    out, left = [order[0]], list(order[1:])
    while left:
        near = [u for u in left if any(w in out for w in p.motif.neighbours(u))]
        out.append((near or left)[0])
        left.remove(out[-1])
    return out


def restricted(g: GraphCollection, cand: DataFrame) -> GraphCollection:
    """The graph's edges between candidates, stored: what joint reduction and search read has the size of the query's part of the graph."""
    ends = lambda c: cand.select(*g.keys, F.col("v").alias(c))
    edges = g.edges.join(ends("src"), [*g.keys, "src"], "left_semi").join(ends("dst"), [*g.keys, "dst"], "left_semi")
    return GraphCollection(g.nodes, checkpointed(edges), g.graphs, g.directed, g.single_label, g.stored)


def cut(g: GraphCollection, p: Pattern, n: int, whole: bool) -> GraphCollection:
    """The nodes that fit some pattern node, ``n`` over all of these, and the edges between them, stored. What is left out is in no answer.

    Unless ``whole``, edges of a tag that joins no two tags of the pattern go before they are derived.
    """
    nodes = sent(checkpointed(retrieve.fitting(g, p)), n)
    edges = g.stored.get("edges", g.edges)
    if g.ends is not None and not whole:
        wanted = {(p.tag(a), p.tag(b)) for _, a, b in p.edges}
        wanted |= set() if g.directed else {(b, a) for a, b in wanted}
        fits = lambda pair: any(x in (None, pair[0]) and y in (None, pair[1]) for x, y in wanted)
        edges = edges.where(F.col("tag").isin([t for t, pairs in g.ends.items() if any(map(fits, pairs))]))
    ends = lambda c: nodes.select(*g.keys, F.col("node_id").alias(c))
    edges = checkpointed(edges.join(ends("src"), [*g.keys, "src"], "left_semi").join(ends("dst"), [*g.keys, "dst"], "left_semi"))
    stored = {k: v for k, v in g.stored.items() if k != "edges"} | {"edges": edges}
    return GraphCollection(nodes, edges, g.graphs, g.directed, g.single_label, stored)


def candidates(g: GraphCollection, p: Pattern, plan: str = "optimized", radius: int = 1, levels: int | str | None = "k", incremental: bool = True, least_gain: float = 0.0) -> DataFrame:
    return _pruned(g, p, plan, radius, levels, incremental, least_gain)[0]


def _pruned(g: GraphCollection, p: Pattern, plan: str, radius: int, levels: int | str | None, incremental: bool, least_gain: float) -> tuple[DataFrame, GraphCollection]:
    """Candidates, and the graph cut down to those that retrieval left."""
    if plan == "baseline":
        return retrieve.by_attributes(g, p), g
    g = materialised(g)
    cand = checkpointed(retrieve.by_profiles(g, p, radius))
    cand = sent(cand, cand.count())
    if plan == "profiles":
        return cand, g
    small = restricted(g, cand)
    if plan == "subgraphs":
        return checkpointed(retrieve.by_subgraphs(small, p, radius, cand)), small
    return refine.joint(small, p, cand, len(p.nodes) if levels == "k" else levels, incremental, least_gain=least_gain) if p.edges else cand, small


#: ``select`` ends joint reduction after a level that removes a smaller share of the candidates: a level costs a job, and the join drops the rest.
LEAST_GAIN = 0.1
#: Candidates by attributes, over all pattern nodes, up to which nothing more is pruned.
FEW = 100_000


def select(
    g: GraphCollection, p: Pattern, *, plan: str = "optimized", radius: int = 1, levels: int | str | None = "k", order: str = "greedy_cost",
    gamma: float | str = "edge", exhaustive: bool = True, limit: int | None = None, options: MatchOptions = MatchOptions(), incremental: bool = True, adaptive: bool = True,
) -> MatchedCollection:
    """All mappings of ``p`` into each graph of ``g``, or one for each graph.

    plan: "optimized" (profiles, joint reduction, greedy order), "baseline" (attributes, order as written), "subgraphs" (balls, greedy
    order), or "sql" (one many-join statement). With ``adaptive`` the optimized plan counts the candidates by attributes first, and leaves out
    profiles, reduction and statistics where these are few: each costs a job or more, and can save no more than a short join. The
    answers are the same; measurements of the steps switch it off. ``levels``: "k" for the number of pattern nodes, None for the fixpoint. ``limit`` stops early.
    """
    if plan == "sql":
        rows = sqlbaseline.run(g, p)  # refuses what the statement cannot say
        used = list(p.nodes)
    else:
        if p.graph_where:
            g = on_graphs(g, p)
        order = "as_written" if plan == "baseline" else order
        few = adaptive and plan == "optimized"
        if few:
            cand = retrieve.by_attributes(g, p)
            sizes = retrieve.sizes(cand, p)
            few = sum(sizes.values()) <= FEW
            if not few:
                g = cut(g, p, sum(sizes.values()), options.induced)
        whole = g if plan == "baseline" else materialised(g)
        if few:
            g, gamma = whole, 0.5 if gamma == "edge" else gamma
        else:
            cand, g = _pruned(g, p, plan, radius, levels, incremental, LEAST_GAIN)
            sizes = retrieve.sizes(cand, p) if order != "as_written" else {}
        if sizes and not min(sizes.values()):
            cand = cand.where("false")  # a pattern node without candidates: no answer
        used = find_order(whole, p, sizes, order, gamma)
        if order == "greedy_cost":
            used = search.around(p, used)
        rows = search.left_deep(g, p, cand, used, options.injective, sizes)
    rows = search.finish(g, p, rows, options)
    if not exhaustive:
        rows = search.first_per_graph(g, p, rows)
    return MatchedCollection(rows.limit(limit) if limit else rows, p, g, used)


def on_graphs(g: GraphCollection, p: Pattern) -> GraphCollection:
    """Only the graphs whose own attributes satisfy the pattern; filters before any node is read."""
    if g.graphs is None:
        return g
    test = to_column(conjunction(p.graph_where), lambda n: F.try_element_at(F.col("attrs"), F.lit(n.parts[-1])))
    graphs = g.graphs.where(test)
    keep = graphs.select("graph_id")
    return GraphCollection(g.nodes.join(keep, "graph_id", "left_semi"), g.edges.join(keep, "graph_id", "left_semi"), graphs, g.directed, g.single_label)


def prefilter(g: GraphCollection, p: Pattern) -> DataFrame:
    """graph_id of the graphs that hold at least as many nodes of each label as the pattern; a filter before matching many small graphs."""
    from collections import Counter

    need = Counter(x for x in map(p.label, p.nodes) if x)
    counts = g.nodes.select("graph_id", F.explode("labels").alias("label")).where(F.col("label").isin(*need)) if need else g.nodes
    test = F.lit(True)
    for label, n in sorted(need.items()):
        test = test & (F.count(F.when(F.col("label") == label, 1)) >= n)
    return counts.groupBy("graph_id").agg(test.alias("ok"), F.count(F.lit(1)).alias("n")).where("ok").select("graph_id")


def select_collection(g: GraphCollection, p: Pattern, **how) -> MatchedCollection:
    """Selection over many small graphs: those that cannot match are left out first."""
    keep = prefilter(g, p)
    small = GraphCollection(g.nodes.join(keep, "graph_id", "left_semi"), g.edges.join(keep, "graph_id", "left_semi"), g.graphs.join(keep, "graph_id", "left_semi"), g.directed, g.single_label)
    return select(small, p, **({"plan": "baseline"} | how))


def explain_match(g: GraphCollection, p: Pattern, radius: int = 1) -> list[tuple[str, str, int, float]]:
    """(step, pattern node, candidates, ln of the space) after each kind of pruning."""
    out = []
    for step in ("baseline", "profiles", "optimized"):
        sizes = retrieve.sizes(candidates(g, p, step, radius), p)
        out += [(step, u, n, measures.ln_space(sizes)) for u, n in sizes.items()]
    return out
