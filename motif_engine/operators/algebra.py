"""The algebra over collections of graphs: product, joins, composition, set operators, projection and renaming."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.predicates import Name, owner, to_column
from ..sources.model import GraphCollection, no_attrs
from ..sources.storage import checkpointed
from .select import MatchedCollection, select
from .search import with_attributes


def _pair(a: str, b: str) -> Column:
    return F.concat_ws("*", F.col(a).cast("string"), F.col(b).cast("string"))


def _combine(pairs: DataFrame, c: GraphCollection, d: GraphCollection) -> GraphCollection:
    """Graphs of two constituents from rows (g1, g2, attrs). Node ids become (side, id) texts; rows are looked up, not crossed."""

    def side(df: DataFrame, key: str, tag: str, ids: list[str]) -> DataFrame:
        own = pairs.select(_pair("g1", "g2").alias("new"), F.col(key).alias("graph_id"))
        named = {i: F.concat(F.lit(tag), F.col(i).cast("string")).alias(i) for i in ids}
        return df.join(own, "graph_id").select(F.col("new").alias("graph_id"), *[named.get(x, F.col(x)) for x in df.columns if x != "graph_id"])

    nodes = side(c.nodes, "g1", "1.", ["node_id"]).unionByName(side(d.nodes, "g2", "2.", ["node_id"]))
    edges = side(c.edges, "g1", "1.", ["src", "dst"]).unionByName(side(d.edges, "g2", "2.", ["src", "dst"]))
    return GraphCollection(nodes, edges, pairs.select(_pair("g1", "g2").alias("graph_id"), "attrs"), c.directed or d.directed, c.single_label and d.single_label)


def _sides(c: GraphCollection, d: GraphCollection) -> tuple[DataFrame, DataFrame]:
    left = c.graphs.select(F.col("graph_id").alias("g1"), F.col("attrs").alias("a1"))
    return left, d.graphs.select(F.col("graph_id").alias("g2"), F.col("attrs").alias("a2"))


def _both() -> Column:
    side = lambda c, tag: F.transform_keys(c, lambda k, _: F.concat(F.lit(tag), k))
    return F.map_concat(side("a1", "1."), side("a2", "2.")).alias("attrs")


def product(c: GraphCollection, d: GraphCollection) -> GraphCollection:
    """Every pair of graphs side by side; only the graph lists are crossed."""
    left, right = _sides(c, d)
    return _combine(left.crossJoin(right).select("g1", "g2", _both()), c, d)


def join_valued(c: GraphCollection, d: GraphCollection, where) -> GraphCollection:
    """Pairs of graphs whose attributes satisfy ``where``, a column built from the maps a1 and a2; equalities in it become a hash join."""
    left, right = _sides(c, d)
    return _combine(left.join(right, where(F.col("a1"), F.col("a2"), F.col("g1"), F.col("g2"))).select("g1", "g2", _both()), c, d)


def join(c: GraphCollection, d: GraphCollection, p) -> MatchedCollection:
    """Selection over the product."""
    return select(product(c, d), p, plan="baseline")


@dataclass
class Template:
    """A graph to build from each mapping: nodes (name, tag, {attribute: expression}) or copies of bound nodes, and edges between them."""

    nodes: list[tuple[str, str | None, dict]]
    edges: list[tuple[str, str, dict]]
    copies: tuple[str, ...] = ()


def compose(t: Template, m: MatchedCollection, where=None) -> GraphCollection:
    """One graph for each mapping: a narrow projection of the mappings with the attributes that the template reads."""
    p, g = m.pattern, m.source
    wanted = {owner(n, p.nodes) for _, _, values in (*t.nodes, *t.edges) for e in values.values() for n in _names(e)} | set(t.copies)
    wanted |= {owner(n, p.nodes) for n in _names(where)} if where is not None else set()
    rows = with_attributes(g, m.rows, sorted(wanted - {None}))
    resolve = lambda n: _scalar(n, p)
    if where is not None:
        rows = rows.where(to_column(where, resolve))
    rows = rows.withColumn("_g", F.concat_ws("|", *[F.col(c).cast("string") for c in m.rows.columns]))
    values = lambda spec: F.create_map(*[x for k, e in spec.items() for x in (F.lit(k), to_column(e, resolve).cast("string"))]).cast("map<string,string>") if spec else no_attrs()
    made = [F.struct(F.lit(n).alias("node_id"), F.lit(tag).cast("string").alias("tag"), F.array().cast("array<string>").alias("labels"), values(spec).alias("attrs")) for n, tag, spec in t.nodes]
    made += [F.struct(F.lit(u).alias("node_id"), F.col(f"{u}_tag").alias("tag"), F.col(f"{u}_labels").alias("labels"), F.col(f"{u}_attrs").alias("attrs")) for u in t.copies]
    links = [F.struct(F.lit(a).alias("src"), F.lit(b).alias("dst"), F.lit("edge").alias("tag"), values(spec).alias("attrs")) for a, b, spec in t.edges]
    nodes = rows.select(F.col("_g").alias("graph_id"), F.inline(F.array(*made)))
    empty = F.array().cast("array<struct<src:string,dst:string,tag:string,attrs:map<string,string>>>")
    edges = rows.select(F.col("_g").alias("graph_id"), F.inline(F.array(*links) if links else empty))
    return GraphCollection(nodes, edges, rows.select(F.col("_g").alias("graph_id"), no_attrs().alias("attrs")), True)


def _names(e):
    from ..plans.predicates import names_in

    return names_in(e)


def _scalar(n: Name, p) -> Column:
    u = owner(n, p.nodes)
    last = n.parts[-1]
    if last == "label":
        return F.try_element_at(F.col(f"{u}_labels"), F.lit(1))
    return F.col(f"{u}_id") if last == "id" else F.col(f"{u}_tag") if last == "tag" else F.try_element_at(F.col(f"{u}_attrs"), F.lit(last))


def _key_or_own(key: Column, graph: Column, node: Column) -> Column:
    return F.coalesce(key.cast("string"), F.concat(F.lit("_:"), graph.cast("string"), F.lit(":"), node.cast("string")))


def unify_by_key(g: GraphCollection, key: str, whole: bool = True, drop_loops: bool = False, on_conflict: str = "min") -> GraphCollection:
    """Nodes with equal attribute ``key`` become one node named by the key; edges whose ends merge become one.

    A node without the attribute equals no other and keeps an id of its own, "_:graph:node". With ``whole`` all graphs merge into a single one. Attributes that disagree resolve to the least value, to the first non-null ("first"), or to an error.
    """
    graph = F.lit("all") if whole else F.col("graph_id").cast("string")
    nodes = g.nodes.select(graph.alias("graph_id"), F.col("graph_id").alias("old"), "node_id", _key_or_own(F.try_element_at("attrs", F.lit(key)), F.col("graph_id"), F.col("node_id")).alias("k"), "tag", "labels", "attrs")
    flat = nodes.select("graph_id", F.col("k").alias("node_id"), "tag", "labels", F.explode_outer("attrs").alias("name", "value"))
    if on_conflict == "error":
        clash = flat.groupBy("graph_id", "node_id", "name").agg(F.count_distinct("value").alias("n")).where("n > 1").limit(1).collect()
        if clash:
            raise ValueError(f"unified nodes disagree on {clash[0].name!r}")
    pick = F.min("value") if on_conflict != "first" else F.first("value", ignorenulls=True)
    merged = flat.groupBy("graph_id", "node_id", "name").agg(pick.alias("value"), F.min("tag").alias("tag"), F.min("labels").alias("labels"))
    merged = merged.groupBy("graph_id", "node_id").agg(F.min("tag").alias("tag"), F.min("labels").alias("labels"), F.map_from_entries(F.collect_list(F.when(F.col("name").isNotNull(), F.struct("name", "value")))).alias("attrs"))
    ends = lambda side: nodes.select(F.col("old").alias("graph_id"), F.col("node_id").alias(side), F.col("k").alias(f"k_{side}"))
    edges = g.edges.join(ends("src"), ["graph_id", "src"]).join(ends("dst"), ["graph_id", "dst"])
    a, b = F.col("k_src"), F.col("k_dst")
    if not g.directed:
        a, b = F.least(a, b), F.greatest(F.col("k_src"), F.col("k_dst"))
    edges = edges.select(graph.alias("graph_id"), a.alias("src"), b.alias("dst"), "tag")
    if drop_loops:
        edges = edges.where("src <> dst")
    edges = edges.distinct().withColumn("attrs", no_attrs())
    return GraphCollection(merged, edges, merged.select("graph_id").distinct().withColumn("attrs", no_attrs()), g.directed)


def components(links: DataFrame) -> DataFrame:
    """(node, label) for rows (a, b): the least node connected to each. For conditions of unification that are no key equality.

    Each round hooks a node to the least label near it and then jumps to that label's own; only a count reaches the driver.
    """
    both = checkpointed(links.select("a", "b").union(links.select("b", "a")).distinct())
    state = checkpointed(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("label")))
    while True:
        near = both.join(state, both["b"] == state["node"]).groupBy("a").agg(F.min("label").alias("near"))
        hooked = state.join(near, state["node"] == near["a"]).select("node", F.col("label").alias("was"), F.least("label", "near").alias("to"))
        jump = hooked.groupBy(F.col("was").alias("root")).agg(F.min("to").alias("low"))
        state = checkpointed(hooked.join(jump, hooked["was"] == jump["root"]).select("node", "was", F.least("to", "low").alias("label")))
        if not state.where("was <> label").limit(1).count():
            return state.select("node", "label")


def accumulate(m: MatchedCollection, a: str, b: str, key: str, drop_loops: bool = False) -> GraphCollection:
    """The accumulating block as one aggregation: from each mapping the nodes ``a`` and ``b`` and an edge between them, unified by ``key``.

    Merging mapping after mapping into a growing graph gives the same whatever the order, as equal keys are an equivalence.
    """
    rows = with_attributes(m.source, m.rows, [a, b])
    graph = F.col("graph_id") if m.source.keys else F.lit(0)
    at = lambda u: _key_or_own(F.try_element_at(F.col(f"{u}_attrs"), F.lit(key)), graph, F.col(f"{u}_id"))
    nodes = rows.select(F.inline(F.array(*[F.struct(at(u).alias("node_id"), F.col(f"{u}_tag").alias("tag"), F.col(f"{u}_labels").alias("labels")) for u in (a, b)])))
    nodes = nodes.groupBy("node_id").agg(F.min("tag").alias("tag"), F.min("labels").alias("labels")).select(F.lit("all").alias("graph_id"), "node_id", "tag", "labels", F.when(~F.col("node_id").startswith("_:"), F.create_map(F.lit(key), "node_id")).otherwise(no_attrs()).alias("attrs"))
    edges = rows.select(F.least(at(a), at(b)).alias("src"), F.greatest(at(a), at(b)).alias("dst"))
    if drop_loops:
        edges = edges.where("src <> dst")
    edges = edges.distinct().select(F.lit("all").alias("graph_id"), "src", "dst", F.lit("edge").alias("tag"), no_attrs().alias("attrs"))
    return GraphCollection(nodes, edges)


def structural_join(c: GraphCollection, d: GraphCollection, where, unify_key: str | None = None, edge: tuple[str, str] | None = None) -> GraphCollection:
    """A valued join whose results gain an edge between two named nodes ("1.x", "2.y"), or whose nodes are unified by an attribute."""
    both = join_valued(c, d, where)
    if edge:
        row = both.graphs.select("graph_id", F.lit(edge[0]).alias("src"), F.lit(edge[1]).alias("dst"), F.lit("joined").alias("tag"), no_attrs().alias("attrs"))
        both = GraphCollection(both.nodes, both.edges.unionByName(row), both.graphs, both.directed, both.single_label)
    return unify_by_key(both, unify_key, whole=False) if unify_key else both


#: Graphs of a joined collection's right side that may be broadcast, in short form; beyond, the join is shuffled by its keys.
MOST_SENT = 200_000


def joined_values(c: GraphCollection, d: GraphCollection, where, values: dict[str, tuple[str, str]], unify_key: str | None = None) -> DataFrame:
    """What a structural join makes, one row for each joined graph, without spelling its nodes, edges and attribute maps out.

    ``values``: by column, a graph attribute ("1.x", "2.y") and its type. With ``unify_key`` there is a column ``nodes``, the number of
    nodes after those equal in that attribute became one. All is looked up on its own side before the join, so that a
    pair costs its columns only, and no pair is shuffled.
    """

    def side(g: GraphCollection, i: int) -> DataFrame:
        own = {name: F.try_element_at("attrs", F.lit(at[2:])).cast(kind).alias(name) for name, (at, kind) in values.items() if at.startswith(f"{i}.")}
        out = g.graphs.select(F.col("graph_id").alias(f"g{i}"), F.col("attrs").alias(f"a{i}"), *own.values())
        if unify_key:
            key = F.try_element_at("attrs", F.lit(unify_key))
            keys = g.nodes.groupBy(F.col("graph_id").alias(f"g{i}")).agg(F.collect_set(key).alias(f"k{i}"), F.count_if(key.isNull()).alias(f"n{i}"))
            out = out.join(keys, f"g{i}", "left").withColumns({f"k{i}": F.coalesce(f"k{i}", F.array().cast("array<string>")), f"n{i}": F.coalesce(f"n{i}", F.lit(0))})
        return out

    # Few keys with many pairs each would end in as few tasks: while the right side is small, the left one is dealt out evenly instead.
    left, right = side(c, 1), side(d, 2)
    if d.graphs.count() <= MOST_SENT:
        left, right = left.repartition(int(c.graphs.sparkSession.conf.get("spark.sql.shuffle.partitions"))), F.broadcast(right)
    pairs = left.join(right, where(F.col("a1"), F.col("a2"), F.col("g1"), F.col("g2")))
    if not unify_key:
        return pairs.select(*values)
    # A single key, the usual case, is looked for without building the union.
    known = F.array_contains("k2", F.get("k1", F.lit(0)))
    together = F.when(F.size("k1") == 1, F.size("k2") + F.when(known, 0).otherwise(1)).otherwise(F.size(F.array_union("k1", "k2")))
    return pairs.select(*values, (F.col("n1") + F.col("n2") + together).alias("nodes"))


def project(g: GraphCollection, keep: list[str]) -> GraphCollection:
    """Only the named node attributes."""
    names = F.array(*map(F.lit, keep))
    nodes = g.nodes.withColumn("attrs", F.map_filter("attrs", lambda k, _: F.array_contains(names, k)))
    return GraphCollection(nodes, g.edges, g.graphs, g.directed, g.single_label)


def rename(g: GraphCollection, names: dict[str, str]) -> GraphCollection:
    """Node attributes under new names."""
    table = F.create_map(*[F.lit(x) for kv in names.items() for x in kv])
    nodes = g.nodes.withColumn("attrs", F.transform_keys("attrs", lambda k, _: F.coalesce(F.try_element_at(table, k), k)))
    return GraphCollection(nodes, g.edges, g.graphs, g.directed, g.single_label)


def content(g: GraphCollection) -> DataFrame:
    """(graph_id, content): a graph's nodes and edges written out in order; exactly the equal graphs have equal content.

    Parts are JSON texts, whose quoting keeps any character of a name or value apart from the structure, and a null from an empty text.
    """
    own = F.array_sort(F.map_entries("attrs")).alias("attrs")
    node = F.to_json(F.struct(F.col("node_id").cast("string").alias("id"), "tag", "labels", own))
    nodes = g.nodes.groupBy("graph_id").agg(F.to_json(F.sort_array(F.collect_list(node))).alias("n"))
    edge = F.to_json(F.struct(F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"), "tag", own))
    edges = g.edges.groupBy("graph_id").agg(F.to_json(F.sort_array(F.collect_list(edge))).alias("e"))
    out = g.graphs.join(nodes, "graph_id", "left").join(edges, "graph_id", "left")
    return out.select("graph_id", F.concat_ws("/", F.coalesce("n", F.lit("[]")), F.coalesce("e", F.lit("[]"))).alias("content"))


def _arcs(g: GraphCollection) -> DataFrame:
    """(graph_id, src, dst, e): different edges with tag and attributes as text ``e``; those of undirected graphs in both directions."""
    e = F.to_json(F.struct("tag", F.array_sort(F.map_entries("attrs")).alias("attrs")))
    arcs = g.edges.select("graph_id", F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"), e.alias("e"))
    return (arcs if g.directed else arcs.unionByName(arcs.select("graph_id", F.col("dst").alias("src"), F.col("src").alias("dst"), "e"))).distinct()


def _node_colours(g: GraphCollection, arcs: DataFrame, rounds: int) -> DataFrame:
    own = F.to_json(F.struct("tag", "labels", F.array_sort(F.map_entries("attrs")).alias("attrs")))
    state = g.nodes.select("graph_id", F.col("node_id").cast("string").alias("node_id"), F.md5(own.cast("binary")).alias("c"))
    near = arcs.withColumn("way", F.lit("1")).unionByName(arcs.select("graph_id", F.col("dst").alias("src"), F.col("src").alias("dst"), "e", F.lit("2").alias("way")))
    for _ in range(rounds):
        seen = near.join(state.withColumnRenamed("node_id", "dst"), ["graph_id", "dst"]).groupBy("graph_id", F.col("src").alias("node_id"))
        seen = seen.agg(F.array_join(F.sort_array(F.collect_list(F.concat_ws("", "way", "c", "e"))), ",").alias("s"))
        state = state.join(seen, ["graph_id", "node_id"], "left").select("graph_id", "node_id", F.md5(F.concat_ws("|", "c", F.coalesce("s", F.lit(""))).cast("binary")).alias("c"))
    return state


def _packed(g: GraphCollection, rounds: int = 3) -> DataFrame:
    """(graph_id, colour, ns, es): each graph in one row, with a key by colour refinement. Graphs that differ in the key are not isomorphic."""
    arcs = checkpointed(_arcs(g))
    nodes = checkpointed(_node_colours(g, arcs, rounds)).groupBy("graph_id").agg(F.sort_array(F.collect_list(F.struct("c", "node_id"))).alias("ns"))
    edges = arcs.groupBy("graph_id").agg(F.sort_array(F.collect_list(F.struct("src", "dst", "e"))).alias("es"))
    key = F.md5(F.array_join(F.coalesce(F.col("ns.c"), F.array().cast("array<string>")), ",").cast("binary"))
    return g.graphs.select("graph_id").join(nodes, "graph_id", "left").join(edges, "graph_id", "left").select("graph_id", key.alias("colour"), "ns", "es")


def isomorphic(nodes_a, edges_a, nodes_b, edges_b) -> bool:
    """Whether a one-to-one map of nodes (colour, id) keeps colours and edges (src, dst, text); backtracking along edges.

    Exact; its time is exponential in the worst case, which takes graphs whose colours tell little.
    """

    def read(nodes, edges):
        colour, between, near = {i: c for c, i in nodes or ()}, {}, {}
        for u, v, e in edges or ():
            between.setdefault((u, v), set()).add(e)
            near.setdefault(u, {})[v] = near.setdefault(v, {})[u] = None
        return colour, between, near

    (ca, ea, na), (cb, eb, nb) = read(nodes_a, edges_a), read(nodes_b, edges_b)
    if sorted(ca.values()) != sorted(cb.values()) or len(ea) != len(eb):
        return False
    of_colour: dict = {}
    for i, c in cb.items():
        of_colour.setdefault(c, []).append(i)
    order, anchor = [], {}
    for start in sorted(ca, key=lambda i: len(of_colour[ca[i]])):  # rare colours first, then along edges
        if start in anchor:
            continue
        anchor[start], queue = None, [start]
        for u in queue:
            order.append(u)
            for v in na.get(u, ()):
                if v not in anchor:
                    anchor[v] = u
                    queue.append(v)
    image: dict = {}
    used: set = set()

    def fits(u, x) -> bool:
        if x in used or cb.get(x) != ca[u] or ea.get((u, u)) != eb.get((x, x)) or len(na.get(u, ())) != len(nb.get(x, ())):
            return False
        return all(ea.get((u, v)) == eb.get((x, image[v])) and ea.get((v, u)) == eb.get((image[v], x)) for v in na.get(u, ()) if v in image)

    def choices(u):
        return iter(of_colour[ca[u]] if anchor[u] is None else nb.get(image[anchor[u]], ()))

    tries = [choices(order[0])] if order else []
    while tries:
        u = order[len(tries) - 1]
        used.discard(image.pop(u, None))
        x = next((x for x in tries[-1] if fits(u, x)), None)
        if x is None:
            tries.pop()
            continue
        image[u] = x
        used.add(x)
        if len(image) == len(order):
            return True
        tries.append(choices(order[len(tries)]))
    return not order


def _classes(packed: DataFrame) -> DataFrame:
    """(graph_id, content): isomorphic graphs, and only these, share a content.

    In each round the graphs left of a colour are compared with the least of them; there are as many rounds as
    a colour has classes. Only counts reach the driver.
    """
    same = F.udf(isomorphic, "boolean")
    left, out = checkpointed(packed), None
    while True:
        heads = left.groupBy("colour").agg(F.min(F.struct("graph_id", "ns", "es")).alias("h"))
        tested = checkpointed(left.join(heads, "colour").withColumn("same", same("ns", "es", "h.ns", "h.es")))
        done = tested.where("same").select("graph_id", F.concat_ws("|", "colour", F.col("h.graph_id").cast("string")).alias("content"))
        out = done if out is None else out.unionByName(done)
        left = tested.where("not same").drop("h", "same")
        if not left.limit(1).count():
            return out


def _restrict(g: GraphCollection, keep: DataFrame) -> GraphCollection:
    return GraphCollection(g.nodes.join(keep, "graph_id", "left_semi"), g.edges.join(keep, "graph_id", "left_semi"), g.graphs.join(keep, "graph_id", "left_semi"), g.directed, g.single_label)


def _tagged(df: DataFrame, side: str) -> DataFrame:
    return df.withColumn("graph_id", F.concat(F.lit(side), F.col("graph_id").cast("string")))


def _keys(c: GraphCollection, d: GraphCollection, by: str) -> tuple[DataFrame, DataFrame]:
    """(graph_id, content) of either side; equal graphs share a content. Isomorphism ("iso") is blind to node names and verified."""
    if by == "content":
        return content(c), content(d)
    if by != "iso":
        raise ValueError(f"graphs are compared by content or iso, not by {by!r}")
    found = _classes(_tagged(_packed(c), "1.").unionByName(_tagged(_packed(d), "2.")))
    own = lambda g, side: _tagged(g.graphs.select("graph_id", F.col("graph_id").alias("g")), side).join(found, "graph_id").select(F.col("g").alias("graph_id"), "content")
    return own(c, "1."), own(d, "2.")


def difference(c: GraphCollection, d: GraphCollection, by: str = "content") -> GraphCollection:
    """Graphs of ``c`` equal to none of ``d``."""
    left, right = _keys(c, d, by)
    return _restrict(c, left.join(right.select("content").distinct(), "content", "left_anti").select("graph_id"))


def intersect(c: GraphCollection, d: GraphCollection, by: str = "content") -> GraphCollection:
    """Graphs of ``c`` equal to some of ``d``."""
    left, right = _keys(c, d, by)
    return _restrict(c, left.join(right.select("content").distinct(), "content", "left_semi").select("graph_id"))


def union(c: GraphCollection, d: GraphCollection, distinct: bool = True, by: str = "content") -> GraphCollection:
    """Graphs of both; with ``distinct`` one of each class of equal ones, that of the least id, those of ``c`` first."""
    tag = lambda g, t: GraphCollection(*[_tagged(x, t) for x in (g.nodes, g.edges, g.graphs)], g.directed, g.single_label)
    a, b = tag(c, "1."), tag(d, "2.")
    both = GraphCollection(a.nodes.unionByName(b.nodes), a.edges.unionByName(b.edges), a.graphs.unionByName(b.graphs), c.directed, c.single_label and d.single_label)
    if not distinct:
        return both
    left, right = _keys(a, b, by)
    return _restrict(both, left.unionByName(right).groupBy("content").agg(F.min("graph_id").alias("graph_id")).select("graph_id"))


def from_relation(df: DataFrame, tag: str = "row") -> GraphCollection:
    """Each row as a graph of one node with the row's columns as attributes."""
    rows = df.withColumn("graph_id", F.monotonically_increasing_id())
    values = F.create_map(*[x for c in df.columns for x in (F.lit(c), F.col(c).cast("string"))])
    nodes = rows.select("graph_id", F.lit(0).cast("long").alias("node_id"), F.lit(tag).alias("tag"), F.array().cast("array<string>").alias("labels"), values.alias("attrs"))
    edges = nodes.where("false").select("graph_id", F.col("node_id").alias("src"), F.col("node_id").alias("dst"), "tag", "attrs")
    return GraphCollection(nodes, edges, nodes.select("graph_id", no_attrs().alias("attrs")))


def to_relation(g: GraphCollection, schema: str) -> DataFrame:
    """The attributes of one-node graphs as typed columns."""
    from pyspark.sql.types import StructType

    return g.nodes.select(*[F.try_element_at("attrs", F.lit(f.name)).try_cast(f.dataType).alias(f.name) for f in StructType.fromDDL(schema)])
