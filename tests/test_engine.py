"""Selection, reduction and the algebra against worked examples, brute force and SQL."""

import math

import duckdb
import pytest

from conftest import SF
from motif_engine import queries
from motif_engine.lang import parser
from motif_engine.operators import algebra, refine, retrieve, search
from motif_engine.operators.select import candidates, select
from motif_engine.plans import motifs
from motif_engine.plans.patterns import Pattern
from motif_engine.sources import datasets
from motif_engine.sources.model import GraphCollection

ABC = Pattern.build(motifs.simple("A B C", [("A", "B"), ("B", "C"), ("A", "C")]), A="A", B="B", C="C")


def _sets(g, cand):
    rows = retrieve.exploded(cand, ABC).collect()
    names = ["A1", "A2", "B1", "B2", "C1", "C2"]
    return {u: {names[r.v] for r in rows if r.u == u} for u in "ABC"}


def test_worked_example(spark):
    g = datasets.worked(spark)
    assert _sets(g, retrieve.by_profiles(g, ABC)) == {"A": {"A1"}, "B": {"B1", "B2"}, "C": {"C2"}}
    assert _sets(g, candidates(g, ABC, "subgraphs")) == {"A": {"A1"}, "B": {"B1"}, "C": {"C2"}}
    base = retrieve.by_attributes(g, ABC)
    assert _sets(g, refine.joint(g, ABC, base, 1)) == {"A": {"A1"}, "B": {"B1", "B2"}, "C": {"C2"}}
    trace = []
    for incremental in (True, False):
        assert _sets(g, refine.joint(g, ABC, base, 2, incremental, trace=trace)) == {"A": {"A1"}, "B": {"B1"}, "C": {"C2"}}
    assert [t[2] for t in trace] == [2, 1, 2, 1]
    assert [tuple(r) for r in select(g, ABC).rows.collect()] == [(0, 2, 5)]


def test_plans_agree_with_brute_force(spark):
    g = datasets.worked(spark)
    edges = {(r.src, r.dst) for r in g.pairs().collect()}
    nodes = [(r.node_id, r.labels[0]) for r in g.nodes.collect()]
    p = parser.pattern("graph P { node a; node b; node c where label == \"C\"; edge e (a, b); edge f (b, c); }")
    fits = lambda u, n: u != "c" or n[1] == "C"
    want = search.brute_force(nodes, edges, p, fits)
    for plan in ("optimized", "baseline", "subgraphs", "sql"):
        assert sorted(tuple(r) for r in select(g, p, plan=plan).rows.collect()) == want


def test_accumulation_of_two_small_graphs(spark):
    rows = [(1, 1, "A"), (1, 2, "B"), (2, 1, "C"), (2, 2, "D"), (2, 3, "A")]
    nodes = spark.createDataFrame(rows, "graph_id long, node_id long, name string").selectExpr("graph_id", "node_id", "'item' as tag", "array(name) as labels", "map('key', name) as attrs")
    from motif_engine.lang.run import run
    from motif_engine.sources.model import Catalog, GraphCollection

    graphs = spark.sql("select id as graph_id, map('priority', '1-URGENT', 'status', 'F') as attrs from range(1, 3)")
    edges = nodes.where("false").selectExpr("graph_id", "node_id as src", "node_id as dst", "tag", "attrs")
    grown = run(queries.LET, Catalog(baskets=GraphCollection(nodes, edges, graphs)))
    assert {r.node_id for r in grown.nodes.collect()} == set("ABCD")
    assert {(r.src, r.dst) for r in grown.edges.collect()} == {("A", "B"), ("C", "D"), ("A", "C"), ("A", "D")}


def test_empty_collection(spark):
    g = datasets.worked(spark)
    none = type(g)(g.nodes.where("false"), g.edges.where("false"))
    assert select(none, ABC).rows.count() == 0


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (9, 8), (8, 7), (7, 6), (6, 5)], "a long, b long")
    assert {tuple(r) for r in algebra.components(links).collect()} == {(1, 1), (2, 1), (3, 1), (5, 5), (6, 5), (7, 5), (8, 5), (9, 5)}


NAMES = ["copurchase_edges", "select_dialog_uau", "let_copurchase_edges", "match_triangle_optimized", "refine_same_label", "union_graphs", "facts_rule_triangle", "st_tumbling"]


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in ("part", "orders", "lineitem", "conversations", "events", "documents", "embeddings", "pages", "labels", "nation", "region", "customer", "supplier"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = queries.queries()[name](spark, SF)
    columns = sorted(df.columns)
    want = con.execute(f"SELECT {', '.join(columns)} FROM ({queries.oracle_sql()[name]})").fetchall()
    assert sorted(map(str, (tuple(r[c] for c in columns) for r in df.collect()))) == sorted(map(str, want))


def test_no_product_for_connected_patterns(spark):
    plan = select(datasets.worked(spark), ABC, plan="baseline").rows._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan


def test_set_operators_by_isomorphism_are_verified(spark):
    """Two triangles and a 6-cycle share all colours; edge tags and attributes count; node names do not."""

    def collection(graphs):
        nodes = [(g, n, "node", ["A"], {}) for g, edges in graphs.items() for n in sorted({x for e in edges for x in e[:2]})]
        edges = [(g, *ends, e[2], {"w": e[3]}) for g, es in graphs.items() for e in es for ends in (e[:2], e[1::-1])]
        return GraphCollection(
            spark.createDataFrame(nodes, "graph_id long, node_id long, tag string, labels array<string>, attrs map<string,string>"),
            spark.createDataFrame(edges, "graph_id long, src long, dst long, tag string, attrs map<string,string>"),
            spark.createDataFrame([(g, {}) for g in graphs], "graph_id long, attrs map<string,string>"),
        )

    ring = lambda ids, tag="t", w="1": [(a, b, tag, w) for a, b in zip(ids, ids[1:] + ids[:1])]
    c = collection({1: ring([1, 2, 3]) + ring([4, 5, 6]), 2: ring([1, 2, 3, 4, 5, 6]), 3: ring([1, 2, 3]), 4: ring([1, 2, 3], "other"), 5: ring([1, 2, 3], w="2")})
    d = collection({1: ring([14, 12, 16, 11, 15, 13]), 2: ring([7, 9, 8])})
    ids = lambda g: sorted(r[0] for r in g.graphs.select("graph_id").collect())
    assert ids(algebra.difference(c, d, by="iso")) == [1, 4, 5]
    assert ids(algebra.intersect(c, d, by="iso")) == [2, 3]
    assert ids(algebra.union(c, d, by="iso")) == ["1.1", "1.2", "1.3", "1.4", "1.5"]


def _one(spark, graph_id, nodes, edges=()):
    """A collection of one graph from (id, tag, attributes) and (src, dst, tag, attributes)."""
    from motif_engine.sources.model import GraphCollection

    rows = spark.createDataFrame([(graph_id, i, tag, [], a) for i, tag, a in nodes], "graph_id long, node_id long, tag string, labels array<string>, attrs map<string,string>")
    links = spark.createDataFrame([(graph_id, x, y, tag, a) for x, y, tag, a in edges], "graph_id long, src long, dst long, tag string, attrs map<string,string>")
    return GraphCollection(rows, links, spark.createDataFrame([(graph_id, {})], "graph_id long, attrs map<string,string>"))


def test_nodes_without_the_key_stay_apart(spark):
    from motif_engine.operators import algebra

    g = _one(spark, 1, [(1, "n", {}), (2, "n", {}), (3, "n", {"k": "x"}), (4, "n", {"k": "x"})], [(1, 3, "e", {}), (2, 4, "e", {})])
    got = algebra.unify_by_key(g, "k")
    assert sorted(r.node_id for r in got.nodes.collect()) == ["_:1:1", "_:1:2", "x"] and got.edges.count() == 2


def test_content_tells_structure_from_text(spark):
    from motif_engine.operators import algebra

    graphs = [_one(spark, i, [(1, tag, a)]) for i, (tag, a) in enumerate([("n", {"a": "1,b=2"}), ("n", {"a": "1", "b": "2"}), (None, {"a": "1"}), ("", {"a": "1"})])]
    assert len({algebra.content(g).first().content for g in graphs}) == 4
    assert algebra.intersect(graphs[0], graphs[1]).graphs.count() == 0


def test_sql_plan_refuses_and_quotes(spark):
    from motif_engine.lang import parser
    from motif_engine.operators import sqlbaseline
    from motif_engine.operators.select import select
    from motif_engine.plans.patterns import clique
    from motif_engine.sources import storage

    labels = spark.createDataFrame([(1, "it's"), (2, "b"), (3, "c")], "id long, label string")
    g = storage.from_edges(spark.createDataFrame([(1, 2), (2, 3), (1, 3)], "src long, dst long"), labels)
    big = type(g)(g.nodes.drop("graph_id"), g.edges.drop("graph_id"), None, g.directed, g.single_label)
    p = clique(["it's", "b", "c"])
    want = select(big, p).rows.collect()
    assert len(want) == 1 and select(big, p, plan="sql").rows.collect() == want and sqlbaseline.run(big, p, cbo=True).collect() == want
    with pytest.raises(ValueError):
        select(big, parser.pattern('graph P { node x where x.size > 3; node y; edge e (x, y); }'), plan="sql")


def test_answers_do_not_depend_on_the_steps(spark):
    from motif_engine.operators.select import select
    from motif_engine.plans.patterns import clique
    from motif_engine.sources import datasets

    g, p = datasets.copurchase(spark, "/root/testdata/sf0.001"), clique(["SMALL", "LARGE", "PROMO"])
    ways = [dict(plan="baseline"), dict(), dict(adaptive=False), dict(plan="subgraphs"), dict(plan="sql")]
    got = [sorted(map(tuple, select(g, p, **w).rows.collect())) for w in ways]
    assert got[0] and all(x == got[0] for x in got)


def _bands(spark, folder, n):
    """Tables whose copurchase graph is a band: part i was bought with i + 1 and i + 2, and types come in turn. A level removes two parts at each end."""
    part = [(i, queries.TYPES[i % 5]) for i in range(n)]
    bought = [(i, j) for i in range(n) for j in (i + 1, i + 2) if j < n]
    spark.createDataFrame(part, "p_partkey long, p_type string").selectExpr("*", "'' p_name", "'' p_brand", "1 p_size", "1.0D p_retailprice").write.parquet(f"{folder}/part.parquet")
    spark.createDataFrame([(k, 1, "F", "1-URGENT") for k in range(len(bought))], "o_orderkey long, o_custkey long, o_orderstatus string, o_orderpriority string").write.parquet(f"{folder}/orders.parquet")
    spark.createDataFrame([(k, p) for k, ends in enumerate(bought) for p in ends], "l_orderkey long, l_partkey long").write.parquet(f"{folder}/lineitem.parquet")
    con = duckdb.connect()
    for t in ("part", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet/*.parquet'")
    return con


@pytest.mark.parametrize("name", ["refine_fix", "refine_full_recheck"])
def test_reduction_takes_the_levels_of_its_sql(spark, tmp_path, name):
    con = _bands(spark, tmp_path, 60)
    want = sorted(con.execute(queries.oracle_sql()[name]).fetchall())
    assert len(want) == 24  # the fixpoint, after 15 levels, is empty
    assert sorted(tuple(r) for r in queries.queries()[name](spark, str(tmp_path)).collect()) == want


@pytest.mark.parametrize("name", ["st_cooccurrence", "st_sessions"])
def test_streams_write_to_files_not_to_the_driver(spark, name):
    rows = queries.queries()[name](spark, SF)
    assert rows.inputFiles()
    con = duckdb.connect()
    for t in ("orders", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    assert sorted(tuple(r) for r in rows.collect()) == sorted(con.execute(queries.oracle_sql()[name]).fetchall())


def test_a_stream_without_rows_gives_none(spark, tmp_path):
    from motif_engine.streaming import events as streams

    spark.sql("select 1L as src, 2L as dst where false").write.parquet(f"{tmp_path}/none")
    pairs = streams.stream(spark, f"{tmp_path}/none", spark.read.parquet(f"{tmp_path}/none").schema)
    assert streams.to_table(streams.cooccurrence(pairs), "none", "complete").collect() == []


@pytest.mark.parametrize("name", ["sql_join_count", "udtf_paths"])
def test_counts_come_from_given_tables(spark, name):
    rows = queries.queries()[name](spark, SF)
    assert rows.inputFiles()
    con = duckdb.connect()
    for t in ("lineitem", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = sorted(con.execute(queries.oracle_sql()[name]).fetchall())
    assert want and sorted(tuple(r) for r in rows.collect()) == want


def test_extracted_pieces_come_from_given_tables(spark, tmp_path):
    _bands(spark, tmp_path, 12)
    found = queries.queries()["workload_extracted_spaces"](spark, str(tmp_path)).collect()
    assert [(r.k, r.queries) for r in found] == [(4, 4), (8, 4), (12, 4)]  # twelve parts have no larger pieces


def test_proximity_by_blocks_equals_its_sql(spark, monkeypatch):
    monkeypatch.setattr(datasets, "BLOCK", 16)
    pairs = datasets.proximity_pairs(spark, SF, 0.3)
    assert "NestedLoop" not in pairs._jdf.queryExecution().toString()
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{SF}/embeddings.parquet'")
    want = sorted(con.execute(queries.oracle_sql()["proximity_edges"]).fetchall())
    assert want and sorted((r.src, r.dst) for r in pairs.collect()) == want


def test_proximity_of_vectors_of_unlike_lengths(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(datasets, "BLOCK", 4)
    sizes, rows = [3, 5, 3, 0, 5, None, 3, 5, 3, 5, 0, 3], []
    for i, n in enumerate(sizes):
        rows.append((i, None if n is None else [float((i * 7 + k * 5) % 11 - 4) for k in range(n)]))
    rows.append((12, [1.0, None, 2.0]))
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")

    def cosine(x, y):
        return sum(a * b for a, b in zip(x, y)) / math.sqrt(sum(a * a for a in x) * sum(b * b for b in y))

    whole = [(i, v) for i, v in rows if v and None not in v]
    want = {(i, j): cosine(v, w) for i, v in whole for j, w in whole if i < j and len(v) == len(w) and cosine(v, w) > 0.3}
    got = {(r.src, r.dst): r.cosine for r in datasets.proximity_pairs(spark, str(tmp_path), 0.3).collect()}
    assert len(want) == 3 and got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in want)


def test_joined_values_equal_the_structural_join(spark):
    """Graphs of several nodes, with and without the key: the short form says what the spelled-out join does, and moves no pair."""
    from motif_engine.operators import algebra
    from motif_engine.sources.model import GraphCollection

    def side(graphs):
        nodes = [(g, i, "n", ["n"], {"k": k} if k else {}) for g, (_, ks) in enumerate(graphs) for i, k in enumerate(ks)]
        nodes = spark.createDataFrame(nodes, "graph_id long, node_id long, tag string, labels array<string>, attrs map<string,string>")
        edges = spark.createDataFrame([], "graph_id long, src long, dst long, tag string, attrs map<string,string>")
        return GraphCollection(nodes, edges, spark.createDataFrame([(g, {"at": a, "id": str(g)}) for g, (a, _) in enumerate(graphs)], "graph_id long, attrs map<string,string>"))

    c, d = side([("x", ["p"]), ("x", ["p", "q", None]), ("y", ["r"])]), side([("x", ["p", None]), ("x", ["s", "q"]), ("y", ["r"]), ("z", ["r"])])
    same = lambda a1, a2, g1, g2: a1["at"] == a2["at"]
    got = algebra.joined_values(c, d, same, {"a": ("1.id", "string"), "b": ("2.id", "string")}, "k")
    spelled = algebra.structural_join(c, d, same, unify_key="k").nodes.groupBy("graph_id").count().collect()
    assert sorted((f"{r.a}*{r.b}", r.nodes) for r in got.collect()) == sorted(map(tuple, spelled)) and len(spelled) == 5


@pytest.mark.parametrize("name", ["compose_two_inputs", "structural_join_nation"])
def test_pairs_of_a_join_are_not_shuffled(spark, name):
    rows = queries.queries()[name](spark, SF)
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner") == 1 and "Generate" not in plan
    con = duckdb.connect()
    for t in ("customer", "supplier"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = sorted(con.execute(queries.oracle_sql()[name]).fetchall())
    assert want and sorted(tuple(r) for r in rows.collect()) == want


def test_total_times_count_late_runs_whatever_they_raise(spark, monkeypatch):
    import time

    from motif_engine import workloads
    from motif_engine.plans.patterns import clique

    g, p = datasets.copurchase(spark, SF), clique(["SMALL", "LARGE"])

    def run(after):
        def timed(df):
            time.sleep(0.5)
            return after()

        monkeypatch.setattr(workloads.measures, "timed", timed)
        return [(plan, ms, late) for _, plan, ms, late in workloads.total_times(g, [p], ("baseline",), 0.2)]

    def interrupted():
        raise RuntimeError("Task failed while writing rows")

    assert run(interrupted) == [("baseline", 200.0, True)]
    assert run(lambda: spark.range(10).count()) == [("baseline", 200.0, True)]  # late before its job began
    monkeypatch.setattr(workloads.measures, "timed", lambda df: interrupted())
    with pytest.raises(RuntimeError):
        workloads.total_times(g, [p], ("baseline",), 60)


def test_order_costs_beyond_64_bits(spark, monkeypatch):
    sizes = {"u1": 200_003, "u2": 200_005, "u3": 200_017, "u4": 200_021}
    monkeypatch.setattr(queries.retrieve, "sizes", lambda cand, p: sizes)
    got = {r.seq: int(r.cost4) for r in queries.queries()["order_cost_table"](spark, SF).collect()}
    assert len(got) == 24
    a, b, c, d = sizes.values()
    assert got["u1u2u3u4"] == 4 * a * b + 2 * a * b * c + a * b * c * d


def test_a_cycle_is_joined_from_two_halves(spark, monkeypatch):
    from motif_engine.operators import search, select as selection

    p = parser.pattern(queries.SHIPPER)
    assert search.around(p, ["n", "s", "c1", "c2", "o1", "o2"]) == ["n", "c1", "o1", "s", "o2", "c2"]
    assert search.bridge(p, ["n", "c1", "o1", "s"], "o2") in (["s", "o2", "c2", "n"], ["n", "c2", "o2", "s"]) and not search.bridge(p, ["n", "c1"], "o1")
    con = duckdb.connect()
    for t in ("orders", "lineitem", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = sorted(con.execute(queries.oracle_sql()["shared_shipper"]).fetchall())
    g = datasets.trade(spark, SF)
    for few in (10**9, 0):
        monkeypatch.setattr(selection, "FEW", few)
        assert want and sorted(map(tuple, queries.queries()["shared_shipper"](spark, SF).collect())) == want
    # No edge that the pattern cannot use is stored.
    kept = selection.cut(g, p, 0, False).edges.groupBy("tag").count().collect()
    assert {r.tag for r in kept} == {"placed_by", "shipped_by", "in_nation"}


def test_vectors_are_sent_to_few_blocks_as_they_are(spark, monkeypatch):
    monkeypatch.setattr(datasets, "BLOCK", 2)
    rows = datasets.table(spark, SF, "embeddings").count()
    plan = datasets.proximity_pairs(spark, SF, 0.3)._jdf.queryExecution().analyzed().toString()
    n = max(datasets.MANY, -(-rows // 8))
    assert rows > 32 and f"sequence(0, {n - 1}," in plan and "array<double>" not in plan
