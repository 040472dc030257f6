"""Query sets and experiment drivers: cliques with frequent labels, extracted subgraphs, pruning, step times, total times."""

from __future__ import annotations

import hashlib
import threading

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import measures
from .operators import refine, retrieve, search
from .operators.select import candidates, find_order, select, statistics
from .plans import motifs
from .plans.patterns import Pattern, clique
from .sources.model import GraphCollection
from .sources.storage import checkpointed


def _pick(seed: int, *key: object) -> int:
    return int(hashlib.md5(":".join(map(str, (seed, *key))).encode()).hexdigest()[:12], 16)


def clique_queries(g: GraphCollection, k: int, n: int, top: int = 40, seed: int = 1) -> list[Pattern]:
    """``n`` cliques of ``k`` nodes, labels drawn from the ``top`` most frequent."""
    freq, _, _ = statistics(g)
    labels = sorted(freq, key=lambda x: (-freq[x], x))[:top]
    return [clique([labels[_pick(seed, k, i, j) % len(labels)] for j in range(k)]) for i in range(n)]


def extract_queries(g: GraphCollection, k: int, n: int, seed: int = 1) -> list[Pattern]:
    """``n`` connected pieces of ``k`` nodes: a seeded walk takes a frontier node each step; all data edges among the nodes are kept.

    Each step reads the neighbours of at most ``k`` nodes for each query; the frontiers, not the graph, reach the driver.
    """
    pairs = g.pairs()
    labels = g.nodes.select("node_id", F.element_at("labels", 1).alias("label"))
    starts = [r[0] for r in pairs.select("src").distinct().orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("src").cast("string")).cast("binary")), "src").limit(n).collect()]
    chosen = [[s] for s in starts]
    near: dict[int, set[int]] = {}
    for step in range(k - 1):
        missing = sorted({v for c in chosen for v in c} - set(near))
        if missing:
            for v in missing:
                near[v] = set()
            for r in pairs.where(F.col("src").isin(missing)).collect():
                near[r.src].add(r.dst)
        for q, nodes in enumerate(chosen):
            frontier = sorted({w for v in nodes for w in near[v]} - set(nodes))
            if frontier and len(nodes) == step + 1:
                nodes.append(frontier[_pick(seed, q, step) % len(frontier)])
    chosen = [c for c in chosen if len(c) == k]
    every = sorted({v for c in chosen for v in c})
    for r in pairs.where(F.col("src").isin([v for v in every if v not in near])).collect():
        near.setdefault(r.src, set()).add(r.dst)
    name = {r[0]: r[1] for r in labels.where(F.col("node_id").isin(every)).collect()}
    out = []
    for nodes in chosen:
        edges = [(f"u{i + 1}", f"u{j + 1}") for i, a in enumerate(nodes) for j, b in enumerate(nodes) if i < j and b in near.get(a, ())]
        out.append(Pattern.build(motifs.simple([f"u{i + 1}" for i in range(k)], edges), **{f"u{i + 1}": name[v] for i, v in enumerate(nodes)}))
    return out


def clique_batch(labels: DataFrame, n: int = 1000, top: int = 40, smallest: int = 2, largest: int = 7) -> DataFrame:
    """(q, k, pos, label): ``n`` clique queries in rows, sizes in turn, labels by a hash from the ``top`` most frequent of ``labels`` (node_id, label)."""
    order = Window.orderBy(F.desc("count"), "label")
    ranked = labels.groupBy("label").count().withColumn("r", F.row_number().over(order) - 1).where(F.col("r") < top)
    ranked = ranked.withColumn("of", F.count(F.lit(1)).over(Window.partitionBy()))
    every = labels.sparkSession.range(n).select(F.col("id").alias("q"), (smallest + F.col("id") % (largest - smallest + 1)).cast("int").alias("k"))
    every = every.select("q", "k", F.explode(F.sequence(F.lit(1), F.col("k"))).alias("pos"))
    drawn = F.conv(F.substring(F.md5(F.concat_ws(":", "q", "pos").cast("binary")), 1, 8), 16, 10).cast("long")
    return every.join(F.broadcast(ranked), drawn % F.col("of") == F.col("r")).select("q", "k", "pos", "label")


def clique_hits(g: GraphCollection, batch: DataFrame, largest: int = 7) -> DataFrame:
    """(q, k, hits) of all queries of a batch in one plan: each step takes the partial cliques of every query one node further.

    The queries are few and broadcast; edges and labels are read once a step for all of them, not once a query.
    """
    own = g.nodes.select(F.col("node_id").alias("v"), F.explode("labels").alias("label"))
    pairs = checkpointed(g.pairs())
    part = F.broadcast(batch.where("pos = 1")).join(own, "label").select("q", "k", F.array("v").alias("vs"))
    counts = None
    for i in range(2, largest + 1):
        want = F.broadcast(batch.where(F.col("pos") == i).select("q", "label"))
        grown = part.join(want, "q").join(pairs.select(F.col("src").alias("at"), F.col("dst").alias("v")), F.col("at") == F.col("vs")[0])
        grown = grown.join(own, ["v", "label"]).where(~F.array_contains("vs", F.col("v")))
        for j in range(1, i - 1):
            other = pairs.select(F.col("src").alias("x"), F.col("dst").alias("y"))
            grown = grown.join(other, (F.col("vs")[j] == F.col("x")) & (F.col("v") == F.col("y")), "left_semi")
        part = checkpointed(grown.select("q", "k", F.concat("vs", F.array("v")).alias("vs")))
        done = part.where(F.col("k") == i).groupBy("q").agg(F.count(F.lit(1)).alias("hits"))
        counts = done if counts is None else counts.unionByName(done)
    return batch.select("q", "k").distinct().join(counts, "q", "left").select("q", "k", F.coalesce("hits", F.lit(0)).cast("long").alias("hits"))


def clique_spaces(g: GraphCollection, batch: DataFrame) -> DataFrame:
    """(q, k, ppm): the space after profiles as millionths of the space by attributes, for all queries of a batch in one scan of profiles.

    Every node of a clique is next to all others, so each has the whole query's labels in its profile.
    """
    need = batch.groupBy("q", "label").agg(F.count(F.lit(1)).alias("n")).groupBy("q").agg(F.collect_list(F.struct("label", "n")).alias("need"))
    own = g.nodes.select(F.col("node_id").alias("v"), F.explode("labels").alias("label")).join(retrieve.profiles(g, 1), "v")
    rows = F.broadcast(batch.join(need, "q")).join(own, "label")
    fits = (F.col("size") >= F.col("k")) & F.forall("need", lambda x: F.coalesce(F.try_element_at(F.col("profile"), x["label"]), F.lit(0)) >= x["n"])
    sizes = rows.groupBy("q", "k", "pos").agg(F.count(F.lit(1)).alias("a"), F.count_if(fits).alias("b"))
    spaces = sizes.groupBy("q", "k").agg(F.sort_array(F.collect_list(F.struct("pos", "a", "b"))).alias("s"))
    space = lambda c: F.aggregate("s", F.lit(1.0), lambda x, y: x * y[c].cast("double"))
    return spaces.select("q", "k", F.floor(space("b") / space("a") * 1_000_000).cast("long").alias("ppm"))


def reduction_batch(g: GraphCollection, queries: list[Pattern]) -> list[tuple]:
    """(k, queries, mean ppm, least ppm): profile space over attribute space by size, all queries counted in one scan."""
    if not queries:
        return []
    spaces: dict[int, list[float]] = {}
    rows = g.nodes.withColumnRenamed("node_id", "v").join(retrieve.profiles(g, 1), "v").withColumn("node_id", F.col("v"))
    tests = []
    for p in queries:
        for u in p.nodes:
            labels, size = retrieve._needs(p, u, 1)
            own = retrieve._node_test(p, u)
            fits = own & (F.col("size") >= size)
            for label, n in sorted(labels.items()):
                fits = fits & (F.coalesce(F.try_element_at("profile", F.lit(label)), F.lit(0)) >= n)
            tests += [F.count_if(own), F.count_if(fits)]
    row = rows.agg(*[t.alias(f"c{i}") for i, t in enumerate(tests)]).first()
    at = 0
    for p in queries:
        ratio = 1.0
        for _ in p.nodes:
            ratio *= row[at + 1] / max(1, row[at])
            at += 2
        spaces.setdefault(len(p.nodes), []).append(ratio)
    return [(k, len(r), int(sum(r) / len(r) * 1e6), int(min(r) * 1e6)) for k, r in sorted(spaces.items())]


def hits(g: GraphCollection, p: Pattern, cap: int = 1001, **how) -> int:
    return select(g, p, limit=cap, **how).rows.count()


def reduction(g: GraphCollection, queries: list[Pattern], methods=("profiles", "subgraphs", "optimized")) -> list[tuple]:
    """(k, class, method, log10 of the reduction ratio against attributes) of each query that has answers."""
    out = []
    for p in queries:
        n = hits(g, p)
        if not n:
            continue
        base = retrieve.sizes(retrieve.by_attributes(g, p), p)
        for m in methods:
            own = retrieve.sizes(candidates(g, p, m), p)
            out.append((len(p.nodes), "low" if n < 100 else "high", m, (measures.ln_space(own) - measures.ln_space(base)) / 2.302585092994046))
    return out


def step_times(g: GraphCollection, queries: list[Pattern]) -> list[tuple]:
    """(k, step, ms): retrieval by profiles and by subgraphs, joint reduction, search in greedy order and as written, finding the order."""
    out = []
    for p in queries:
        k = len(p.nodes)
        start, ms = measures.clocked(lambda p=p: refine.checkpointed(retrieve.by_profiles(g, p)))
        out.append((k, "profiles", ms))
        out.append((k, "subgraphs", measures.timed(retrieve.by_subgraphs(g, p, 1, start))))
        cand, ms = measures.clocked(lambda p=p, s=start: refine.joint(g, p, s, len(p.nodes)))
        out.append((k, "refinement", ms))
        sizes = retrieve.sizes(cand, p)
        order, ms = measures.clocked(lambda p=p, s=sizes: find_order(g, p, s, "greedy_cost", "edge"))
        out.append((k, "order", ms))
        out.append((k, "search_ordered", measures.timed(search.left_deep(g, p, cand, order))))
        out.append((k, "search_as_written", measures.timed(search.left_deep(g, p, cand, list(p.nodes)))))
    return out


def total_times(g: GraphCollection, queries: list[Pattern], plans=("optimized", "baseline", "sql"), timeout_s: float = 60) -> list[tuple]:
    """(k, plan, ms, timed out) of each query under each plan; a run over ``timeout_s`` is cancelled and counted as such.

    Jobs are cancelled again and again until the run ends, since one cancelled between two jobs would go on with the next.
    """
    context = g.nodes.sparkSession.sparkContext
    out = []
    for i, p in enumerate(queries):
        for plan in plans:
            group = f"total-{i}-{plan}"
            context.setJobGroup(group, plan, True)
            late, done = threading.Event(), threading.Event()

            def guard(group=group, late=late, done=done) -> None:
                wait = timeout_s
                while not done.wait(wait):
                    late.set()
                    context.cancelJobGroup(group)
                    wait = 0.2

            watch = threading.Thread(target=guard, daemon=True)
            watch.start()
            try:
                _, ms = measures.clocked(lambda p=p, plan=plan: measures.timed(select(g, p, plan=plan, adaptive=False).rows))
                out.append((len(p.nodes), plan, min(ms, timeout_s * 1000.0), late.is_set()))
            except Exception:  # noqa: BLE001  what a cancelled run raises depends on where it stood; interrupted writes name no cancellation
                if not late.is_set():
                    raise
                out.append((len(p.nodes), plan, timeout_s * 1000.0, True))
            finally:
                done.set()
                watch.join()
    return out


def ablate(g: GraphCollection, queries: list[Pattern]) -> list[tuple]:
    """(setting, k, candidates left, ms) over radius, levels, and full or incremental checking."""
    out = []
    for p in queries:
        settings = {f"radius {r}": (r, 0, True) for r in (0, 1, 2)} | {f"levels {x}": (1, x, True) for x in (1, 2, None)} | {"levels None, full": (1, None, False)}
        for name, (radius, levels, incremental) in settings.items():
            sizes, ms = measures.clocked(lambda p=p, a=(radius, levels, incremental): retrieve.sizes(candidates(g, p, "optimized", *a), p))
            out.append((name, len(p.nodes), sum(sizes.values()), ms))
    return out


def as_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)
