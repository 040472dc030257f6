"""Joint reduction: a candidate survives a level if the neighbours of its pattern node can be given different neighbours of it, all out of the last level's candidates.

By Hall's condition such an assignment exists exactly if, for every set S of the pattern node's neighbours, at least |S| neighbours
are candidates of some member of S. These numbers are sums over masks, so a level is one join of edges with masks and one aggregation with
map-side combine. Only sets inside a block of neighbours that can share a candidate matter. Blocks of more than ``HALL_LIMIT`` go
to a matching over counted masks instead.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.patterns import Pattern
from ..sources.model import GraphCollection
from ..sources.storage import checkpointed, sent

HALL_LIMIT = 10


def _ways(p: Pattern, g: GraphCollection, i: int) -> dict[int, int]:
    """Neighbours of pattern node i, with the directions that their edges need: 1 out of i, 2 into it."""
    out: dict[int, int] = {}
    for _, a, b in p.edges:
        x, y = p.nodes.index(a), p.nodes.index(b)
        if x != y and i in (x, y):
            j = y if x == i else x
            out[j] = out.get(j, 0) | ((1 if x == i else 2) if g.directed else 1)
    return out


def blocks(p: Pattern, g: GraphCollection, near: list[int]) -> list[list[int]]:
    """Neighbours grouped so that members of different groups cannot share a candidate: different labels in a single-label graph."""
    if not g.single_label:
        return [near] if near else []
    groups: dict[object, list[int]] = {}
    labels = {j: p.label(p.nodes[j]) for j in near}
    if None in labels.values():
        return [near]
    for j in near:
        groups.setdefault(labels[j], []).append(j)
    return list(groups.values())


def hall_sets(p: Pattern, g: GraphCollection, i: int) -> list[tuple[int, ...]]:
    near = sorted(_ways(p, g, i))
    return [s for b in blocks(p, g, near) for r in range(1, len(b) + 1) for s in combinations(b, r)]


def _serves(s: tuple[int, ...], ways: dict[int, int]) -> Column:
    """Whether a neighbour (mask m, directions way) is a candidate of some member of s."""
    if len({ways[j] for j in s}) == 1:
        bits = F.lit(sum(1 << j for j in s)).cast("long")
        return (F.col("m").bitwiseAND(bits) != 0) & (F.col("way").bitwiseAND(F.lit(ways[s[0]])) == ways[s[0]])
    out = F.lit(False)
    for j in s:
        out = out | _serves((j,), ways)
    return out


def has_matching(masks: list[tuple[int, int, int]], ways: dict[int, int]) -> bool:
    """Whether every neighbour in ``ways`` gets a different data node, given (mask, directions, count) of these; augmenting paths."""
    slots = [(m, w) for m, w, n in masks for _ in range(min(int(n), len(ways)))]
    taken: dict[int, int] = {}

    def give(j: int, seen: set[int]) -> bool:
        for k, (m, w) in enumerate(slots):
            if m >> j & 1 and w & ways[j] == ways[j] and k not in seen:
                seen.add(k)
                if k not in taken or give(taken[k], seen):
                    taken[k] = j
                    return True
        return False

    return all(give(j, set()) for j in ways)


def _level(g: GraphCollection, p: Pattern, near: DataFrame, cand: DataFrame, recheck: DataFrame | None, method: str) -> DataFrame:
    """(v, mask, new, checked): masks before and after; candidates that are not rechecked keep theirs."""
    keys = g.keys
    wanted = cand.withColumn("checked", F.lit(True))
    if recheck is not None:
        wanted = cand.join(recheck.withColumn("checked", F.lit(True)), [*keys, "v"], "left").withColumn("checked", F.coalesce("checked", F.lit(False)))
    seen = near.join(cand.select(*keys, F.col("v").alias("dst"), F.col("mask").alias("m")), [*keys, "dst"])
    if recheck is not None:
        seen = seen.join(recheck.withColumnRenamed("v", "src"), [*keys, "src"], "left_semi")
    ways = [_ways(p, g, i) for i in range(len(p.nodes))]
    by_matching = [method == "matching" or any(len(b) > HALL_LIMIT for b in blocks(p, g, sorted(w))) for w in ways]
    sets = {(i, s): f"h{n}" for n, (i, s) in enumerate((i, s) for i in range(len(p.nodes)) if not by_matching[i] for s in hall_sets(p, g, i))}
    aggs = [F.sum(_serves(s, ways[i]).cast("int")).alias(c) for (i, s), c in sets.items()] or [F.count(F.lit(1)).alias("any")]
    counts = seen.groupBy(*keys, F.col("src").alias("v")).agg(*aggs)
    if any(by_matching):
        # Equal masks are counted first, so that what is listed is bounded by the number of different masks.
        listed = seen.groupBy(*keys, F.col("src").alias("v"), "m", "way").agg(F.count(F.lit(1)).alias("n"))
        listed = listed.groupBy(*keys, "v").agg(F.collect_list(F.struct("m", "way", "n")).alias("masks"))
        counts = counts.join(listed, [*keys, "v"])
    rows = wanted.join(counts, [*keys, "v"], "left")
    new = F.lit(0).cast("long")
    for i in range(len(p.nodes)):
        bit = F.col("mask").bitwiseAND(F.lit(1 << i).cast("long"))
        ok = F.lit(True)
        if by_matching[i] and ways[i]:
            ok = _matching_udf(ways[i])(F.to_json(F.coalesce("masks", F.array().cast("array<struct<m:bigint,way:int,n:bigint>>"))))
        for (k, s), c in sets.items():
            if k == i:
                ok = ok & (F.coalesce(c, F.lit(0)) >= len(s))
        new = new + F.when(ok, bit).otherwise(F.lit(0).cast("long"))
    return rows.select(*keys, "v", "mask", F.when(F.col("checked"), new).otherwise(F.col("mask")).alias("new"), "checked")


def _matching_udf(ways: dict[int, int]):
    @F.pandas_udf("boolean")
    def saturates(masks: pd.Series) -> pd.Series:
        import json

        return pd.Series([has_matching([(x["m"], x["way"], x["n"]) for x in json.loads(t)], ways) for t in masks], dtype=bool)

    return saturates


def joint(g: GraphCollection, p: Pattern, cand: DataFrame, levels: int | None = None, incremental: bool = True, method: str = "hall", trace: list | None = None, least_gain: float = 0.0) -> DataFrame:
    """Candidates after at most ``levels`` levels (None: to the fixpoint; 0: as they are).

    Every level reads the level before as a whole. With ``incremental`` only neighbours of what was removed are checked again.
    A level that removes at most the share ``least_gain`` of the pairs is the last. ``trace`` receives (level, rechecked, removed pairs). Only counts reach the driver.
    """
    near = g.adjacency()
    level = 0
    recheck = None
    while levels is None or level < levels:
        level += 1
        out = checkpointed(_level(g, p, near, cand, recheck, method))
        gone = F.bit_count(F.col("mask")) - F.bit_count(F.col("new"))
        row = out.agg(F.count_if("checked"), F.coalesce(F.sum(gone), F.lit(0)), F.coalesce(F.sum(F.bit_count("mask")), F.lit(0)), F.count(F.lit(1))).first()
        out = sent(out, row[3])
        if trace is not None:
            trace.append((level, int(row[0]), int(row[1])))
        if not row[1]:
            break
        cand = out.select(*g.keys, "v", F.col("new").alias("mask")).where("mask <> 0")
        if row[1] <= least_gain * row[2]:
            break
        if incremental:
            changed = out.where("mask <> new").select(*g.keys, F.col("v").alias("dst"))
            recheck = near.join(changed, [*g.keys, "dst"], "left_semi").select(*g.keys, F.col("src").alias("v")).distinct()
    return cand
