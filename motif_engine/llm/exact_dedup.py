"""Exact duplicates by deterministic block naming.

Each normalised text is cut into blocks of a fixed number of bytes. The different blocks are sorted and
numbered, which gives every block an integer name; equal blocks share it and different blocks cannot.
Adjacent names are then paired, the different pairs sorted and numbered in turn, and so on, until one
name is left for each text. Texts with the same number of blocks are equal exactly if their last names
are: nothing is decided by a hash. Everything runs on DataFrame functions.

At scale the blocks cross the network twice, once to be named (after map-side removal of repeats) and once
to be looked up; later rounds move pairs of integers, half as many each time, and only for texts that
still have more than one block. A block or a group that holds a large share of all rows is reduced on the
map side where it is named; the look-up side is left to adaptive skew splitting.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Stored, broadcast_if_small, fresh, store

BLOCK_BYTES = 4096
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def folded(text: Column) -> Column:
    """Null as empty, A-Z lower-cased and nothing else; pure ASCII takes the faster built-in."""
    text = F.coalesce(text, F.lit(""))
    return F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def numbered(different: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Integer names of rows that all differ: sorted within each partition, numbered by partition and rank."""
    return different.sortWithinPartitions(*keys).withColumn(name, F.monotonically_increasing_id())


def block_names(rows: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(rid, doc_id, sha, n, pos, name): one row for each block of each row of (doc_id, norm); one for an empty text."""
    data = F.col("norm").cast("binary")
    n = F.greatest(F.lit(1), F.ceil(F.octet_length("norm") / F.lit(float(block_bytes)))).cast("int")
    cut = rows.select(
        F.monotonically_increasing_id().alias("rid"), "doc_id", F.sha2(data, 256).alias("sha"), n.alias("n"), data.alias("norm")
    ).select("rid", "doc_id", "sha", "n", F.col("norm"), F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("pos"))
    cut = cut.select(
        "rid", "doc_id", F.when(F.col("pos") == 0, F.col("sha")).alias("sha"), "n", "pos",
        F.substring("norm", F.col("pos") * block_bytes + 1, F.lit(block_bytes)).alias("block"),
    )
    names = numbered(cut.select("block").distinct(), ["block"], "name")
    return cut.join(names, "block").drop("block")


def identities(rows: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(rid, doc_id, sha, n, identity) for each row of (doc_id, norm), stored; equal texts have equal (n, identity)."""
    base = Stored(block_names(rows, block_bytes), "block-names")
    longest = base.df.agg(F.max("n")).first()[0] or 1
    levels, found = [], []
    live = base.df.where("n > 1").select("rid", "n", "pos", "name")
    width = longest
    while width > 1:
        at = F.floor(F.col("pos") / 2).cast("int")
        even = F.col("pos") % 2 == 0
        pairs = live.groupBy("rid", "n", at.alias("pos")).agg(
            F.max(F.when(even, F.col("name"))).alias("left"), F.coalesce(F.max(F.when(~even, F.col("name"))), F.lit(-1)).alias("right")
        )
        # Rounds may reuse numbers: a text of n blocks always ends in the same round, and n goes with its name.
        names = numbered(pairs.select("left", "right").distinct(), ["left", "right"], "name")
        level = Stored(pairs.join(names, ["left", "right"]).select("rid", "n", "pos", "name"), "pair-names")
        levels.append(level)
        done = F.col("n") <= 2 ** (len(found) + 1)
        found.append(level.df.where(done).select("rid", F.col("name").alias("identity")))
        live = level.df.where(~done)
        width = (width + 1) // 2
    heads = base.df.where("pos = 0")
    out = heads.where("n = 1").select("rid", "doc_id", "sha", "n", F.col("name").alias("identity"))
    if found:
        last = found[0]
        for more in found[1:]:
            last = last.unionByName(more)
        out = out.unionByName(heads.where("n > 1").drop("name").join(last, "rid").select("rid", "doc_id", "sha", "n", "identity"))
    named = store(out, "identities")
    for old in (base, *levels):
        old.drop()
    return named


def dedup(documents: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row for each row of ``documents`` (doc_id, text): doc_id, keep_id, group_size, kept, text_sha256.

    Texts are compared after ``folded``; of equal ones the row with the largest doc_id stays. A null id
    counts as smaller than all others. Where the largest id is itself repeated, exactly one of those rows
    has ``kept`` true. An empty table gives an empty result.
    """
    rows = documents.select("doc_id", folded(F.col("text")).alias("norm"))
    named = identities(rows, block_bytes)
    groups = named.groupBy("n", "identity").agg(
        F.max(F.struct(F.col("doc_id"), (-F.col("rid")).alias("r"))).alias("top"), F.count(F.lit(1)).alias("group_size")
    ).select("n", "identity", F.col("top.doc_id").alias("keep_id"), F.col("top.r").alias("keep_r"), "group_size")
    return named.join(groups, ["n", "identity"]).select(
        "doc_id", "keep_id", "group_size", (F.col("rid") == -F.col("keep_r")).alias("kept"), F.col("sha").alias("text_sha256")
    )


def without_copies(documents: DataFrame, most_rows: int = 500_000) -> DataFrame:
    """``documents`` with all its columns, one row of each group of equal texts: the one that ``dedup`` keeps.

    The rows to drop are sent to all executors only where they number at most ``most_rows``; beyond, both sides are shuffled.
    """
    found = dedup(documents)
    same_id = F.col("doc_id").eqNullSafe(F.col("keep_id"))
    drop = found.where(~same_id).select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_key")).distinct()
    again = found.where(same_id & ~F.col("kept")).select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_key")).distinct()
    (sha,) = fresh(documents, "text_sha")
    keyed = documents.withColumn(sha, F.sha2(folded(F.col("text")).cast("binary"), 256))
    match = lambda side: keyed["doc_id"].eqNullSafe(side["_id"]) & (keyed[sha] == side["_key"])
    drop = broadcast_if_small(drop, drop.count(), most_rows)
    kept = keyed.join(drop, match(drop), "left_anti")
    if again.limit(1).count():
        repeated = keyed.join(again, match(again), "left_semi").dropDuplicates(["doc_id", sha])
        kept = kept.join(again, match(again), "left_anti").unionByName(repeated)
    return kept.drop(sha)


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = f"""
WITH norm AS (SELECT doc_id, translate(coalesce(text, ''), '{UPPER}', '{LOWER}') AS t FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM norm
"""
