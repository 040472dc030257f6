"""Mixing sources to target weights by hash-threshold histograms.

Every document has a repeatable hash. Within a source, a document gets a base number of copies, and one
more where its hash lies under the source's threshold. Thresholds are found without sorting documents: sizes
are summed by source and hash bucket, the bucket in which the running sum crosses the budget is refined with
the next digits of the hash, and so on; only rows of boundary buckets are read again. Thresholds are nested:
a larger budget keeps all that a smaller one takes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import fresh, store

DIGIT_BITS, LEVELS = 10, 4
BITS = DIGIT_BITS * LEVELS
MOST_TIMES = 3
WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def id_hash(column: str) -> Column:
    """The first ten hex digits of the md5 of the id as text, as a number below 2**40; a null id hashes as empty."""
    return F.conv(F.substring(F.md5(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), 1, BITS // 4), 16, 10).cast("long")


def targets(sized: DataFrame, cycle: int = 3, most_times: float = MOST_TIMES) -> DataFrame:
    """(source, source_size, weight, target): weights 1..cycle by source in code-point order, null last.

    Targets share the sum of all sizes by weight. One that would pass ``most_times`` its source's size stops
    there and the excess is shared anew. In the end all uncapped targets are one common level times their
    weight, so each round needs two sums only; the level rises from round to round and ends when no further
    source is capped.
    """
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = store(sums.withColumn("weight", (F.row_number().over(order) - 1) % cycle + 1), "mix-sources")
    cap = F.col("source_size") * F.lit(float(most_times))
    total, level, capped = ranked.agg(F.sum("source_size")).first()[0] or 0, 0.0, -1
    while True:
        stuck = cap <= F.col("weight") * F.lit(level) if level else F.lit(False)
        row = ranked.agg(F.sum(F.when(stuck, cap).otherwise(0.0)), F.sum(F.when(~stuck, F.col("weight")).otherwise(0)), F.sum(stuck.cast("int"))).first()
        if not row[1] or row[2] == capped:
            break
        level, capped = (total - row[0]) / row[1], row[2]
    return ranked.withColumn("target", F.least(cap, F.col("weight") * F.lit(level)))


def thresholds(sized: DataFrame, wanted: DataFrame) -> DataFrame:
    """(source, base, threshold): copies for all, and the hash below which a document gets one more.

    ``sized`` has (source, size, h); ``wanted`` is the result of ``targets``. The last boundary bucket is taken
    whole where that brings the sum nearer to the budget, else left out.
    """
    goal = wanted.withColumn("base", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    state = goal.select(
        F.col("source").alias("s"), "base", (F.col("target") - F.col("base") * F.col("source_size")).alias("left"), F.lit(0).cast("long").alias("threshold")
    )
    for level in range(LEVELS):
        width = 1 << (BITS - DIGIT_BITS * (level + 1))
        state = store(state, "mix-thresholds")
        digit = F.floor(F.col("h") / F.lit(width)).cast("long")
        boundary = (F.col("h") >= F.col("threshold")) & (F.col("h") < F.col("threshold") + F.lit(width << DIGIT_BITS))
        sums = sized.join(state, sized["source"].eqNullSafe(state["s"])).where(boundary).groupBy("s", "left", digit.alias("digit")).agg(F.sum("size").alias("size"))
        running = Window.partitionBy("s").orderBy("digit").rowsBetween(Window.unboundedPreceding, 0)
        placed = sums.withColumn("upto", F.sum("size").over(running))
        # Buckets that fit under the budget are taken; the next one is the boundary, which the next level refines.
        fits = F.col("upto") <= F.col("left")
        edges = placed.groupBy(F.col("s").alias("e")).agg(
            F.max(F.when(fits, F.col("upto")).otherwise(0)).alias("got"), F.min(F.when(~fits, F.struct("digit", "size"))).alias("edge")
        )
        rest = F.col("left") - F.coalesce(F.col("got"), F.lit(0))
        at = F.when(F.col("got").isNull(), F.col("threshold")).otherwise(F.coalesce(F.col("edge.digit") * F.lit(width), F.lit(1 << BITS)))
        if level == LEVELS - 1:
            at = at + F.coalesce((F.col("edge.size") - rest < rest).cast("long"), F.lit(0))
        state = state.join(edges, state["s"].eqNullSafe(edges["e"]), "left").select("s", "base", rest.alias("left"), at.cast("long").alias("threshold"))
    return state.select(F.col("s").alias("source"), "base", "threshold")


def plan(documents: DataFrame, cycle: int = 3, most_times: int = MOST_TIMES) -> tuple[DataFrame, DataFrame]:
    """(sizes of all rows, one row for each source: s, source_size, target, base, threshold), both stored."""
    sized = store(documents.select("doc_id", "source", word_count(F.col("text")).alias("size"), id_hash("doc_id").alias("h")), "mix-sizes")
    wanted = targets(sized, cycle, most_times)
    found = thresholds(sized, wanted)
    joined = wanted.join(found, wanted["source"].eqNullSafe(found["source"]))
    return sized, store(joined.select(wanted["source"].alias("s"), "source_size", "target", "base", "threshold"), "mix-plan")


def copies(h: Column, most_times: int = MOST_TIMES) -> Column:
    return F.least(F.lit(most_times), F.col("base") + (h < F.col("threshold")).cast("long"))


def mix(documents: DataFrame, cycle: int = 3, most_times: int = MOST_TIMES) -> DataFrame:
    """doc_id, source, size, source_size, target, copies, taken for each row of ``documents`` (doc_id, source, text).

    ``copies`` is 0 to ``most_times``; taken = size * copies. A null text has size 0. A null source is a source
    of its own. Rows with one and the same id move together. Reruns agree. An empty table gives an empty result.
    """
    sized, by_source = plan(documents, cycle, most_times)
    times = copies(F.col("h"), most_times)
    return sized.join(by_source, sized["source"].eqNullSafe(by_source["s"])).select(
        "doc_id", "source", "size", "source_size", "target", times.alias("copies"), (F.col("size") * times).alias("taken")
    )


def repeated(documents: DataFrame, cycle: int = 3, most_times: int = MOST_TIMES) -> DataFrame:
    """``documents`` with all its columns, whatever these are called, each row as many times as the mix takes it.

    Rows with one and the same id, a null one too, move together; an empty table gives an empty result.
    """
    _, by_source = plan(documents, cycle, most_times)
    names = [F.col(f"`{c}`") for c in documents.columns]
    h, s, base, threshold, times, copy = fresh(documents, "mix_hash", "mix_source", "mix_base", "mix_threshold", "mix_times", "mix_copy")
    side = by_source.select(F.col("s").alias(s), F.col("base").alias(base), F.col("threshold").alias(threshold))
    rows = documents.withColumn(h, id_hash("doc_id"))
    rows = rows.join(side, rows["source"].eqNullSafe(side[s]))
    rows = rows.withColumn(times, F.least(F.lit(most_times), F.col(base) + (F.col(h) < F.col(threshold)).cast("long")).cast("int")).where(F.col(times) > 0)
    return rows.withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(times)))).select(*names)


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix(documents).select("doc_id", "size", "source_size", "target", "taken")


ORACLE = f"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, {BITS // 4}))::BIGINT AS h
  FROM documents),
sources AS (
  SELECT source, sum(size)::BIGINT AS source_size, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS w
  FROM sized GROUP BY source),
capped AS (
  SELECT *, {MOST_TIMES}.0::DOUBLE * source_size AS cap, sum(source_size) OVER () AS total,
         row_number() OVER (ORDER BY {MOST_TIMES}.0::DOUBLE * source_size / w, source NULLS LAST) AS k FROM sources),
levels AS (
  SELECT *, (total - coalesce(sum(cap) OVER before, 0)) / (sum(w) OVER after)::DOUBLE AS level
  FROM capped WINDOW before AS (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING),
                     after AS (ORDER BY k ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)),
level AS (SELECT level FROM levels WHERE cap >= w * level ORDER BY k LIMIT 1),
wanted AS (SELECT source, source_size, least(cap, w * (SELECT level FROM level))::DOUBLE AS target FROM capped),
goal AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS base FROM wanted),
budget AS (SELECT *, target - base * source_size AS remainder FROM goal),
points AS (SELECT source, h, sum(size) AS size FROM sized GROUP BY source, h),
run AS (
  SELECT p.*, b.remainder, sum(p.size) OVER (PARTITION BY p.source ORDER BY h) AS upto
  FROM points p JOIN budget b ON p.source IS NOT DISTINCT FROM b.source),
chosen AS (
  SELECT *, upto <= remainder OR (
    upto - size = max(CASE WHEN upto <= remainder THEN upto ELSE 0 END) OVER (PARTITION BY source)
    AND h = min(CASE WHEN upto > remainder THEN h END) OVER (PARTITION BY source) AND upto - remainder < remainder - (upto - size)) AS more
  FROM run)
SELECT s.doc_id, s.size, b.source_size, b.target, (s.size * least({MOST_TIMES}, b.base + c.more::BIGINT))::BIGINT AS taken
FROM sized s JOIN budget b ON s.source IS NOT DISTINCT FROM b.source
             JOIN chosen c ON s.source IS NOT DISTINCT FROM c.source AND s.h = c.h
"""
