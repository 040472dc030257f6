"""Secret scans: fixed patterns plus sliding-window entropy, on DataFrame functions only.

Base spans come from three patterns. The entropy method looks at runs of 20 or more characters that tokens
are made of, without separators at their ends: a window of 20 characters slides over the run, the number of times each character stands in
the window is kept up to date by one addition and one removal a step, and with it the sum of c * log2(c), so
that the entropy log2(w) - sum / w costs no recount. A run is reported where its best window reaches the
threshold of its character class, unless the allow-list knows it or a base span covers it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bound

# The base patterns, in the order in which kinds are listed.
ASSIGN = r"((?i:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "entropy")

WINDOW = 20
#: Runs that may be tokens: separators at either end are not part of a run, but for the padding of base64.
RUN = r"[A-Za-z0-9][A-Za-z0-9+/_=-]{18,}[A-Za-z0-9=]"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: Character class of a whole run and the bits a window of it must reach. The most that 20 characters can have is 4.32.
CLASSES = ((r"^[0-9A-Fa-f]+$", 3.0), (r"^[A-Z0-9]+$", 3.5), (r"^[A-Za-z0-9]+$", 3.65), (r"", 3.75))
#: Runs that are no secrets: without a letter, identifiers in 8-4-4-4-12 form, and one letter or digit repeated.
ALLOWED = (
    r"^[^A-Za-z]+$",
    r"^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$",
    r"([A-Za-z0-9])\1{9}",
)
#: And runs all of whose parts between separators are plain: words of one case or joined by capitals, and up to four digits.
SEPARATORS, PLAIN = r"[+/_=-]+", r"^(?:[A-Z]?[a-z]*+|[A-Z]*+|(?:[A-Z]?[a-z]{2,}+){1,8}+)[0-9]{0,4}$"
#: Letters in a row without a vowel that no word has.
UNSPOKEN = r"(?i)[bcdfghjklmnpqrstvwxz]{8}"
CHUNK = 256


def _empty(kind: str) -> Column:
    return F.array().cast(kind)


SPAN = "struct<start:int,end:int,kind:string,hit:string>"


def _running(items: Column, step) -> Column:
    """Spans that ``step`` gives while a number runs along ``items``: ``step(number, item)`` is (number, span, keep).

    The fold goes over chunks, and inside each over its items, so that long arrays do not copy what they have
    found so far at every item.
    """

    def one(acc, item):
        number, span, keep = step(acc["at"], item)
        return F.struct(number.alias("at"), F.when(keep, F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    def chunk(acc, c):
        inner = F.aggregate(c, F.struct(acc["at"].alias("at"), _empty(f"array<{SPAN}>").alias("out")), one)
        return bound(inner, lambda r: F.struct(r["at"].alias("at"), F.concat(acc["out"], F.array(r["out"])).alias("out")))

    def fold(p):
        at = F.sequence(F.lit(0), F.floor((F.size(p) - 1) / CHUNK).cast("int"))
        chunks = F.transform(at, lambda i: F.slice(p, i * CHUNK + 1, F.lit(CHUNK)))
        return F.aggregate(chunks, F.struct(F.lit(0).alias("at"), _empty(f"array<array<{SPAN}>>").alias("out")), chunk, lambda acc: F.flatten(acc["out"]))

    return bound(items, lambda p: F.when(F.size(p) > 0, fold(p)).otherwise(_empty(f"array<{SPAN}>")))


def found(text: Column, pattern: str, kind: str, group: int = 0, least: int = 0) -> Column:
    """Array of (start, end, kind, hit) of the leftmost non-overlapping matches; kept where ``group`` has ``least`` characters.

    Starts follow from the lengths of what lies between the matches: no match is empty, so there is always one
    more such piece than matches.
    """
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    parts = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), hits.alias("hit"), F.regexp_extract_all(text, F.lit(pattern), F.lit(group)).alias("part"))

    def step(at, p):
        start = at + F.length(p["gap"])
        end = start + F.length(p["hit"])
        return end, F.struct(start.alias("start"), end.alias("end"), F.lit(kind).alias("kind"), p["hit"].alias("hit")), F.length(p["part"]) >= least

    return F.when(text.rlike(pattern), _running(F.filter(parts, lambda p: p["hit"].isNotNull()), step)).otherwise(_empty(f"array<{SPAN}>"))


def window_entropy(run: Column, window: int = WINDOW) -> Column:
    """The largest Shannon entropy, in bits, of any ``window`` characters of a run over ALPHABET, in one pass over it."""
    codes = F.transform(F.split(run, ""), lambda ch: F.instr(F.lit(ALPHABET), ch))
    weight = F.array(*[F.lit(c * _log2(c)) for c in range(window + 2)])

    def step(acc, pair):
        enters, leaves = pair["enters"], pair["leaves"]
        up = F.element_at(acc["counts"], enters)
        total = acc["total"] + F.element_at(weight, up + 2) - F.element_at(weight, up + 1)
        down = F.element_at(acc["counts"], F.greatest(leaves, F.lit(1))) + (leaves == enters).cast("int")
        total = F.when(leaves > 0, total - F.element_at(weight, down + 1) + F.element_at(weight, F.greatest(down, F.lit(1)))).otherwise(total)
        counts = F.transform(acc["counts"], lambda c, k: c + (k + 1 == enters).cast("int") - (k + 1 == leaves).cast("int"))
        size = F.least(acc["size"] + 1, F.lit(window))
        bits = F.lit(_log2(window)) - total / window
        return F.struct(counts.alias("counts"), total.alias("total"), size.alias("size"), F.when(size == window, F.greatest(acc["best"], bits)).otherwise(acc["best"]).alias("best"))

    def fold(c):
        pairs = F.filter(F.arrays_zip(c.alias("enters"), F.concat(F.array_repeat(F.lit(0), window), c).alias("leaves")), lambda p: p["enters"] > 0)
        start = F.struct(
            F.array_repeat(F.lit(0), len(ALPHABET)).alias("counts"), F.lit(0.0).alias("total"), F.lit(0).alias("size"), F.lit(0.0).alias("best")
        )
        return F.aggregate(pairs, start, step, lambda acc: acc["best"])

    return bound(codes, fold)


def _log2(c: int) -> float:
    import math

    return math.log2(c) if c else 0.0


def suspicious(run: Column) -> Column:
    """True for a run that the allow-list does not know and whose best window reaches its class's threshold.

    The list's patterns repeat no group without bound: such a group recurses once a repeat, and a long run would end the executor.
    """
    allowed = F.forall(F.split(run, SEPARATORS), lambda part: part.rlike(PLAIN) & ~part.rlike(UNSPOKEN))
    for pattern in reversed(ALLOWED):
        allowed = run.rlike(pattern) | allowed
    least = F.lit(CLASSES[-1][1])
    for pattern, bits in reversed(CLASSES[:-1]):
        least = F.when(run.rlike(pattern), F.lit(bits)).otherwise(least)
    return F.when(allowed, F.lit(False)).otherwise(window_entropy(run) >= least)


def scan(documents: DataFrame) -> DataFrame:
    """doc_id, base and added spans of each row: arrays of (start, end, kind, hit), offsets in code points, end exclusive.

    A null text counts as empty and has no spans. Spans are sorted by start, then by kind as listed. Each row is
    scanned alone, so repeated rows and ids give repeated results and an empty table none; time grows with the
    length of a text and of its runs, whatever these hold.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = documents.select("doc_id", text.alias("text")).select(
        "doc_id", found(F.col("text"), ASSIGN, "assign", 2, 12).alias("a"), found(F.col("text"), ACCESS, "access").alias("b"),
        found(F.col("text"), HEX, "hex").alias("c"), found(F.col("text"), RUN, "entropy").alias("runs"),
    )
    rank = {k: i for i, k in enumerate(KINDS)}

    def ordered(spans: Column) -> Column:
        keyed = F.transform(spans, lambda s: F.struct(s["start"], F.element_at(F.array(*[F.lit(i) for i in rank.values()]), F.array_position(F.array(*[F.lit(k) for k in rank]), s["kind"]).cast("int")).alias("rank"), s["end"], s["kind"], s["hit"]))
        return F.transform(F.array_sort(keyed), lambda s: F.struct(s["start"], s["end"], s["kind"], s["hit"]))

    rows = rows.select("doc_id", "a", "b", "c", ordered(F.concat("a", "b", "c")).alias("base"), F.filter("runs", lambda r: suspicious(r["hit"])).alias("runs"))

    def uncovered(reach, s):
        # In this order a run is inside a base span when one that started before it, or with it, reaches its end.
        run = s["kind"] == "entropy"
        return F.when(run, reach).otherwise(F.greatest(reach, s["end"])), F.struct(s["start"], s["end"], s["kind"], s["hit"]), ~run | (s["end"] > reach)

    every = F.when(F.size("runs") > 0, _running(ordered(F.concat("base", "runs")), uncovered)).otherwise(F.col("base"))
    rows = rows.select("doc_id", "a", "b", "c", "base", every.alias("all"))
    return rows.select("doc_id", "a", "b", "c", "base", F.filter("all", lambda s: s["kind"] == "entropy").alias("added"), "all")


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    size = lambda c: F.size(c).cast("long")
    return got.select(
        "doc_id", size("a").alias("n_assign"), size("b").alias("n_access"), size("c").alias("n_hex"),
        F.sha2(joined(F.col("base")).cast("binary"), 256).alias("base_sha256"), joined(F.col("all")).alias("spans"), size("added").alias("n_entropy"),
    )
