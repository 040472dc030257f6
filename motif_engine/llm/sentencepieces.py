"""SentencePiece encoding and decoding over a relational lattice.

The text gets the model's space mark in place of spaces and one in front, and is cut into units that no
piece can cross. All different units of the corpus are encoded by relations: their bounded-length substrings are
exploded and equi-joined to the piece table, the hits are the edges of each unit's lattice, grouped by unit, and a
fold with ``aggregate`` picks the path. Two folds are given. ``viterbi`` takes the path of the highest total score,
which is how unigram models encode. ``merge`` removes, again and again, the boundary inside the best-scored edge
that spans two current symbols, leftmost first, which is how BPE models encode; for these the best total score
is another segmentation and not the model's.

Ids come back to the texts by unit. The most frequent units, up to a bound, are one array of small maps by hash,
read through a scalar subquery, so that texts need neither move nor be taken apart. The others occur at most
as often as the bound lets through; their ids are joined by unit, gathered by text and joined to the texts that
have them. No Python worker stands between a text and its ids, but for units of over ``LONGEST`` characters,
where the merge fold costs the square of the length: these are merged by a heap, in the same order.
Characters without a piece become byte pieces.
"""

from __future__ import annotations

import heapq
import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Stored, bound, release, shuffled

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
LETTERS = "A-Za-zÀ-ÖØ-öø-ɏ"
#: Most units that are read through the subquery; longest unit that goes through the array fold.
DICTIONARY, LONGEST = 300_000, 64
#: Units a task folds; there are few bytes and much work in each, so their number deals them out.
PART = 20_000


@dataclass
class PieceTable:
    """Normal pieces with ids and scores, the ids of the 256 byte pieces, and the bytes that each id stands for."""

    pieces: dict[str, tuple[int, float]]
    byte_ids: list[int]
    spelled: list[bytes]
    longest: int
    kind: str = "bpe"

    @classmethod
    def load(cls, path: str = MODEL, kind: str = "bpe") -> PieceTable:
        """Reads a model file on the driver; the model must not normalise text, and needs byte pieces."""
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces, byte_ids, spelled = {}, [0] * 256, []
        for i in range(sp.get_piece_size()):
            name = sp.id_to_piece(i)
            if sp.is_byte(i):
                byte_ids[int(name[3:-1], 16)] = i
                spelled.append(bytes([int(name[3:-1], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
                spelled.append(b"")
            else:
                pieces[name] = (i, sp.get_score(i))
                spelled.append(name.replace(MARK, " ").encode())
        return cls(pieces, byte_ids, spelled, max(map(len, pieces)), kind)

    def unit_pattern(self) -> str:
        """Cuts before a space mark that follows another character, around line ends, tabs and digits, and between Latin letters and all else, where no piece crosses these."""
        inside = {c for p in self.pieces if len(p) > 1 for c in p}
        lone = "".join(c for c in "\n\t\r0123456789" if c not in inside)
        letter = re.compile(f"[{LETTERS}]")
        # Single Latin-1 characters are one table lookup for the pattern, ranges are a chain of tests.
        letters = "".join(c for c in map(chr, range(256)) if letter.match(c)) + "Ā-ɏ"
        if any(MARK in p.lstrip(MARK) for p in self.pieces):
            return r"(?s).+"
        cuts = f"{MARK}*[^{MARK}{lone}]+|"
        if all(len({bool(letter.match(c)) for c in p.replace(MARK, "")}) < 2 for p in self.pieces):
            cuts = f"{MARK}*[{letters}]+|{MARK}*[^{letters}{MARK}{lone}]+|"
        return f"{cuts}{MARK}+" + (f"|[{lone}]" if lone else "")

    def out_of_order(self) -> list[int]:
        """Ids of the pieces that no two pieces of better score make."""
        better = lambda p, score: len(p) == 1 or (p in self.pieces and self.pieces[p][1] > score)
        made = lambda p, score: any(better(p[:k], score) and better(p[k:], score) for k in range(1, len(p)))
        return [i for p, (i, score) in self.pieces.items() if len(p) > 1 and not made(p, score)]

    def encode_unit(self, unit: str) -> tuple[int, ...]:
        """The fold of one unit outside Spark."""
        path = self._best_path(unit) if self.kind == "unigram" else self._merged(unit)
        out: list[int] = []
        for piece in path:
            known = self.pieces.get(piece)
            out += [known[0]] if known else [self.byte_ids[b] for b in piece.encode("utf-8", "surrogatepass")]
        return tuple(out)

    def _merged(self, unit: str) -> list[str]:
        symbols, right = list(unit), list(range(1, len(unit) + 1))
        left = list(range(-1, len(unit) - 1))
        heap: list[tuple[float, int, str]] = []

        def offer(i: int, j: int) -> None:
            if 0 <= i and j < len(symbols):
                both = symbols[i] + symbols[j]
                if known := self.pieces.get(both):
                    heapq.heappush(heap, (-known[1], i, both))

        for i in range(len(symbols) - 1):
            offer(i, i + 1)
        while heap:
            _, i, both = heapq.heappop(heap)
            j = right[i]
            if not symbols[i] or j >= len(symbols) or symbols[i] + symbols[j] != both:
                continue
            symbols[i], symbols[j] = both, ""
            right[i] = right[j]
            if right[i] < len(symbols):
                left[right[i]] = i
            offer(left[i], i)
            offer(i, right[i])
        return [s for s in symbols if s]

    def _best_path(self, unit: str) -> list[str]:
        least = min(s for _, s in self.pieces.values()) - 10
        best: list[tuple[float, list[str]]] = [(0.0, [])]
        for i in range(1, len(unit) + 1):
            options = []
            for n in range(1, min(self.longest, i) + 1):
                piece = unit[i - n : i]
                score = self.pieces[piece][1] if piece in self.pieces else least if n == 1 else None
                if score is not None:
                    options.append((best[i - n][0] + score, n, piece))
            score, n, piece = max(options, key=lambda o: (o[0], o[1]))
            best.append((score, [*best[i - n][1], piece]))
        return best[-1][1]

    def decode(self, ids) -> str:
        text = b"".join(map(self.spelled.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if text[:1] == " " else text


def marked_text(text: Column) -> Column:
    text = F.coalesce(text, F.lit(""))
    return F.when(text == "", text).otherwise(F.concat(F.lit(MARK), F.replace(text, F.lit(" "), F.lit(MARK))))


def units_of(text: Column, table: PieceTable) -> Column:
    return F.regexp_extract_all(marked_text(text), F.lit(table.unit_pattern()), F.lit(0))


def unit_counts(documents: DataFrame, table: PieceTable) -> DataFrame:
    """(unit, n) over all texts."""
    # An outer explode, for which the optimiser does not cut the text once more to see whether there are units.
    return documents.select(F.explode_outer(units_of(F.col("text"), table)).alias("unit")).where("unit is not null").groupBy("unit").agg(F.count(F.lit(1)).alias("n"))


def lattice(units: DataFrame, table: PieceTable, parts: int | None = None) -> DataFrame:
    """(unit, its other columns, edges): for each unit the array of (from, to, id, score) of its substrings that are pieces, best score first, then leftmost.

    The piece table is a few ten thousand rows, whatever the corpus, and is broadcast. Units are dealt out before
    their substrings are exploded, so that grouping moves nothing.
    """
    spark = units.sparkSession
    pieces = spark.createDataFrame([(p, i, s) for p, (i, s) in table.pieces.items()], "piece string, id int, score double")
    keys = units.columns
    own = units.repartition(parts, "unit") if parts else units.repartition("unit")
    n = F.length("unit")
    cut = own.select(*keys, F.explode_outer(F.sequence(F.lit(0), n - 1)).alias("from"))
    cut = cut.select(*keys, "from", F.explode_outer(F.sequence(F.lit(1), F.least(F.lit(table.longest), n - F.col("from")))).alias("size"))
    cut = cut.select(*keys, "from", "size", F.substring(F.col("unit"), F.col("from") + 1, F.col("size")).alias("piece"))
    # Every position has a row, a piece or none, so that a unit without pieces is there too.
    edge = F.when(F.col("id").isNotNull(), F.struct((-F.col("score")).alias("cost"), "from", (F.col("from") + F.col("size")).alias("to"), "id"))
    hits = cut.join(F.broadcast(pieces), "piece", "left").where("id is not null or size = 1")
    return hits.groupBy(*keys).agg(F.sort_array(F.collect_list(edge)).alias("edges"))


def _ids_between(bounds: Column, table: PieceTable) -> Column:
    """Ids of the symbols between neighbouring bounds; a symbol without an edge is one character and becomes bytes."""
    byte_ids = F.array(*[F.lit(i) for i in table.byte_ids])

    def spelled(b: Column) -> Column:
        raw = F.hex(F.encode(F.substring(F.col("unit"), b + 1, 1), "UTF-8"))
        return F.transform(F.sequence(F.lit(1), F.length(raw), F.lit(2)), lambda k: F.element_at(byte_ids, F.conv(F.substring(raw, k, F.lit(2)), 16, 10).cast("int") + 1))

    def of(bs: Column) -> Column:
        used = F.filter("edges", lambda e: F.get(bs, F.array_position(bs, e["from"]).cast("int")) == e["to"])
        known = lambda es: F.transform(F.array_sort(F.transform(es, lambda e: F.struct(e["from"], e["id"]))), lambda e: e["id"])
        at = lambda es, b: F.get(F.filter(es, lambda e: e["from"] == b), F.lit(0))
        mixed = lambda es: F.flatten(F.transform(F.slice(bs, F.lit(1), F.size(bs) - 1), lambda b: bound(at(es, b), lambda e: F.when(e.isNotNull(), F.array(e["id"])).otherwise(spelled(b)))))
        return bound(used, lambda es: F.when(F.size(es) == F.size(bs) - 1, known(es)).otherwise(mixed(es)))

    return bound(bounds, of)


def fold_merges(table: PieceTable) -> Column:
    """ids of ``unit`` over ``edges``: merges by score, leftmost first.

    Where each piece is made of two pieces of better score, as training makes them, one pass over the edges, best first,
    does it: an edge that does not span exactly two current symbols when its turn comes never will, because what
    could still change inside it scores worse. Units that hold one of the few other pieces take rounds, each of
    which merges the best edge that fits.
    """
    start = F.sequence(F.lit(0), F.length("unit"))
    longer = F.filter("edges", lambda e: e["to"] - e["from"] > 1)

    def merge(bounds: Column, e: Column) -> Column:
        at = F.array_position(bounds, e["from"]).cast("int")
        return F.when((F.get(bounds, at + 1) == e["to"]) & (at > 0), F.array_remove(bounds, F.get(bounds, at))).otherwise(bounds)

    def best(bounds: Column, _: Column) -> Column:
        place = lambda e: F.array_position(bounds, e["from"]).cast("int")
        fits = lambda e: (F.get(bounds, place(e) + 1) == e["to"]) & (place(e) > 0)
        return bound(F.get(F.filter("edges", fits), F.lit(0)), lambda e: F.when(e.isNull(), bounds).otherwise(merge(bounds, e)))

    once, rounds = F.aggregate(longer, start, merge), F.aggregate(start, start, best)
    odd = table.out_of_order()
    if not odd:
        return _ids_between(once, table)
    some = F.exists("edges", lambda e: e["id"].isin(odd)) if len(odd) <= 100 else F.lit(True)
    return _ids_between(F.when(some, rounds).otherwise(once), table)


def fold_viterbi(table: PieceTable) -> Column:
    """ids of the path of the highest total score; a character without a piece scores ten under the least score."""
    least = min(s for _, s in table.pieces.values()) - 10
    start = F.array(F.struct(F.lit(0.0).alias("score"), F.array(F.lit(0)).alias("bounds")))

    def step(best: Column, i: Column) -> Column:
        edge = lambda e: F.struct(
            (F.get(best, e["from"])["score"] - e["cost"]).alias("score"), (i - e["from"]).alias("size"), e["from"].alias("from")
        )
        ending = F.filter("edges", lambda e: e["to"] == i)
        options = F.transform(ending, edge)
        single = F.exists(ending, lambda e: e["from"] == i - 1)
        bare = F.array(F.struct((F.get(best, i - 1)["score"] + F.lit(least)).alias("score"), F.lit(1).alias("size"), (i - 1).alias("from")))
        top = F.array_max(F.when(single, options).otherwise(F.concat(options, bare)))
        return F.concat(best, F.array(F.struct(top["score"].alias("score"), F.concat(F.get(best, top["from"])["bounds"], F.array(i)).alias("bounds"))))

    return F.aggregate(F.sequence(F.lit(1), F.length("unit")), start, step, lambda best: _ids_between(F.element_at(best, -1)["bounds"], table))


def encode_units(units: DataFrame, table: PieceTable, longest: int = LONGEST, parts: int | None = None) -> DataFrame:
    """``units`` (unit and what else it has) with their ids; the units are different and not empty."""
    keys = units.columns
    if table.kind == "unigram":
        return lattice(units, table, parts).select(*keys, fold_viterbi(table).alias("ids"))
    short, rest = units.where(F.length("unit") <= longest), units.where(F.length("unit") > longest)

    def run(batches):
        for batch in batches:
            ids = [list(table.encode_unit(u.as_py())) for u in batch.column("unit")]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ids, pa.list_(pa.int32()))], names=[*keys, "ids"])

    schema = ", ".join(f"{c} {units.schema[c].dataType.simpleString()}" for c in keys)
    return lattice(short, table, parts).select(*keys, fold_merges(table).alias("ids")).union(rest.mapInArrow(run, f"{schema}, ids array<int>"))


def _place(unit: Column, buckets: Column | int) -> Column:
    return F.pmod(F.xxhash64(unit), buckets if isinstance(buckets, Column) else F.lit(buckets)).cast("int")


def _found(maps: Column, unit: Column) -> Column:
    """The ids of ``unit`` in an array of maps by hash, or null."""
    return F.try_element_at(F.get(maps, _place(unit, F.size(maps))), unit)


def _maps_of(entries: Column) -> Column:
    """An array of maps by hash from an array of different (unit, ids); lookups and building cost the root of its size an entry."""
    some = lambda m: F.transform(F.sequence(F.lit(0), m - 1), lambda i: F.map_from_entries(F.filter(entries, lambda e: _place(e["unit"], m) == i)))
    return bound(F.ceil(F.sqrt(F.size(entries))).cast("int"), some)


def dictionary(encoded: DataFrame, n_units: int) -> Column:
    """The rows (unit, ids) as an array of maps by hash, about three units each, to be read through a scalar subquery."""
    buckets = max(1, n_units // 3)
    maps = encoded.groupBy(_place(F.col("unit"), buckets).alias("at")).agg(F.map_from_entries(F.collect_list(F.struct("unit", "ids"))).alias("m"))
    every = encoded.sparkSession.range(buckets).join(maps, F.col("id") == F.col("at"), "left")
    empty = F.map_from_entries(F.array().cast("array<struct<unit:string,ids:array<int>>>"))
    ordered = F.array_sort(F.collect_list(F.struct("id", F.coalesce("m", empty).alias("m"))), lambda x, y: (x["id"] - y["id"]).cast("int"))
    return every.agg(F.transform(ordered, lambda x: x["m"]).alias("maps")).scalar()


def _frequent(counts: DataFrame, most: int) -> Column:
    """Tells the units whose count reaches the least one that leaves at most ``most`` of them; at the level below, a hashed share fills up.

    The cut is found from the number of units by count, so nothing is sorted.
    """
    top = 100_000
    held = 0
    for row in counts.groupBy(F.least("n", F.lit(top)).alias("n")).agg(F.count(F.lit(1)).alias("units")).orderBy(F.desc("n")).collect():
        if held + row.units > most:
            share = int((most - held) / row.units * 900)
            return (F.col("n") > row.n) | ((F.least("n", F.lit(top)) == row.n) & (F.pmod(F.xxhash64("unit", F.lit(1)), F.lit(1000)) < share))
        held += row.units
    return F.lit(True)


def encode(documents: DataFrame, table: PieceTable, most: int = DICTIONARY) -> DataFrame:
    """(doc_id, ids, n_ids, roundtrip) of each row of ``documents`` (doc_id, text).

    ``roundtrip`` tells whether decoding gives the text again, a literal space mark counting as a space. A null or
    empty text has no ids, an empty table no rows. Repeated rows are encoded each. Of paths or merges that tie,
    the longer last piece or the leftmost merge wins. A text is one row from end to end, however long.
    """
    counts = Stored(unit_counts(documents, table), "piece-counts")
    parts = 8 + counts.df.count() // PART
    encoded = Stored(encode_units(counts.df, table, parts=parts), "piece-units")
    counts.drop()
    release(documents.sparkSession)
    often = _frequent(encoded.df, most)
    known = dictionary(encoded.df.where(often).select("unit", "ids"), encoded.df.where(often).count())
    rare = encoded.df.where(~often).select("unit", "ids")
    # A subquery may not stand inside a higher-order function, so it is a column of its own that one such function reads
    # once: the optimiser puts it there, and no row carries it.
    texts = documents.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    units = units_of(F.col("text"), table)
    own = None
    if rare.limit(1).count():
        # Texts of one hash share their units' ids, which does no harm. A rare unit has few texts, so none is hot.
        lacking = bound(F.array("known"), lambda d: F.array_distinct(F.filter(units, lambda u: _found(d[0], u).isNull())))
        wanted = texts.select(F.xxhash64("text").alias("key"), "text", known.alias("known")).select("key", lacking.alias("units"))
        wanted = wanted.select("key", F.explode_outer("units").alias("unit")).where("unit is not null").groupBy("unit").agg(F.collect_set("key").alias("keys"))
        own = wanted.join(shuffled(rare), "unit").select(F.explode("keys").alias("key"), "unit", "ids").groupBy("key").agg(F.collect_set(F.struct("unit", "ids")).alias("entries"))
        texts = texts.withColumn("key", F.xxhash64("text")).join(own.select("key", _maps_of(F.col("entries")).alias("own")), "key", "left").drop("key")
    of_unit = lambda d, u: _found(d[0], u) if own is None else F.coalesce(_found(d[0], u), _found(F.col("own"), u))
    ids = bound(F.array("known"), lambda d: F.flatten(F.transform(units, lambda u: of_unit(d, u))))
    rows = texts.withColumn("known", known).select("doc_id", "text", ids.alias("ids"))
    spelled = documents.sparkSession.createDataFrame([([b.hex().upper() for b in table.spelled],)], "spelled array<string>").scalar()
    raw = bound(F.array("spelled"), lambda w: F.array_join(F.transform("ids", lambda i: F.get(w[0], i)), ""))
    marked = F.hex(F.encode(F.concat(F.lit(" "), F.replace("text", F.lit(MARK), F.lit(" "))), "UTF-8"))
    rows = rows.select("doc_id", "text", "ids", spelled.alias("spelled")).select("doc_id", "ids", F.when(F.col("text") == "", F.size("ids") == 0).otherwise(raw == marked).alias("roundtrip"))
    return rows.select("doc_id", "ids", F.size("ids").cast("long").alias("n_ids"), "roundtrip")


def decode(encoded: DataFrame, table: PieceTable) -> DataFrame:
    """(doc_id, text) of rows (doc_id, ids); null ids give a null text."""

    def run(batches):
        for batch in batches:
            texts = [None if x.as_py() is None else table.decode(x.as_py()) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    kind = encoded.schema["doc_id"].dataType.simpleString()
    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {kind}, text string")


def op7_sentencepiece(spark: SparkSession, sf_dir: str, model: str = MODEL) -> DataFrame:
    return encode(spark.read.parquet(f"{sf_dir}/documents.parquet"), PieceTable.load(model))
