"""Near duplicates: ProbMinHash signatures, banding, and verification by exact probability Jaccard similarity.

A document is the set of its five-word shingles, each weighted 1 + ln(times it occurs). For a signature each shingle
runs a Poisson process whose rate is its weight: arrival times are sums of exponentials divided by the weight, each
arrival hits one random register, and a register keeps the shingle that hit it first. A process stops once its
next arrival is later than every register's first. Two signatures agree in a register with the probability
Jaccard similarity of the weighted sets. Bands, screen and verification go by this one measure; where no shingle
repeats, it is the Jaccard similarity of the sets.

Equal word sequences are one node from the start. A bucket never lists its pairs: members are held against few
centres, registers screen a proposal, and the exact similarity on whole weighted sets verifies it. Verified links
make components. Buckets that span several of them get further centres in rounds while these bring many links.
Small buckets propose each pair. What large ones leave divided is joined by prefixes of the weighted sets,
which misses no pair over the threshold, and a bucket of unlike texts falls apart in it instead of being squared.

What moves: band keys of different texts (40 integers each) and, for texts with a surviving proposal
only, their weighted shingles. No bucket, class or list of links is gathered into one task or the driver.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Stored, broadcast_if_small, mix64, release, shuffled, slices, store

SHINGLE, SIMILARITY = 5, 0.8
BANDS, ROWS = 40, 6
SCREEN = 0.62
#: Largest bucket that proposes all pairs between its components; frequent shingles that are told from rare ones.
SMALL, MOST_KNOWN = 8, 50_000
#: Links of a round, over the nodes still left, from which another round of centres follows.
LEAST_FOUND = 0.05
#: Bytes of text sketched at once; rows that may be broadcast.
SLICE, MOST_SENT = 500_000, 500_000


class WordHashes(dict):
    """64-bit hashes of words, kept for words met again."""

    MOST = 100_000

    def __missing__(self, word: str) -> int:
        from xxhash import xxh64_intdigest

        if len(self) > self.MOST:
            self.clear()
        h = self[word] = xxh64_intdigest(word.encode("utf-8", "surrogatepass"))
        return h


def shingles(words: list[str], hashes: WordHashes) -> np.ndarray:
    """A 64-bit hash at each five-word window; of a shorter text, one of all its words; none without words."""
    if not words:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    size = min(SHINGLE, len(w))
    n = len(w) - size + 1
    out = np.full(n, np.uint64(size), np.uint64)
    for j in range(size):
        out = mix64(out + w[j : n + j])
    return out


def weighted_shingles(words: list[str], hashes: WordHashes) -> tuple[np.ndarray, np.ndarray]:
    """The different shingle hashes in order, and the weight of each."""
    found, times = np.unique(shingles(words, hashes), return_counts=True)
    return found, 1.0 + np.log(times)


def _uniform(x: np.ndarray) -> np.ndarray:
    return ((x >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53


def signatures(elements: np.ndarray, weights: np.ndarray, owner: np.ndarray, n: int, registers: int) -> np.ndarray:
    """ProbMinHash of ``n`` documents at once: (n, registers) of element hashes; zeros for a document without elements.

    ``owner`` tells each element's document. In round r all processes still alive make their r-th arrival.
    """
    first = np.full(n * registers, np.inf)
    winner = np.zeros(n * registers, np.uint64)
    alive, when = np.arange(len(elements)), np.zeros(len(elements))
    step = np.uint64(0)
    while len(alive):
        step += np.uint64(1)
        with np.errstate(over="ignore"):
            draw = mix64(elements[alive] + step * np.uint64(0x9E3779B97F4A7C15))
        when = when - np.log(_uniform(draw)) / weights[alive]
        slot = owner[alive] * registers + (mix64(draw) % np.uint64(registers)).astype(np.int64)
        np.minimum.at(first, slot, when)
        won = first[slot] == when
        winner[slot[won]] = elements[alive][won]
        latest = first.reshape(n, registers).max(1)
        keep = when < latest[owner[alive]]
        alive, when = alive[keep], when[keep]
    return winner.reshape(n, registers)


def sketch(documents: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(doc_id, digest, n_words, text_key, bands, low) of each row of ``documents`` (doc_id, text).

    ``digest`` is the SHA-256 of the text and, with doc_id, tells rows apart; ``text_key`` is 128 bits of the word
    sequence, ``bands`` one key a band, ``low`` one byte a register. Documents without words have no band keys.
    """
    registers = bands * rows

    def run(batches):
        import hashlib

        hashes = WordHashes()
        for batch in batches:
            texts = batch.column(2)
            sizes = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
            for a, b in slices(np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)]), SLICE):
                keys, counts, elements, weights, owner = [], [], [], [], []
                for i in range(a, b):
                    words = (texts[i].as_py() or "").split()
                    found, w = weighted_shingles(words, hashes)
                    keys.append(hashlib.blake2b(" ".join(words).encode("utf-8", "surrogatepass"), digest_size=16).digest())
                    counts.append(len(words))
                    elements.append(found)
                    weights.append(w)
                    owner.append(np.full(len(found), i - a, np.int64))
                signed = signatures(np.concatenate(elements), np.concatenate(weights), np.concatenate(owner), b - a, registers)
                banded = signed.reshape(b - a, bands, rows)
                key = np.zeros((b - a, bands), np.uint64)
                for r in range(rows):
                    key = mix64(key * np.uint64(31) + banded[:, :, r] + np.uint64(1))
                key = mix64(key + np.arange(bands, dtype=np.uint64))
                low = (mix64(signed) & np.uint64(0xFF)).astype(np.uint8)
                wordless = pa.array(np.array(counts) == 0)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(b - a + 1, dtype=np.int32) * bands), pa.array(key.astype(np.int64).ravel()), mask=wordless)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), batch.column(1).slice(a, b - a), pa.array(counts, pa.int64()), pa.array(keys, pa.binary()), lists, pa.array([x.tobytes() for x in low], pa.binary())],
                    names=["doc_id", "digest", "n_words", "text_key", "bands", "low"],
                )

    kind = documents.schema["doc_id"].dataType.simpleString()
    return documents.select("doc_id", digest_of(F.col("text")).alias("digest"), "text").mapInArrow(
        run, f"doc_id {kind}, digest binary, n_words long, text_key binary, bands array<long>, low binary"
    )


def digest_of(text: Column) -> Column:
    return F.unhex(F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256))


def shingle_sets(texts: DataFrame) -> DataFrame:
    """(node, shingles, weights) of rows (node, text): sorted different shingle hashes, and their weights, as little-endian bytes."""

    def run(batches):
        hashes = WordHashes()
        for batch in batches:
            for a in range(0, batch.num_rows, 500):
                part = batch.slice(a, 500)
                out = [weighted_shingles((t.as_py() or "").split(), hashes) for t in part.column(1)]
                columns = [part.column(0), pa.array([e.astype("<u8").tobytes() for e, _ in out], pa.binary()), pa.array([w.astype("<f4").tobytes() for _, w in out], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["node", "shingles", "weights"])

    return texts.mapInArrow(run, "node long, shingles binary, weights binary")


def probability_jaccard(xe: np.ndarray, xw: np.ndarray, ye: np.ndarray, yw: np.ndarray) -> float:
    """Exact probability Jaccard similarity of two weighted sets with sorted elements: how often their signatures agree.

    An element i of both counts 1 / sum over j of max(x_j / x_i, y_j / y_i). The larger side is told by the
    ratio y_j / x_j, so after sorting by it every sum is a prefix of x and a rest of y.
    """
    _, i, j = np.intersect1d(xe, ye, assume_unique=True, return_indices=True)
    if not len(i):
        return 0.0
    xw, yw = xw.astype(np.float64), yw.astype(np.float64)
    x, y = xw[i], yw[j]
    ratio = y / x
    order = np.argsort(ratio, kind="stable")
    x, y, ratio = x[order], y[order], ratio[order]
    upto = np.searchsorted(ratio, ratio, side="right")
    before = np.concatenate([[0.0], np.cumsum(x)])[upto] + xw.sum() - x.sum()
    behind = yw.sum() - np.concatenate([[0.0], np.cumsum(y)])[upto]
    return float((1.0 / (before / x + behind / y)).sum())


def _similarity_of(pairs: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            xe, xw, ye, yw = (batch.column(c) for c in (4, 5, 6, 7))
            values = []
            for k in range(batch.num_rows):
                e, f = np.frombuffer(xe[k].as_py(), "<u8"), np.frombuffer(ye[k].as_py(), "<u8")
                values.append(probability_jaccard(e, np.frombuffer(xw[k].as_py(), "<f4"), f, np.frombuffer(yw[k].as_py(), "<f4")))
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(values, pa.float64())], names=["a", "b", "la", "lb", "similarity"])

    return pairs.select("a", "b", "la", "lb", "ea", "wa", "eb", "wb").mapInArrow(run, "a long, b long, la long, lb long, similarity double")


def _agreement(x: str, y: str, registers: int) -> Column:
    """Share of equal registers, of which one byte each is compared."""
    at = F.sequence(F.lit(1), F.lit(registers))
    return F.aggregate(at, F.lit(0), lambda n, i: n + (F.substring(F.col(x), i, F.lit(1)) == F.substring(F.col(y), i, F.lit(1))).cast("int")) / F.lit(float(registers))


class _Scratch:
    """Stored intermediates; ``drop`` deletes all that are left."""

    def __init__(self):
        self.held: list[Stored] = []

    def __call__(self, df: DataFrame, tag: str) -> DataFrame:
        self.held.append(Stored(df, tag))
        return self.held[-1].df

    def drop(self) -> None:
        for old in self.held:
            old.drop()
        self.held = []


def components(kept: _Scratch, links: DataFrame) -> DataFrame:
    """(node, label) for the nodes with a link (a, b): the least node of each connected component.

    Rounds of hooking every label to the least label next to it, followed by one pointer jump; the rounds
    grow with the logarithm of a component's diameter in practice. Only a count reaches the driver.
    """
    both = kept(links.select("a", "b").union(links.select(F.col("b"), F.col("a"))).distinct(), "near-links")
    state = Stored(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("label")), "near-labels")
    while True:
        seen = both.join(state.df, both["b"] == state.df["node"]).groupBy("a").agg(F.min("label").alias("near"))
        hooked = state.df.join(seen, state.df["node"] == seen["a"], "left").select("node", "label", F.least("label", F.coalesce("near", "label")).alias("to"))
        # A label's own new target carries all its nodes along.
        lower = hooked.groupBy(F.col("label").alias("root")).agg(F.min("to").alias("low"))
        moved = hooked.join(lower, hooked["label"] == lower["root"]).select("node", F.col("label").alias("was"), F.least("to", "low").alias("label"))
        new = Stored(moved, "near-labels")
        changed = new.df.where("was <> label").limit(1).count()
        state.drop()
        state = new
        if not changed:
            kept.held.append(state)
            return state.df.select("node", "label")


class _Linker:
    """Proposes, verifies and joins up, in rounds, over buckets of nodes that may be alike.

    ``labels`` gives each node of a shared bucket its component so far, ``links`` the verified pairs, ``tried`` the
    pairs that were verified, alike or not.
    """

    def __init__(self, kept: _Scratch, documents: DataFrame, reps: DataFrame, members: DataFrame, similarity: float, registers: int):
        self.kept, self.documents, self.reps, self.similarity, self.registers = kept, documents, reps, similarity, registers
        self.labels = kept(members.select("node").distinct().select("node", F.col("node").alias("label")), "near-labels")
        self.sets = self.links = self.tried = None

    def divided(self, members: DataFrame) -> DataFrame:
        """Stored rows (key, node, label, n) of the buckets that span several components."""
        placed = members.join(self.labels, "node")
        split = placed.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("label").alias("l"), F.max("label").alias("m")).where("l < m").select("key", "n")
        return shuffled(self.kept(placed.join(split, "key").select("key", "node", "label", "n"), "near-divided"), MOST_SENT)

    def read(self, wanted: DataFrame, most: int) -> None:
        """Adds the shingles of the nodes ``wanted``, ``most`` at most, to ``sets``."""
        if self.sets is not None:
            wanted = wanted.join(self.sets.select("node"), "node", "left_anti")
        wanted = broadcast_if_small(wanted.join(self.reps.select("node", "digest"), "node"), most, MOST_SENT)
        texts = self.documents.join(wanted, digest_of(self.documents["text"]) == wanted["digest"]).select("node", "text").dropDuplicates(["node"])
        new = self.kept(shingle_sets(texts), "near-sets")
        self.sets = new if self.sets is None else self.sets.union(new)

    def verify(self, proposals: DataFrame) -> int:
        """Takes proposals (a, b, la, lb), a < b, and returns how many links they gave, each between two components."""
        kept, registers = self.kept, self.registers
        lows = self.reps.select("node", "low")
        p = proposals.distinct()
        p = p.join(lows.select(F.col("node").alias("a"), F.col("low").alias("x")), "a").join(lows.select(F.col("node").alias("b"), F.col("low").alias("y")), "b")
        # The screen lies seven standard errors under the threshold.
        p = p.where(_agreement("x", "y", registers) >= SCREEN * self.similarity / SIMILARITY).select("a", "b", "la", "lb")
        if self.tried is not None:
            p = p.join(self.tried, ["a", "b"], "left_anti")
        screened = kept(p, "near-screened")
        if not (n := screened.count()):
            return 0
        self.read(screened.select(F.col("a").alias("node")).union(screened.select("b")).distinct(), 2 * n)
        left, right = (self.sets.select(F.col("node").alias(s), F.col("shingles").alias(f"e{s}"), F.col("weights").alias(f"w{s}")) for s in "ab")
        judged = kept(_similarity_of(screened.join(left, "a").join(right, "b")).select("a", "b", "la", "lb", (F.col("similarity") >= self.similarity).alias("alike")), "near-verified")
        pairs = judged.select("a", "b")
        self.tried = pairs if self.tried is None else self.tried.union(pairs)
        found = judged.where("alike")
        if not (count := found.count()):
            return 0
        links = found.select("a", "b")
        self.links = links if self.links is None else self.links.union(links)
        # Only labels are joined up; nodes follow their label.
        joined = components(kept, found.select(F.col("la").alias("a"), F.col("lb").alias("b"))).select(F.col("node").alias("was"), F.col("label").alias("now"))
        self.labels = kept(self.labels.join(joined, self.labels["label"] == joined["was"], "left").select("node", F.coalesce("now", "label").alias("label")), "near-labels")
        return count

    def first(self, members: DataFrame) -> None:
        """Links every member to the least and the greatest one of its bucket."""
        ends = members.groupBy("key").agg(F.min("node").alias("p"), F.max("node").alias("q"))
        rows = members.join(ends, "key").select("node", F.explode(F.array("p", "q")).alias("centre")).where("node <> centre")
        a, b = F.least("node", "centre"), F.greatest("node", "centre")
        self.verify(rows.select(a.alias("a"), b.alias("b"), a.alias("la"), b.alias("lb")))

    def rest(self, members: DataFrame) -> None:
        """Works on the buckets that are still divided, until a round gives few links or none.

        Those of at most ``SMALL`` members propose each pair between components. Larger ones get two new centres a
        round, which all members of other components are held against: of those members that were no centre yet, the
        one with most links so far (in a group of copies of one text, that text) and one by hash. What
        these rounds leave divided goes to ``exact``.
        """
        rows = self.divided(members)
        proposals = _between(rows.where(F.col("n") <= SMALL))
        known = None
        while True:
            large = rows.where(F.col("n") > SMALL)
            free = large if known is None else large.join(known, ["key", "node"], "left_anti")
            if self.links is None:
                free = free.withColumn("degree", F.lit(0))
            else:
                degree = self.links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("degree"))
                free = free.join(degree, "node", "left").withColumn("degree", F.coalesce("degree", F.lit(0)))
            order = F.xxhash64("key", "node")
            own = F.struct("node", "label")
            picked = free.groupBy("key").agg(F.max_by(own, F.struct("degree", order)).alias("p"), F.max_by(own, order).alias("q"))
            centres = self.kept(picked.select("key", F.explode(F.array_distinct(F.array("p", "q"))).alias("c")).select("key", F.col("c.node").alias("node"), F.col("c.label").alias("to")), "near-centres")
            known = centres.select("key", "node") if known is None else known.union(centres.select("key", "node"))
            pairs = large.join(centres.select("key", F.col("node").alias("centre"), "to"), "key").where("label <> to")
            a_first = F.col("node") < F.col("centre")
            pairs = pairs.select(
                F.least("node", "centre").alias("a"), F.greatest("node", "centre").alias("b"),
                F.when(a_first, F.col("label")).otherwise(F.col("to")).alias("la"), F.when(a_first, F.col("to")).otherwise(F.col("label")).alias("lb"),
            )
            found = self.verify(pairs if proposals is None else proposals.union(pairs))
            proposals = None
            rows = self.divided(members)
            left = rows.where(F.col("n") > SMALL).select("node", "label").distinct()
            if found <= left.count() * LEAST_FOUND:
                return self.exact(left)

    def exact(self, nodes: DataFrame) -> None:
        """Every pair between components of ``nodes`` (node, label) that can be alike, by prefixes instead of buckets or centres.

        A shared element adds at most the smaller of its shares of both sides' weight to the similarity. So alike sets share
        ``similarity`` of the weight of either, and the first element that they share, in any order common to all, stands
        before the last ``similarity`` of the weight of both. What stands before it on either side is not shared: with the shares
        p and q of that, the similarity is at most 1 / (1 + p / (1 - p) + q / (1 - q)). Nor can more elements be shared than
        either side has from there on, and each of the others weighs at least 1, which raises p and q. Frequent elements come
        last. A row that cannot be alike to any of its element's, by the extremes of these, meets none. Of the
        others, those outside the element's largest component are held against all members of other components, each pair from one side.
        """
        nodes = self.kept(nodes, "near-left")
        if not (n := nodes.count()):
            return
        self.read(nodes.select("node"), n)
        sets = self.sets.join(nodes, "node").select("node", "label", "shingles", "weights")
        rows = shuffled(self.kept(_prefixes(sets, self.similarity, _frequent(sets)), "near-prefixes"), MOST_SENT)
        extremes = F.min("before").alias("before"), F.max("weight").alias("weight"), F.min("size").alias("size"), F.max("rest").alias("rest")
        of = rows.groupBy("element", "label").agg(F.count(F.lit(1)).alias("n"), *extremes)
        large = of.groupBy("element").agg(F.max_by("label", F.struct("n", "label")).alias("most"), F.count(F.lit(1)).alias("labels"), *extremes).where("labels > 1")
        large = large.select("element", "most", F.struct("before", "weight", "size", "rest").alias("best"))
        shared = rows.select("element", "node", "label", F.struct("before", "weight", "size", "rest").alias("at")).join(large, "element")
        shared = shuffled(self.kept(shared.where(_may_be_alike(F.col("at"), F.col("best"), self.similarity)).drop("best"), "near-shared"), MOST_SENT)
        x = shared.where("label <> most").select("element", F.col("node").alias("x"), F.col("label").alias("lx"), F.col("at").alias("atx"))
        y = shared.select("element", F.col("node").alias("y"), F.col("label").alias("ly"), F.col("at").alias("aty"), (F.col("label") == F.col("most")).alias("inner"))
        pairs = x.join(y, "element").where("lx <> ly and (inner or x < y)").where(_may_be_alike(F.col("atx"), F.col("aty"), self.similarity))
        x_first = F.col("x") < F.col("y")
        self.verify(pairs.select(
            F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"),
            F.when(x_first, F.col("lx")).otherwise(F.col("ly")).alias("la"), F.when(x_first, F.col("ly")).otherwise(F.col("lx")).alias("lb"),
        ))


def _frequent(sets: DataFrame) -> dict[int, int]:
    """How often elements occur that a task met in several sets, the ``MOST_KNOWN`` most frequent ones; it orders elements and decides nothing else."""

    def run(batches):
        for batch in batches:
            found = [np.frombuffer(x.as_py(), "<i8") for x in batch.column(0)]
            element, n = np.unique(np.concatenate(found), return_counts=True) if found else (np.zeros(0, np.int64),) * 2
            yield pa.RecordBatch.from_arrays([pa.array(element[n > 1]), pa.array(n[n > 1].astype(np.int64))], names=["element", "n"])

    counts = sets.select("shingles").mapInArrow(run, "element long, n long").groupBy("element").agg(F.sum("n").alias("n"))
    return {r.element: r.n for r in counts.orderBy(F.desc("n"), "element").limit(MOST_KNOWN).collect()}


def _prefixes(sets: DataFrame, similarity: float, frequent: dict[int, int]) -> DataFrame:
    """(node, label, element, before, weight, size, rest): the elements of each set before its last ``similarity`` of weight, rare ones first.

    ``before`` is the weight before the element, ``weight`` that of the set, ``size`` its elements, ``rest`` those from this one on.
    """
    known = np.array(sorted(frequent), np.int64)
    often = np.array([frequent[x] for x in known.tolist()], np.int64)
    names = ["node", "label", "element", "before", "weight", "size", "rest"]

    def run(batches):
        for batch in batches:
            columns = [[] for _ in names]
            for node, label, e, w in zip(*(c.to_pylist() for c in batch.columns)):
                e, w = np.frombuffer(e, "<i8"), np.frombuffer(w, "<f4").astype(np.float64)
                n = np.zeros(len(e), np.int64)
                if len(known):
                    at = np.minimum(np.searchsorted(known, e), len(known) - 1)
                    n = np.where(known[at] == e, often[at], 0)
                order = np.lexsort((e, n))
                e, w = e[order], w[order]
                before, weight = np.cumsum(w) - w, w.sum()
                k = int((before / weight <= 1 - similarity + 1e-6).sum())
                for column, x in zip(columns, (np.full(k, node), np.full(k, label), e[:k], before[:k], np.full(k, weight), np.full(k, len(e)), len(e) - np.arange(k))):
                    column.append(x)
            if columns[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(np.float64 if c is columns[3] or c is columns[4] else np.int64)) for c in columns], names=names)

    return sets.mapInArrow(run, "node long, label long, element long, before double, weight double, size long, rest long")


def _may_be_alike(x: Column, y: Column, similarity: float) -> Column:
    """Whether sets whose first shared element stands at ``x`` and ``y`` (before, weight, size, rest) can reach ``similarity``."""
    shared = F.least(x["rest"], y["rest"])
    p, q = (F.greatest(s["before"], (s["size"] - shared).cast("double")) for s in (x, y))
    return p / (x["weight"] - p) + q / (y["weight"] - q) <= 1 / similarity - 1 + 1e-5


def _between(few: DataFrame) -> DataFrame:
    """Pairs (a, b, la, lb) between components, of buckets of a bounded size."""
    x, y = (few.select("key", F.col("node").alias(s), F.col("label").alias(f"l{s}")) for s in "ab")
    return x.join(y, "key").where("a < b and la <> lb").select("a", "b", "la", "lb")


def _salted(many: DataFrame, few: DataFrame, key: str, spread: Column, salts: int = 16) -> DataFrame:
    """``many`` left-joined to ``few`` (one row a key) with a hot key's rows spread over ``salts`` parts."""
    few = few.withColumn("_salt", F.explode(F.array(*[F.lit(i) for i in range(salts)])))
    return many.withColumn("_salt", F.pmod(F.xxhash64(spread), F.lit(salts)).cast("int")).join(shuffled(few), [key, "_salt"], "left").drop("_salt")


def near_duplicates(documents: DataFrame, similarity: float = SIMILARITY, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """One row for each row of ``documents`` (doc_id, text): doc_id, class_id, class_size, kept, n_texts, digest.

    Documents are alike when the probability Jaccard similarity of their weighted five-word shingles is at least
    ``similarity``; a class is a connected component of verified links, named after its least doc_id. Rows are told
    apart by doc_id and text (``digest``), and one of a class is kept: that of the least doc_id, of several with
    that id the one of least digest. Rows equal in both are one document: they stay or go together. Equal word
    sequences are alike whatever they are, except those without words, which stand alone. ``n_texts`` is the
    number of different word sequences in the class. A null text has no words; a null doc_id stands alone and is kept.
    """
    kept = _Scratch()
    known = documents.select("doc_id", "text").where("doc_id is not null")
    base = kept(sketch(known, bands, rows).withColumn("row", F.monotonically_increasing_id()), "near-sketch")
    worded = base.where("n_words > 0")
    # Equal word sequences become one node, numbered by a row that has it.
    reps = worded.groupBy("text_key").agg(
        F.min(F.struct("row", "bands", "low", "digest")).alias("m"), F.count(F.lit(1)).alias("n_rows"), F.min(F.struct("doc_id", "digest")).alias("least")
    )
    reps = kept(reps.select("text_key", F.col("m.row").alias("node"), F.col("m.bands").alias("bands"), F.col("m.low").alias("low"), F.col("m.digest").alias("digest"), "n_rows", "least"), "near-reps")
    keyed = reps.select("node", F.explode("bands").alias("key"))
    shared = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key")
    members = shuffled(kept(shuffled(keyed).join(shared, "key").select("key", "node"), "near-buckets"), MOST_SENT)
    linker = _Linker(kept, known, reps, members, similarity, bands * rows)
    linker.first(members)
    release(documents.sparkSession)
    linker.rest(members)
    release(documents.sparkSession)
    # What a class is: summed over its texts, looked up by texts that share a class or have several rows.
    of_node = reps.select("text_key", "node", "n_rows", "least").join(linker.labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    of_node = kept(of_node, "near-nodes")
    classes = of_node.groupBy("label").agg(F.sum("n_rows").alias("class_size"), F.count(F.lit(1)).alias("n_texts"), F.min("least").alias("first")).where("class_size > 1")
    of_text = _salted(of_node.select("text_key", "node", "label"), classes, "label", F.col("node")).where("class_size is not null").select("text_key", "class_size", "n_texts", "first")
    out = _salted(worded.select("doc_id", "digest", "text_key", "row"), kept(of_text, "near-texts"), "text_key", F.col("row"))
    alone = F.col("class_size").isNull()
    out = out.select(
        "doc_id", F.when(alone, F.col("doc_id")).otherwise(F.col("first.doc_id")).alias("class_id"), F.coalesce("class_size", F.lit(1)).cast("long").alias("class_size"),
        F.when(alone, F.lit(True)).otherwise((F.col("doc_id") == F.col("first.doc_id")) & (F.col("digest") == F.col("first.digest"))).alias("kept"),
        F.coalesce("n_texts", F.lit(1)).cast("long").alias("n_texts"), "digest",
    )
    rest = base.where("n_words = 0").select("doc_id", "digest").union(documents.where("doc_id is null").select("doc_id", digest_of(F.col("text"))))
    one = F.lit(1).cast("long")
    out = store(out.union(rest.select("doc_id", F.col("doc_id"), one, F.lit(True), one, "digest")), "near-result")
    kept.drop()
    return out


def one_of_each(documents: DataFrame, most_rows: int = MOST_SENT) -> DataFrame:
    """``documents`` with all its columns, one document of each class. Dropped rows are broadcast only up to ``most_rows``."""
    found = near_duplicates(documents)
    gone = found.where(~F.col("kept")).select(F.col("doc_id").alias("gone_id"), F.col("digest").alias("gone_digest")).distinct()
    gone = broadcast_if_small(gone, gone.count(), most_rows)
    return documents.join(gone, (documents["doc_id"] == gone["gone_id"]) & (digest_of(documents["text"]) == gone["gone_digest"]), "left_anti")


def op5_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("digest")
