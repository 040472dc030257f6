"""Language identification by prediction by partial matching (PPM).

One variable-order byte context tree per language is counted on a bounded sample. Where a context of
order k has been followed by a byte c times out of n, with d different followers, that byte costs
-log2(c / (n + d)) bits; a byte not seen there costs the escape -log2(d / (n + d)) and is then coded in
the context one byte shorter, down to a uniform code over 256 values. Statistics are frozen after
training, so the exact code length of a text is a sum over its positions of a number that depends on
the last ``order`` + 1 bytes alone. Those numbers are tabulated once for every context and symbol that
any language has seen; the rest follow the escapes. The language with the shortest code wins.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import id_bucket, slices, text_bytes, unit_hash

ORDER = 4
UNKNOWN = "und"


class GramTable:
    """Positions of 64-bit keys by direct addressing; keys that lose a slot go to the next, smaller level."""

    def __init__(self, keys: np.ndarray):
        self.levels = []
        left = np.arange(len(keys), dtype=np.int32)
        while len(left):
            bits = max(6, int(np.ceil(np.log2(len(left)))) + 2)
            slot = self.slots(keys[left], bits, len(self.levels))
            slot_keys, slot_rows = np.full(1 << bits, np.uint64(2**64 - 1)), np.full(1 << bits, -1, np.int32)
            slot_keys[slot], slot_rows[slot] = keys[left], left
            self.levels.append((bits, slot_keys, slot_rows))
            left = left[slot_rows[slot] != left]

    @staticmethod
    def slots(keys: np.ndarray, bits: int, level: int) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((keys * np.uint64(0x9E3779B97F4A7C15 + 2 * level)) >> np.uint64(64 - bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each key, -1 where it is not there."""
        out, at, rest = None, None, keys
        for level, (bits, slot_keys, slot_rows) in enumerate(self.levels):
            slot = self.slots(rest, bits, level)
            rows = np.where(slot_keys[slot] == rest, slot_rows[slot], np.int32(-1))
            if out is None:
                out, at = rows, np.flatnonzero(rows < 0)
            else:
                out[at] = rows
                at = at[rows < 0]
            rest = keys[at]
            if not len(rest):
                break
        return out if out is not None else np.full(len(keys), -1, np.int32)


def packed(flat: np.ndarray, offsets: np.ndarray, order: int) -> np.ndarray:
    """At each byte, it and the ``order`` bytes before it in the same document, as one integer; zeros before the start."""
    key = flat.astype(np.uint64)
    out = key.copy()
    for j in range(1, order + 1):
        out[j:] |= key[:-j] << np.uint64(8 * j)
    starts, lengths = offsets[:-1], np.diff(offsets)
    for j in range(order):
        out[starts[lengths > j] + j] &= np.uint64((1 << (8 * (j + 1))) - 1)
    return out


@dataclass
class PpmModel:
    languages: list[str]
    order: int
    grams: list[GramTable] = field(default_factory=list)
    bits: list[np.ndarray] = field(default_factory=list)  # by order: (keys, languages)
    contexts: list[GramTable] = field(default_factory=list)
    escapes: list[np.ndarray] = field(default_factory=list)

    @classmethod
    def train(cls, samples: dict[str, list[bytes]], order: int = ORDER) -> PpmModel:
        model = cls(sorted(samples), order)
        if not samples:
            return model
        keys = []
        for language in model.languages:
            texts = samples[language]
            offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
            keys.append(packed(np.frombuffer(b"".join(texts), np.uint8), offsets, order))
        below = None
        for k in range(order + 1):
            mask = np.uint64((1 << (8 * (k + 1))) - 1)
            counted = [np.unique(x & mask, return_counts=True) for x in keys]
            union = np.arange(256, dtype=np.uint64) if k == 0 else np.unique(np.concatenate([c[0] for c in counted]))
            seen_contexts = np.unique(union >> np.uint64(8))
            if below is None:
                cost = np.full((256, len(keys)), 8.0)
            else:
                rows = below.find(union & np.uint64((1 << (8 * k)) - 1))
                cost = model.bits[-1][rows].astype(np.float64)
            escape = np.zeros((len(seen_contexts), len(keys)))
            for column, (grams, counts) in enumerate(counted):
                if not len(grams):
                    continue
                contexts, first, followers = np.unique(grams >> np.uint64(8), return_index=True, return_counts=True)
                total = np.add.reduceat(counts, first) + followers
                escape[np.searchsorted(seen_contexts, contexts), column] = np.log2(total) - np.log2(followers)
                cost[:, column] += escape[np.searchsorted(seen_contexts, union >> np.uint64(8)), column]
                rows = np.searchsorted(union, grams)
                cost[rows, column] = np.log2(np.repeat(total, followers)) - np.log2(counts)
            model.grams.append(below := GramTable(union))
            model.bits.append(cost.astype(np.float32))
            model.contexts.append(GramTable(seen_contexts))
            model.escapes.append(escape.astype(np.float32))
        return model

    def tail_bits(self, keys: np.ndarray, k: int) -> np.ndarray:
        """Code lengths of packed grams of order k, by language, along the escapes."""
        keys = keys & np.uint64((1 << (8 * (k + 1))) - 1)
        rows = self.grams[k].find(keys)
        out = self.bits[k][rows]
        if len(miss := np.flatnonzero(rows < 0)):
            lower = self.tail_bits(keys[miss], k - 1)
            at = self.contexts[k].find(keys[miss] >> np.uint64(8))
            out[miss] = lower + np.where((at >= 0)[:, None], self.escapes[k][at], np.float32(0))
        return out

    def code_lengths(self, flat: np.ndarray, offsets: np.ndarray, step: int = 1 << 20) -> np.ndarray:
        """Exact code length in bits of each document in each language."""
        out = np.zeros((len(offsets) - 1, len(self.languages)))
        columns = [np.ascontiguousarray(self.bits[self.order][:, i]) for i in range(len(self.languages))]
        for a, b in slices(offsets, step):
            first, last = offsets[a], offsets[b]
            for at in range(first, last, step):  # a document longer than one step goes in several
                lead = min(self.order, at - first)
                part = slice(at - lead, min(last, at + step))
                keys = packed(flat[part], np.clip(offsets[a : b + 1], part.start, part.stop) - part.start, self.order)[lead:]
                rows = self.grams[self.order].find(keys)
                miss = np.flatnonzero(rows < 0)
                rest = self.tail_bits(keys[miss], self.order) if len(miss) else None
                ends = np.clip(offsets[a : b + 1], at, part.stop) - at
                filled = np.flatnonzero(np.diff(ends))
                if not len(filled):
                    continue
                for i, column in enumerate(columns):
                    bits = column[rows]
                    if rest is not None:
                        bits[miss] = rest[:, i]
                    out[a + filled, i] += np.add.reduceat(bits, ends[filled], dtype=np.float64)
        return out


def sample_texts(documents: DataFrame, docs_per_language: int, most_bytes: int) -> dict[str, list[bytes]]:
    """At most about ``docs_per_language`` texts of each learned language, of at most ``most_bytes`` each.

    A hash of the id decides, so reruns agree. Rows whose crc32(doc_id as text) mod 4 is 2, rows without
    a language or text, and languages without any usable text teach nothing.
    """
    usable = documents.select("doc_id", "text", "lang").where(
        (id_bucket("doc_id", 4) != 2) & F.col("lang").isNotNull() & F.col("text").isNotNull() & F.octet_length("text").between(1, most_bytes)
    )
    counts = {r[0]: r[1] for r in usable.groupBy("lang").count().collect()}
    if not counts:
        return {}
    share = F.create_map(*[x for k, n in counts.items() for x in (F.lit(k), F.lit(min(1.0, docs_per_language / n)))])
    rows = usable.where(unit_hash("doc_id") < F.element_at(share, F.col("lang"))).select("lang", F.col("text").cast("binary").alias("text")).collect()
    samples: dict[str, list[bytes]] = {}
    for lang, text in sorted((r[0], bytes(r[1])) for r in rows):
        samples.setdefault(lang, []).append(text)
    return samples


def train(documents: DataFrame, docs_per_language: int = 160, most_bytes: int = 32_768, order: int = ORDER) -> PpmModel:
    return PpmModel.train(sample_texts(documents, docs_per_language, most_bytes), order)


def predict(documents: DataFrame, model: PpmModel, temper: float = 0.05) -> DataFrame:
    """doc_id, lang_pred, score and bits_per_byte of every row.

    ``score`` is the posterior of the winner under equal priors with code lengths multiplied by
    ``temper``. A null text, one without any letter, and every text under a model without languages get
    ``und`` with score 0 and no bits. Ties go to the language that sorts first. Repeated rows are scored each.
    """
    rows = documents.select("doc_id", F.when(F.col("text").rlike(r"\p{L}"), F.col("text")).alias("text"))

    def run(batches):
        for batch in batches:
            flat, offsets = text_bytes(batch.column(1))
            known = np.diff(offsets) > 0
            best, score, per_byte = np.zeros(len(known), int), np.zeros(len(known)), np.full(len(known), np.nan)
            if model.languages:
                bits = model.code_lengths(flat, offsets)
                best = bits.argmin(1)
                shortest = bits.min(1, keepdims=True)
                score = 1.0 / np.exp2(np.maximum(-1000, (shortest - bits) * temper)).sum(1)
                per_byte = shortest[:, 0] / np.maximum(1, np.diff(offsets))
            known &= bool(model.languages)
            names = [model.languages[i] if k else UNKNOWN for i, k in zip(best, known)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(names, pa.string()), pa.array(np.where(known, score, 0.0)), pa.array(per_byte, mask=~known)],
                names=["doc_id", "lang_pred", "score", "bits_per_byte"],
            )

    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, lang_pred string, score double, bits_per_byte double")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scored = predict(documents, train(documents))
    return scored.withColumn("held_out", id_bucket("doc_id", 4) == 2)
