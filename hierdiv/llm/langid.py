"""Language identification by prediction with partial matching over bytes.

For each language a variable-order tree of byte contexts is counted on a bounded sample and then frozen.
A byte costs -log2 of its share among what followed the longest known context; where it never followed,
the context's escape is paid and the next shorter context is asked (escape mass: the number of distinct
followers, over that number plus all followers), down to 1/256. The cost of a byte depends on the bytes
before it up to the order, so costs of all known grams are tabled once, for all languages side by side,
and a text's exact code length is a sum of lookups.

The sample: at most ``PER_LANGUAGE`` training texts of each language, those of least hash, texts of ``SAMPLE_BYTES``
bytes before shorter and longer ones; of longer ones the beginning. Every language with training texts is learned, unless
``train`` is told how many, by number of rows. Whole texts are scored, of any length.

Edge cases: a row without id is held out, so never learned from; rows that share an id count as rows; other columns than doc_id, text and lang are
not read; a null text or one without a letter is ``und`` with score 0; ties go to the first language
by name; ``train`` raises an error if there are letters but nothing to learn from; rows are independent, so repeated rows agree.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import pieces, returning, table, text_bytes
from .kernels import mix

ORDER = 4
PER_LANGUAGE = 300
SAMPLE_BYTES = (200, 20_000)
#: Bytes of evidence after which the score stops growing with the text's length.
SCORE_BYTES = 48
FOLDS = 5


def held_out(doc_id) -> bool:
    return doc_id is None or zlib.crc32(str(doc_id).encode()) % FOLDS == 0


def normal(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Letters only, in lower case, with one space for any run of other bytes; each row begins with one."""
    n = len(offsets) - 1
    lower = (data >= 97) & (data <= 122)
    upper = (data >= 65) & (data <= 90)
    high = data >= 128
    out = np.where(lower, data, np.where(upper, data | np.uint8(32), np.where(high, data, np.uint8(32))))
    if high.any():  # capital letters of the second Latin block have their small ones 32 further on
        second = np.flatnonzero(high[1:] & (data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] <= 0x9E)) + 1
        out[second] += np.uint8(32)
    space = out == 32
    keep = ~space
    keep[1:] |= ~space[:-1]
    first = offsets[:-1][offsets[:-1] < offsets[1:]]
    keep[first] = ~space[first]
    kept = np.concatenate([[0], np.cumsum(keep)])[offsets]
    # A space before each row, so that no context crosses rows and the first letter has a context.
    fresh = np.full(int(kept[-1]) + n, 32, np.uint8)
    place = np.arange(int(kept[-1])) + np.repeat(np.arange(1, n + 1), np.diff(kept))
    fresh[place] = out[keep]
    return fresh, kept + np.arange(n + 1)


def _grams(data: np.ndarray, order: int) -> np.ndarray:
    """For each byte, itself and the ``order`` bytes before it as a number; zero bytes before the first."""
    out = np.zeros(len(data), np.uint64)
    for back in range(order, -1, -1):
        out <<= np.uint64(8)
        out[back:] |= data[: len(data) - back].astype(np.uint64)
    return out


class _Table:
    """Open addressing from grams to rows of costs; looked up for whole arrays."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(np.ceil(np.log2(max(1, len(keys)) * 4))))
        self.keys = np.full(1 << self.bits, np.uint64(0xFFFFFFFFFFFFFFFF))
        self.row = np.zeros(1 << self.bits, np.int32)
        self.values, self.probes = values, 0
        slot, left = self._slot(keys), np.arange(len(keys))
        while len(left):
            self.probes += 1
            free = self.keys[slot[left]] == np.uint64(0xFFFFFFFFFFFFFFFF)
            _, one = np.unique(slot[left[free]], return_index=True)
            put = left[free][one]
            self.keys[slot[put]], self.row[slot[put]] = keys[put], put
            left = np.setdiff1d(left, put, assume_unique=True)
            slot[left] = (slot[left] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each gram, -1 where it isn't known."""
        slot = self._slot(keys)
        out = np.full(len(keys), -1, np.int32)
        hit = self.keys[slot] == keys
        out[hit] = self.row[slot[hit]]
        at = np.flatnonzero(~hit)
        for _ in range(1, self.probes):
            if not len(at):
                break
            slot_at = (slot[at] + 1) & ((1 << self.bits) - 1)
            slot[at] = slot_at
            hit = self.keys[slot_at] == keys[at]
            out[at[hit]] = self.row[slot_at[hit]]
            at = at[~hit & (self.keys[slot_at] != np.uint64(0xFFFFFFFFFFFFFFFF))]
        return out


class FrozenTrees:
    """Per-language context trees, tabled: for each order the cost of known grams (all languages side by
    side) and the escape cost of known contexts."""

    def __init__(self, texts: dict[str, list[str]], order: int = ORDER):
        self.languages, self.order = sorted(texts), order
        self.grams: list[_Table] = []
        self.escapes: list[_Table] = []
        counts = []  # by order, by language: grams and how often
        for o in range(order + 1):
            per = []
            for name in self.languages:
                column = pa.array(texts[name], pa.large_string())
                data, first = normal(*text_bytes(column))
                grams, valid = _grams(data, o), np.ones(len(data), bool)
                for back in range(o):  # only contexts within the row
                    valid[np.minimum(first[:-1] + back, max(0, len(data) - 1))] = False
                per.append(np.unique(grams[valid], return_counts=True))
            counts.append(per)
        for o in range(order + 1):
            keys = np.unique(np.concatenate([k for k, _ in counts[o]])) if counts[o] else np.zeros(0, np.uint64)
            contexts = np.unique(keys >> np.uint64(8))
            cost = np.zeros((len(keys), len(self.languages)))
            escape = np.zeros((len(contexts), len(self.languages)))
            below = self._below(keys, o)
            for j, (own, times) in enumerate(counts[o]):
                ctx, inverse = np.unique(own >> np.uint64(8), return_inverse=True)
                total, distinct = np.bincount(inverse, times, len(ctx)), np.bincount(inverse, minlength=len(ctx))
                at = np.searchsorted(contexts, ctx)
                escape[at, j] = np.log2((total + distinct) / np.maximum(distinct, 1))
                mine = np.searchsorted(keys, own)
                cost[:, j] = escape[np.searchsorted(contexts, keys >> np.uint64(8)), j] + below[:, j]
                cost[mine, j] = np.log2((total + distinct)[inverse] / times)
            self.grams.append(_Table(keys, cost.astype(np.float32)))
            self.escapes.append(_Table(contexts, escape.astype(np.float32)))

    def _below(self, keys: np.ndarray, order: int) -> np.ndarray:
        if order == 0:
            return np.full((len(keys), len(self.languages)), 8.0)
        shorter = keys & np.uint64((1 << (8 * order)) - 1)
        return self.grams[order - 1].values[self.grams[order - 1].find(shorter)].astype(float)  # a shorter gram is known if the longer is

    def costs(self, data: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Bits for each byte (rows) under each language (columns). Contexts end where a row begins."""
        full = _grams(data, self.order)
        for p in range(min(self.order, len(data))):
            at = first[:-1][first[:-1] + p < first[1:]] + p
            full[at] &= np.uint64((1 << (8 * (p + 1))) - 1)
        out = np.zeros((len(data), len(self.languages)), np.float32)
        at = np.arange(len(data))
        for o in range(self.order, -1, -1):
            keys = full[at] & np.uint64((1 << (8 * (o + 1))) - 1)
            row = self.grams[o].find(keys)
            known = row >= 0
            out[at[known]] += self.grams[o].values[row[known]]
            at, keys = at[~known], keys[~known]
            if not len(at):
                return out
            row = self.escapes[o].find(keys >> np.uint64(8))
            known = row >= 0
            out[at[known]] += self.escapes[o].values[row[known]]
        out[at] += np.float32(8.0)
        return out

    def code_lengths(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Bits of each text under each language, and its number of coded bytes."""
        data, first = normal(*text_bytes(column))
        bits = self.costs(data, first)
        bits[first[:-1]] = 0  # the space put before each row
        sums = np.add.reduceat(bits.astype(np.float64), first[:-1], axis=0) if len(first) > 1 else np.zeros((0, len(self.languages)))
        return sums, np.diff(first) - 1


def has_letter(column: pa.Array) -> np.ndarray:
    data, offsets = text_bytes(column)
    plain = ((data | np.uint8(32)) >= 97) & ((data | np.uint8(32)) <= 122) & (data < 128)
    high = data >= 128
    some = lambda x: np.diff(np.concatenate([[0], np.cumsum(x)])[offsets]) > 0
    out, unsure = some(plain), some(high)
    for i in np.flatnonzero(~out & unsure):
        out[i] = any(map(str.isalpha, column[int(i)].as_py()))
    return out


def train(docs: DataFrame, per_language: int = PER_LANGUAGE, order: int = ORDER, languages: int | None = None) -> FrozenTrees:
    """Trees from the training fold of (doc_id, text, lang). Ranks are taken on ids; only the chosen rows'
    texts are fetched, at most ``per_language`` for each of ``languages`` languages (None: all), to the driver."""
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS
    learned = docs.where(F.col("lang").isNotNull() & (fold != 0))
    usual = F.octet_length("text").between(*SAMPLE_BYTES)
    rows = learned.withColumn("_other", (~usual).cast("int")).where(usual | F.col("text").rlike(r"\p{L}"))
    if languages is not None:
        common = learned.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(languages).select("lang")
        rows = rows.join(F.broadcast(common), "lang", "left_semi")
    rows = rows.select("doc_id", "lang", "text", "_other", F.xxhash64("doc_id").alias("_hash"), F.xxhash64("text", "lang").alias("_row"))
    # The least of each share of a language first, then the least of those: no language meets in one task.
    share = F.pmod(F.xxhash64("doc_id", "_row"), F.lit(256))
    ids = rows.select("lang", "doc_id", "_hash", "_row", "_other").withColumn("_share", share)
    for keys in (["lang", "_share"], ["lang"]):
        rank = F.row_number().over(Window.partitionBy(*keys).orderBy("_other", "_hash", "doc_id", "_row"))
        ids = ids.withColumn("_rank", rank).where(F.col("_rank") <= per_language).drop("_rank")
    ids = ids.select("doc_id", "_row")
    texts: dict[str, list[str]] = {}
    chosen = rows.join(F.broadcast(ids.distinct()), ["doc_id", "_row"], "left_semi").select("doc_id", "lang", F.left("text", F.lit(SAMPLE_BYTES[1])).alias("text")).distinct()
    for row in sorted(chosen.collect(), key=lambda r: (r["lang"], r["doc_id"])):
        texts.setdefault(row["lang"], []).append(row["text"].encode()[: SAMPLE_BYTES[1]].decode(errors="ignore"))
    if not texts and not docs.where(F.col("text").rlike(r"\p{L}")).isEmpty():
        raise ValueError("no language can be learned: no labelled text with a letter is in the training fold")
    return FrozenTrees(texts, order)


def predict(trees: FrozenTrees, column: pa.Array) -> tuple[list[str], np.ndarray]:
    letters = has_letter(column)
    if not trees.languages:
        return ["und"] * len(column), np.zeros(len(column))
    bits, size = trees.code_lengths(column)
    best = bits.argmin(axis=1)
    gap = (bits - bits.min(axis=1, keepdims=True)) * np.minimum(1, SCORE_BYTES / np.maximum(1, size))[:, None]
    score = 1 / np.exp2(-gap).sum(axis=1)
    return [trees.languages[b] if ok else "und" for b, ok in zip(best, letters, strict=True)], np.where(letters, score, 0.0)


def identify(docs: DataFrame, trees: FrozenTrees) -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score. A narrow map; the trees go out once per executor."""
    shared = docs.sparkSession.sparkContext.broadcast(trees)

    @returning
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "text", 1 << 19):
            names, scores = predict(shared.value, part.column("text"))
            fold = [held_out(x.as_py()) for x in part.column("doc_id")]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").cast(pa.int64()), pa.array(fold, pa.bool_()), pa.array(names, pa.string()), pa.array(scores, pa.float64())],
                ["doc_id", "held_out", "lang_pred", "score"],
            )

    return docs.select("doc_id", "text").mapInArrow(score, "doc_id long, held_out boolean, lang_pred string, score double")


def accepted(docs: DataFrame, trees: FrozenTrees, least: float = 0.3) -> DataFrame:
    """The documents with a letter and a prediction of at least ``least``, all columns as they are."""
    shared = docs.sparkSession.sparkContext.broadcast(trees)

    @returning
    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "text", 1 << 19):
            names, scores = predict(shared.value, part.column(part.schema.get_field_index("text")))
            yield part.filter(pa.array([n != "und" and s >= least for n, s in zip(names, scores, strict=True)], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)


def op9_byte_ppm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return identify(docs, train(docs, languages=None))
