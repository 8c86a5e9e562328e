"""Benchmark decontamination: q-gram filter in diagonal bands, then banded alignment.

A text and a benchmark item are compared as characters without case, of any script, with one space for any run of others
than letters and digits. Where an item of length m occurs with at most k = m // 16 edits, at least
m + 1 - q (k + 1) of its q-grams occur on diagonals that are at most 2k apart; bands of twice
that width that overlap by half hold all of them. Bands with so many shared q-grams are verified by an alignment
confined to their diagonals.

The items go to the tasks in blocks of bounded size, one pass over the documents for each block;
documents are scanned where they lie and never shuffled.

Items shorter than a q-gram are found where they stand unchanged as whole words, by hashes of runs of their length.

Edge cases: null and empty texts have no hit; items that are null or without a letter or digit are not
searched; an item with few q-grams gets a smaller edit budget, down to 0, so that the count stays at least 1; repeated
rows and items each report their own hits; whole texts are scanned, of any length; other columns than the ids and texts are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import pieces, returning, table, text_bytes
from .kernels import runs_hash

Q = 12
#: Edits allowed for each so many characters of an item.
CHARS_PER_EDIT = 16
#: Bytes of items told to the tasks at once.
BLOCK_BYTES = 8 << 20
_FILTER_BITS = 22


@cache
def fold_table() -> np.ndarray:
    """What each code point is compared as: itself without case if it is a letter or digit, else a space."""
    out = np.full(0x110000, 32, np.uint32)
    for c in range(0x110000):
        letter = chr(c)
        if letter.isalnum():
            folded = letter.casefold()
            if len(folded) != 1:
                folded = letter.lower()
            out[c] = ord(folded) if len(folded) == 1 and folded.isalnum() else c
    return out


def normal_chars(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Folded characters of all rows, the place of each among its row's characters, and where rows begin."""
    chars = np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    first = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])[offsets]
    out = fold_table()[chars]
    space = out == 32
    keep = ~space
    keep[1:] |= ~space[:-1]
    begin = first[:-1][first[:-1] < first[1:]]
    keep[begin] = ~space[begin]
    at = np.flatnonzero(keep)
    kept = np.searchsorted(at, first)
    place = at - np.repeat(first[:-1], np.diff(kept))
    return out[at], place, kept


def normal_text(text: str) -> np.ndarray:
    column = pa.array([text], pa.large_string())
    chars = normal_chars(*text_bytes(column))[0]
    return chars[:-1] if len(chars) and chars[-1] == 32 else chars


@dataclass
class ItemIndex:
    """Postings of the items' q-grams: sorted hashes, and item and place of each posting."""

    ids: list
    items: list[np.ndarray]
    budget: np.ndarray
    least: np.ndarray
    grams: np.ndarray
    begin: np.ndarray
    item: np.ndarray
    place: np.ndarray
    filter: np.ndarray
    #: Length -> sorted hashes of the short items of that length, and their ids and characters in that order.
    short: dict[int, tuple[np.ndarray, list]]

    @classmethod
    def of(cls, rows: list[tuple]) -> ItemIndex:
        folded = [(i, normal_text(text)) for i, text in rows if text is not None]
        kept = [(i, chars) for i, chars in folded if len(chars) >= Q]
        short = {}
        for m in sorted({len(chars) for _, chars in folded if 0 < len(chars) < Q}):
            own = sorted(((int(runs_hash(chars.astype(np.uint64), m)[0]), k, i, chars) for k, (i, chars) in enumerate(folded) if len(chars) == m), key=lambda x: x[:2])
            short[m] = (np.array([x[0] for x in own], np.uint64), [x[2:] for x in own])
        sizes = np.array([len(c) for _, c in kept], np.int64)
        budget = np.minimum(sizes // CHARS_PER_EDIT, sizes // Q - 1)
        grams = [runs_hash(c.astype(np.uint64), Q) for _, c in kept]
        whole = np.concatenate([np.zeros(0, np.uint64), *grams])
        item = np.repeat(np.arange(len(kept)), [len(g) for g in grams])
        place = np.concatenate([np.zeros(0, np.int64), *(np.arange(len(g)) for g in grams)])
        order = np.argsort(whole, kind="stable")
        unique, begin = np.unique(whole[order], return_index=True)
        flags = np.zeros(1 << _FILTER_BITS, bool)
        flags[(unique >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)] = True
        return cls([i for i, _ in kept], [c for _, c in kept], budget, sizes + 1 - Q * (budget + 1), unique, np.append(begin, len(order)), item[order], place[order], flags, short)

    def regions(self, chars: np.ndarray, first: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """(row, item, first diagonal of the band) wherever a band shares enough q-grams. Diagonals count from the piece's first character."""
        grams = runs_hash(chars.astype(np.uint64), Q)
        maybe = np.flatnonzero(self.filter[(grams >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)])
        if not len(maybe) or not len(self.grams):
            return
        slot = np.searchsorted(self.grams, grams[maybe])
        hit = self.grams[np.minimum(slot, len(self.grams) - 1)] == grams[maybe]
        maybe, slot = maybe[hit], slot[hit]
        row = np.searchsorted(first, maybe, side="right") - 1
        inside = maybe + Q <= first[row + 1]
        maybe, slot, row = maybe[inside], slot[inside], row[inside]
        if not len(maybe):
            return
        many = self.begin[slot + 1] - self.begin[slot]
        posting = np.repeat(self.begin[slot], many) + np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
        item = self.item[posting]
        width = 2 * self.budget[item] + 1
        diagonal = np.repeat(maybe, many) - self.place[posting]
        band = diagonal // width
        row = np.repeat(row, many)
        # Each shared q-gram counts in two overlapping bands: the one it lies in and the one before.
        keys = np.stack([np.concatenate([row, row]), np.concatenate([item, item]), np.concatenate([band, band - 1])])
        order = np.lexsort(keys[::-1])
        keys = keys[:, order]
        fresh = np.flatnonzero(np.concatenate([[True], (keys[:, 1:] != keys[:, :-1]).any(axis=0)]))
        count = np.diff(np.append(fresh, keys.shape[1]))
        for r, i, b in keys[:, fresh[count >= self.least[keys[1, fresh]]]].T.tolist():
            yield r, i, b * int(2 * self.budget[i] + 1)

    def hits(self, chars: np.ndarray, place: np.ndarray, first: np.ndarray) -> list[tuple]:
        """(row, item id, edits, start, end) of each row and item with a verified region: the one with fewest edits, the first on ties."""
        best: dict[tuple, tuple] = {}
        for row, i, diagonal in self.regions(chars, first):
            item, k = self.items[i], int(self.budget[i])
            left = max(int(first[row]), diagonal - k)
            right = min(int(first[row + 1]), diagonal + 2 * (2 * k + 1) + k + len(item))
            found = align(item, chars[left:right], k)
            if found is not None:
                edits, a, b = found
                value = (edits, int(place[left + a]) if a < right - left else 0, int(place[left + b - 1]) + 1 if b else 0)
                best[row, i] = min(best.get((row, i), value), value)
        return [(row, self.ids[i], *value) for (row, i), value in sorted(best.items())] + self.short_hits(chars, place, first)

    def short_hits(self, chars: np.ndarray, place: np.ndarray, first: np.ndarray) -> list[tuple]:
        """The same of the short items: the first place of each in a row."""
        found: dict[tuple, tuple] = {}
        for m, (hashes, items) in self.short.items():
            grams = runs_hash(chars.astype(np.uint64), m)
            left = np.searchsorted(hashes, grams, side="left")
            for at in np.flatnonzero(hashes[np.minimum(left, len(hashes) - 1)] == grams).tolist():
                row = int(np.searchsorted(first, at, side="right")) - 1
                a, b = int(first[row]), int(first[row + 1])
                if at + m > b or at > a and chars[at - 1] != 32 or at + m < b and chars[at + m] != 32:
                    continue
                for k in range(int(left[at]), int(np.searchsorted(hashes, grams[at], side="right"))):
                    if np.array_equal(items[k][1], chars[at : at + m]):
                        found.setdefault((row, m, k), (row, items[k][0], 0, int(place[at]), int(place[at + m - 1]) + 1))
        return [found[key] for key in sorted(found)]


def align(item: np.ndarray, region: np.ndarray, budget: int) -> tuple[int, int, int] | None:
    """(edits, start, end) of the best alignment of the whole item within the region, if within the budget.
    The region is as wide as its band, so rows of the matrix are confined to it; a row is computed at once, its insertions by a running minimum."""
    n = len(region)
    at = region.tobytes().find(item.tobytes())  # unchanged copies are found by comparison
    while at % 4 and at >= 0:
        at = region.tobytes().find(item.tobytes(), at + 1)
    if at >= 0:
        return 0, at // 4, at // 4 + len(item)
    if not budget:
        return None
    far, place = len(item) + n + 2, np.arange(n + 1)
    slack = n - len(item)  # diagonals of the band
    cost, start = np.zeros(n + 1, np.int64), place.copy()
    for i, c in enumerate(item):
        step = np.empty_like(cost)
        came = np.empty_like(start)
        diagonal = cost[:-1] + (region != c)
        above = cost[1:] + 1
        step[0], came[0] = cost[0] + 1, start[0]
        step[1:] = np.minimum(diagonal, above)
        came[1:] = np.where(diagonal <= above, start[:-1], start[1:])
        # Outside the band nothing can come within the budget.
        step[: max(0, i + 1 - budget)] = far
        step[i + 2 + max(0, slack) + budget :] = far
        shifted = (step - place) * (n + 2) + place  # the running minimum also tells where it was reached
        run = np.minimum.accumulate(shifted)
        source = run % (n + 2)
        cost, start = run // (n + 2) + place, came[source]
        if cost.min() > budget:
            return None
    end = int(cost.argmin())
    return (int(cost[end]), int(start[end]), end) if cost[end] <= budget else None


def blocks(benchmark: DataFrame) -> Iterator[list[tuple]]:
    """The items, at most about ``BLOCK_BYTES`` at once."""
    items = benchmark.select("item_id", "text").where("text IS NOT NULL")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    count = 1 + total // BLOCK_BYTES
    for b in range(count):
        own = items if count == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(count)) == b)
        yield sorted(((r["item_id"], r["text"]) for r in own.collect()), key=lambda r: (r[0] is not None, r[0], r[1]))


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row per document and item found in it: doc_id, item_id, edits, from_char, to_char (code points)."""
    out = None
    for rows in blocks(benchmark):
        shared = docs.sparkSession.sparkContext.broadcast(ItemIndex.of(rows))

        @returning
        def scan(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for part in pieces(batches, "text"):
                hits = shared.value.hits(*normal_chars(*text_bytes(part.column("text"))))
                ids = part.column("doc_id").cast(pa.int64()).to_pylist()
                columns = list(zip(*((ids[row], *rest) for row, *rest in hits), strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["doc_id", "item_id", "edits", "from_char", "to_char"])

        part = docs.select("doc_id", "text").mapInArrow(scan, "doc_id long, item_id long, edits long, from_char long, to_char long")
        out = part if out is None else out.union(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents in which no item was found, all columns as they are."""
    for rows in blocks(benchmark):
        shared = docs.sparkSession.sparkContext.broadcast(ItemIndex.of(rows))

        @returning
        def keep(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for part in pieces(batches, "text"):
                column = part.column(part.schema.get_field_index("text"))
                gone = {row for row, *_ in shared.value.hits(*normal_chars(*text_bytes(column)))}
                yield part.filter(pa.array([i not in gone for i in range(part.num_rows)], pa.bool_()))

        docs = docs.mapInArrow(keep, docs.schema)
    return docs


def op8_qgram_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
