"""Substring dedup: windows of consecutive words, counted exactly in minimiser buckets.

Consecutive windows that share a minimiser (the least hash among the runs of three words in a window)
travel as one packed string, the words of all of them once, to the minimiser's bucket. A task packs the
strings of a bucket together, keeping of equal ones only the first and knowing the others repeated. In the
bucket windows are sorted, and all but the first occurrence are marked; marks go back to their documents, where
the words they cover are removed. A bucket with many windows is sorted in parts: what a part marks stays marked, as an earlier
occurrence was seen, and only its unmarked windows go on to the next, so memory follows a bucket's different windows, not their repeats.

Which windows meet depends on the minimiser alone, and equal windows have equal minimisers, so counts
are exact. Windows are told apart by 128 bits of hash of their words, strings by 128 bits of digest of their bytes.

Edge cases: null texts have no words; fewer words than a window are never removed; rows with a null id are
neither judged nor judge others; rows that share an id are one document whose windows do not repeat each other at
equal starts, and each of them loses what any of them has marked; copies lose all words but those of the first; an empty table gives no row;
other columns than doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import partitions_for, pieces, table, text_bytes
from .kernels import mix, runs_hash, windows_of_rows, word_bounds, word_hashes

WINDOW = 20
#: Words of a minimiser. Runs of three are seldom frequent but in repeated passages, whose strings are packed once a task.
MINIMISER = 3
#: Windows of a bucket that are held before what repeats among them is marked and let go.
PART_WINDOWS = 4 << 20


def sliding_least(ranks: np.ndarray, width: int) -> np.ndarray:
    """The least rank of each run of ``width`` words."""
    level, size = ranks, 1
    while size * 2 <= width:
        level = np.minimum(level[:-size], level[size:])
        size *= 2
    rest = width - size
    return np.minimum(level[: len(level) - rest], level[rest:]) if rest else level


def super_runs(hashes, first, width=WINDOW, size=MINIMISER):
    """Maximal runs of windows of one row with one minimiser: start word, number of windows, row, minimiser."""
    at, row = windows_of_rows(first, width)
    if not len(at):
        none = np.zeros(0, np.int64)
        return none, none, none, np.zeros(0, np.uint64)
    size = min(size, width)
    least = sliding_least(runs_hash(hashes, size, 3), width - size + 1)[at]
    fresh = np.concatenate([[True], (least[1:] != least[:-1]) | (row[1:] != row[:-1])])
    begin = np.flatnonzero(fresh)
    return at[begin], np.diff(np.concatenate([begin, [len(at)]])), row[begin], least[begin]


_PACKED = "bucket int, size long, data binary"


def _pack(ids, starts, counts, known, strings) -> tuple[int, bytes]:
    """(bytes unpacked, packed): ids, starts and numbers of windows, whether the run is known to repeat, and its words."""
    text = b"\n".join(strings)
    whole = np.int64(len(ids)).tobytes() + ids.astype(np.int64).tobytes() + starts.astype(np.int64).tobytes() + counts.astype(np.int32).tobytes() + known.astype(np.uint8).tobytes() + text
    return len(whole), zlib.compress(whole, 1)


def _unpack(data: bytes):
    whole = zlib.decompress(data)
    n = int(np.frombuffer(whole, np.int64, 1)[0])
    at = 8
    ids = np.frombuffer(whole, np.int64, n, at)
    starts = np.frombuffer(whole, np.int64, n, at + 8 * n)
    counts = np.frombuffer(whole, np.int32, n, at + 16 * n)
    known = np.frombuffer(whole, np.uint8, n, at + 20 * n)
    return ids, starts, counts, known, np.frombuffer(whole, np.uint8, offset=at + 21 * n)


class _Task:
    """Runs of a task, until they are packed by bucket."""

    #: Bytes of words held before they are packed.
    HELD = 24 << 20

    def __init__(self, buckets: int, width: int):
        self.buckets, self.width = buckets, width
        self.clear()

    def clear(self):
        self.parts, self.held = [], 0

    def add(self, part: pa.RecordBatch):
        data, offsets = text_bytes(part.column("text"))
        starts, ends, first = word_bounds(data, offsets)
        hashes = word_hashes(data, starts, ends)
        at, count, row, least = super_runs(hashes, first, self.width)
        if not len(at):
            return
        ids = part.column("doc_id").to_numpy(zero_copy_only=False).astype(np.int64)[row]
        stop = at + count + self.width - 1
        whole = data.tobytes()
        clean = b" ".join(whole[a:b] for a, b in zip(starts.tolist(), ends.tolist(), strict=True))
        # Byte ranges in the text with single spaces.
        lengths = np.concatenate([[0], np.cumsum(ends - starts + 1)])
        begin, end = lengths[at], lengths[stop] - 1
        # Runs are told apart by 128 bits of digest of their bytes, since a known one travels without its words.
        digests = b"".join(hashlib.blake2b(clean[x:y], digest_size=16).digest() for x, y in zip(begin.tolist(), end.tolist(), strict=True))
        one, two = np.frombuffer(digests, np.uint64).reshape(-1, 2).T
        self.parts.append((ids, at - first[:-1][row], count, least, one, two, begin, end, clean))
        self.held += int((end + 1 - begin).sum())

    def rows(self) -> Iterator[pa.RecordBatch]:
        if not self.parts:
            return
        columns = [np.concatenate([p[i] for p in self.parts]) for i in range(8)]
        ids, start, count, least, one, two, begin, end = columns
        source = np.repeat(np.arange(len(self.parts)), [len(p[0]) for p in self.parts])
        order = np.lexsort((start, ids, two, one))
        again = np.zeros(len(order), bool)
        again[1:] = (one[order][1:] == one[order][:-1]) & (two[order][1:] == two[order][:-1])
        lead = order[np.flatnonzero(~again)[np.cumsum(~again) - 1]]
        # At the lead's own id and start are rows that share an id: they are the lead, not repeats of it.
        same = again & (ids[order] == ids[lead]) & (start[order] == start[lead])
        known, drop = np.zeros(len(order), bool), np.zeros(len(order), bool)
        known[order], drop[order] = again & ~same, same
        bucket = (mix(least) % np.uint64(self.buckets)).astype(np.int64)
        keep = np.flatnonzero(~drop)
        keep = keep[np.argsort(bucket[keep], kind="stable")]
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(bucket[keep])) + 1, [len(keep)]])
        out_bucket, out_size, out_data = [], [], []
        texts = [p[8] for p in self.parts]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            own = keep[a:b]
            # A known repeat needs no words: its windows are all marked already.
            strings = [b"" if k else texts[s][x:y] for k, s, x, y in zip(known[own].tolist(), source[own].tolist(), begin[own].tolist(), end[own].tolist(), strict=True)]
            size, data = _pack(ids[own], start[own], count[own], known[own], strings)
            out_bucket.append(int(bucket[own[0]]))
            out_size.append(size)
            out_data.append(data)
        yield pa.RecordBatch.from_arrays([pa.array(out_bucket, pa.int32()), pa.array(out_size, pa.int64()), pa.array(out_data, pa.binary())], ["bucket", "size", "data"])
        self.clear()


def _packer(buckets: int, width: int):
    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = _Task(buckets, width)
        for part in pieces(batches, "text"):
            task.add(part)
            if task.held >= task.HELD:
                yield from task.rows()
        yield from task.rows()

    return pack


def repeated_windows(ids, starts, one, two) -> np.ndarray:
    """Which windows also start earlier, in (id, start) order; windows at the same place do not repeat each other."""
    order = np.lexsort((starts, ids, two, one))
    same = np.zeros(len(order), bool)
    same[1:] = (one[order][1:] == one[order][:-1]) & (two[order][1:] == two[order][:-1])
    lead = np.flatnonzero(~same)[np.cumsum(~same) - 1] if len(order) else order
    out = np.zeros(len(order), bool)
    out[order] = same & ~((ids[order] == ids[order][lead]) & (starts[order] == starts[order][lead]))
    return out


def _marker(width: int, part: int = PART_WINDOWS):
    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        limit = part
        held: list = []
        size, last = 0, None

        def judge():
            """Marks of what is held, joined where they are neighbours; unmarked windows stay held."""
            nonlocal held, size
            ids, starts, one, two, done = (np.concatenate(c) for c in zip(*held, strict=True))
            again = done.astype(bool)
            judged = np.flatnonzero(~again)
            again[judged] = repeated_windows(ids[judged], starts[judged], one[judged], two[judged])
            rest = np.flatnonzero(~again)
            held, size = [(ids[rest], starts[rest], one[rest], two[rest], done[rest])], len(rest)
            at = np.flatnonzero(again)
            at = at[np.lexsort((starts[at], ids[at]))]
            i, s, e = ids[at], starts[at], starts[at] + done[at].clip(1) - 1
            if not len(at):
                return
            new = np.concatenate([[True], (i[1:] != i[:-1]) | (s[1:] > e[:-1] + 1)])
            begin = np.flatnonzero(new)
            yield pa.RecordBatch.from_arrays([pa.array(i[begin]), pa.array(s[begin]), pa.array(np.maximum.reduceat(e, begin) + width)], ["doc_id", "from_word", "to_word"])

        for batch in batches:
            for bucket, data in zip(batch.column("bucket").to_pylist(), batch.column("data"), strict=True):
                if last is not None and bucket != last:
                    yield from judge()
                    held, size, limit = [], 0, part
                last = bucket
                ids, starts, counts, known, text = _unpack(data.as_buffer().to_pybytes())
                known = known.astype(bool)
                per = counts[~known].astype(np.int64)
                # The strings' lengths in words follow from their numbers of windows.
                ws, we, _ = word_bounds(text, np.array([0, len(text)]))
                hashes = word_hashes(text, ws, we)
                first = np.concatenate([[0], np.cumsum(per + width - 1)])
                at, _ = windows_of_rows(first, width)
                row = np.repeat(np.flatnonzero(~known), per)
                within = np.arange(len(at)) - np.repeat(np.concatenate([[0], np.cumsum(per)[:-1]]) if len(per) else per, per)
                one, two = runs_hash(hashes, width, 1)[at], runs_hash(hashes, width, 2)[at]
                none = np.zeros(int(known.sum()), np.uint64)
                held.append((
                    np.concatenate([ids[row], ids[known]]), np.concatenate([starts[row] + within, starts[known]]),
                    np.concatenate([one, none]), np.concatenate([two, none]), np.concatenate([np.zeros(len(at), np.int64), counts[known].astype(np.int64)]),
                ))
                size += len(at) + len(none)
                if size > limit:
                    yield from judge()
                    limit = max(limit, 2 * size)
        if held:
            yield from judge()

    return mark


def marks(docs: DataFrame, width: int = WINDOW, buckets: int | None = None) -> DataFrame:
    """(doc_id, from_word, to_word): words covered by windows that start earlier elsewhere. Intervals may overlap."""
    buckets = buckets or 4 * partitions_for(docs)
    packed = docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long"), "text").mapInArrow(_packer(buckets, width), _PACKED)
    dealt = packed.select("bucket", "data").repartition(partitions_for(docs), "bucket").sortWithinPartitions("bucket")
    return dealt.mapInArrow(_marker(width), "doc_id long, from_word long, to_word long")


def _covered(count: int, spans) -> np.ndarray:
    step = np.zeros(count + 1, np.int64)
    for s in spans or ():
        step[min(s["a"], count)] += 1
        step[min(s["b"], count)] -= 1
    return np.cumsum(step[:-1]) > 0


def _remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in pieces(batches, "text"):
        data, offsets = text_bytes(part.column("text"))
        starts, ends, first = word_bounds(data, offsets)
        raw = data.tobytes()
        total, removed, digest, kept_text = [], [], [], []
        for i, spans in enumerate(part.column("spans")):
            a, b = first[i], first[i + 1]
            gone = _covered(int(b - a), spans.as_py())
            keep = np.flatnonzero(~gone) + a
            kept = b" ".join(raw[s:e] for s, e in zip(starts[keep].tolist(), ends[keep].tolist(), strict=True))
            total.append(int(b - a))
            removed.append(int(gone.sum()))
            digest.append(hashlib.sha256(kept).hexdigest())
            kept_text.append(kept.decode())
        yield pa.RecordBatch.from_arrays(
            [part.column("doc_id").cast(pa.int64()), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(digest, pa.string()), pa.array(kept_text, pa.large_string()).cast(pa.string())],
            ["doc_id", "n_words", "n_removed", "kept_sha256", "kept_text"],
        )


def without_repeats(docs: DataFrame, width: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and kept_text of every document."""
    own = docs.select(F.col("doc_id").cast("long"), "text")
    spans = marks(own, width).groupBy("doc_id").agg(F.collect_list(F.struct(F.col("from_word").alias("a"), F.col("to_word").alias("b"))).alias("spans"))
    spans = spans.withColumnRenamed("doc_id", "_doc")
    both = own.join(spans, F.col("doc_id") == F.col("_doc"), "left").select("doc_id", "text", "spans")
    return both.mapInArrow(_remove, "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string")


def op10_super_kmer_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return without_repeats(table(spark, sf_dir, "documents")).drop("kept_text")
