"""Exact similarity join on word shingles by parity sketches.

Each shingle's hash is XORed into one lane of a sketch; lanes that differ between two sketches are at most
as many as shingles that only one set has. With Jaccard 3/4 or more, a set of size n differs from any partner
in at most d = n // 3 shingles, so among any order of a set's filled lanes (that depends on the lanes alone), the
first d + 1 meet one of the partner's first d' + 1. Lanes are therefore joined by content, in size bands whose
number of lanes exceeds the set size, lanes of frequent shingles last. Of the documents that share a lane each is
paired with the least; pairs must pass a bit-parity sketch (its Hamming distance also bounds the difference
from below) and are then verified on their full texts. Only where a pair with the least fails are the lane's
other documents compared among themselves, in blocks, by sketches, and only across components.

Edge cases: null or empty texts have size 0, no link, and themselves as component; fewer words than a
shingle make one shingle of the whole; a null id gives a null component and is linked with nothing; every row gives one
row with the size of its own text, also where rows share an id (in the links an id is one node, whatever texts it stands for); copies are
one node before any lane is emitted; an empty table gives no row; other columns than doc_id and text are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, MapType, StructType, VariantType

from .common import discard, fresh_name, partitions_for, pieces, returning, stored, table, text_bytes
from .components import components
from .kernels import lower_ascii, mix, runs_hash, windows_of_rows, word_bounds, word_hashes

WORDS = 5
#: Lanes of a band are four times its smallest set at least, and so many anyway.
LEAST_LANES = 4096
BAND = 16
#: Buckets in which shingle frequencies are counted, how many of the largest are told to all tasks, and from
#: which share of a task's documents a bucket is reported at all. They only order lanes; results don't depend on them.
FREQUENCY_BITS, FREQUENT, FREQUENT_SHARE = 22, 1 << 16, 0.0005
#: Bytes of text whose shingles are made at once.
PIECE = 1 << 19
#: Members compared with one pivot in one go, and documents of a block in the residual comparison.
MEMBERS, BLOCK = 256, 512


def shingle_sets(column: pa.Array, words: int = WORDS) -> list[np.ndarray]:
    """For each text the sorted distinct 64-bit hashes of its word shingles."""
    data, offsets = text_bytes(column)
    data = lower_ascii(data)
    starts, ends, first = word_bounds(data, offsets)
    hashes = word_hashes(data, starts, ends)
    at, _ = windows_of_rows(first, words)
    runs = runs_hash(hashes, words, words)[at]
    count = np.diff(first)
    bounds = np.concatenate([[0], np.cumsum(np.maximum(count - words + 1, 0))])
    out = []
    for i, n in enumerate(count):
        if n >= words:
            out.append(np.unique(runs[bounds[i] : bounds[i + 1]]))
        elif n:
            out.append(runs_hash(hashes[first[i] : first[i + 1]], int(n), int(n)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def parity_bits(own: np.ndarray) -> np.ndarray:
    """The bit sketch: each shingle flips one of 2^k bits, of which there are two for each shingle at least."""
    bits = 1 << max(8, int(2 * len(own) - 1).bit_length())
    return np.packbits((np.bincount((own & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8))


def hamming(a: np.ndarray, b: np.ndarray) -> int:
    """Distance of two bit sketches; the wider one is folded, which leaves it a parity sketch."""
    while len(a) > len(b):
        a = a[: len(a) // 2] ^ a[len(a) // 2 :]
    while len(b) > len(a):
        b = b[: len(b) // 2] ^ b[len(b) // 2 :]
    return int(np.bitwise_count(a ^ b).sum())


def may_link(n: int, m: int, a: np.ndarray, b: np.ndarray) -> bool:
    return 4 * min(n, m) >= 3 * max(n, m) and 7 * hamming(a, b) <= n + m


def linked(a: np.ndarray, b: np.ndarray) -> bool:
    if 4 * min(len(a), len(b)) < 3 * max(len(a), len(b)) or not len(a):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= 75 * (len(a) + len(b) - both)


def band_of(n: int) -> int:
    return (n.bit_length() - 1) // 4


def lane_keys(own: np.ndarray, frequent: np.ndarray) -> np.ndarray:
    """The lanes to join on: of each band that a partner can share, the first d + 1 filled lanes."""
    n, out = len(own), []
    rare = ~frequent[(own >> np.uint64(64 - FREQUENCY_BITS)).astype(np.int64)]
    for band in {band_of(n), band_of(4 * n // 3)}:
        lanes = np.uint64(max(LEAST_LANES, BAND ** (band + 1)))
        lane = mix(own) % lanes
        order = np.argsort(lane, kind="stable")
        lane, sorted_own = lane[order], own[order]
        begin = np.flatnonzero(np.concatenate([[True], lane[1:] != lane[:-1]]))
        content = np.bitwise_xor.reduceat(sorted_own, begin)
        some_rare = np.logical_or.reduceat(rare[order], begin)
        salt = lane[begin] + np.uint64(band << 40) + (some_rare.astype(np.uint64) << np.uint64(60))
        keys = mix(content ^ mix(salt))
        take = n // 3 + 1
        if len(keys) > take:
            place = (keys >> np.uint64(1)) | (np.where(some_rare, np.uint64(0), np.uint64(1)) << np.uint64(63))
            keys = keys[np.argpartition(place, take - 1)[:take]]
        out.append(keys)
    return np.concatenate(out).view(np.int64)


_SIGNED = "doc_id long, h long, n int, f1 long, f2 long, bits binary, frequent array<long>"


@returning
def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts, docs, total = np.zeros(1 << FREQUENCY_BITS, np.int32), 0, 0
    for part in pieces(batches, "text", PIECE):
        sets = shingle_sets(part.column("text"))
        whole = np.concatenate(sets)
        np.add.at(counts, (whole >> np.uint64(64 - FREQUENCY_BITS)).astype(np.int64), 1)
        docs, total = docs + len(sets), total + len(whole)
        f1 = np.array([np.bitwise_xor.reduce(mix(s)) if len(s) else 0 for s in sets], np.uint64).view(np.int64)
        f2 = np.array([np.add.reduce(mix(s ^ np.uint64(0xA5A5A5A5))) if len(s) else 0 for s in sets], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays(
            [
                part.column("doc_id").cast(pa.int64()), part.column("h"), pa.array([len(s) for s in sets], pa.int32()), pa.array(f1), pa.array(f2),
                pa.array([parity_bits(s).tobytes() for s in sets], pa.binary()), pa.nulls(len(sets), pa.list_(pa.int64())),
            ],
            ["doc_id", "h", "n", "f1", "f2", "bits", "frequent"],
        )
    if docs:
        large = np.flatnonzero(counts >= max(5, FREQUENT_SHARE * docs, 4 * total / len(counts)))
        packed = pa.array([((large << 36) | counts[large].astype(np.int64)).tolist()], pa.list_(pa.int64()))
        null = lambda kind: pa.nulls(1, kind)
        yield pa.RecordBatch.from_arrays(
            [null(pa.int64()), null(pa.int64()), pa.array([-1], pa.int32()), null(pa.int64()), null(pa.int64()), null(pa.binary()), packed],
            ["doc_id", "h", "n", "f1", "f2", "bits", "frequent"],
        )


def _emitter(frequent):
    @returning
    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple] = set()
        for part in pieces(batches, "text", PIECE):
            keys, ids = [], []
            for own, key in zip(shingle_sets(part.column("text")), part.column("doc_id"), strict=True):
                key = key.as_py()
                if not len(own) or key is None:
                    continue
                print_ = (len(own), int(np.bitwise_xor.reduce(mix(own))), int(np.add.reduce(own)))
                if print_ in seen:
                    continue  # a copy within the task: its class is known from the signatures
                seen.add(print_)
                keys.append(lane_keys(own, frequent.value))
                ids.append(np.full(len(keys[-1]), key, np.int64))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys)), pa.array(np.concatenate(ids))], ["lane", "doc_id"])

    return emit


@returning
def _passing(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = batch.to_pydict()
        keep = [
            may_link(n, m, np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8))
            for n, m, a, b in zip(rows["n_p"], rows["n_x"], rows["bits_p"], rows["bits_x"], strict=True)
        ]
        yield batch.select(["p", "x"]).filter(pa.array(keep, pa.bool_()))


@returning
def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    group, pivots = None, []
    for part in pieces(batches, "text", PIECE):
        p_out, x_out = [], []
        sets = shingle_sets(part.column("text"))
        for own, p, salt, role, x in zip(sets, *(part.column(c).to_pylist() for c in ("p", "salt", "role", "x")), strict=True):
            if (p, salt) != group:
                group, pivots = (p, salt), []
            if role == 0:
                pivots.append(own)  # more than one only where rows share an id
            elif any(linked(one, own) for one in pivots):
                p_out.append(p)
                x_out.append(x)
        yield pa.RecordBatch.from_arrays([pa.array(p_out, pa.int64()), pa.array(x_out, pa.int64())], ["p", "x"])


def near_pairs(x, n, component, words, left, right, same) -> list[tuple[np.ndarray, np.ndarray]]:
    """Pairs from left and right (of one block if ``same``) whose components differ and whose sketches allow a link."""
    out, widths = [], np.array([len(w) for w in words])
    for wide in np.unique(widths[left]):
        a = left[widths[left] == wide]
        own = np.stack([words[k] for k in a])
        for w in (wide // 2, wide, 2 * wide):  # sizes that may link have sketches of equal or neighbouring widths
            b = right[widths[right] == w]
            if not len(b):
                continue
            one, other = own, np.stack([words[k] for k in b])
            if w > wide:
                other = other[:, :wide] ^ other[:, wide:]
            elif w < wide:
                one = one[:, :w] ^ one[:, w:]
            na, nb = n[a][:, None], n[b][None, :]
            fits = (component[a][:, None] != component[b][None, :]) & (4 * np.minimum(na, nb) >= 3 * np.maximum(na, nb))
            if same:
                fits &= x[a][:, None] < x[b][None, :]
            ia, ib = np.nonzero(fits)
            step = max(1, (1 << 20) // one.shape[1])
            for at in range(0, len(ia), step):
                k, m = ia[at : at + step], ib[at : at + step]
                near = 7 * np.bitwise_count(one[k] ^ other[m]).sum(axis=1, dtype=np.int64) <= n[a[k]] + n[b[m]]
                out.append((np.minimum(x[a[k[near]]], x[b[m[near]]]), np.maximum(x[a[k[near]]], x[b[m[near]]])))
    return out


@returning
def _across(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Compares the members of each (lane, i, j); rows come sorted by these, groups have two blocks at most."""

    def compare(table: pa.Table) -> Iterator[pa.RecordBatch]:
        lane, i, j, own, x, n, c = (table.column(k).to_numpy() for k in ("lane", "i", "j", "own", "x", "n", "component"))
        words = [np.frombuffer(b, np.uint64) for b in table.column("bits").to_pylist()]
        cuts = np.flatnonzero((lane[1:] != lane[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1
        found = []
        for a, b in zip([0, *cuts], [*cuts, len(lane)], strict=True):
            at = np.arange(a, b)
            found += near_pairs(x, n, c, words, at[own[a:b] == i[a]], at[own[a:b] == j[a]], i[a] == j[a])
        if found:
            p, q = (np.concatenate(y) for y in zip(*found, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(p, pa.int64()), pa.array(q, pa.int64())], ["p", "x"])

    held = None
    for batch in batches:
        if not batch.num_rows:
            continue
        table = pa.Table.from_batches([batch])
        table = table if held is None else pa.concat_tables([held, table])
        lane, i, j = (table.column(k).to_numpy() for k in ("lane", "i", "j"))
        last = np.flatnonzero((lane != lane[-1]) | (i != i[-1]) | (j != j[-1]))
        cut = int(last[-1]) + 1 if len(last) else 0
        if cut:
            yield from compare(table.slice(0, cut))
        held = table.slice(cut)
    if held is not None:
        yield from compare(held)


def text_key() -> Column:
    """Tells rows of one id apart by their texts, as they are written."""
    return F.xxhash64(F.col("text"))


class SimilarityJoin:
    """The join's tables: ``own`` (doc_id, h, n, f1, f2, bits) of every row, ``of_rows`` (doc_id, n, f1, f2, rep),
    ``classes`` (doc_id, rep), ``links`` (p, x) between representatives of different texts, ``component`` (node, component)."""

    def __init__(self, docs: DataFrame):
        self.docs = docs.select("doc_id", "text")
        self.spark = docs.sparkSession
        self.signed = stored(self.docs.withColumn("h", text_key()).mapInArrow(_sign, _SIGNED), "signatures")
        self.own = self.signed.where("n >= 0").drop("frequent")
        some = self.own.where("n > 0 AND doc_id IS NOT NULL")
        first = some.groupBy("n", "f1", "f2").agg(F.min("doc_id").alias("rep"))
        self.of_rows = stored(some.select("doc_id", "n", "f1", "f2").distinct().join(first, ["n", "f1", "f2"]), "classes")
        self.classes = stored(self.of_rows.select("doc_id", "rep").distinct(), "classes")
        shared = self._shared_lanes()
        pairs = self._reps(shared.select("pivot", "doc_id").distinct())
        passing = stored(self._by_sketch(pairs), "passing")
        texts = self._texts(shared)
        links = stored(self._verified(passing, texts), "links")
        self.component = stored(components(links, "p", "x"), "component")
        more = self._residual(shared, pairs, links, texts)
        if more is not None:
            first_links, links = links, stored(links.union(more), "links")
            discard(first_links, more, self.component)
            self.component = stored(components(links, "p", "x"), "component")
        self.links = links
        discard(shared, pairs, passing, texts)

    def _shared_lanes(self) -> DataFrame:
        """(lane, pivot, doc_id) for the documents that share a lane with a lesser one, the pivot."""
        packed = self.signed.where("frequent IS NOT NULL").select(F.explode("frequent").alias("f"))
        top = packed.groupBy(F.shiftright("f", 36).alias("bucket")).agg(F.sum(F.col("f").bitwiseAND((1 << 36) - 1)).alias("times"))
        # The cut comes from a histogram of counts in steps of a sixteenth of a doubling, so no task sends more than its buckets above it.
        top = stored(top.select("bucket", F.floor(16 * F.log2("times")).cast("int").alias("step")), "frequent")
        least, room = None, FREQUENT
        for r in sorted(top.groupBy("step").count().collect(), key=lambda r: -r["step"]):  # at most 16 x 36 steps
            room -= r["count"]
            if room < 0:
                break
            least = r["step"]
        mask = np.zeros(1 << FREQUENCY_BITS, bool)
        if least is not None:
            mask[[r["bucket"] for r in top.where(F.col("step") >= least).select("bucket").collect()]] = True
        discard(top)
        frequent = self.spark.sparkContext.broadcast(mask)  # 2^22 flags, at any size of the input
        lanes = self.docs.mapInArrow(_emitter(frequent), "lane long, doc_id long")
        within = Window.partitionBy("lane").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        return stored(lanes.withColumn("pivot", F.first("doc_id").over(within)).where("pivot <> doc_id"), "lanes")

    def _reps(self, pairs: DataFrame) -> DataFrame:
        of_p = self.classes.select(F.col("doc_id").alias("pivot"), F.col("rep").alias("p"))
        of_x = self.classes.withColumnRenamed("rep", "x")
        both = pairs.join(of_x, "doc_id").join(of_p, "pivot").where("p <> x")
        return stored(both.select(F.least("p", "x").alias("p"), F.greatest("p", "x").alias("x")).distinct(), "pairs")

    def _sketches(self, suffix: str) -> DataFrame:
        some = self.own.where("n > 0 AND doc_id IS NOT NULL").select("doc_id", "n", "bits").dropDuplicates(["doc_id", "n", "bits"])
        return some.select(F.col("doc_id").alias(suffix), F.col("n").alias(f"n_{suffix}"), F.col("bits").alias(f"bits_{suffix}"))

    def _by_sketch(self, pairs: DataFrame) -> DataFrame:
        both = pairs.join(self._sketches("x"), "x").join(self._sketches("p"), "p")
        return both.select("p", "x", "n_p", "n_x", "bits_p", "bits_x").mapInArrow(_passing, "p long, x long").distinct()

    def _texts(self, shared: DataFrame) -> DataFrame:
        """The texts of the representatives that share a lane at all."""
        some = shared.select("doc_id").union(shared.select("pivot")).distinct()
        reps = some.join(self.classes, "doc_id").select(F.col("rep").alias("doc_id")).distinct()
        # Here and below a sort-merge join is asked for, so that the plan is the same at every size.
        return stored(self.docs.join(reps.hint("merge"), "doc_id", "left_semi"), "texts")

    def _verified(self, pairs: DataFrame, texts: DataFrame) -> DataFrame:
        """The pairs that link. A pivot's members are dealt out in shares of bounded size, each with the pivot's text."""
        shares = pairs.groupBy("p").agg(F.ceil(F.count("*") / MEMBERS).cast("int").alias("shares"))
        members = pairs.join(shares, "p").select("p", F.pmod(F.xxhash64("x"), "shares").cast("int").alias("salt"), F.lit(1).alias("role"), "x")
        pivots = shares.select("p", F.explode(F.sequence(F.lit(0), F.col("shares") - 1)).alias("salt"), F.lit(0).alias("role"), F.col("p").alias("x"))
        rows = members.union(pivots).join(texts.withColumnRenamed("doc_id", "x").hint("merge"), "x").select("p", "salt", "role", "x", "text")
        dealt = rows.repartition(partitions_for(rows), "p", "salt").sortWithinPartitions("p", "salt", "role")
        return dealt.mapInArrow(_verify, "p long, x long").distinct()

    def _residual(self, shared: DataFrame, pairs: DataFrame, links: DataFrame, texts: DataFrame) -> DataFrame | None:
        """Links among documents of a lane that failed with its pivot."""
        of_p = self.classes.select(F.col("doc_id").alias("pivot"), F.col("rep").alias("_p"))
        of_x = self.classes.select("doc_id", F.col("rep").alias("_x"))
        named = shared.select("pivot", "doc_id").distinct().join(of_x, "doc_id").join(of_p, "pivot").where("_p <> _x")
        failed = named.select("pivot", "doc_id", F.least("_p", "_x").alias("p"), F.greatest("_p", "_x").alias("x")).join(links, ["p", "x"], "left_anti")
        open_lanes = shared.join(failed.select("pivot", "doc_id").hint("merge"), ["pivot", "doc_id"], "left_semi").select("lane").distinct()
        rows = shared.select("lane", "doc_id").join(open_lanes.hint("merge"), "lane", "left_semi").join(of_x, "doc_id").select("lane", F.col("_x").alias("x")).distinct()
        of = self.component.select(F.col("node").alias("x"), "component")
        rows = rows.join(of, "x", "left").withColumn("component", F.coalesce("component", "x"))
        # Lanes of one set of documents (a shared passage fills many) are compared once.
        wide = rows.groupBy("lane").agg(
            F.min("component").alias("a"), F.max("component").alias("b"), F.count("*").alias("members"), F.bit_xor(F.xxhash64("x")).alias("s1"), F.bit_xor(F.xxhash64(F.lit(7), "x")).alias("s2")
        )
        wide = wide.where("a <> b").groupBy("members", "s1", "s2").agg(F.min("lane").alias("lane"))
        rows = residual = stored(rows.join(wide.select("lane", "members"), "lane"), "residual")
        if rows.isEmpty():
            return None
        blocks = F.ceil(F.col("members") / BLOCK).cast("int")
        rows = rows.withColumn("own", F.pmod(F.xxhash64("x"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
        rows = rows.select("lane", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "x", "component")
        rows = rows.join(self._sketches("x").select("x", F.col("n_x").alias("n"), F.col("bits_x").alias("bits")), "x")
        rows = rows.repartition(partitions_for(rows), "lane", "i", "j").sortWithinPartitions("lane", "i", "j")
        across = stored(rows.select("lane", "i", "j", "own", "x", "n", "component", "bits").mapInArrow(_across, "p long, x long").distinct(), "across")
        rest = across.join(pairs, ["p", "x"], "left_anti")
        more = None if rest.isEmpty() else stored(self._verified(rest, texts), "more")
        discard(residual, across)
        return more

    def discard(self) -> None:
        """Removes the join's tables, once nothing reads them any more."""
        discard(self.signed, self.of_rows, self.classes, self.links, self.component)

    def rows(self) -> DataFrame:
        """For every row of the input doc_id, h, n, f1, f2, component_id and the number of links of the row's class."""
        both = self.links.select(F.col("p").alias("rep")).union(self.links.select(F.col("x").alias("rep")))
        found = both.groupBy("rep").agg(F.count("*").alias("found_links"))
        place = self.component.select(F.col("node").alias("rep"), "component")
        key = ["doc_id", "n", "f1", "f2"]
        classes = self.of_rows.join(place, "rep", "left").join(found, "rep", "left").select(*key, F.coalesce("component", "rep").alias("component"), "found_links")
        return self.own.drop("bits").join(classes, key, "left").select(
            "doc_id", "h", "n", "f1", "f2", F.coalesce("component", "doc_id").alias("component_id"), F.coalesce("found_links", F.lit(0)).alias("found_links")
        )

    def result(self) -> DataFrame:
        """doc_id, n_shingles, component_id and the number of links of the row's class."""
        return self.rows().select("doc_id", F.col("n").cast("long").alias("n_shingles"), "component_id", "found_links")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs."""
    return SimilarityJoin(docs).result().drop("found_links")


def _orderable(kind: DataType) -> bool:
    if isinstance(kind, StructType):
        return all(_orderable(f.dataType) for f in kind)
    return not isinstance(kind, MapType | VariantType) and (not isinstance(kind, ArrayType) or _orderable(kind.elementType))


#: From here on ids stand for (id, text) of ids that have several texts.
_OWN_ID = 1 << 62


def one_of_each(docs: DataFrame) -> DataFrame:
    """The documents that stand for their component, and all that have none, with their columns. The row of least id stays;
    rows whose id has other texts too come after all others, by a hash, and each is judged by its own text. Of equal rows, and of rows that differ in
    other columns than doc_id and text, one stays, the least. Rows without words or id stay."""
    own = docs.select(F.col("doc_id").cast("long"), "text")
    several = own.where("doc_id IS NOT NULL").withColumn("h", text_key()).groupBy("doc_id").agg(F.min("h").alias("a"), F.max("h").alias("b")).where("NOT a <=> b")
    several = stored(several.select(F.col("doc_id").alias("_several")), "several")
    surrogates = None
    if not several.isEmpty():
        named = F.when(F.col("_several").isNotNull(), F.lit(_OWN_ID) + F.pmod(F.xxhash64("doc_id", "text"), F.lit(_OWN_ID))).otherwise(F.col("doc_id"))
        own = own.join(several, F.col("doc_id") == F.col("_several"), "left").select("doc_id", named.alias("node"), "text")
        surrogates = stored(own.where(F.col("node") >= _OWN_ID).select("doc_id", F.col("node").alias("_node")).distinct(), "surrogates")
        own = own.select(F.col("node").alias("doc_id"), "text")
    join = SimilarityJoin(own)
    rows = join.rows().where("n > 0 AND doc_id IS NOT NULL")
    parts = {
        "gone": rows.where("doc_id <> component_id").select("doc_id", "h").distinct(),
        "twice": rows.where("doc_id = component_id").groupBy("doc_id", "h").count().where("count > 1").select("doc_id", "h"),
    }
    doc, key = fresh_name("_doc", docs.columns), fresh_name("_key", docs.columns)
    for name, part in parts.items():
        if surrogates is None:  # every id has one text, so ids are enough
            parts[name] = stored(part.select(F.col("doc_id").alias(doc)), name)
            continue
        named = part.withColumnRenamed("doc_id", "_id").join(surrogates, F.col("_id") == F.col("_node"), "left")
        parts[name] = stored(named.select(F.coalesce("doc_id", "_id").alias(doc), F.col("h").alias(key)), name)
    join.discard()
    discard(several)
    gone, twice = parts["gone"], parts["twice"]

    def match(other: DataFrame) -> Column:
        same = docs["doc_id"].cast("long") == other[doc]
        return same if surrogates is None else same & (text_key() == other[key])

    kept = docs.join(gone, match(gone), "left_anti")
    if twice.isEmpty():
        return kept
    whole = F.struct(*(F.col(f"`{c}`") for c in docs.columns))
    pick = F.min if all(_orderable(f.dataType) for f in docs.schema) else F.first
    repeated = kept.join(twice, match(twice)).groupBy(*twice.columns).agg(pick(whole).alias("_row")).select("_row.*")
    return kept.join(twice, match(twice), "left_anti").union(repeated)


def op4_parity_sketch_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
