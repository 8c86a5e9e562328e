"""Frequent generalized patterns from cells, by three strategies with equal results.

All take cells, the kept items on each code's path, the kept items of each attribute, the least count, the greatest length and, for
polarity pruning, the signs of items; and return (items array<int> sorted, cnt, n_def, o_sum, o_sq). Items of one attribute never meet
in a pattern, nor do items of opposite signs: a search of both signs is one pass, with mixed candidates refused before they are counted.

``cube`` stays in generated code and serves few attributes. With many, cells hardly compress, and an occurrence per cell and pattern
would pass rows x items^k through a shuffle; ``levelwise`` and ``growth`` count in blocks of cells instead, by products of a 0/1 matrix with
the sums or by numbers of bits, where generated code would write every candidate of every row. ``levelwise`` leaves cells where they are and sends one row per candidate
and task; ``growth`` takes cells of a checked size to all tasks and mines the subtrees of first items in parallel.
"""

from __future__ import annotations

import copy
import math
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.outcomes import merge
from ..session import cut
from .arrays import Weights
from .items import Totals

ACC = ["cnt", "n_def", "o_sum", "o_sq"]
#: Entries of the 0/1 matrix (cells x items) up to which cells go to all tasks; beyond it they stay where they are.
GROWTH_ENTRIES = 1 << 27
#: Entries up to which starting tasks costs more than an even share of the work saves.
SMALL = 1 << 20
#: Cells of a block, bytes of sums that a pass holds in each task, and prefixes that it is told at most.
BLOCK, HELD_BYTES, PREFIXES = 1 << 15, 128 << 20, 1 << 20
#: Groups of cells of equal sums up to which sums are taken by group.
MOST_GROUPS = 64
#: Words of a set from which leaving out empty ones is worth a copy.
NARROW = 1 << 9


@dataclass(frozen=True)
class Problem:
    """What to mine: codes -> kept items of their paths, kept items by attribute, and what bounds a pattern."""

    paths: dict[int, list[int]]
    by_attr: list[set[int]]
    least: int
    totals: Totals
    max_len: int | None = None
    #: Items of positive and of negative sign; others go with both.
    signs: dict[int, int] = field(default_factory=dict)
    #: How many cells there are, where they were counted.
    cells: int | None = None

    @property
    def longest(self) -> int:
        return min(len(self.by_attr), self.max_len or len(self.by_attr))

    def columns(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Items in order of attribute and id, with their attributes and signs."""
        own = [(a, i) for a, items in enumerate(self.by_attr) for i in sorted(items)]
        return np.array([i for _, i in own], np.int32), np.array([a for a, _ in own], np.int32), np.array([self.signs.get(i, 0) for _, i in own], np.int8)

    def encoder(self) -> np.ndarray:
        """0/1 rows: which columns a code stands for; the last row is no code."""
        items = self.columns()[0]
        place = {int(i): k for k, i in enumerate(items)}
        out = np.zeros((max(self.paths, default=0) + 2, len(items)), np.uint8)
        for code, path in self.paths.items():
            out[code, [place[i] for i in path if i in place]] = 1
        return out


def _paths(paths: dict[int, list[int]]) -> Column:
    if not paths:
        return F.expr("map(-1, array(-1))")
    return F.create_map(*chain.from_iterable((F.lit(k), F.array(*map(F.lit, v)).cast("array<int>")) for k, v in paths.items()))


def _of(code: str, paths: dict[int, list[int]], own: set[int]) -> Column:
    """The kept items of a code of one attribute."""
    return F.try_element_at(_paths({k: v for k, v in paths.items() if v and v[0] in own}), F.col(code))


def cube(cells: DataFrame, p: Problem) -> DataFrame:
    """Attribute at a time: each code becomes null or one of its items, and rows are merged before the next attribute.
    A choice for the attributes so far whose rows, over all codes of the others, are too few has no frequent extension; it goes."""
    n, max_len = len(p.by_attr), p.max_len
    done: list[str] = []
    signed = [F.lit("_sign")] * bool(p.signs)
    out = cells.withColumn("_sign", F.lit(0)) if signed else cells
    keys = [f"c{i}" for i in range(n)] + ["_sign"] * bool(signed)
    signs = F.create_map(*chain.from_iterable((F.lit(k), F.lit(v)) for k, v in p.signs.items())) if signed else None
    for j in range(n):
        c = f"c{j}"
        options = F.concat(F.array(F.lit(None).cast("int")), F.coalesce(_of(c, p.paths, p.by_attr[j]), F.array().cast("array<int>")))
        out = out.withColumn(c, F.explode(options))
        done.append(c)
        if signed:
            own = F.coalesce(F.try_element_at(signs, F.col(c)), F.lit(0))
            out = out.where(F.col("_sign") * own >= 0).withColumn("_sign", F.when(F.col("_sign") == 0, own).otherwise(F.col("_sign")))
        if max_len is not None and j + 1 > max_len:
            out = out.where(sum((F.col(x).isNotNull().cast("int") for x in done), F.lit(0)) <= max_len)
        out = out.groupBy(*keys).agg(*merge())
        if 0 < j < n - 1 and n > 4:
            out = cut(out)  # read twice below
            kept = out.groupBy(*done).agg(F.sum("cnt").alias("_n")).where(F.col("_n") >= p.least).select(*(F.col(x).alias(f"_{x}") for x in done))
            match = [F.col(x).eqNullSafe(F.col(f"_{x}")) for x in done]
            out = out.join(kept, match, "left_semi")
    items = F.array_compact(F.array(*(F.col(f"c{i}") for i in range(n))))
    return out.where(F.col("cnt") >= p.least).select(items.alias("items"), *ACC).where(F.size("items") > 0)


def _tagged(code: str, attr: int, paths: dict[int, list[int]], own: set[int]) -> Column:
    """The items of a code as structs with their attribute."""
    return F.transform(F.coalesce(_of(code, paths, own), F.array().cast("array<int>")), lambda i: F.struct(F.lit(attr).alias("attr"), i.alias("item")))


def items_of_cells(numbered: DataFrame, paths: dict[int, list[int]], by_attr: list[set[int]]) -> DataFrame:
    """(cell, attr, item)"""
    per = F.explode(F.concat(*(_tagged(f"c{j}", j, paths, own) for j, own in enumerate(by_attr))))
    return numbered.select("cell", per.alias("i")).select("cell", "i.attr", "i.item")


def _wide(cells: DataFrame) -> bool:
    return cells.schema["o_sum"].dataType.typeName() == "decimal"


def _codes(table: pa.Table | pa.RecordBatch, n: int) -> np.ndarray:
    return np.stack([table.column(f"c{j}").fill_null(-1).to_numpy(zero_copy_only=False) if isinstance(table, pa.RecordBatch) else table.column(f"c{j}").fill_null(-1).to_numpy() for j in range(n)], axis=1).astype(np.int64)


def _matrix(codes: np.ndarray, encoder: np.ndarray) -> np.ndarray:
    """Cells by items."""
    out = np.zeros((len(codes), encoder.shape[1]), np.uint8)
    codes = np.where((codes < 0) | (codes >= len(encoder) - 1), len(encoder) - 1, codes)  # the last row: no kept item
    for j in range(codes.shape[1]):
        out |= encoder[codes[:, j]]
    return out


def _pattern_rows(items: list[list[int]], arrays: list[pa.Array]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(items, pa.list_(pa.int32())), *arrays], ["items", *ACC])


# --- growth ---------------------------------------------------------------------------------------


def _bits(columns: np.ndarray) -> np.ndarray:
    """Rows of 0/1 columns (rows x columns) as words of 64 bits, a row of words for each column."""
    packed = np.packbits(columns.T.astype(np.uint8), axis=1)
    return np.ascontiguousarray(np.pad(packed, ((0, 0), (0, -packed.shape[1] % 8)))).view(np.uint64)


def _ones(words: np.ndarray) -> np.ndarray:
    return np.bitwise_count(words).sum(axis=-1, dtype=np.int64)


def _item_bits(codes: np.ndarray, encoder: np.ndarray, attr: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Cells of each column as words of bits, in an order in which -1 is a place that no cell takes. A column is read off the codes of its attribute (``codes``: places
    in the encoder; columns of an attribute stand together), so the matrix of cells by columns isn't made."""
    out = np.zeros((len(attr), -(-len(order) // 64) * 8), np.uint8)
    last, own = -1, order
    for k, a in enumerate(attr.tolist()):
        if a != last:
            last, own = a, np.where(order < 0, len(encoder) - 1, codes[order, a])
        packed = np.packbits(encoder[:, k][own])
        out[k, : len(packed)] = packed
    return out.view(np.uint64)


def _groups(parts: list[np.ndarray]) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """An order of cells, each part of it padded to whole words (-1), and the words of each."""
    ends = np.cumsum([0, *(-(-len(x) // 64) for x in parts)]).tolist()
    padded = [y for x in parts for y in (x, np.full(-len(x) % 64, -1))]
    return np.concatenate([np.zeros(0, np.int64), *padded]), list(zip(ends[:-1], ends[1:], strict=True))


def _alike(sums: np.ndarray) -> list[np.ndarray] | None:
    """Cells by equal sums; none where they are too many parts."""
    ranked = np.lexsort(sums.T)
    starts = np.flatnonzero((np.diff(sums[ranked], axis=0) != 0).any(axis=1)) + 1
    return np.split(ranked, starts) if len(sums) and len(starts) < MOST_GROUPS and 64 * len(starts) <= len(sums) else None


class Held:
    """Cells as bit sets. Where 0/1 outcomes bring few different sums, as in cells that stand for a few rows each, cells of equal sums stand together, and the sums of a set
    are its numbers of bits in each group times the group's. Where cells stand for few rows, so do their rows, by outcome. Else counts, and sums of 0/1 outcomes, are
    numbers of bits of each binary digit of them, and other sums are taken over the cells of a frequent pattern."""

    def __init__(self, matrix, sums: np.ndarray, weights: Weights, item, attr, sign):
        """``matrix``: 0/1, cells by items, or what makes bits of an order of cells."""
        self.item, self.attr, self.sign = item, attr, sign
        boolean = weights.q == 0 and weights.s == 1
        self.groups = self.planes = self.sums = None
        order = np.arange(len(sums))
        if boolean and (parts := _alike(sums)) is not None:
            order, self.groups = _groups(parts)
            self.group_sums = sums[[x[0] for x in parts]].astype(np.int64)
        elif boolean and sums[:, 0].sum() <= max(4 * len(sums), BLOCK):  # a row of each cell for each of its rows, by outcome
            counts = sums.astype(np.int64)
            defined, o = counts[:, 1] if weights.counted else counts[:, 0], counts[:, -1]
            order, self.groups = _groups([np.repeat(order, n) for n in (o, defined - o, counts[:, 0] - defined)])
            self.group_sums = np.array([[1, *[d] * weights.counted, x] for d, x in ((1, 1), (1, 0), (0, 0))])
        else:
            self.sums = sums
            whole = sums[:, : weights.width if boolean else 1].astype(np.int64)
            self.digits = [_bits(np.stack([(c >> k) & 1 for k in range(max(1, int(c.max(initial=1)).bit_length()))], axis=1)) for c in whole.T]
            self.planes = self.digits[0]
        self.words = None
        self.items = matrix(order) if callable(matrix) else _bits(np.where((order < 0)[:, None], 0, matrix[order]))

    def within(self, words: np.ndarray) -> Held:
        """The same for sets that are given by these words alone, as all their others are empty."""
        out = copy.copy(self)
        out.words = words if self.words is None else self.words[words]
        if self.groups is not None:
            ends = np.searchsorted(words, [x for g in self.groups for x in g]).tolist()
            out.groups = list(zip(ends[::2], ends[1::2], strict=True))
        else:
            out.digits = [d[:, words] for d in self.digits]
            out.planes = out.digits[0]
        return out

    def _grouped(self, sets: np.ndarray) -> np.ndarray:
        ones = np.bitwise_count(sets)
        return np.stack([ones[:, a:b].sum(axis=1, dtype=np.int64) for a, b in self.groups], axis=1) @ self.group_sums

    def counts(self, sets: np.ndarray) -> np.ndarray:
        if self.groups is not None:
            return self._grouped(sets)[:, 0]
        return sum(_ones(sets & plane) << k for k, plane in enumerate(self.planes))

    def rest(self, sets: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """All sums of the sets' cells."""
        if self.groups is not None:
            return self._grouped(sets)
        if len(self.digits) == self.sums.shape[1]:
            return np.stack([counts, *(sum(_ones(sets & plane) << k for k, plane in enumerate(planes)) for planes in self.digits[1:])], axis=1)
        return np.rint(np.stack([self._over(x) for x in sets])).astype(np.int64)

    def _over(self, own: np.ndarray) -> np.ndarray:
        """The sums of a set's cells, as a product: whole numbers below 2^53 in any order."""
        at = np.flatnonzero(np.unpackbits(np.ascontiguousarray(own).view(np.uint8)))
        if self.words is not None:
            at = (self.words[at >> 6] << 6) + (at & 63)
        return np.ones(len(at)) @ self.sums[at]


def _narrowed(held: Held, sets: np.ndarray, own: np.ndarray) -> tuple[Held, np.ndarray]:
    """The sets' cells within a set, without the words that it leaves empty where these are many."""
    if len(own) < NARROW or 3 * len(words := np.flatnonzero(own)) > len(own):
        return held, sets & own
    return held.within(words), sets[:, words] & own[words]


def _sorted(codes: np.ndarray) -> np.ndarray:
    """An order in which cells with the same codes of the first attributes stand together, so that a pattern of these leaves most words empty."""
    key = np.zeros(len(codes), np.int64)
    for c in codes.T:
        used = np.unique(c)
        if (int(key.max(initial=0)) + 1) * len(used) >= 1 << 40:
            break
        key = key * len(used) + np.searchsorted(used, c)
    return np.argsort(key, kind="stable")


def _grow(held: Held, least: int, longest: int, unit: tuple[int, int], items: list, sums: list) -> None:
    """All frequent patterns that begin with an item and go on in one later attribute (or, of length one, don't go on)."""
    first, second = unit
    if second < 0:
        own = held.items[first : first + 1]
        items.append([int(held.item[first])])
        sums.append(held.rest(own, held.counts(own)))
        return

    def step(held: Held, prefix: list, polarity: int, sets: np.ndarray, ext: np.ndarray, heads: int) -> None:
        """``ext``: columns that may follow, with their cells within the prefix's; only the first ``heads`` of them do here."""
        counts = held.counts(sets)
        frequent = counts >= least
        here = np.flatnonzero(frequent[:heads])
        if not len(here):
            return
        sums.append(held.rest(sets[here], counts[here]))
        items.extend([*prefix, x] for x in held.item[ext[here]].tolist())
        if len(prefix) + 1 >= longest:
            return
        attrs, signs = held.attr[ext], held.sign[ext]
        for k in here.tolist():
            own = polarity or int(signs[k])
            after = frequent & (attrs > attrs[k])
            if own:
                after &= signs * own >= 0
            after = np.flatnonzero(after)
            if len(after):
                part, below = _narrowed(held, sets[after], sets[k])
                step(part, [*prefix, int(held.item[ext[k]])], own, below, ext[after], len(after))

    fits = held.sign * held.sign[first] >= 0
    ext = np.flatnonzero(((held.attr == second) | (held.attr > second) & (longest > 2)) & fits)
    heads = int((held.attr[ext] == second).sum())
    if heads:
        part, sets = _narrowed(held, held.items[ext], held.items[first])
        step(part, [int(held.item[first])], int(held.sign[first]), sets, ext, heads)


def growth(cells: DataFrame, p: Problem) -> DataFrame:
    """Pattern growth from cells that all tasks hold; more cells than they may hold are left to ``levelwise``. A unit of work is a first item with the
    attribute of the second; units are dealt out by falling share of work."""
    item, attr, sign = p.columns()
    n, spark = len(p.by_attr), cells.sparkSession
    most = GROWTH_ENTRIES // max(1, len(item))
    weights = Weights.of(p.totals, _wide(cells))
    schema = f"items array<int>, {weights.schema}"
    if not len(item):
        return spark.createDataFrame([], schema)
    if p.cells is not None and p.cells > most:
        return levelwise(cells, p)
    own = cells.select(*(f"c{j}" for j in range(n)), *ACC)
    table = (own.limit(most + 1) if p.cells is None else own).toArrow()
    if table.num_rows > most:
        return levelwise(cells, p)
    codes, encoder, sums = _codes(table, n), p.encoder(), weights.matrix(table)
    known = np.where((codes < 0) | (codes >= len(encoder) - 1), len(encoder) - 1, codes)
    order = _sorted(known)
    known, sums = known[order], sums[order]
    by_code = [np.bincount(c, sums[:, 0], len(encoder)) for c in known.T]
    counts = np.array([by_code[a] @ encoder[:, k] for k, a in enumerate(attr)])
    chosen = np.flatnonzero(counts >= p.least)
    item, attr, sign, counts, seen = item[chosen], attr[chosen], sign[chosen], counts[chosen], encoder[:, chosen]
    work = [(k, a) for k in range(len(item)) for a in (-1, *range(int(attr[k]) + 1, n)) if a < 0 or p.longest > 1]
    work.sort(key=lambda u: (-float(counts[u[0]]) * (2.0 ** (n - u[1]) if u[1] >= 0 else 0.0), u))
    held = Held(lambda order: _item_bits(known, seen, attr, order), sums, weights, item, attr, sign)
    shared = spark.sparkContext.broadcast(held)  # at most GROWTH_ENTRIES bits, for at most four rows a cell, and the sums
    parts = max(1, min(len(work), (8 if len(sums) * len(item) > SMALL else 1) * spark.sparkContext.defaultParallelism))
    least, longest = p.least, p.longest

    def mine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batch.column(0).to_pylist():
                for unit in work[part::parts]:
                    items: list = []
                    found: list = []
                    _grow(shared.value, least, longest, unit, items, found)
                    rows = np.concatenate(found) if found else np.zeros((0, weights.width), np.int64)
                    for at in range(0, len(items), 1 << 16):
                        yield _pattern_rows(items[at : at + (1 << 16)], weights.arrays(rows[at : at + (1 << 16)]))

    return spark.range(0, parts, 1, parts).mapInArrow(mine, schema)


# --- levelwise ------------------------------------------------------------------------------------


def _count_pairs(batches: Iterator[pa.RecordBatch], parents, encoder, n: int, item, attr, sign, weights: Weights) -> Iterator[pa.RecordBatch]:
    """For each prefix (columns, its children's columns, their pairs that may be) the sums of prefix + pair over the task's cells."""
    order = sorted(range(len(parents)), key=lambda q: parents[q][0])
    sums = [np.zeros((weights.width, len(pairs)), np.int64) for _, _, pairs in parents]

    def block(ones: np.ndarray, w: np.ndarray) -> None:
        stack: list[tuple[int, np.ndarray]] = []  # the path to the present prefix, with the rows that hold it
        whole = np.arange(len(ones))
        for q in order:
            prefix, children, pairs = parents[q]
            common = 0
            while common < min(len(stack), len(prefix)) and stack[common][0] == prefix[common]:
                common += 1
            del stack[common:]
            for c in prefix[common:]:
                above = stack[-1][1] if stack else whole
                stack.append((c, above[ones[above, c] > 0]))
            rows = stack[-1][1] if stack else whole
            if not len(rows):
                continue
            own, mine = ones[np.ix_(rows, children)].astype(np.float64), w[rows]
            a, b = pairs.T
            for k in range(weights.width):
                sums[q][k] += np.rint(((own * mine[:, k : k + 1]).T @ own)[a, b]).astype(np.int64)

    held, rows = [], 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= BLOCK:
            table = pa.Table.from_batches(held)
            for at in range(0, rows, BLOCK):
                part = table.slice(at, BLOCK)
                block(_matrix(_codes(part, n), encoder), weights.matrix(part))
            held, rows = [], 0
    if rows:
        table = pa.Table.from_batches(held)
        block(_matrix(_codes(table, n), encoder), weights.matrix(table))
    for (prefix, children, pairs), total in zip(parents, sums, strict=True):
        some = np.flatnonzero(total[0])
        if len(some):
            head = [int(item[c]) for c in prefix]
            names = [head + ([int(item[children[a]])] if a == b else [int(item[children[a]]), int(item[children[b]])]) for a, b in pairs[some].tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.list_(pa.int32())), *(pa.array(total[k][some]) for k in range(weights.width))], ["items", *(f"w{k}" for k in range(weights.width))])


def levelwise(cells: DataFrame, p: Problem) -> DataFrame:
    """Length at a time, cells staying where they are: a task counts all candidates of a length over its blocks of cells and sends one row per
    candidate, so a length is one scan of cells and one shuffle of sums. Candidates are pairs of frequent extensions of a frequent prefix that are
    frequent as a pair; prefixes are told to tasks in shares of bounded size, as many passes as that takes. Each length ends with a checkpoint."""
    item, attr, sign = p.columns()
    n, weights, encoder = len(p.by_attr), Weights.of(p.totals, _wide(cells)), p.encoder()
    spark = cells.sparkSession
    if not len(item):
        return spark.createDataFrame([], f"items array<int>, {weights.schema}")
    own = cells.select(*(f"c{j}" for j in range(n)), *ACC)
    place = {int(i): k for k, i in enumerate(item)}
    fields = "items array<int>, " + ", ".join(f"w{k} long" for k in range(weights.width))

    def counted(parents) -> DataFrame:
        shared = spark.sparkContext.broadcast(parents)
        found = own.mapInArrow(lambda batches: _count_pairs(batches, shared.value, encoder, n, item, attr, sign, weights), fields)
        return found.groupBy("items").agg(*weights.columns()).where(F.col("cnt") >= p.least)

    everything = np.arange(len(item))
    a, b = np.meshgrid(everything, everything, indexing="ij")
    may = (a == b) | ((attr[a] < attr[b]) & (sign[a] * sign[b] >= 0) & (p.longest > 1))
    level = cut(counted([((), everything, np.argwhere(may))]))
    found = [level]
    # The frequent pairs, at most items squared, tell which candidates of later lengths are worth counting.
    linked = np.zeros((len(item), len(item)), bool)
    for r in level.where(F.size("items") == 2).select("items").collect():
        linked[place[r["items"][0]], place[r["items"][1]]] = True
    for length in range(3, p.longest + 1):
        last = F.element_at("items", -1)
        prefix = F.slice("items", 1, length - 2)
        parents = found[-1].where(F.size("items") == length - 1).groupBy(prefix.alias("prefix")).agg(F.array_sort(F.collect_list(last)).alias("children")).where(F.size("children") > 1)
        parents = cut(parents)
        pairs = F.sum(F.size("children") * F.size("children"))
        row = parents.agg(F.count("*").alias("n"), F.coalesce(pairs, F.lit(0)).alias("pairs")).first()
        if not row["n"]:
            break
        shares = max(math.ceil(row["n"] / PREFIXES), math.ceil(row["pairs"] * 8 * weights.width / HELD_BYTES))
        parts = []
        for share in range(shares):
            mine = parents if shares == 1 else parents.where(F.pmod(F.xxhash64("prefix"), F.lit(shares)) == share)
            told = []
            for r in mine.collect():  # a bounded share of the prefixes
                columns, children = tuple(place[i] for i in r["prefix"]), np.array(sorted(place[i] for i in r["children"]))
                fits = linked[np.ix_(children, children)]
                if fits.any():
                    told.append((columns, children, np.argwhere(fits)))
            if told:
                parts.append(cut(counted(told)))
        if not parts:
            break
        level = parts[0]
        for part in parts[1:]:
            level = level.union(part)
        found.append(level)
    out = found[0]
    for level in found[1:]:
        out = out.union(level)
    return out


def choose(p: Problem, cells: int) -> str:
    """``growth`` while all tasks can hold the cells; else ``cube`` while a cell's generalisations are few, else ``levelwise``."""
    n = len(p.by_attr)
    if cells * sum(map(len, p.by_attr)) <= GROWTH_ENTRIES:
        return "growth"
    spread = 1
    for own in p.by_attr:
        spread *= 1 + max((len(p.paths[i]) for i in own if i in p.paths), default=0)
    return "cube" if spread <= 4096 and n <= 6 and p.longest == n else "levelwise"


STRATEGIES = {"cube": cube, "levelwise": levelwise, "growth": growth}
