"""Mixing sources to target weights by weighted fair queueing.

Each source's documents are shuffled by a hash and queued, a whole pass after another; a document's
virtual finish time is the words its source has queued so far over the source's target. The queue is then
put in order of finish time and cut where the mix reaches the total budget.

Only ids, sizes and hashes move; texts stay where they are. Running sums are taken in two levels, first
over slices and then within one, so that neither a source with a third of all rows nor the global order
meets in one task.

Edge cases: a null or empty text has size 0 and takes no words; a null source is a source of its own and
comes last; repeated rows of one id are each a document (they tie, and the tie is broken by a row number
that only decides which of equal rows goes first); an empty table gives an empty mix; if all sizes are 0, all targets are;
other columns than doc_id, source and text are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stored, table

#: By rank of the source's name in code point order, repeating.
WEIGHTS = (5, 2, 1)
#: No source is asked for more than this many times its size, and no document is used more often.
MAX_PASSES = 3
#: Slices of each source's shuffled order and of the order of finish times, at least; more where a slice would have more rows than this.
SLICES, SLICE_ROWS = 1024, 1 << 16


def word_count(text: Column) -> Column:
    """Number of words ``[^\\x20\\x09-\\x0D]+``; without a regular expression for each word."""
    spaced = F.translate(text, "\t\n\x0b\x0c\r", "     ")
    return F.coalesce(F.size(F.filter(F.split(spaced, " "), lambda w: w != "")), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights=WEIGHTS, passes: int = MAX_PASSES) -> DataFrame:
    """(source, source_size, weight, target): the total shared by weight, no target above ``passes`` times
    its source. Filling up by weight ends where sources in order of capacity over weight pass the level,
    so running sums over the sources give the level without rounds. One row per source is sorted here."""
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("source_docs"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*map(F.lit, weights)), (((F.row_number().over(by_name) - 1) % len(weights)) + 1).cast("int"))
    per = per.withColumn("weight", weight.cast("long")).withColumn("most", F.col("source_size") * passes)
    order = Window.orderBy(F.col("most") / F.col("weight"), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy(F.lit(1))
    level = (F.sum("source_size").over(everything) - F.coalesce(F.sum("most").over(before), F.lit(0))) / (
        F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    )
    # The source is full if even the share that is left when all before it are full exceeds what it can give.
    per = per.withColumn("level", level).withColumn("full", F.col("level") * F.col("weight") >= F.col("most"))
    final = F.min(F.when(~F.col("full"), F.struct(F.col("most") / F.col("weight"), F.col("level")))).over(everything)["level"]
    return per.select(
        "source", "source_size", "source_docs", "weight",
        F.when(F.col("full"), F.col("most").cast("double")).otherwise(F.col("weight") * final).alias("target"),
    )


def _running(df: DataFrame, keys: list[str], slice_col: str, order: list[Column], amount: str, name: str) -> DataFrame:
    """Adds the running sum of ``amount`` within keys, in the order of (slice, order)."""
    per = df.groupBy(*keys, slice_col).agg(F.sum(amount).alias("_in_slice"))
    ahead = Window.partitionBy(*keys).orderBy(slice_col).rowsBetween(Window.unboundedPreceding, -1) if keys else (
        Window.orderBy(slice_col).rowsBetween(Window.unboundedPreceding, -1)
    )
    per = per.withColumn("_ahead", F.coalesce(F.sum("_in_slice").over(ahead), F.lit(0))).drop("_in_slice")
    per = per.select(*(F.col(k).alias(f"_of_{k}") for k in [*keys, slice_col]), "_ahead")
    match = [F.col(f"_of_{k}").eqNullSafe(F.col(k)) for k in [*keys, slice_col]]
    both = df.join(per, match, "left").drop(*(f"_of_{k}" for k in [*keys, slice_col]))
    within = Window.partitionBy(*keys, slice_col).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(name, F.col("_ahead") + F.sum(amount).over(within)).drop("_ahead")


def finish_slice(finish: Column, slices: int = SLICES) -> Column:
    """Slices of equal width up to finish time 2, where the cut lies, and of equal ratio beyond: a source whose
    target is far below its size spreads there too."""
    return F.when(finish < 2, finish * slices).otherwise(slices * (1 + F.log2(finish))).cast("int")


def fair_queue(docs: DataFrame, weights=WEIGHTS, passes: int = MAX_PASSES, seed: str = "mix") -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, copies and taken words."""
    sizes = stored(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), "mix-sizes")
    slices = max(SLICES, sizes.count() // SLICE_ROWS)
    targets = source_targets(sizes, weights, passes)
    shuffled = F.md5(F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.lit(seed)))
    slot = (F.conv(F.substring("_key", 1, 12), 16, 10).cast("long") * F.lit(float(slices)) / (1 << 48)).cast("int")
    own = sizes.withColumn("_key", shuffled).withColumn("_slice", slot)
    own = _running(own, ["source"], "_slice", [F.col("_key"), F.col("doc_id")], "size", "_queued")
    t = targets.withColumnRenamed("source", "_source")
    own = own.join(t, F.col("source").eqNullSafe(F.col("_source")), "left").drop("_source")
    # Passes that can finish within the level of the cut; what lies beyond one document past it isn't needed.
    lap = F.explode(F.sequence(F.lit(0), F.greatest(F.lit(0), F.least(F.lit(passes - 1), F.ceil(F.col("target") / F.col("source_size")).cast("int"))))).alias("_lap")
    queue = (
        own.where("size > 0 AND target > 0")
        .select("doc_id", "source", "_key", "size", "target", "source_size", "_queued", lap)
        .withColumn("_finish", (F.col("_queued") + F.col("_lap") * F.col("source_size")) / F.col("target"))
        .withColumn("_slice", finish_slice(F.col("_finish"), slices))
        .select("doc_id", "source", "_key", "size", "_lap", "_finish", "_slice")
    )
    order = [F.col("_finish"), F.col("source").asc_nulls_last(), F.col("_key"), F.col("doc_id"), F.col("_lap")]
    queue = _running(queue, [], "_slice", order, "size", "_total")
    budget = sizes.agg(F.coalesce(F.sum("size"), F.lit(0)).alias("_budget"))
    chosen = (
        queue.crossJoin(F.broadcast(budget))  # one row
        .where("_total <= _budget")
        .groupBy("doc_id", "source", "_key", "size")
        .agg(F.count("*").alias("_copies"))
        .select(F.col("doc_id").alias("_doc"), F.col("source").alias("_source"), F.col("size").alias("_size"), "_copies")
    )
    # Repeated rows of one id share what was chosen for them.
    alike = Window.partitionBy("doc_id", "source", "size")
    rows = own.select("doc_id", "source", "size", "source_size", "target", F.count("*").over(alike).alias("_alike"), F.row_number().over(alike.orderBy("_key")).alias("_nth"))
    match = F.col("doc_id").eqNullSafe(F.col("_doc")) & F.col("source").eqNullSafe(F.col("_source")) & (F.col("size") == F.col("_size"))
    share = F.floor((F.coalesce(F.col("_copies"), F.lit(0)) + F.col("_alike") - F.col("_nth")) / F.col("_alike"))
    return (
        rows.join(chosen, match, "left")
        .withColumn("copies", share.cast("long"))
        .select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))
    )


def op5_fair_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    mix = fair_queue(table(spark, sf_dir, "documents"))
    return mix.select("doc_id", "size", "source_size", "target", "taken")


ORACLE = f"""
WITH s AS (SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), '-') || '|mix') AS k,
           CAST(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) AS BIGINT) AS size FROM documents),
p AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, [5, 2, 1][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w FROM s GROUP BY source),
l AS (SELECT *, 3 * source_size AS most,
      CAST((SELECT sum(size) FROM s) - coalesce(sum(3 * source_size) OVER o, 0) AS DOUBLE) / CAST((SELECT sum(w) FROM p) - coalesce(sum(w) OVER o, 0) AS DOUBLE) AS lv
      FROM p WINDOW o AS (ORDER BY 3.0::DOUBLE * source_size / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT source, source_size, CASE WHEN lv * w >= most THEN CAST(most AS DOUBLE) ELSE w * (SELECT arg_min(lv, CAST(most AS DOUBLE) / w) FROM l WHERE lv * w < most) END AS target FROM l),
q AS (SELECT s.*, t.source_size, t.target, sum(size) OVER (PARTITION BY s.source ORDER BY k, doc_id ROWS UNBOUNDED PRECEDING) AS queued
      FROM s JOIN t ON s.source IS NOT DISTINCT FROM t.source),
f AS (SELECT doc_id, source, k, size, lap, CAST(queued + lap * source_size AS DOUBLE) / target AS finish FROM q, (SELECT unnest([0, 1, 2]) AS lap) WHERE size > 0 AND target > 0),
c AS (SELECT *, sum(size) OVER (ORDER BY finish, source NULLS LAST, k, doc_id, lap ROWS UNBOUNDED PRECEDING) AS total FROM f),
n AS (SELECT doc_id, count(*) AS copies FROM c WHERE total <= (SELECT sum(size) FROM s) GROUP BY doc_id)
SELECT q.doc_id, q.size, q.source_size, q.target, CAST(coalesce(n.copies, 0) * q.size AS BIGINT) AS taken FROM q LEFT JOIN n USING (doc_id)
"""
