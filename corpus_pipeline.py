"""A training-data pipeline over ``documents``: each stage reads what the one before it wrote.

All stages, in any edge case: an empty table gives an empty one; null and empty texts have no letter, so the first stage drops them (given to
a later stage alone, they stay: they have no copy, no benchmark item and no secret, and the mix takes no document without words); texts are read
whole; further columns, whatever they are called, keep their place and values; ties are decided by id and then by text, so reruns agree.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hierdiv.llm import decontam, jaccard, langid, mixing, secrets
from hierdiv.llm.common import discard, fresh_name, stored, table


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter and those of which no language is clearly likeliest. Rows are judged one by one, so repeated
    rows share their fate; ids, null ones too, don't matter but for what is learned from."""
    return langid.accepted(docs, langid.train(docs.select("doc_id", "text", "lang")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps of each group of near copies the document of least id, and of equal rows one. Rows without id or words stay;
    rows that share an id are judged by their own texts."""
    return jaccard.one_of_each(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item; rows are judged one by one. Null and empty items are held by none."""
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps all documents and replaces the secrets in their texts; n_chars follows where it isn't null."""
    return secrets.redact_secrets(docs).withColumn("n_chars", F.when(F.col("n_chars").isNotNull(), F.length("text")).cast(docs.schema["n_chars"].dataType))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, with how often and what it knows of them: size, source_size, target, copies, taken. Where
    documents have a column of such a name, the mix's gets underscores before it. Rows alike in id, source and size are taken together,
    as often as the most taken of them."""
    facts = ["size", "source_size", "target", "copies", "taken"]
    names = {c: fresh_name(c, docs.columns) for c in facts}
    key = {c: fresh_name(f"_mix_{c}", docs.columns) for c in ("doc_id", "source", "size")}
    queue = mixing.fair_queue(docs.select("doc_id", "source", "text")).where("copies > 0")
    chosen = queue.groupBy("doc_id", "source", "size").agg(F.max(F.struct("copies", "source_size", "target", "taken")).alias("most"))
    chosen = chosen.select(*(F.col(c).alias(k) for c, k in key.items()), *(F.col(f"most.{c}").alias(names[c]) for c in facts if c != "size"))
    own = docs.withColumn(names["size"], mixing.word_count(F.col("text")))
    match = F.col(f"`{names['size']}`") == F.col(key["size"])
    for c in ("doc_id", "source"):
        match &= F.col(c).eqNullSafe(F.col(key[c]))
    return own.join(chosen, match).select(*(F.col(f"`{c}`") for c in docs.columns), *(F.col(names[c]) for c in facts))


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("decontaminate", decontaminate),
    ("redact", redact),
    ("mix", mix),
]

#: The language model, the alignment and the decoders are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        before, docs = docs, stored(stage(spark, docs, sf_dir), f"stage-{name}")
        discard(before)
    return docs
