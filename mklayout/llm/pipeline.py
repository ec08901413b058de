"""The training-data pipeline: toxic documents go, one of each near-duplicate group stays, repeated passages go, the rest is packed.

Every stage takes null, empty and very long texts, null or repeated ids, repeated rows, empty tables and any further
columns, whatever their names; the filtering stages return exactly the columns they get.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import alike, packing, suffix_dedup, toxicity
from .common import staged
from .tokens import vocabulary

#: A document is rejected from this score on; bytes of a string that must not repeat, whatever its words: 51 short words can have fewer and stay.
REJECT, PASSAGE = 0.5, 200
#: Runs that a packing worker remembers in a generation: the heap beside it has grown for the stages before.
HELD = 50_000


def _numbered(docs: DataFrame, name: str) -> DataFrame:
    """docs with a number for each row, fixed by writing it: ids may be null or repeat. Their order is that of doc_id's."""
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.repartitionByRange(n, F.col("doc_id").asc_nulls_last(), F.xxhash64("text")).sortWithinPartitions(F.col("doc_id").asc_nulls_last(), F.xxhash64("text"))
    return staged(rows.withColumn(name, F.monotonically_increasing_id()), "numbered")


def toxic_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the network scores below REJECT. It learns from labels of documents that are not held out.

    Null and empty texts are scored as texts without words; of repeated rows all go or all stay.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    net = toxicity.fit(toxicity.labelled_windows(docs, labels, toxicity.learn_from()))
    return toxicity.keep_below(docs, net, REJECT)


def near_copies_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each group linked by Jaccard similarity 0.8 of five-word shingles.

    Rows without words are one group each and all stay. Null ids come last; among equal ids the least hash of the text stays.
    """
    (row,) = suffix_dedup.free_names(["_row"], docs.columns)
    rows = _numbered(docs, row)
    worded = rows.where(F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    groups = alike.alike_groups(worded.select(F.col(row).alias("uid"), "text"))
    lost = groups.where("uid <> group").select(F.col("uid").alias(row))
    return rows.join(lost, row, "left_anti").select(*docs.columns)


def passages_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the bytes of strings of PASSAGE bytes that repeat; a character that loses a byte goes whole, n_chars follows.

    Null texts stay null; no row goes, a text that consists of repeats becomes empty.
    """
    names = suffix_dedup.free_names(suffix_dedup.NAMES, docs.columns)
    stripped = suffix_dedup.strip_repeats(docs, length=PASSAGE, names=tuple(names), whole=True)
    lost = F.col(names[1]) > 0
    out = stripped.withColumn("text", F.when(F.col("text").isNull() | ~lost, F.col("text")).otherwise(F.col(names[3])))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(lost, F.length("text").cast("long")).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of packed sequences, without the ids' bytes but their checksum. A null or empty text is its end id alone."""
    out = packing.pack(docs, vocabulary("word_bpe_49k.json"), 1, held=HELD)
    return out.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "tier", "step_group")


STAGES = [("toxicity", toxic_out), ("near_duplicates", near_copies_out), ("passages", passages_out), ("packing", packed)]

#: SQL can't express the network, the fingerprints, the suffix array or the tokenizer: tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
