"""Documents to packed training sequences, in five stages of contractflow.llm.

Each stage works on all documents that the one before kept; all but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common
from contractflow.llm.bin_packing import bin_packing
from contractflow.llm.debruijn_dedup import debruijn_dedup
from contractflow.llm.decontamination import decontamination
from contractflow.llm.jaccard_join import jaccard_classes
from contractflow.llm.toxicity_chain import toxicity_chain, train

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose last link of the chain stays under its cut.

    A null or empty text has no toxic word and stays; rows given twice are judged alike; without documents or without labels
    of both kinds all stay; other columns than COLUMNS are left out.
    """
    docs = docs.select(*COLUMNS)
    chain = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity_chain(docs, chain).where(F.col("p_toxic") < chain.cut).select(*COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of each class with the least id (null ids last, then the least sha256 of the text); texts without words all stay, rows that repeat id and text once."""
    found = jaccard_classes(docs)
    grouped = found.where("n_shingles > 0").groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("null"), "did", "dh")).alias("first"))
    kept = grouped.select("first.did", "first.dh").union(found.where("n_shingles = 0").select("did", "dh")).distinct()
    keyed = common.row_identity(docs.select(*COLUMNS))
    rows = keyed.join(kept, ["did", "dh"], "left_semi")
    repeated = found.groupBy("did", "dh").count().where("count > 1").select("did", "dh")  # rows given twice, seldom any
    once = rows.join(repeated, ["did", "dh"], "left_semi").dropDuplicates(["did", "dh"])
    return rows.join(repeated, ["did", "dh"], "left_anti").unionByName(once).select(*COLUMNS)


def drop_repeated_spans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents; one that loses words is left with the others, joined by one space, and its new n_chars."""
    rows = docs.select(*COLUMNS)
    changed = debruijn_dedup(rows).where(F.size("spans") > 0).select("did", "dh", "kept").groupBy("did", "dh").agg(F.first("kept").alias("kept"))
    keyed = common.row_identity(rows)
    chars = F.when(F.col("kept").isNotNull(), F.length("kept").cast("long")).otherwise(F.col("n_chars"))
    return keyed.join(changed, ["did", "dh"], "left").select("doc_id", F.coalesce("kept", "text").alias("text"), "lang", "source", chars.alias("n_chars"))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no benchmark item is found in."""
    docs = docs.select(*COLUMNS)
    found = decontamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    found = found.select(F.coalesce("doc_id", F.lit(common.NULL_ID)).alias("did"), "dh").distinct()
    keyed = common.row_identity(docs)
    return keyed.join(found, ["did", "dh"], "left_anti").select(*COLUMNS)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    A null or empty text has its end id alone; rows given twice are packed twice; no documents give no pieces.
    """
    return bin_packing(docs, with_ids=False).drop("ids")


STAGES = [
    ("toxicity", drop_toxic),
    ("near_copies", drop_near_copies),
    ("repeated_spans", drop_repeated_spans),
    ("decontamination", drop_contaminated),
    ("packing", pack_sequences),
]

#: Trained models, MinHash and token ids are beyond SQL: tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = common.checkpointed(docs)
    return docs
