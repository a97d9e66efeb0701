"""The corpus pipeline: five stages over ``documents``, each written and read again before the next.

1. quality rules: documents that the rules reject go;
2. n-gram Jaccard join: of each group of near duplicates the document with the smallest id stays;
3. repeat removal: passages of over 50 words that occur elsewhere too are cut from the texts (a character that a cut splits goes with it):
   runs of bytes covered by strings of at least 203 bytes (51 words of three letters) that start elsewhere too, if they hold over 50 words;
4. mixing: sources are taken to their target weights, documents whole and as often as the mix says;
5. packing: what is left becomes sequences of at most 1024 tokens; rows are its pieces.

All stages but the last return the columns of documents, whatever further columns there are; n_chars follows the text.

Defined cases: null and empty texts fail the first stage's base rules (given straight to a later stage they are empty, link with nothing,
keep all of nothing, are taken by no mix, and pack as the end token alone); null doc_ids link with nothing and are kept by the second stage;
rows of one doc_id are one node there and go or stay together; repeated rows count each elsewhere; texts are read whole, however long;
ties go to the smaller doc_id; empty tables give empty tables.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairshare.llm import jaccard_join, mixing, packing, quality_rules, repeats
from fairshare.llm.common import saved
from fairshare.shipping import ship


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    kept = quality_rules.kept_documents(docs, _table(spark, sf_dir, "labels"))
    return kept.select(*docs.columns)


def neardup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    found = jaccard_join.jaccard_components(docs)
    # rows of one id stay together: they are one node
    gone = found.where("doc_id != component_id").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def repeats_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    rest = [c for c in docs.columns if c not in ("doc_id", "text")]
    held = docs.select("doc_id", "text", F.struct(*[F.col(c) for c in rest]).alias("rest")) if rest else docs
    cut = repeats.without_repeats(held, as_text=True, least_words=repeats.PASSAGE_WORDS, length=repeats.PASSAGE_BYTES, gram=repeats.PASSAGE_GRAM)
    columns = {c: F.col("rest").getField(c) for c in rest} | {"doc_id": F.col("doc_id"), "text": F.col("kept_text")}
    if "n_chars" in rest:
        columns["n_chars"] = F.length("kept_text").cast(docs.schema["n_chars"].dataType)
    return cut.select(*[columns[c].alias(c) for c in docs.columns])


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return mixing.mixed_documents(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return packing.packed_documents(docs)


STAGES = [
    ("quality rules", quality_stage),
    ("n-gram Jaccard join", neardup_stage),
    ("suffix-array dedup", repeats_stage),
    ("mixing sources to target weights", mixing_stage),
    ("best-fit packing", packing_stage),
]

#: The stages' thresholds, components and tokens are beyond SQL; the tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = saved(docs, "stage")
    return docs
