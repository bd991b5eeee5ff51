"""Corpus pipeline over `documents`: quality rules, near-duplicate groups, benchmark decontamination, PII, BPE.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next one's docs.
All but the last return the columns of documents (doc_id, text, lang, source, n_chars); further columns of the input are
dropped. Where a stage changes a text, n_chars follows it.

Defined results: the quality stage rejects null, empty and short texts; the other stages pass null and empty texts on (their ids are
empty). Rows with null ids are in no near-duplicate group and stay; rows of one repeated id stay or go together in that stage and are
judged row by row in the others; repeated rows are alike. Empty tables give empty tables. A long text is taken whole by all.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mendline.llm import bpe, decontaminate, jaccard_join, pii, quality
from mendline.llm.common import materialize, read_table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Near-duplicate stage: words of a shingle and least similarity in percent.
SHINGLE_WORDS, SIMILARITY = 5, 80
#: Decontamination: benchmark items of fewer words stand in too many clean texts to tell anything.
LEAST_ITEM_WORDS = 3


def with_text(docs: DataFrame, text: str) -> DataFrame:
    return docs.select("doc_id", F.col(text).alias("text"), "lang", "source", F.length(text).cast("long").alias("n_chars"))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go; of the others, lines that break a rule go."""
    return with_text(quality.judge(docs.select(*COLUMNS)).where("kept"), "clean_text")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the one whose id names the group. Texts without words form no groups."""
    docs = docs.select(*COLUMNS)
    groups = jaccard_join.jaccard_groups(docs, SHINGLE_WORDS, SIMILARITY)
    losers = groups.where("component_id <> doc_id").select("doc_id").distinct()
    return jaccard_join.without(docs, materialize(losers, "losers"))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a verified benchmark passage go."""
    marked = decontaminate.mark(docs.select(*COLUMNS), read_table(spark, sf_dir, "benchmark"), least_words=LEAST_ITEM_WORDS)
    return marked.where(F.size("leaks") == 0).select(*COLUMNS)


def pii_pseudonyms(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data are replaced by pseudonyms of their format."""
    return with_text(pii.pseudonymize(docs.select(*COLUMNS), key=pii.session_key(spark)), "text")


def bpe_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of what is left."""
    return bpe.digests(bpe.encode_documents(docs, keep=["doc_id"]))


STAGES = [
    ("quality rules", quality_rules),
    ("n-gram Jaccard join", near_duplicates),
    ("benchmark decontamination", decontamination),
    ("PII", pii_pseudonyms),
    ("BPE encoding and decoding", bpe_tokens),
]
#: Components, spaced seeds, Feistel rounds and BPE are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read back."""
    docs = read_table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = materialize(docs, f"stage-{i}")
    return docs
