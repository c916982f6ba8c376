"""A corpus pipeline of five stages, each by one of the text operators.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; its result is written as Parquet and
read again as the next one's docs. All but the last return the columns of documents, whatever else they have.

Defined cases, in every stage: an empty table gives an empty table; a null in any column is kept as it is; very long texts are
judged whole; columns are carried along by name and never clash with a stage's own. What a stage decides is said with it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from eventfacets.llm.common import shared_path, table
from eventfacets.llm.decontam import clean_documents
from eventfacets.llm.mixing import mixed_documents
from eventfacets.llm.quality import keep_documents
from eventfacets.llm.simhash import first_of_each_group
from eventfacets.llm.tokenids import token_ids
from eventfacets.ship import ship_package


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the policy rejects go: null and empty texts among them, having no words. Repeated rows are judged alike."""
    return keep_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays, the one of the least id; of rows that share it, null ids included, the least
    by hash. Null and empty texts are one group, as are repeated rows."""
    return first_of_each_group(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that leak a benchmark item go; null and empty texts leak nothing, and repeated rows go or stay together."""
    return clean_documents(docs, table(spark, sf_dir, "benchmark"))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of each source to its target, some of them twice. A null source is a source; repeated rows are taken one by one;
    texts without words count nothing and go with their place."""
    return mixed_documents(docs)


def token_files(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, read back from the files: a row for each row, repeated ones too, null ids first; null and empty
    texts have the end id alone."""
    return token_ids(docs)


STAGES = [
    ("quality rules", quality_rules),
    ("near duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("mixing", mixing),
    ("token ids", token_files),
]

#: SQL has no tokenizer and no BM25; the rows are tested against a plain version in tests/llm.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship_package(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k + 1 == len(STAGES):
            return out
        path = shared_path(spark, name.replace(" ", "-"))
        out.write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
