"""A corpus from raw documents to token files, in five stages.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage before
kept; its result is written as Parquet and read again as the next one's docs. All
but the last return the columns of documents, extra ones included. Rows that repeat
a doc_id and text share its decisions. Empty tables go through all stages. Columns of
any name, those of the stages' own work included, come through unchanged.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from logsift.llm import decontaminate, mixing, near_duplicates, token_files, toxicity
from logsift.llm.scratch import small_batches, stored

#: SQL can't express the first and the last stage; tests hold each stage against plain Python on its own input.
ORACLE_SQL = None


def whole_rows(docs: DataFrame) -> DataFrame:
    """_row, doc_id, text: own columns of any name are out of the way in _row."""
    return docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("_row"), docs["doc_id"].alias("doc_id"), docs["text"].alias("text"))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not take for toxic. Null and empty texts have the score of no evidence and stay; repeated rows go or stay together."""
    small_batches(spark)
    model = toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.scored(whole_rows(docs), model, "_score").where("_score < 0.5").select("_row.*")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group: the one with the smallest id. Null, empty and blank texts and null ids are in no group and stay; repeated rows of a kept document stay."""
    small_batches(spark)
    gone = near_duplicates.classes(docs).where("not kept").select(F.col("doc_id").alias("_gone")).distinct()
    return whole_rows(docs).join(gone, F.col("doc_id") == F.col("_gone"), "left_anti").select("_row.*")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any passage of the benchmark. Null and empty texts hold none and stay; each row is judged by its own text."""
    small_batches(spark)
    found = decontaminate.find(whole_rows(docs).select("_row", "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), keep=("_row",))
    return found.where(F.size("hits") == 0).select("_row.*")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, in the order of training. Null and empty texts have size 0 and go where their place in the source falls; a null source is one source; ties go by id."""
    return mixing.mixed(docs)


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each document, from the files written. The files keep the order of docs, that of training. A null or empty text is its end id alone; a document that docs hold twice is written twice."""
    small_batches(spark)
    return token_files.encode_and_read(docs, order=token_files.stored_order(docs))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("token_files", write_tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
