"""A training-data pipeline over ``documents``: language, near duplicates, mixture, token ids.

Each stage reads what its predecessor wrote and keeps the columns of documents;
the last returns the encoded documents.
"""

from __future__ import annotations

import posixpath
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytree.llm.fair_mix import mix, word_count
from keytree.llm.jaccard_join import similar_components
from keytree.llm.langid import Model, held_out
from keytree.llm.state import shared_dir
from keytree.llm.unigram import encode

#: Least posterior of the predicted language for a document to stay.
SURE = 0.5


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a recognised language (no letters, or an unsure prediction).

    Where no labelled document teaches a language, all documents with a letter stay.
    """
    model = Model.train(docs.where(~held_out(F.col("doc_id"))))
    if not model.labels:
        return docs.where(F.col("text").rlike(r"\p{L}"))
    return model.predict(docs, "text", docs.columns, SURE, ("__lang", "__score")).where("__lang != 'und'").drop("__lang", "__score")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose five-word shingle sets link at 0.8 or more: the one of the smallest doc_id."""
    groups = similar_components(docs, 5, (80, 100))
    gone = groups.where("component_id is not null and doc_id != component_id").select("doc_id").distinct()
    kept = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    # rows that repeat a doc_id are copies, too: of each id with repeats one row stays
    repeated = groups.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id")
    if repeated.isEmpty():
        return kept
    single = kept.join(repeated, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(*docs.columns)
    return kept.join(repeated, "doc_id", "left_anti").select(*docs.columns).unionByName(single)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources mixed to weights 5, 2, 1: each document once for each time that the mix takes it.

    A null source is one of its own; documents of no word are never taken; rows that
    share a doc_id and a size are taken as often as the one taken most.
    """
    taken = mix(docs).where("copies > 0").groupBy("doc_id", "size").agg(F.max("copies").alias("__copies"))
    taken = taken.select(F.col("doc_id").alias("__id"), F.col("size").alias("__size"), "__copies")
    sized = docs.withColumn("__words", word_count(F.col("text")))
    both = sized.join(taken, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__words") == F.col("__size")))
    return both.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).select(*docs.columns)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Unigram piece ids of each document, with a check that they decode to its text.

    Null and empty texts have no piece; equal texts have equal ids.
    """
    from keytree import _tokenizer_assets

    return encode(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


STAGES = [("language", identify_language), ("near duplicates", drop_near_duplicates), ("mixture", mix_sources), ("pieces", encode_pieces)]

#: The language model and the segmentation have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written as Parquet in the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = posixpath.join(shared_dir(spark), f"pipeline-{uuid.uuid4().hex}")
    for k, (_, stage) in enumerate(STAGES):
        at = posixpath.join(folder, str(k))
        stage(spark, docs, sf_dir).write.parquet(at)
        docs = spark.read.parquet(at)
    return docs
