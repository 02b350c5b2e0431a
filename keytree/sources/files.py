"""Nodes from files and answers to files."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytree.functions.tokens import keywords
from keytree.sources.trees import page_nodes


def _finish(rows: DataFrame, tree: str) -> DataFrame:
    return rows.select(
        F.lit(tree).alias("tree"), "path", "tag", "text", F.array_union(keywords(F.col("tag")), keywords(F.col("text"))).alias("words"),
        F.struct(F.lit(tree).alias("tbl"), F.lit(None).cast("long").alias("id")).alias("src"),
    )


def nodes_from_csv(spark: SparkSession, path: str, tree: str = "csv") -> DataFrame:
    """Rows of dotted id, tag, text with a header line."""
    rows = spark.read.option("header", True).schema("id string, tag string, text string").csv(path)
    return _finish(rows.withColumn("path", F.split("id", r"\.").cast("array<bigint>")), tree)


def nodes_from_markup(spark: SparkSession, path: str, tree: str = "markup", close_inline: bool = False) -> DataFrame:
    """Whole files of XML or HTML below one root; a file's ordinal is the rank-free hash of its name."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for number, text in zip(*(c.to_pylist() for c in batch.columns)):
                rows = [([], "file", None), *page_nodes(text, close_inline)]
                yield pa.RecordBatch.from_arrays([pa.array([[0, number, *p] for p, _, _ in rows], pa.list_(pa.int64())), pa.array([t for _, t, _ in rows]), pa.array([x for _, _, x in rows], pa.string())], ["path", "tag", "text"])

    files = spark.read.text(path, wholetext=True).select((F.pmod(F.xxhash64(F.input_file_name()), F.lit(1 << 31))).alias("number"), F.col("value"))
    root = spark.range(1).select(F.array(F.lit(0).cast("bigint")).alias("path"), F.lit(tree).alias("tag"), F.lit(None).cast("string").alias("text"))
    return _finish(root.unionByName(files.mapInArrow(read, "path array<bigint>, tag string, text string")), tree)


def write_answers(answers: DataFrame, path: str, kind: str = "parquet") -> None:
    """Answers as parquet, json or csv."""
    if kind not in ("parquet", "json", "csv"):
        raise ValueError("kind must be parquet, json or csv")
    answers.write.format(kind).save(path)
