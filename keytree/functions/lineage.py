"""Cutting lineage in the folder that the whole cluster shares."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame


def cut(df: DataFrame) -> DataFrame:
    """The rows of ``df``, written once to the checkpoint folder of the session.

    Only where none is set (local tests) does a temporary folder of this machine serve.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        at = spark.conf.get("spark.checkpoint.dir", None)
        if at is None:
            if not context.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            at = tempfile.mkdtemp(prefix="keytree-checkpoint-")
        context.setCheckpointDir(at)
    return df.checkpoint(eager=True)
