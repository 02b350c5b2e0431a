"""The experiments as tables: engines over frequency cells, buffer sizes, id encodings."""

from __future__ import annotations

import os
import subprocess
import sys
from pathlib import Path
from statistics import mean
from time import perf_counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytree.operators import engines
from keytree.operators.engines import Batch
from keytree.operators.index import TreeIndex, build, storage
from keytree.plans import workloads
from keytree.plans.costs import counted, lists_of
from keytree.sources import trees

Cell = tuple[int, ...]
ENGINES = ("probe", "cursor", "stack")


def counted_cells(index: TreeIndex, cells: list[Cell], n_queries: int = 5, buffer: int | None = None) -> list[dict]:
    """Mean counted operations per cell and engine, from the kernels on each query's lists (bench scale: lists come to the driver)."""
    batch = Batch(index, workloads.natural(index.freq, cells, n_queries))
    ids = sorted(r["query_id"] for r in batch.words.select("query_id").distinct().collect())
    rows: dict[tuple[int, str], list[dict]] = {}
    for q in ids:
        lists = lists_of(batch, q)
        for e in ENGINES:
            rows.setdefault((q // 1000, e), []).append(counted(lists, e, None if e == "stack" else buffer))
    return [{"cell": cells[c], "engine": e} | {k: mean(r[k] for r in got) for k in ("n_min", "n_max", "answers", "lca_ops", "deeper_ops", "comparisons", "blocks", "peak_nodes", "seconds")} for (c, e), got in sorted(rows.items())]


def buffer_sweep(index: TreeIndex, cell: Cell, sizes: tuple[int | None, ...] = (1, 3, 16, 256, None)) -> list[dict]:
    """Time to the first answer, total time and nodes held, by buffer size."""
    batch = Batch(index, workloads.natural(index.freq, [cell], 1))
    first = batch.words.select("query_id").first()
    if first is None:
        return []
    lists = lists_of(batch, first["query_id"])
    return [{"buffer": p} | {k: v for k, v in counted(lists, "probe", p).items() if k in ("first_us", "seconds", "peak_nodes", "answers")} for p in sizes]


def timed_cells(index: TreeIndex, cells: list[Cell], n_queries: int = 40, algorithms: tuple[str, ...] = ENGINES, runs: int = 1) -> list[dict]:
    """Seconds of a batch of queries per cell and distributed engine: of the first run, and the mean of those after it."""
    out = []
    for cell in cells:
        queries = workloads.natural(index.freq, [cell], n_queries).persist()
        for name in algorithms:
            seconds = []
            for _ in range(runs):
                began = perf_counter()
                engines.roots(index, queries, name).write.format("noop").mode("overwrite").save()
                seconds.append(perf_counter() - began)
            out.append({"cell": cell, "engine": name, "first": round(seconds[0], 3), "hot": round(mean(seconds[1:] or seconds), 3)})
    return out


def write_postings(nodes: DataFrame, kind: str, path: str) -> None:
    """The postings of a tree in one id encoding, sorted; packed ids as differences, as a sorted list allows."""
    rows = build(nodes, kind).postings.repartitionByRange("word", "key").sortWithinPartitions("word", "key")
    rows.write.mode("overwrite").options(**storage(kind)).parquet(path)


def growth(spark: SparkSession, sf_dirs: list[str], path: str) -> list[dict]:
    """Postings, bytes and build seconds of the corpus index by size of the documents."""
    out = []
    for sf_dir in sf_dirs:
        nodes = trees.build(spark, sf_dir, "corpus").persist()
        for kind in ("packed", "array"):
            at = f"{path}/{Path(sf_dir).name}-{kind}"
            began = perf_counter()
            write_postings(nodes, kind, at)
            seconds = perf_counter() - began
            text = spark.read.parquet(f"{sf_dir}/documents.parquet").agg(F.sum(F.octet_length("text"))).first()[0]
            out.append({"tables": Path(sf_dir).name, "ids": kind, "text_bytes": text, "bytes": sum(p.stat().st_size for p in Path(at).rglob("*.parquet")), "seconds": round(seconds, 3)})
        nodes.unpersist()
    return out


_COLD = """
import sys, time
from pyspark.sql import SparkSession
from keytree.operators import engines
from keytree.operators.index import TreeIndex
at, queries, engine, cpus, work = sys.argv[1:]
spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.checkpoint.dir", work).getOrCreate()
spark.range(1).count()
began = time.perf_counter()
engines.roots(TreeIndex.read(spark, at), spark.read.parquet(queries), engine).write.format("noop").mode("overwrite").save()
print("seconds", time.perf_counter() - began)
"""


def cold(index_at: str, queries_at: str, queries: DataFrame, engine: str, cpus: str, runs: int = 3) -> float:
    """Mean seconds of a batch in processes of its own: nothing compiled, nothing read before (the system's file cache stays)."""
    queries.write.mode("overwrite").parquet(queries_at)
    home = str(Path(__file__).resolve().parents[2])
    taken = []
    for _ in range(runs):
        told = subprocess.run([sys.executable, "-c", _COLD, index_at, queries_at, engine, cpus, f"{queries_at}-work"], capture_output=True, text=True, check=True, env={**os.environ, "PYTHONPATH": home}).stdout
        taken.append(float(told.split("seconds")[-1]))
    return round(mean(taken), 3)


def encodings(nodes: DataFrame, path: str, kinds: tuple[str, ...] = ("packed", "array")) -> dict[str, float]:
    """Seconds to build and write the postings of a tree under each id encoding."""
    out = {}
    for kind in kinds:
        began = perf_counter()
        write_postings(nodes, kind, f"{path}/{kind}")
        out[kind] = perf_counter() - began
    return out
