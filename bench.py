"""Headline timings: index builds, the three frequency workloads by engine, all LCAs, and the cost counters beside them.

Prints one JSON line.  BENCH_SF_DIR names the tables, BENCH_CPUS the threads,
BENCH_RUNS the hot repetitions (the fastest counts in ``queries``, the mean of those
after the first in ``hot_mean``).  BENCH_CELLS=all times every cell of the three
grids instead of one line of each; BENCH_COLD=1 adds runs in fresh processes.
"""

from __future__ import annotations

import json
import os
import shutil
import tempfile
import time
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytree.operators import all_lca, engines
from keytree.operators.index import TreeIndex, build
from keytree.plans import costs, experiments, workloads
from keytree.sources import trees

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "2"))
CELLS = os.environ.get("BENCH_CELLS", "line")
COLD = os.environ.get("BENCH_COLD", "0") == "1"
ENGINES = ("probe", "cursor", "stack")
QUERIES = 40


def main() -> None:
    work = Path(tempfile.mkdtemp(prefix="keytree-bench-"))
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", str(work / "checkpoint")).config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    measures: dict[str, object] = {}

    hot_mean: dict[str, float] = {}

    def timed(name: str, run, times: int = 1) -> None:
        took = []
        for _ in range(times):
            began = time.perf_counter()
            run()
            took.append(time.perf_counter() - began)
        seconds[name] = round(min(took), 3)
        if times > 1:
            hot_mean[name] = round(sum(took[1:]) / (times - 1), 3)

    def drain(df: DataFrame) -> None:
        df.write.format("noop").mode("overwrite").save()

    nodes_at = str(work / "nodes")
    timed("nodes_corpus", lambda: trees.build(spark, SF_DIR, "corpus").write.mode("overwrite").parquet(nodes_at))
    nodes = spark.read.parquet(nodes_at)
    size = lambda path: sum(p.stat().st_size for p in Path(path).rglob("*.parquet"))
    for kind in ("packed", "array"):
        timed(f"index_{kind}", lambda k=kind: experiments.write_postings(nodes, k, str(work / f"postings-{k}")))
        measures[f"postings_bytes_{kind}"] = size(work / f"postings-{kind}")
    timed("index_full", lambda: build(nodes).write(str(work / "index")))
    measures["index_bytes"] = size(work / "index")
    index = TreeIndex.read(spark, str(work / "index"))

    scale = {"sf0.1": 10, "sf0.01": 100, "sf0.001": 1000}.get(Path(SF_DIR).name, 10)
    cells = {
        "w8": workloads.two_words(100, scale)[-2:],
        "w9": workloads.growing_count(1_000, scale, (3,)),
        "w10": workloads.equal(10_000, scale, (2,)),
    }
    for name, own in cells.items():
        batch = workloads.natural(index.freq, own, QUERIES).persist()
        measures[f"{name}_queries"] = batch.count()
        for engine in ("probe", "cursor", "stack", "mask"):
            timed(f"{name}_{engine}", lambda b=batch, e=engine: drain(engines.roots(index, b, e)), RUNS)
        sums = costs.closed_form(engines.Batch(index, batch)).groupBy("engine").agg(F.sum("blocks").alias("blocks"), F.sum("lca_ops").alias("lca_ops"), F.sum("comparisons").alias("comparisons")).collect()
        measures[f"{name}_costs"] = {r["engine"]: {"blocks": r["blocks"], "lca_ops": r["lca_ops"], "comparisons": r["comparisons"]} for r in sums}
    # one line of each grid: the longer list grows (W8), lists are added (W9, W10)
    grids = workloads.grids(scale) if CELLS == "all" else {"w8": workloads.two_words(100, scale), "w9": workloads.growing_count(1_000, scale), "w10": workloads.equal(10_000, scale)}
    for name, own in grids.items():
        measures[f"{name}_cells"] = experiments.timed_cells(index, own, QUERIES, ENGINES)
        measures[f"{name}_lengths"] = [r.asDict() for r in workloads.lengths(index.freq, workloads.natural(index.freq, own, QUERIES)).orderBy("cell").collect()]
    measures["counted"] = experiments.counted_cells(index, cells["w8"] + cells["w9"], 3)
    measures["buffers"] = experiments.buffer_sweep(index, cells["w8"][-1])
    # beside the sizes above, those of the smaller tables
    smaller = [p for p in sorted(Path(SF_DIR).parent.glob("sf*")) if p.is_dir() and size(p) < size(Path(SF_DIR))]
    measures["sizes"] = experiments.growth(spark, [str(p) for p in smaller], str(work / "growth"))
    batch = workloads.natural(index.freq, cells["w8"], QUERIES).persist()
    plain = TreeIndex(build(nodes, "array").ids, spark.read.parquet(str(work / "postings-array")))
    packed = TreeIndex(index.ids, spark.read.parquet(str(work / "postings-packed")))
    for name, own in (("packed", packed), ("array", plain)):
        timed(f"query_{name}", lambda o=own: drain(engines.roots(o, batch, "cursor")), RUNS)
    if COLD:
        measures["cold"] = {e: experiments.cold(str(work / "index"), str(work / "queries"), batch, e, CPUS) for e in ENGINES}
    timed("all_lca_walk", lambda: drain(all_lca.all_lcas(index, batch, "walk")))
    timed("all_lca_mask", lambda: drain(all_lca.all_lcas(index, batch, "mask")))
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "hot_mean": hot_mean, "measures": measures, "sf": Path(SF_DIR).name}))
    spark.stop()
    shutil.rmtree(work, ignore_errors=True)


if __name__ == "__main__":
    main()
