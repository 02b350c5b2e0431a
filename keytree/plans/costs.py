"""Cost measures: closed forms per query from list lengths, and counted operations of the kernels."""

from __future__ import annotations

from collections import Counter
from math import ceil, log2
from time import perf_counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.operators import kernels
from keytree.operators.engines import Batch

BLOCK = 200


def closed_form(batch: Batch, block: int = BLOCK) -> DataFrame:
    """Per query and engine the analysed bounds: blocks read, LCA, deeper-of-two and comparison operations."""
    lists = batch.words.groupBy("query_id", "k").agg(
        F.min("n").alias("n_min"), F.max("n").alias("n_max"), F.sum("n").alias("n_all"), F.sum(F.ceil(F.col("n") / block)).alias("blocks_all"),
        F.sum(F.when(F.col("i") > 0, F.ceil(F.log2(F.col("n") + 1)))).alias("logs"), F.min(F.when(F.col("i") == 0, F.ceil(F.col("n") / block))).alias("lead_blocks"),
    )
    k1, lead = F.col("k") - 1, F.col("n_min")
    pairs = k1 * lead
    engines = F.array(
        F.struct(F.lit("probe").alias("engine"), F.least(F.col("lead_blocks") + 2 * pairs, F.col("blocks_all")).alias("blocks"), (2 * pairs).alias("lca_ops"), pairs.alias("deeper_ops"), F.coalesce(lead * F.col("logs"), F.lit(0)).alias("comparisons")),
        F.struct(F.lit("cursor").alias("engine"), F.col("blocks_all").alias("blocks"), (2 * pairs).alias("lca_ops"), pairs.alias("deeper_ops"), (F.col("n_all") - lead + pairs).alias("comparisons")),
        F.struct(F.lit("stack").alias("engine"), F.col("blocks_all").alias("blocks"), F.col("n_all").alias("lca_ops"), F.lit(0).alias("deeper_ops"), (F.col("k") * F.col("n_all")).alias("comparisons")),
    )
    out = lists.select("query_id", "k", "n_min", "n_max", F.explode(engines).alias("e"))
    return out.select("query_id", F.col("k").cast("int").alias("k"), "n_min", "n_max", "e.engine", *[F.col(f"e.{c}").cast("long").alias(c) for c in ("blocks", "lca_ops", "deeper_ops", "comparisons")])


def cursor_reads(batch: Batch) -> DataFrame:
    """(query_id, i, read, n): members of each further list up to the first one at or after the last lead node, where a cursor stops, and all members."""
    stop = batch.lead.groupBy("query_id").agg(F.max("key").alias("last"))
    rows = batch.others.join(F.broadcast(stop) if batch.small else stop, "query_id")
    passed = F.count_if(F.col("key") < F.col("last")) + F.least(F.count_if(F.col("key") >= F.col("last")), F.lit(1))
    return rows.groupBy("query_id", "i").agg(passed.alias("read"), F.count(F.lit(1)).alias("n"))


def counted(lists: list[list[tuple[int, ...]]], engine: str, buffer: int | None = None, block: int = BLOCK) -> dict:
    """Operations that a kernel makes on one query's sorted lists (shortest first)."""
    counts: Counter = Counter()
    began = perf_counter()
    if engine == "stack":
        answers = kernels.stack_roots(lists, counts=counts)
        counts["blocks"] = sum(ceil(len(s) / block) for s in lists)
    elif engine in ("probe", "cursor"):
        stream = kernels.eager_roots(lists, buffer, kernels.Probe if engine == "probe" else kernels.Cursor, counts, block)
        answers = []
        for x in stream:
            if not answers:
                counts["first_us"] = int((perf_counter() - began) * 1e6)
            answers.append(x)
    else:
        raise ValueError("engine must be probe, cursor or stack")
    return {"engine": engine, "k": len(lists), "n_min": len(lists[0]), "n_max": max(map(len, lists)), "answers": len(answers), "seconds": perf_counter() - began} | {c: counts[c] for c in ("lca_ops", "deeper_ops", "comparisons", "blocks", "peak_nodes", "lookups", "first_us")}


def lists_of(batch: Batch, query_id: int) -> list[list[tuple[int, ...]]]:
    """One query's lists as sorted paths on the driver, for the counted kernels."""
    rows = batch.rows.where(F.col("query_id") == query_id).select("i", batch.ids.dewey(F.col("key")).alias("d")).collect()
    out: dict[int, list] = {}
    for r in rows:
        out.setdefault(r["i"], []).append(tuple(map(int, r["d"].split("."))))
    return [sorted(out[i]) for i in sorted(out)]


def predicted(n: list[int], depth: int) -> dict[str, float]:
    """Memory-resident cost of each engine up to a constant, from list lengths."""
    lead, k, most, total = min(n), len(n), max(n), sum(n)
    return {"probe": k * depth * lead * max(1.0, log2(most + 1)), "cursor": k * lead + depth * (total - lead), "stack": depth * total, "brute": k * depth * float(__import__("math").prod(n))}
