"""Mixing sources to target weights by weighted fair queueing.

Every copy of every shuffled document gets a virtual finish time: its source's
cumulative words divided by the source's target.  All copies are ranked by that
time and the ranking is cut where the words reach the total budget, so at any
cut the sources stand in the ratio of their targets.

Running sums are two-level, so that no source and no time range lands in one
task: rows fall into about sqrt(N) hash buckets, buckets are summed, and only
bucket totals meet in a window.  Text never leaves the scan.

Edge cases: a null source is a source of its own, last in order; null or blank
text has size 0 and is never taken; documents without an identifier are shuffled
by their text; repeated rows are separate documents; rows
with equal virtual time are ranked by source; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keytree.llm.state import cut

WORD = r"[^\x20\x09-\x0D]+"
#: Most sources that are joined by broadcast; more are joined by shuffle.
BROADCAST_SOURCES = 20_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sized: DataFrame, weights: Sequence[float], ratio: float, epochs: float) -> DataFrame:
    """(source, sid, n, source_size, target, total): ``ratio`` of all words shared by weight, at most ``epochs`` times a source."""
    by = sized.groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("source_size"))
    ordered = by.withColumn("sid", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    cap = F.lit(float(epochs)) * F.col("source_size")
    ranked = ordered.withColumn("w", F.element_at(cycle, ((F.col("sid") - 1) % len(weights) + 1).cast("int"))).withColumn("cap", cap)
    order = Window.orderBy(F.col("cap") / F.col("w"), "sid")
    everything = Window.partitionBy()
    filled = (
        ranked.withColumn("total", F.sum("source_size").over(everything))
        .withColumn("capped_before", F.coalesce(F.sum("cap").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("w_left", F.sum("w").over(order.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("level", (F.lit(float(ratio)) * F.col("total") - F.col("capped_before")) / F.col("w_left"))
        .withColumn("open_level", F.min(F.when(F.col("level") * F.col("w") < F.col("cap"), F.struct(F.col("cap") / F.col("w"), "sid", "level"))).over(everything)["level"])
    )
    capped = F.col("open_level").isNull() | (F.col("level") * F.col("w") >= F.col("cap"))
    return filled.withColumn("target", F.when(capped, F.col("cap")).otherwise(F.col("open_level") * F.col("w"))).select("source", "sid", "n", "source_size", "target", "total")


def mix(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), ratio: float = 1.5, epochs: int = 2, seed: str = "", key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """Per row of ``docs``: doc_id, size, source, source_size, target, copies (0..epochs) and taken = copies * size."""
    if epochs < 1 or ratio < 0 or ratio > epochs or not weights or min(weights) <= 0:
        raise ValueError("need positive weights and 0 <= ratio <= epochs")
    shuffled = F.md5(F.concat(F.lit(seed), F.coalesce(F.col(key).cast("string"), F.col(text), F.lit(""))))
    sized = cut(docs.select(F.col(key).alias("doc_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"), shuffled.alias("h")))
    sources = cut(source_targets(sized, weights, ratio, epochs))
    n_sources, rows, total = sources.agg(F.count(F.lit(1)), F.sum("n"), F.max("total")).first()
    span = max(256, math.isqrt(rows or 0))
    buckets = F.greatest(F.lit(1), F.ceil(F.col("n") / span))
    at = F.conv(F.substring("h", 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))
    side = sources.withColumnRenamed("source", "s")
    if n_sources <= BROADCAST_SOURCES:
        side = F.broadcast(side)
    placed = sized.join(side, F.col("source").eqNullSafe(F.col("s"))).drop("s").withColumn("bucket", F.floor(at * buckets))
    starts = placed.groupBy("sid", "bucket").agg(F.sum("size").alias("b_size"))
    starts = starts.select("sid", "bucket", (F.sum("b_size").over(Window.partitionBy("sid").orderBy("bucket")) - F.col("b_size")).alias("before"))
    inside = Window.partitionBy("sid", "bucket").orderBy("h", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    timed = placed.withColumn("run", F.sum("size").over(inside)).join(starts, ["sid", "bucket"]).withColumn("run", F.col("run") + F.col("before"))
    timed = cut(timed.select("doc_id", "source", "sid", "size", "source_size", "target", F.array(*[F.when(F.col("target") > 0, (F.col("run") + F.col("source_size") * j) / F.col("target")) for j in range(epochs)]).alias("finish")))

    # the cut: a histogram of finish times finds the bucket where the budget runs out, then that bucket is ranked exactly
    slots = span
    slot = lambda t: F.least(F.lit(2 * slots), F.floor(t * slots))
    budget = int(math.floor(ratio * (total or 0)))
    items = timed.select("sid", "size", F.explode("finish").alias("t")).where("size > 0 and t is not null").withColumn("slot", slot(F.col("t")))
    totals = items.groupBy("slot").agg(F.sum("size").alias("s"))
    edge = totals.withColumn("upto", F.sum("s").over(Window.orderBy("slot"))).where(F.col("upto") > budget).agg(F.min(F.struct("slot", "upto", "s")).alias("e")).first()["e"]
    if edge is None:
        taken = lambda t: t.isNotNull()
    else:
        left = budget - (edge["upto"] - edge["s"])
        ranked = items.where(F.col("slot") == edge["slot"]).withColumn("upto", F.sum("size").over(Window.orderBy("t", "sid").rowsBetween(Window.unboundedPreceding, 0)))
        last = ranked.where(F.col("upto") <= left).agg(F.max(F.struct("t", "sid")).alias("m")).first()["m"]
        taken = lambda t: (slot(t) < edge["slot"]) | (F.lit(False) if last is None else (slot(t) == edge["slot"]) & ((t < last["t"]) | (t == last["t"]) & (F.col("sid") <= last["sid"])))
    copies = sum((F.when(taken(F.col("finish")[j]), 1).otherwise(0) for j in range(epochs)), F.lit(0))
    copies = F.when(F.col("size") > 0, copies).otherwise(0)
    return timed.withColumn("copies", copies).select("doc_id", "size", "source", "source_size", "target", "copies", (F.col("copies") * F.col("size")).cast("long").alias("taken"))
