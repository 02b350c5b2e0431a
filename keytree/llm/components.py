"""Connected components by alternating large-star and small-star steps.

Each round is two aggregations over the edges; rounds grow with the logarithm
of the graph's diameter.  Labels are the smallest vertex of a component.  The
edges of a hub stay where they are: its minimum is broadcast, and the number of
hubs is bounded by the share of all edges that makes one.  Nodes of fewer than
LEAST_HUB edges are no hubs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm.state import cut

#: Most nodes that count as hubs, and the least edges of one.
HUBS, LEAST_HUB = 1000, 10_000


def _stars(edges: DataFrame, n_edges: int, large: bool) -> DataFrame:
    both = edges.select("u", "v")
    if large:
        both = both.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = both.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("c")).select("u", F.least("u", "m").alias("m"), "c")
    if n_edges <= LEAST_HUB:
        joined = both.join(low.select("u", "m"), "u")
    else:
        # 2 E ends cannot make more than HUBS nodes of over 2 E / HUBS edges each
        crowded = F.col("c") > max(2 * n_edges // HUBS, LEAST_HUB)
        at_hub = both.join(F.broadcast(low.where(crowded).select("u", F.col("m").alias("hub_m"))), "u", "left")
        joined = at_hub.where("hub_m is not null").select("u", "v", F.col("hub_m").alias("m")).unionByName(at_hub.where("hub_m is null").select("u", "v").join(low.where(~crowded).select("u", "m"), "u"))
    if large:
        out = joined.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
    return out.where("u != v").distinct()


def connected_components(edges: DataFrame, left: str, right: str, max_rounds: int = 60) -> DataFrame:
    """(node, component): component is the smallest node reachable.  Nodes without an edge are absent.

    Null ends and self-loops are ignored; repeated edges count once.
    """
    now = cut(
        edges.select(F.greatest(left, right).alias("u"), F.least(left, right).alias("v"))
        .where(F.col(left).isNotNull() & F.col(right).isNotNull() & (F.col(left) != F.col(right)))
        .distinct()
    )
    for _ in range(max_rounds):
        n_edges = now.count()
        if not n_edges:
            break
        # finished when the edges are stars around smaller centres: no centre is a leaf, no leaf has two centres
        centre = now.select(F.col("v").alias("u"))
        tangled = now.join(centre.distinct(), "u", "left_semi").limit(1).count() or now.groupBy("u").count().where("count > 1").limit(1).count()
        if not tangled:
            break
        now = cut(_stars(_stars(now, n_edges, True), 2 * n_edges, False))
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
