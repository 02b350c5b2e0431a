"""Ancestor removal: the members of a node set that have no proper descendant in it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keytree.functions.ids import Ids
from keytree.operators.match import around

STRATEGIES = ("anti", "lead", "range")


def drop_ancestors(nodes: DataFrame, by: list[str], ids: Ids, strategy: str = "anti", level: int = 3) -> DataFrame:
    """Distinct (by, key, depth) without ancestors of other members of the same group.

    anti: proper prefixes of all members, anti-joined; equality only, so it hashes
    freely.  lead: a member is an ancestor iff its successor lies below it; one
    window per group.  range: as lead, inside ranges of keys (their ancestor at
    ``level``), with the first member of the next range carried over.
    """
    own = nodes.select(*by, "key", "depth").distinct()
    if strategy == "anti":
        above = own.select(*by, F.explode(ids.path(F.col("key"), F.col("depth"), 1, F.col("depth") - 1)).alias("p")).select(*by, F.col("p.key").alias("key")).distinct()
        return own.join(above, [*by, "key"], "left_anti").select(*by, "key", "depth")
    if strategy == "lead":
        after = F.lead(F.struct("key", "depth")).over(Window.partitionBy(*by).orderBy("key"))
        return _without_descendant(own.withColumn("after", after), ids).select(*by, "key", "depth")
    if strategy == "range":
        return _without_descendant(with_following(own, by, ids, level), ids).select(*by, "key", "depth")
    raise ValueError(f"strategy must be one of {STRATEGIES}")


def with_following(nodes: DataFrame, by: list[str], ids: Ids, level: int = 3) -> DataFrame:
    """``after``: key and depth of the node that follows in its group, found inside ranges of keys and carried between them."""
    level = min(level, ids.depth)
    placed = nodes.withColumn("range", ids.prefix(F.col("key"), F.least("depth", F.lit(level))))
    node = F.struct("key", "depth")
    ends = placed.groupBy(*by, "range").agg(F.min(node).alias("lo"), F.max(node).alias("hi"))
    inside = F.lead(node).over(Window.partitionBy(*by, "range").orderBy("key"))
    rows = placed.withColumn("inside", inside).join(around(ends, by, ids, level).select(*by, "range", F.col("after").alias("carried")), [*by, "range"])
    return rows.withColumn("after", F.coalesce("inside", "carried")).drop("range", "inside", "carried")


def _without_descendant(rows: DataFrame, ids: Ids) -> DataFrame:
    below = ids.covers(F.col("key"), F.col("depth"), F.col("after.key"), F.col("after.depth"))
    return rows.where(F.col("after").isNull() | ~below)
