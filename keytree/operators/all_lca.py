"""Every lowest common ancestor of one node per list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.functions.lineage import cut
from keytree.operators import match
from keytree.operators.engines import Batch, _combinations, _full, masks, props
from keytree.operators.index import TreeIndex
from keytree.operators.prune import with_following

METHODS = ("walk", "mask", "brute")
#: Depth from which the walk, whose cost has the square of it, is worth a warning.
SHALLOW = 16


def walk(batch: Batch, strategy: str = "window", check: str = "exact") -> DataFrame:
    """Smallest roots and those of their ancestors that pass the check; each ancestor is examined from one root only."""
    ids = batch.ids
    several = batch.words.where("k > 1").select("query_id").distinct()
    own = batch.lead.where("k = 1").select("query_id", "key", "depth").distinct()
    roots = cut(props(batch, strategy).join(F.broadcast(several) if batch.small else several, "query_id", "left_semi"))
    stops = with_following(roots.select("query_id", "key", "depth"), ["query_id"], ids).withColumn("stop", F.coalesce(ids.lca_depth(F.col("key"), F.col("depth"), F.col("after.key"), F.col("after.depth")), F.lit(0)))
    steps = F.explode(ids.path(F.col("key"), F.col("depth"), F.col("stop") + 1, F.col("depth") - 1)).alias("v")
    above = stops.select("query_id", "key", steps).select("query_id", F.col("v.key").alias("v"), F.col("v.depth").alias("dv"), ids.prefix(F.col("key"), F.col("v.depth") + 1).alias("child"))
    return own.unionByName(roots).unionByName(passing(batch, above, strategy, check)).distinct()


def passing(batch: Batch, above: DataFrame, strategy: str = "window", check: str = "exact") -> DataFrame:
    """(query_id, key, depth): those of ``above`` (query_id, v, dv, child), ancestors of smallest roots through a child, that are LCAs."""
    ids = batch.ids
    above = above.withColumn("uncle", ids.next_sibling(F.col("child"), F.col("dv") + 1))
    lists = batch.words.select("query_id", "i")
    tests = cut(above.join(F.broadcast(lists) if batch.small else lists, "query_id"))
    asked = tests.select("query_id", "i", F.col("v").alias("key"), F.col("dv").alias("depth")).unionByName(tests.select("query_id", "i", F.col("uncle").alias("key"), (F.col("dv") + 1).alias("depth"))).distinct()
    found = (match.match_theta if strategy == "theta" else match.match_window)(asked, batch.rows.select("query_id", "i", "key", "depth"), ids)
    right = found.groupBy("query_id", "i", "key").agg(F.first("right").alias("right"))
    of_v = right.select("query_id", "i", F.col("key").alias("v"), F.col("right").alias("r_v"))
    of_uncle = right.select("query_id", "i", F.col("key").alias("uncle"), F.col("right").alias("r_u"))
    judged = tests.join(of_v, ["query_id", "i", "v"]).join(of_uncle, ["query_id", "i", "uncle"])
    beside = F.coalesce(ids.covers(F.col("v"), F.col("dv"), F.col("r_u.key"), F.col("r_u.depth")), F.lit(False))
    if check == "exact":
        before = F.coalesce(F.col("r_v.key") < F.col("child"), F.lit(False))
    elif check == "printed":  # defective: takes a member below the child itself for one beside it
        before = F.coalesce((F.col("r_v.key") != F.col("v")) & (F.col("r_v.key") < F.col("uncle")) & (F.col("r_v.key") != F.col("child")), F.lit(False))
    else:
        raise ValueError("check must be exact or printed")
    return judged.groupBy("query_id", "v", "dv").agg(F.max(before | beside).alias("ok")).where("ok").select("query_id", F.col("v").alias("key"), F.col("dv").alias("depth"))


def mask(batch: Batch) -> DataFrame:
    """Set form: a node with all keywords below is an LCA iff it holds one itself or they come from two children."""
    every = masks(batch)
    children = every.where("depth > 1").select("query_id", batch.ids.prefix(F.col("key"), F.col("depth") - 1).alias("key")).groupBy("query_id", "key").agg(F.count(F.lit(1)).alias("children"))
    full = _full(every, batch.most).join(children, ["query_id", "key"], "left")
    return full.where("own or (k > 1 and children >= 2)").select("query_id", "key", "depth")


def all_lcas(index: TreeIndex, queries: DataFrame, method: str = "walk", check: str = "exact", lists: str = "full") -> DataFrame:
    """(query_id, key, depth).  Needs full lists: core lists lose LCAs."""
    if lists != "full":
        raise ValueError("all LCAs need full lists")
    if method not in METHODS:
        raise ValueError(f"method must be one of {METHODS}")
    if method == "walk" and index.ids.depth > SHALLOW:
        import warnings

        warnings.warn(f"the tree is {index.ids.depth} deep; the walk's cost grows with the square of that", stacklevel=2)
    batch = Batch(index, queries)
    return walk(batch, check=check) if method == "walk" else mask(batch) if method == "mask" else _combinations(batch)
