"""What a user does with answers: dotted ids, subtrees, witnesses, JSON and HTML, totals by group."""

from __future__ import annotations

from html import escape

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keytree.functions.ids import Ids
from keytree.operators.engines import Batch


def dotted(answers: DataFrame, ids: Ids) -> DataFrame:
    """query_id, dewey, depth."""
    return answers.select("query_id", ids.dewey(F.col("key")).alias("dewey"), F.col("depth").cast("int").alias("depth"))


def _under(answers: DataFrame, rows: DataFrame, ids: Ids) -> DataFrame:
    """Rows joined to the answers at or above them, by equality on their ancestors at the depths that answers have."""
    up = rows.withColumn("__up", F.explode(ids.path(F.col("key"), F.col("depth"))))
    return up.withColumn("answer", F.col("__up.key")).drop("__up").join(answers.select(F.col("query_id").alias("__q"), F.col("key").alias("answer")), "answer")


def subtrees(answers: DataFrame, nodes: DataFrame, ids: Ids) -> DataFrame:
    """(query_id, answer, key, depth, tag, text): the nodes of every answer's subtree."""
    return _under(answers, nodes.select("key", "depth", "tag", "text"), ids).select(F.col("__q").alias("query_id"), "answer", "key", "depth", "tag", "text")


def witnesses(answers: DataFrame, batch: Batch) -> DataFrame:
    """(query_id, answer, word, witness): the first node with each keyword in each answer's subtree."""
    found = _under(answers, batch.rows.select("query_id", "word", "key", "depth"), batch.ids).where("__q = query_id")
    return found.groupBy("query_id", "answer", "word").agg(F.min("key").alias("witness"))


def witness_map(answers: DataFrame, batch: Batch) -> DataFrame:
    """(query_id, answer, found): keyword -> dotted id of its witness."""
    w = witnesses(answers, batch).withColumn("at", batch.ids.dewey(F.col("witness")))
    return w.groupBy("query_id", "answer").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("word", "at")))).alias("found"))


def to_json(answers: DataFrame, nodes: DataFrame, ids: Ids) -> DataFrame:
    """(query_id, dewey, json): the subtree of an answer as an ordered array of nodes."""
    rows = subtrees(answers, nodes, ids).withColumn("id", ids.dewey(F.col("key")))
    packed = rows.groupBy("query_id", "answer").agg(F.transform(F.array_sort(F.collect_list(F.struct("key", "id", "tag", "text"))), lambda r: F.struct(r["id"].alias("id"), r["tag"].alias("tag"), r["text"].alias("text"))).alias("n"))
    return packed.select("query_id", ids.dewey(F.col("answer")).alias("dewey"), F.to_json("n").alias("json"))


def to_html(answers: DataFrame, nodes: DataFrame, ids: Ids, max_nodes: int = 1000) -> list[str]:
    """Answer trees as nested lists, for display; more than ``max_nodes`` nodes are an error, as they come to the driver."""
    rows = subtrees(answers, nodes, ids).orderBy("query_id", "answer", "key").limit(max_nodes + 1).collect()
    if len(rows) > max_nodes:
        raise ValueError(f"the answers have more than {max_nodes} nodes; take fewer with first(), or raise max_nodes")
    out: list[str] = []
    current, depth, parts = None, 0, []
    for r in rows:
        if (r["query_id"], r["answer"]) != current:
            if parts:
                out.append("".join(parts) + "</ul>" * depth)
            current, depth, parts = (r["query_id"], r["answer"]), 0, []
            base = r["depth"]
        level = r["depth"] - base + 1
        parts.append("<ul>" * max(0, level - depth) + "</ul>" * max(0, depth - level))
        depth = level
        parts.append(f"<li><b>{escape(r['tag'])}</b> {escape(r['text'] or '')}</li>")
    if parts:
        out.append("".join(parts) + "</ul>" * depth)
    return out


def by_group(answers: DataFrame, ids: Ids, mode: str = "rollup") -> DataFrame:
    """Answers counted by query and depth with subtotals: rollup, cube, or grouping sets."""
    own = answers.select("query_id", F.col("depth").cast("int").alias("depth"))
    if mode == "rollup":
        grouped = own.rollup("query_id", "depth")
    elif mode == "cube":
        grouped = own.cube("query_id", "depth")
    elif mode == "sets":
        return own.sparkSession.sql("SELECT query_id, depth, count(*) AS n FROM {own} GROUP BY GROUPING SETS ((query_id), (depth), ())", own=own)
    else:
        raise ValueError("mode must be rollup, cube or sets")
    return grouped.agg(F.count(F.lit(1)).alias("n"))


def first(answers: DataFrame, n: int) -> DataFrame:
    """The first n answers of each query in document order."""
    return answers.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("key"))).where(F.col("rank") <= n)
