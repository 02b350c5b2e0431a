"""Labelled ordered trees over the given tables.

A node row is (tree, path, tag, text, words, src): path holds the sibling
ordinals from the root, and ordinals only have to be unique and in sibling order,
so natural keys serve as they are and no level needs a global sort.  ``words``
are the keywords of the node's own label: its tag, and its text.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keytree.functions.tokens import keywords

SENTENCE = "[.!?]+"


def _path(*parts: Column | int) -> Column:
    return F.array(*[(F.lit(p) if isinstance(p, int) else p).cast("bigint") for p in parts])


def _node(tree: str, path: Column, tag: str, text: Column, table: str, key: Column) -> list[Column]:
    return [
        F.lit(tree).alias("tree"), path.alias("path"), F.lit(tag).alias("tag"), text.cast("string").alias("text"),
        F.array_union(F.array(F.lit(tag)), keywords(text)).alias("words"),
        F.struct(F.lit(table).alias("tbl"), key.cast("long").alias("id")).alias("src"),
    ]


def _root(spark: SparkSession, tree: str) -> DataFrame:
    return spark.range(1).select(*_node(tree, _path(0), tree, F.lit(None), "", F.lit(None)))


def _dimension(df: DataFrame, column: str, name: str) -> DataFrame:
    """Distinct values of a low-cardinality column with their rank; broadcast after a check of its size."""
    values = df.select(F.col(column).alias(name)).distinct()
    ranked = values.select(name, (F.row_number().over(Window.orderBy(F.col(name).asc_nulls_first())) - 1).alias(f"{name}_no"))
    return F.broadcast(ranked) if ranked.limit(100_001).count() <= 100_000 else ranked


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _text_levels(tree: str, rows: DataFrame, above: list[str], table: str, key: str) -> list[DataFrame]:
    """Line and sentence nodes below ``above``; blank pieces keep their ordinal and make no node."""
    lines = rows.select(*above, F.col(key).alias("__key"), F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("line_no", "line")).where("trim(line) != ''")
    sentences = lines.select(*above, "__key", "line_no", F.posexplode(F.split("line", SENTENCE)).alias("sentence_no", "sentence")).where("trim(sentence) != ''")
    at = [F.col(c) for c in above]
    return [
        lines.select(*_node(tree, _path(0, *at, F.col("line_no")), "line", F.lit(None), table, F.col("__key"))),
        sentences.select(*_node(tree, _path(0, *at, F.col("line_no"), F.col("sentence_no")), "sentence", F.col("sentence"), table, F.col("__key"))),
    ]


def corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """root / source / lang / document / line / sentence over documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source", "lang").where("doc_id is not null")
    sources, langs = _dimension(docs, "source", "s"), _dimension(docs, "lang", "l")
    rows = docs.join(sources, docs["source"].eqNullSafe(F.col("s"))).join(langs, docs["lang"].eqNullSafe(F.col("l"))).select("doc_id", "text", "source", "lang", "s_no", "l_no")
    groups = rows.select("s_no", "l_no", "source", "lang").distinct()
    return _union([
        _root(spark, "corpus"),
        groups.select("s_no", "source").distinct().select(*_node("corpus", _path(0, F.col("s_no")), "source", F.col("source"), "documents", F.lit(None))),
        groups.select(*_node("corpus", _path(0, F.col("s_no"), F.col("l_no")), "lang", F.col("lang"), "documents", F.lit(None))),
        rows.select(*_node("corpus", _path(0, F.col("s_no"), F.col("l_no"), F.col("doc_id")), "document", F.lit(None), "documents", F.col("doc_id"))),
        *_text_levels("corpus", rows, ["s_no", "l_no", "doc_id"], "documents", "doc_id"),
    ])


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """root / region / nation / customer / order / line item / part."""
    read = lambda name, *columns: spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)
    region, nation = read("region", "r_regionkey", "r_name"), read("nation", "n_nationkey", "n_name", "n_regionkey")
    customer = read("customer", "c_custkey", "c_name", "c_nationkey", "c_mktsegment")
    orders = read("orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    items = read("lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_shipdate", "l_returnflag", "l_linestatus")
    part = read("part", "p_partkey", "p_name", "p_brand", "p_type")
    n = nation.select("n_nationkey", "n_name", "n_regionkey")
    c = customer.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    o = orders.join(c.select("c_custkey", "n_regionkey", "n_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    # line numbers repeat within an order: the ordinal is the rank by all that tells items apart
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity", "l_returnflag", "l_linestatus")
    numbered = items.withColumn("line", F.row_number().over(order) - 1)
    i = numbered.join(o.select("o_orderkey", "c_custkey", "n_regionkey", "n_nationkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    p = i.join(part, F.col("l_partkey") == F.col("p_partkey"))
    col = F.col
    nation_path = (col("n_regionkey"), col("n_nationkey"))
    item_path = (*nation_path, col("c_custkey"), col("o_orderkey"), col("line"))
    return _union([
        _root(spark, "trade"),
        region.select(*_node("trade", _path(0, col("r_regionkey")), "region", col("r_name"), "region", col("r_regionkey"))),
        nation.select(*_node("trade", _path(0, *nation_path), "nation", col("n_name"), "nation", col("n_nationkey"))),
        c.select(*_node("trade", _path(0, *nation_path, col("c_custkey")), "customer", F.concat_ws(" ", "c_name", "c_mktsegment"), "customer", col("c_custkey"))),
        o.select(*_node("trade", _path(0, *nation_path, col("c_custkey"), col("o_orderkey")), "order", F.concat_ws(" ", "o_orderstatus", "o_orderpriority"), "orders", col("o_orderkey"))),
        i.select(*_node("trade", _path(0, *item_path), "item", F.concat_ws(" ", "l_returnflag", "l_linestatus"), "lineitem", col("l_orderkey"))),
        p.select(*_node("trade", _path(0, *item_path, 0), "part", F.concat_ws(" ", "p_name", "p_brand", "p_type"), "part", col("p_partkey"))),
    ])


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """root / conversation / turn / line / sentence."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text").where("conv_id is not null and turn is not null")
    col = F.col
    return _union([
        _root(spark, "dialogue"),
        turns.select("conv_id").distinct().select(*_node("dialogue", _path(0, col("conv_id")), "conversation", F.lit(None), "conversations", col("conv_id"))),
        turns.select(*_node("dialogue", _path(0, col("conv_id"), col("turn")), "turn", col("role"), "conversations", col("conv_id"))),
        *_text_levels("dialogue", turns, ["conv_id", "turn"], "conversations", "conv_id"),
    ])


def event_nodes(events: DataFrame) -> DataFrame:
    """Event leaves below user and day; works on a stream as well."""
    day = F.unix_date(F.to_date("ts"))
    label = F.concat_ws(" ", "event_type", F.concat(F.lit("k"), F.get_json_object("props", "$.k")), F.concat(F.lit("band"), F.floor(F.col("value") / 10).cast("string")))
    return events.select(*_node("activity", _path(0, F.col("user_id"), day, F.col("event_id")), "event", label, "events", F.col("event_id")), "ts", "user_id")


def activity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """root / user / day / event."""
    leaves = event_nodes(spark.read.parquet(f"{sf_dir}/events.parquet"))
    days = leaves.select("user_id", F.element_at("path", 3).alias("day")).distinct()
    return _union([
        _root(spark, "activity"),
        days.select("user_id").distinct().select(*_node("activity", _path(0, F.col("user_id")), "user", F.lit(None), "events", F.col("user_id"))),
        days.select(*_node("activity", _path(0, F.col("user_id"), F.col("day")), "day", F.lit(None), "events", F.col("user_id"))),
        leaves.drop("ts", "user_id"),
    ])


# --- mark-up ---

# fixed values: elements without content, and elements that close an open sibling of their own kind
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_SIBLING = frozenset(("p", "li"))
_BLOCK = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header main nav ol p pre section table ul".split())
_INLINE = frozenset("a abbr b cite code em font i q s small span strong sub sup u".split())


class _Reader(HTMLParser):
    """Elements, attributes and texts of one page as (path, tag, text)."""

    def __init__(self, close_inline: bool):
        super().__init__(convert_charrefs=True)
        self.close_inline = close_inline
        self.rows: list[tuple[list[int], str, str | None]] = []
        self.stack: list[tuple[str, list[int], list[int]]] = [("", [], [0])]  # tag, path, [next child]

    def _child(self, tag: str, text: str | None) -> list[int]:
        _, path, free = self.stack[-1]
        own = [*path, free[0]]
        free[0] += 1
        self.rows.append((own, tag, text))
        return own

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        if self.close_inline and tag in _BLOCK:
            while self.stack[-1][0] in _INLINE:
                self.stack.pop()
        if tag in _SIBLING and self.stack[-1][0] == tag:
            self.stack.pop()
        own = self._child(tag, None)
        inner = [0]
        for name, value in attrs:
            self.rows.append(([*own, inner[0]], f"@{name}", value))
            inner[0] += 1
        if tag not in _VOID:
            self.stack.append((tag, own, inner))

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self.handle_starttag(tag, attrs)

    def handle_endtag(self, tag: str) -> None:
        for i in range(len(self.stack) - 1, 0, -1):
            if self.stack[i][0] == tag:
                del self.stack[i:]
                return

    def handle_data(self, data: str) -> None:
        if data.strip() and self.stack[-1][0] not in ("script", "style"):
            self._child("#text", data)


def page_nodes(html: str | None, close_inline: bool = False) -> list[tuple[list[int], str, str | None]]:
    reader = _Reader(close_inline)
    reader.feed(html or "")
    reader.close()
    return reader.rows


def site(spark: SparkSession, sf_dir: str, close_inline: bool = False) -> DataFrame:
    """root / host / page / elements, attributes and texts."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html").where("page_id is not null")
    hosts = _dimension(pages.select(F.regexp_extract("url", r"://([^/?#]*)", 1).alias("h")), "h", "host")
    placed = pages.withColumn("__host", F.regexp_extract("url", r"://([^/?#]*)", 1)).join(hosts, F.col("__host").eqNullSafe(F.col("host"))).select("page_id", "url", "html", "host", "host_no")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for page, host, html in zip(*(c.to_pylist() for c in batch.columns)):
                rows = page_nodes(html, close_inline)
                if rows:
                    paths, tags, texts = zip(*rows)
                    yield pa.RecordBatch.from_arrays([pa.array([page] * len(rows), pa.int64()), pa.array([[0, host, page, *p] for p in paths], pa.list_(pa.int64())), pa.array(tags), pa.array(texts, pa.string())], ["id", "path", "tag", "text"])

    inner = placed.select("page_id", "host_no", "html").mapInArrow(read, "id long, path array<bigint>, tag string, text string")
    col = F.col
    return _union([
        _root(spark, "site"),
        placed.select("host", "host_no").distinct().select(*_node("site", _path(0, col("host_no")), "host", col("host"), "pages", F.lit(None))),
        placed.select(*_node("site", _path(0, col("host_no"), col("page_id")), "page", col("url"), "pages", col("page_id"))),
        inner.select(F.lit("site").alias("tree"), "path", "tag", "text", F.array_union(keywords(F.col("tag")), keywords(F.col("text"))).alias("words"), F.struct(F.lit("pages").alias("tbl"), F.col("id")).alias("src")),
    ])


#: fixed values: the ids at which each word of the worked examples stands
SCHOOL = {
    "john": ["0.0.0", "0.1.0.0.0", "0.1.1.1.0", "0.1.2.0.0", "0.2.0.0.0"],
    "ben": ["0.1.1.2.0", "0.1.2.1.0", "0.2.0.0.1", "0.3.0.0.0", "0.3.1.0.0"],
    "class": ["0.1.0", "0.1.1", "0.1.2", "0.1.3", "0.1.4"],
}


def from_lists(spark: SparkSession, lists: dict[str, list[str]], tree: str = "given") -> DataFrame:
    """A tree from word lists of dotted ids; inner nodes get the tag ``n`` and no words."""
    words: dict[tuple[int, ...], list[str]] = {}
    for word, ids in lists.items():
        for one in ids:
            path = tuple(map(int, one.split(".")))
            words.setdefault(path, []).append(word)
            for n in range(1, len(path)):
                words.setdefault(path[:n], [])
    rows = [(tree, list(p), "n", " ".join(w), w, ("", None)) for p, w in sorted(words.items())]
    return spark.createDataFrame(rows, "tree string, path array<bigint>, tag string, text string, words array<string>, src struct<tbl:string,id:bigint>")


def school(spark: SparkSession, sf_dir: str = "") -> DataFrame:
    return from_lists(spark, SCHOOL, "school")


BUILDERS = {"corpus": corpus, "trade": trade, "dialogue": dialogue, "activity": activity, "site": site, "school": school}


def build(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in BUILDERS:
        raise ValueError(f"no tree {name!r}; there are {', '.join(BUILDERS)}")
    return BUILDERS[name](spark, sf_dir)


def nodes_from_json(spark: SparkSession, path: str) -> DataFrame:
    """Node rows from JSON lines of {"path": [...], "tag": ..., "text": ...}."""
    rows = spark.read.schema("path array<bigint>, tag string, text string").json(path)
    return rows.select(F.lit("json").alias("tree"), "path", "tag", "text", F.array_union(keywords(F.col("tag")), keywords(F.col("text"))).alias("words"), F.struct(F.lit("json").alias("tbl"), F.lit(None).cast("long").alias("id")).alias("src"))


def dotted(path: str) -> tuple[int, ...]:
    return tuple(map(int, re.split(r"\.", path)))
