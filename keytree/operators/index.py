"""Inverted lists of a tree: postings, frequency table, core lists, blocks and their directory."""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keytree.functions.ids import ArrayIds, ByteIds, Ids, LongIds, ids_for
from keytree.operators.prune import drop_ancestors

BLOCK_SIZE = 200
WORD_BUCKETS = 64
FORMAT = 2


@dataclass
class TreeIndex:
    """``postings`` is (word, key, depth), a row per word and node; everything else follows from it."""

    ids: Ids
    postings: DataFrame
    nodes: DataFrame | None = None
    block_size: int = BLOCK_SIZE
    _stored: dict[str, DataFrame] = field(default_factory=dict)

    @cached_property
    def freq(self) -> DataFrame:
        """word, n: the length of each list."""
        return self._stored.get("freq") or self.postings.groupBy("word").agg(F.count(F.lit(1)).alias("n"))

    @cached_property
    def core(self) -> DataFrame:
        """Postings without members that are ancestors of others on their list."""
        return self._stored.get("core") or drop_ancestors(self.postings, ["word"], self.ids)

    @cached_property
    def blocks(self) -> DataFrame:
        """word, block_no, rows: runs of ``block_size`` postings in key order.

        Ranks are three-level: ranges of keys are counted, counts are summed inside
        coarser ranges and over these, and a row's rank is its rank in its range
        plus the rows of earlier ranges.
        """
        if "blocks" in self._stored:
            return self._stored["blocks"]
        ranked = self.ranked().withColumn("block_no", F.floor((F.col("rank") - 1) / self.block_size).cast("int"))
        return ranked.groupBy("word", "block_no").agg(F.array_sort(F.collect_list(F.struct("key", "depth"))).alias("rows"))

    def ranked(self, level: int = 4) -> DataFrame:
        """Postings with their rank on their list."""
        placed = self.postings.withColumn("range", self.ids.prefix(F.col("key"), F.least("depth", F.lit(min(level, self.ids.depth)))))
        sizes = placed.groupBy("word", "range").agg(F.count(F.lit(1)).alias("c")).withColumn("coarse", self.ids.coarse(F.col("range"), min(level, self.ids.depth)))
        upto = lambda c, by, order: F.sum(c).over(Window.partitionBy(*by).orderBy(order)) - F.col(c)
        tops = sizes.groupBy("word", "coarse").agg(F.sum("c").alias("t")).select("word", "coarse", upto("t", ["word"], "coarse").alias("far"))
        before = sizes.withColumn("near", upto("c", ["word", "coarse"], "range")).join(tops, ["word", "coarse"]).select("word", "range", (F.col("near") + F.col("far")).alias("before"))
        inside = F.row_number().over(Window.partitionBy("word", "range").orderBy("key"))
        return placed.withColumn("inside", inside).join(before, ["word", "range"]).select("word", "key", "depth", (F.col("inside") + F.col("before")).alias("rank"))

    @cached_property
    def directory(self) -> DataFrame:
        """word, block_no, first, last, n: what an index keeps in memory of its blocks."""
        if "directory" in self._stored:
            return self._stored["directory"]
        return self.blocks.select("word", "block_no", F.element_at("rows", 1).alias("first"), F.element_at("rows", -1).alias("last"), F.size("rows").alias("n"))

    def stats(self) -> DataFrame:
        """words, postings, blocks and ids per block."""
        return self.directory.agg(F.countDistinct("word").alias("words"), F.sum("n").alias("postings"), F.count(F.lit(1)).alias("blocks"), F.avg("n").alias("ids_per_block"))

    def tiles(self, n: int) -> DataFrame:
        """(word, n, place, tile): words from the most to the least frequent, in ``n`` tiles of equal size, the first ones larger by one.

        Places are counted by length and by the words' first letters, so no window holds the vocabulary.
        """
        letters = F.substring("word", 1, 2)
        own = self.freq.withColumn("letters", letters)
        groups = own.groupBy("n", "letters").agg(F.count(F.lit(1)).alias("c"))
        lengths = groups.groupBy("n").agg(F.sum("c").alias("t"))
        upto = lambda c, by, *order: F.sum(c).over(Window.partitionBy(*by).orderBy(*order)) - F.col(c)
        # different lengths are few: s of them need s * (s + 1) / 2 postings
        lengths = lengths.select("n", upto("t", [], F.desc("n")).alias("longer"), F.sum("t").over(Window.partitionBy()).alias("all"))
        groups = groups.select("n", "letters", upto("c", ["n"], "letters").alias("before"))
        inside = F.row_number().over(Window.partitionBy("n", "letters").orderBy("word"))
        placed = own.withColumn("inside", inside).join(groups, ["n", "letters"]).join(F.broadcast(lengths), "n").withColumn("place", F.col("inside") + F.col("before") + F.col("longer"))
        size, extra = F.floor(F.col("all") / n), F.col("all") % n
        tile = F.when(F.col("place") <= extra * (size + 1), F.floor((F.col("place") - 1) / (size + 1))).otherwise(extra + F.floor((F.col("place") - 1 - extra * (size + 1)) / F.greatest(size, F.lit(1))))
        return placed.select("word", "n", "place", (tile + 1).cast("int").alias("tile"))

    def lists(self, core: bool = False) -> DataFrame:
        return self.core if core else self.postings

    def only(self, rows: DataFrame, words: list[tuple[str, int]] | None) -> DataFrame:
        """The rows of some words, given with their buckets: as literals, so that a stored index reads no other bucket or row group."""
        if words is None:
            return rows
        rows = rows.where(F.col("word").isin([w for w, _ in words]))
        return rows.where(F.col("word_bucket").isin(sorted({b for _, b in words}))) if "word_bucket" in rows.columns else rows

    def write(self, path: str) -> None:
        """Postings, core lists, blocks and their directory in word buckets, sorted by word; small tables beside them."""
        spark = self.postings.sparkSession

        def put(name: str, rows: DataFrame, order: str) -> DataFrame:
            placed = rows.withColumn("word_bucket", word_bucket()).repartitionByRange("word_bucket", "word", order).sortWithinPartitions("word_bucket", "word", order)
            placed.write.options(**storage(self.ids.kind)).partitionBy("word_bucket").parquet(f"{path}/{name}")
            return spark.read.schema(placed.schema).parquet(f"{path}/{name}")

        # postings are built once; everything else is derived from what was written
        written = TreeIndex(self.ids, put("postings", self.postings, "key").drop("word_bucket"), None, self.block_size)
        put("core", written.core, "key")
        blocks = put("blocks", written.blocks, "block_no")
        put("directory", blocks.select("word", "block_no", F.element_at("rows", 1).alias("first"), F.element_at("rows", -1).alias("last"), F.size("rows").alias("n")), "block_no")
        written.freq.sort("word").write.parquet(f"{path}/freq")
        meta = {"format": FORMAT, "kind": self.ids.kind, "largest": list(self.ids.largest), "block_size": self.block_size}
        spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.parquet(f"{path}/meta")

    @staticmethod
    def read(spark: SparkSession, path: str) -> TreeIndex:
        meta = json.loads(spark.read.parquet(f"{path}/meta").first()["meta"])
        if meta["format"] != FORMAT:
            raise ValueError(f"{path} has format {meta['format']}, not {FORMAT}")
        ids = {"packed": LongIds, "binary": ByteIds, "array": ArrayIds}[meta["kind"]](tuple(meta["largest"]))
        stored = {n: spark.read.parquet(f"{path}/{n}") for n in ("core", "blocks", "directory", "freq")}
        return TreeIndex(ids, spark.read.parquet(f"{path}/postings"), None, meta["block_size"], stored)


def storage(kind: str) -> dict[str, str]:
    """Parquet options: sorted packed ids are kept as differences."""
    return {"parquet.writer.version": "PARQUET_2_0", "parquet.enable.dictionary#key": "false"} if kind == "packed" else {}


def word_bucket() -> Column:
    return F.pmod(F.xxhash64("word"), F.lit(WORD_BUCKETS)).cast("int")


def build(nodes: DataFrame, kind: str = "packed", block_size: int = BLOCK_SIZE) -> TreeIndex:
    """kind: packed (63 bits, else bytes), binary or array."""
    if kind not in ("packed", "binary", "array"):
        raise ValueError("kind must be packed, binary or array")
    if block_size < 1:
        raise ValueError("block_size must be at least 1")
    ids = ids_for(nodes, kind)
    keyed = nodes.withColumn("key", ids.pack(F.col("path"))).withColumn("depth", F.size("path"))
    postings = keyed.select(F.explode("words").alias("word"), "key", "depth")
    return TreeIndex(ids, postings, keyed, block_size)
