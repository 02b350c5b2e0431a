"""Query batches by keyword frequency: natural words nearest to a frequency, and planted words that have it exactly."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The ladder of list lengths and how it is scaled down to the given tables (natural words).
LADDER = (10, 100, 1_000, 10_000, 100_000)

Cell = tuple[int, ...]


def scaled(f: int, scale: int) -> int:
    return max(1, f // scale)


def scale_of(freq: DataFrame) -> int:
    """The least power of ten that brings the ladder's longest list to a length near which the table has words (10 within 0.8 to 1.25 times)."""
    near = lambda f: F.coalesce(F.sum(F.col("n").between(0.8 * f, 1.25 * f).cast("int")), F.lit(0))
    scales = [10**i for i in range(6)]
    found = freq.agg(*(near(LADDER[-1] // s).alias(str(s)) for s in scales)).first()
    return next((s for s, n in zip(scales, found) if n >= 10), scales[-1])


def grids(scale: int) -> dict[str, list[Cell]]:
    """The whole grids of the three experiments: every small by every large list that is not shorter, and 2 to 5 lists; equal cells of a small table once."""
    smalls = LADDER[:-1]
    return {
        "w8": list(dict.fromkeys(c for f in smalls for c in two_words(f, scale))),
        "w9": list(dict.fromkeys(c for f in smalls for c in growing_count(f, scale))),
        "w10": list(dict.fromkeys(c for f in LADDER for c in equal(f, scale))),
    }


def two_words(small: int, scale: int) -> list[Cell]:
    """One short list against growing ones."""
    return [(scaled(small, scale), scaled(f, scale)) for f in LADDER if f >= small]


def growing_count(small: int, scale: int, ks: tuple[int, ...] = (2, 3, 4, 5)) -> list[Cell]:
    """One short list and more and more long ones."""
    return [(scaled(small, scale), *[scaled(LADDER[-1], scale)] * (k - 1)) for k in ks]


def equal(f: int, scale: int, ks: tuple[int, ...] = (2, 3, 4, 5)) -> list[Cell]:
    """Lists of one length."""
    return [(scaled(f, scale),) * k for k in ks]


def natural(freq: DataFrame, cells: list[Cell], n_queries: int = 40) -> DataFrame:
    """(query_id, cell, words): query q of cell c is 1000 * c + q.  The j-th use of a frequency in a cell takes the
    words ranked (j - 1) * n_queries + q by distance from it; a query short of words is left out, never repeated."""
    wanted = sorted({f for c in cells for f in c})
    most = max(c.count(f) for c in cells for f in c) * n_queries
    bands = {f: freq.orderBy(F.abs(F.col("n") - f), "word").limit(most).select("word", F.row_number().over(Window.orderBy(F.abs(F.col("n") - f), "word")).alias("r")) for f in wanted}
    parts = []
    for c, cell in enumerate(cells):
        seen: dict[int, int] = {}
        for place, f in enumerate(cell):
            j = seen[f] = seen.get(f, -1) + 1
            own = bands[f].where((F.col("r") > j * n_queries) & (F.col("r") <= (j + 1) * n_queries))
            parts.append(own.select((F.lit(1000 * c) + F.col("r") - j * n_queries).cast("int").alias("query_id"), F.lit(c).alias("cell"), F.lit(place).alias("place"), F.lit(len(cell)).alias("k"), "word"))
    rows = reduce(DataFrame.unionByName, parts)
    whole = rows.groupBy("query_id", "cell", "k").agg(F.array_sort(F.collect_list(F.struct("place", "word"))).alias("w")).where("size(w) = k")
    return whole.select("query_id", "cell", F.transform("w", lambda x: x["word"]).alias("words"))


def lengths(freq: DataFrame, queries: DataFrame) -> DataFrame:
    """(cell, queries, words, mean_n, min_n, max_n): how many queries of a cell found words, and the lengths of their lists."""
    words = queries.select("query_id", "cell", F.explode("words").alias("word")).join(freq, "word")
    return words.groupBy("cell").agg(F.countDistinct("query_id").alias("queries"), F.count(F.lit(1)).alias("words"), F.avg("n").alias("mean_n"), F.min("n").alias("min_n"), F.max("n").alias("max_n"))


def planted(nodes: DataFrame, sizes: list[tuple[int, int]], tag: str) -> DataFrame:
    """(word, path): for each (f, j) the word p{f}x{j} on the f nodes of a tag with the smallest digest, so lists are independent."""
    at = F.concat_ws(".", F.col("path").cast("array<string>"))
    own = nodes.where(F.col("tag") == tag)
    parts = []
    for f, j in sizes:
        digest = F.md5(F.concat(at, F.lit(f":{f}:{j}")))
        parts.append(own.select("path", digest.alias("d")).orderBy("d").limit(f).select(F.lit(f"p{f}x{j}").alias("word"), "path"))
    return reduce(DataFrame.unionByName, parts)


def given(spark: SparkSession, queries: dict[int, list[str]]) -> DataFrame:
    return spark.createDataFrame([(q, w) for q, w in queries.items()], "query_id int, words array<string>")


def rarest(texts: DataFrame, freq: DataFrame, key: str, text: str, k: int = 5) -> DataFrame:
    """(query_id, words): the k rarest words of each text that the tree knows."""
    from keytree.functions.tokens import keywords

    words = texts.select(F.col(key).cast("int").alias("query_id"), F.explode(keywords(F.col(text))).alias("word")).join(freq, "word")
    ranked = words.withColumn("r", F.row_number().over(Window.partitionBy("query_id").orderBy("n", "word"))).where(F.col("r") <= k)
    return ranked.groupBy("query_id").agg(F.sort_array(F.collect_list("word")).alias("words"))
