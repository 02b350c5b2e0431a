"""Table functions for SQL users."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from keytree.operators.kernels import all_lcas_walk, eager_roots
from keytree.sources.trees import page_nodes


@udtf(returnType="path array<bigint>, tag string, text string")
class HtmlNodes:
    """html_nodes(html): elements, attributes and texts of one page."""

    def eval(self, html: str):
        for path, tag, text in page_nodes(html):
            yield path, tag, text


@udtf(returnType="dewey string, depth int")
class SmallestRoots:
    """smallest_roots(lists): roots for one query given as an array of arrays of dotted ids (small lists)."""

    def eval(self, lists: list):
        paths = sorted((sorted({tuple(map(int, i.split("."))) for i in one}) for one in lists), key=len)
        for v in eager_roots(paths) if paths else ():
            yield ".".join(map(str, v)), len(v)


@udtf(returnType="dewey string, depth int")
class AllLcas:
    """all_lcas(lists): every lowest common ancestor for one query."""

    def eval(self, lists: list):
        paths = [sorted({tuple(map(int, i.split("."))) for i in one}) for one in lists]
        for v in all_lcas_walk(paths) if paths and all(paths) else ():
            yield ".".join(map(str, v)), len(v)


def register(spark: SparkSession) -> None:
    spark.udtf.register("html_nodes", HtmlNodes)
    spark.udtf.register("smallest_roots", SmallestRoots)
    spark.udtf.register("all_lcas", AllLcas)
