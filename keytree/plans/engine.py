"""The engine a user holds: search, all LCAs, progressive answers, SQL views."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.functions.tokens import normalise
from keytree.operators import all_lca, engines
from keytree.operators.answers import dotted
from keytree.operators.index import TreeIndex
from keytree.operators.kernels import lca
from keytree.plans.costs import predicted


class KeywordEngine:
    def __init__(self, index: TreeIndex):
        self.index = index
        self.spark = index.postings.sparkSession

    def _query(self, words: list[str]) -> DataFrame:
        return self.spark.createDataFrame([(0, normalise(words))], "query_id int, words array<string>")

    def search(self, words: list[str], algorithm: str = "auto", **options) -> DataFrame:
        """Dotted ids and depths of the smallest roots."""
        return dotted(engines.roots(self.index, self._query(words), algorithm, **options), self.index.ids).drop("query_id")

    def all_lcas(self, words: list[str], method: str = "walk") -> DataFrame:
        return dotted(all_lca.all_lcas(self.index, self._query(words), method), self.index.ids).drop("query_id")

    def iter_answers(self, words: list[str], buffer: int = 256) -> Iterator[tuple[str, int]]:
        """Answers in document order while the lead list is read in ranges of ``buffer`` nodes.

        A range is a job of its own, which opens only the blocks that its nodes hit;
        its last answer waits for the next range, which may show it to be an ancestor.
        """
        if buffer < 1:
            raise ValueError("a buffer holds at least one node")
        batch = engines.Batch(self.index, self._query(words))
        ids = self.index.ids
        lead = batch.lead.select("key").distinct()
        ranked = lead.orderBy("key")
        pending: tuple[str, int, tuple] | None = None
        low = None
        while True:
            ahead = (ranked if low is None else ranked.where(F.col("key") > F.lit(low))).limit(buffer).agg(F.max("key").alias("hi"), F.count(F.lit(1)).alias("c")).first()
            if not ahead["c"]:
                break
            own = engines.Batch.__new__(engines.Batch)
            own.__dict__.update(batch.__dict__)
            inside = F.col("key") <= F.lit(ahead["hi"]) if low is None else (F.col("key") > F.lit(low)) & (F.col("key") <= F.lit(ahead["hi"]))
            own.rows = batch.rows.where((F.col("i") > 0) | inside)
            found = dotted(engines.props(own, "directory"), ids).toLocalIterator()
            for row in sorted(found, key=lambda r: tuple(map(int, r["dewey"].split(".")))):
                path = tuple(map(int, row["dewey"].split(".")))
                if pending is not None:
                    if path[: len(pending[2])] == pending[2]:
                        pending = None
                    elif path < pending[2]:
                        continue
                    else:
                        yield pending[:2]
                pending = (row["dewey"], row["depth"], path)
            low = ahead["hi"]
        if pending is not None:
            yield pending[:2]

    def iter_lcas(self, words: list[str], buffer: int = 256) -> Iterator[tuple[str, int]]:
        """All LCAs while the smallest roots are found: ``buffer`` roots, then those of their ancestors that no later root lies below."""
        batch = engines.Batch(self.index, self._query(words))
        held: list[tuple[int, ...]] = []

        def above(last: tuple[int, ...] | None) -> Iterator[tuple[str, int]]:
            """LCAs over the held roots; ``last`` is the root that follows them."""
            rows = []
            for r, nxt in zip(held, [*held[1:], last]):
                stop = len(lca(r, nxt)) if nxt is not None else 0
                rows += [(0, list(r[:d]), d, list(r[: d + 1])) for d in range(stop + 1, len(r))]
            if rows and batch.most > 1:
                ids = self.index.ids
                asked = self.spark.createDataFrame(rows, "query_id int, v array<long>, dv int, child array<long>").withColumn("v", ids.pack(F.col("v"))).withColumn("child", ids.pack(F.col("child")))
                for row in dotted(all_lca.passing(batch, asked), ids).collect():  # at most depth x buffer rows
                    yield row["dewey"], row["depth"]

        if batch.most == 1:  # every node of the one list
            yield from ((r["dewey"], r["depth"]) for r in dotted(batch.lead.orderBy("key"), self.index.ids).toLocalIterator())
            return
        for dewey, depth in self.iter_answers(words, buffer):
            yield dewey, depth
            path = tuple(map(int, dewey.split(".")))
            if len(held) >= buffer:
                yield from above(path)
                held = []
            held.append(path)
        yield from above(None)

    def explain(self, words: list[str]) -> dict:
        """List order, lead list, estimated costs and the engine that auto takes."""
        batch = engines.Batch(self.index, self._query(words))
        rows = batch.words.orderBy("i").collect()
        if not rows:
            return {"order": [], "engine": None}
        sizes = [r["n"] for r in rows]
        return {"order": [r["word"] for r in rows], "lead": rows[0]["word"], "sizes": sizes, "costs": predicted(sizes, self.index.ids.depth), "engine": engines.choose(batch.words).first()["engine"]}

    def sql(self, text: str) -> DataFrame:
        """Spark SQL over the views postings, freq, blocks, directory and, where known, nodes."""
        views = {"postings": self.index.postings, "freq": self.index.freq, "blocks": self.index.blocks, "directory": self.index.directory}
        if self.index.nodes is not None:
            views["nodes"] = self.index.nodes
        for name, df in views.items():
            df.createOrReplaceTempView(name)
        return self.spark.sql(text)
