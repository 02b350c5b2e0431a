"""Smallest-root engines over a batch of queries.

Each takes an index and ``queries`` (query_id, words) and returns
``answers`` (query_id, key, depth).  Within a query, list 0 is the lead list.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keytree.functions.ids import Ids
from keytree.functions.lineage import cut
from keytree.operators import match
from keytree.operators.index import TreeIndex, word_bucket
from keytree.operators.prune import drop_ancestors

ALGORITHMS = ("brute", "declarative", "declarative_nested", "fold", "props", "chain", "pairwise", "probe", "cursor", "stack", "mask", "auto")
#: Keywords that one 64-bit word of a mask stands for.
MASK_BITS = 62
#: Most combinations per query that the brute-force engine forms.
BRUTE_LIMIT = 5_000_000
#: Most rows of a query batch that are broadcast.
BROADCAST_QUERIES = 100_000
#: Most keywords of a batch that are pushed to the scan as literals.
LITERAL_WORDS = 2000
#: An engine choice by list lengths: probe when the others hold so many times the lead list.
PROBE_FACTOR = 8.0


def query_words(queries: DataFrame) -> DataFrame:
    """(query_id, word, place, k): a row per distinct keyword; an empty query is an error."""
    lowered = queries.select("query_id", F.array_distinct(F.filter(F.transform("words", F.lower), lambda w: w != "")).alias("words"))
    named = F.when(F.size("words") > 0, F.col("words")).otherwise(F.raise_error(F.lit("a query needs at least one keyword")))
    return lowered.select("query_id", F.posexplode(named).alias("place", "word"), F.size("words").alias("k"))


class Batch:
    """The lists of all queries of a batch, numbered; queries with an absent keyword have none."""

    def __init__(self, index: TreeIndex, queries: DataFrame, core: bool = False, order: str = "freq"):
        if order not in ("freq", "given"):
            raise ValueError("order must be freq or given")
        self.index, self.ids = index, index.ids
        words = cut(query_words(queries))
        n_words, most = words.agg(F.count(F.lit(1)), F.max("k")).first()
        small, self.most = n_words <= BROADCAST_QUERIES, most or 0
        hint = F.broadcast if small else (lambda df: df)
        used = words.select("word", word_bucket().alias("word_bucket")).distinct()
        few = [(r["word"], r["word_bucket"]) for r in used.collect()] if n_words <= LITERAL_WORDS else None
        self.few, self.source = few, index.only(index.lists(core), few)
        sizes = self.source.join(hint(used.select("word")), "word").groupBy("word").agg(F.count(F.lit(1)).alias("n"))
        by = ["n", "word"] if order == "freq" else ["place"]
        sized = words.join(sizes, "word").withColumn("i", (F.row_number().over(Window.partitionBy("query_id").orderBy(*by)) - 1).cast("int"))
        whole = sized.withColumn("found", F.count(F.lit(1)).over(Window.partitionBy("query_id"))).where("found = k")
        self.words = cut(whole.select("query_id", "i", "word", "k", "n"))
        self.small = small
        self.rows = self.source.join(hint(self.words), "word").select("query_id", "i", "k", "word", "key", "depth")

    @property
    def lead(self) -> DataFrame:
        return self.rows.where("i = 0").select("query_id", "k", "key", "depth")

    @property
    def others(self) -> DataFrame:
        return self.rows.where("i > 0").select("query_id", "i", "key", "depth")

    def probes(self) -> DataFrame:
        """Every lead node against every other list."""
        other = self.words.where("i > 0").select("query_id", "i")
        return self.lead.join(F.broadcast(other) if self.small else other, "query_id").select("query_id", "i", "key", "depth")


def candidates(batch: Batch, strategy: str = "window") -> DataFrame:
    """(query_id, lead_key, key, depth): per lead node the deepest node above it and a member of every list.

    Ancestors of one node form a chain, so meeting each list separately and taking
    the shallowest result equals meeting them one after another.
    """
    ids = batch.ids
    single = batch.lead.where("k = 1").select("query_id", F.col("key").alias("lead_key"), "key", "depth")
    probes = batch.probes()
    if strategy == "presence":
        met = match.presence_depths(probes, batch.others, ids)
    elif strategy == "directory":
        words = batch.words.where("i > 0").select("query_id", "i", "word")
        met = match.meeting_depths(match.match_directory(probes, words, batch.index.only(batch.index.directory, batch.few), batch.index.only(batch.index.blocks, batch.few), ids), ids)
    elif strategy in ("window", "cursor", "theta"):
        met = match.meeting_depths({"window": match.match_window, "cursor": match.match_cursor, "theta": match.match_theta}[strategy](probes, batch.others, ids), ids)
    else:
        raise ValueError(f"match must be one of {match.STRATEGIES}")
    k = batch.words.where("i = 0").select("query_id", "k")
    least = met.groupBy("query_id", "key", "depth").agg(F.min("r").alias("r"), F.count(F.lit(1)).alias("c"))
    least = least.join(F.broadcast(k) if batch.small else k, "query_id").where("c = k - 1")
    return single.unionByName(least.select("query_id", F.col("key").alias("lead_key"), ids.prefix(F.col("key"), F.col("r")).alias("key"), F.col("r").alias("depth")))


def props(batch: Batch, strategy: str = "window", prune: str = "anti") -> DataFrame:
    """Single-match algorithm: candidates of all lead nodes, then ancestor removal."""
    return drop_ancestors(candidates(batch, strategy), ["query_id"], batch.ids, prune)


def probe(batch: Batch, buffer: int | None = None) -> DataFrame:
    """Index-probing engine; ``buffer`` lead nodes are pruned together inside a task before the final removal."""
    found = candidates(batch, "directory")
    return drop_ancestors(_pruned_early(found, batch.ids, buffer), ["query_id"], batch.ids)


def cursor(batch: Batch, buffer: int | None = None) -> DataFrame:
    """Cursor-scanning engine."""
    return drop_ancestors(_pruned_early(candidates(batch, "cursor"), batch.ids, buffer), ["query_id"], batch.ids)


def _pruned_early(found: DataFrame, ids: Ids, buffer: int | None) -> DataFrame:
    """Candidates of neighbouring lead nodes, of which those that a later one of the same buffer makes ancestors are dropped on the way."""
    if buffer is None:
        return found
    if buffer < 1:
        raise ValueError("a buffer holds at least one node")
    ordered = found.repartitionByRange("query_id", "lead_key").sortWithinPartitions("query_id", "lead_key").select("query_id", "key", "depth", F.transform(ids.path(F.col("key"), F.col("depth")), lambda p: p["key"]).alias("above"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pending: tuple | None = None
        out: list[tuple] = []
        schema = None
        for batch in batches:
            schema = [batch.schema.field(c).type for c in ("query_id", "key", "depth")]
            for q, key, depth, above in zip(*(c.to_pylist() for c in batch.columns)):
                if pending is not None and pending[0] == q:
                    if key <= pending[1]:
                        continue  # earlier than the candidate: the candidate itself or an ancestor of it
                    if pending[1] not in above:
                        out.append(pending)
                elif pending is not None:
                    out.append(pending)
                pending = (q, key, depth)
                if len(out) >= buffer:
                    yield pa.RecordBatch.from_arrays([pa.array([o[c] for o in out], t) for c, t in enumerate(schema)], ["query_id", "key", "depth"])
                    out = []
        if pending is not None:
            out.append(pending)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array([o[c] for o in out], t) for c, t in enumerate(schema)], ["query_id", "key", "depth"])

    types = {f.name: f.dataType.simpleString() for f in ordered.schema}
    return ordered.mapInArrow(run, f"query_id {types['query_id']}, key {types['key']}, depth {types['depth']}")


def fold_candidates(batch: Batch) -> DataFrame:
    """(query_id, lead_key, key, depth): each lead node met with the second list, the result with the third, and so on; nothing is pruned."""
    ids = batch.ids
    now = batch.lead.select("query_id", "k", F.col("key").alias("lead_key"), "key", "depth")
    done = now.where("k = 1").select("query_id", "lead_key", "key", "depth")
    for i in range(1, batch.most):
        now = now.where(F.col("k") > i)
        probes = now.select("query_id", F.lit(i).alias("i"), "key", "depth").distinct()
        met = match.meeting_depths(match.match_window(probes, batch.others.where(F.col("i") == i), ids), ids).select("query_id", "key", "r")
        now = cut(now.join(met, ["query_id", "key"]).select("query_id", "k", "lead_key", ids.prefix(F.col("key"), F.col("r")).alias("key"), F.col("r").alias("depth")))
        done = done.unionByName(now.where(F.col("k") == i + 1).select("query_id", "lead_key", "key", "depth"))
    return done


def _in_order(met: DataFrame, ids: Ids, level: int = 3) -> DataFrame:
    """Of results (query_id, probe, key, depth) in the order of their probes, those that no earlier one exceeds: the others are ancestors of it."""
    level = min(level, ids.depth)
    placed = met.withColumn("range", ids.prefix(F.col("probe"), F.lit(level))).withColumn("coarse", ids.coarse(F.col("range"), level))
    so_far = lambda c, by, order: F.max(c).over(Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, -1))
    ranges = placed.groupBy("query_id", "coarse", "range").agg(F.max("key").alias("hi"))
    tops = ranges.groupBy("query_id", "coarse").agg(F.max("hi").alias("hi"))
    tops = tops.select("query_id", "coarse", so_far("hi", ["query_id"], "coarse").alias("far"))
    ranges = ranges.select("query_id", "coarse", "range", so_far("hi", ["query_id", "coarse"], "range").alias("near")).join(tops, ["query_id", "coarse"])
    seen = placed.withColumn("own", so_far("key", ["query_id", "coarse", "range"], "probe")).join(ranges, ["query_id", "coarse", "range"])
    late = lambda c: F.coalesce(F.col("key") < F.col(c), F.lit(False))
    return seen.where(~(late("own") | late("near") | late("far"))).select("query_id", "key", "depth").distinct()


def chain(batch: Batch, prune: str = "anti", in_order: bool = False) -> DataFrame:
    """Pairwise algorithm: the surviving candidates of one list probe the next.

    in_order: prune as a sequential pass does; results that come out of order are
    dropped first, then those that the next one makes ancestors.
    """
    ids, most = batch.ids, batch.most
    prune = "range" if in_order else prune
    now = batch.lead.select("query_id", "k", "key", "depth")
    done = drop_ancestors(now.where("k = 1"), ["query_id"], ids, prune)
    for i in range(1, most):
        probes = now.where(F.col("k") > i).select("query_id", F.lit(i).alias("i"), "key", "depth")
        met = match.meeting_depths(match.match_window(probes, batch.others.where(F.col("i") == i), ids), ids)
        found = met.select("query_id", F.col("key").alias("probe"), ids.prefix(F.col("key"), F.col("r")).alias("key"), F.col("r").alias("depth"))
        step = drop_ancestors(_in_order(found, ids) if in_order else found.drop("probe"), ["query_id"], ids, prune)
        k = batch.words.where("i = 0").select("query_id", "k")
        now = cut(step.join(F.broadcast(k) if batch.small else k, "query_id"))
        done = done.unionByName(now.where(F.col("k") == i + 1).select("query_id", "key", "depth"))
    return done


def _words_of(most: int) -> range:
    """Numbers of the words that a mask of so many keywords has."""
    return range(max(1, -(-most // MASK_BITS)))


def _bits(i: Column, most: int) -> Column:
    """Array of longs with the bit of keyword ``i`` set."""
    one = F.call_function("shiftleft", F.lit(1).cast("long"), (i % MASK_BITS).cast("int"))
    return F.array(*[F.when(F.floor(i / MASK_BITS) == w, one).otherwise(F.lit(0).cast("long")) for w in _words_of(most)])


def _any_bits(bits: str, most: int) -> Column:
    return F.array(*[F.bit_or(F.col(bits)[w]) for w in _words_of(most)])


def masks(batch: Batch) -> DataFrame:
    """(query_id, k, key, depth, mask, own): the keywords below every ancestor-or-self of a posting, and whether it holds one itself."""
    up = batch.rows.select("query_id", "k", _bits(F.col("i"), batch.most).alias("bits"), F.col("depth").alias("of"), F.explode(batch.ids.path(F.col("key"), F.col("depth"))).alias("p"))
    return up.groupBy("query_id", "k", F.col("p.key").alias("key"), F.col("p.depth").alias("depth")).agg(_any_bits("bits", batch.most).alias("mask"), F.bool_or(F.col("of") == F.col("p.depth")).alias("own"))


def _full(rows: DataFrame, most: int) -> DataFrame:
    every = lambda w: F.call_function("shiftleft", F.lit(1).cast("long"), F.least(F.greatest(F.col("k") - MASK_BITS * w, F.lit(0)), F.lit(MASK_BITS)).cast("int")) - 1
    return rows.where(reduce(Column.__and__, [F.col("mask")[w] == every(w) for w in _words_of(most)]))


def mask(batch: Batch) -> DataFrame:
    """Aggregation form: full nodes without a full child (an ancestor of a full node is full)."""
    full = _full(masks(batch), batch.most).select("query_id", "key", "depth")
    parents = full.where("depth > 1").select("query_id", batch.ids.prefix(F.col("key"), F.col("depth") - 1).alias("key")).distinct()
    return full.join(parents, ["query_id", "key"], "left_anti").select("query_id", "key", "depth")


def _combinations(batch: Batch) -> DataFrame:
    """(query_id, key, depth): the LCA of every choice of one node per list."""
    worst = batch.words.groupBy("query_id").agg(F.product("n").alias("c")).agg(F.max("c")).first()[0] or 0
    if worst > BRUTE_LIMIT:
        raise ValueError(f"brute force would form {worst:.0f} combinations for one query; at most {BRUTE_LIMIT}")
    most, ids = batch.most, batch.ids
    now = batch.lead
    done = now.where("k = 1").select("query_id", "key", "depth")
    for i in range(1, most):
        other = batch.others.where(F.col("i") == i).select("query_id", F.col("key").alias("b"), F.col("depth").alias("db"))
        met = now.where(F.col("k") > i).join(other, "query_id").withColumn("r", ids.lca_depth(F.col("key"), F.col("depth"), F.col("b"), F.col("db")))
        now = met.select("query_id", "k", ids.prefix(F.col("key"), F.col("r")).alias("key"), F.col("r").alias("depth")).distinct()
        done = done.unionByName(now.where(F.col("k") == i + 1).select("query_id", "key", "depth"))
    return done.distinct()


def brute(batch: Batch) -> DataFrame:
    return drop_ancestors(_combinations(batch), ["query_id"], batch.ids)


def declarative(batch: Batch) -> DataFrame:
    """The query as a user would state it: nodes with every keyword at or below, and no child with the same property.

    "At or below" is stated on the ancestor table, which turns containment into an equality.
    """
    spark = batch.index.postings.sparkSession
    up = batch.rows.select("query_id", "i", "k", F.explode(batch.ids.path(F.col("key"), F.col("depth"))).alias("p")).select("query_id", "i", "k", F.col("p.key").alias("key"), F.col("p.depth").alias("depth"))
    held = up.withColumn("parent", batch.ids.prefix(F.col("key"), F.greatest(F.col("depth") - 1, F.lit(1))))
    return spark.sql(
        """WITH holds AS (SELECT DISTINCT query_id, i, k, key, depth, parent FROM {held}),
        every AS (SELECT query_id, key, depth, parent FROM holds GROUP BY query_id, k, key, depth, parent HAVING count(*) = k)
        SELECT query_id, key, depth FROM every v
        WHERE NOT EXISTS (SELECT 1 FROM every c WHERE c.query_id = v.query_id AND c.parent = v.key AND c.depth > v.depth)""",
        held=held,
    )


def declarative_nested(batch: Batch) -> DataFrame:
    """The same as EXISTS over pairs: nodes with a member of every list at or below, and no such node anywhere below.

    Only nodes on the path of a member have one at or below, so the pairs come from the
    paths by equality of keys; the tree's other nodes are not looked at.
    """
    ids = batch.ids
    inside = batch.rows.select("query_id", "i", "k", F.explode(ids.path(F.col("key"), F.col("depth"))).alias("p")).select("query_id", "i", "k", "p.key", "p.depth")
    full = inside.groupBy("query_id", "k", "key", "depth").agg(F.countDistinct("i").alias("c")).where("c = k")
    return drop_ancestors(full, ["query_id"], ids)


def stack(batch: Batch) -> DataFrame:
    """Sort-merge baseline: one stack per key range; nodes that a range cut leaves open are settled by a small aggregation."""
    ids, most = batch.ids, batch.most
    merged = batch.rows.select("query_id", "k", "key", "depth", _bits(F.col("i"), most).alias("bits")).groupBy("query_id", "k", "key", "depth").agg(_any_bits("bits", most).alias("mask"))
    ordered = merged.repartitionByRange("query_id", "key").sortWithinPartitions("query_id", "key").select("query_id", "k", "mask", "depth", F.transform(ids.path(F.col("key"), F.col("depth")), lambda p: p["key"]).alias("above"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = None
        out: list[tuple] = []  # query_id, k, key, depth, mask, below, open
        frames: list[list] = []  # key, mask, below
        query: tuple | None = None
        first: set = set()

        def pop(last_path: frozenset) -> None:
            key, seen, below = frames.pop()
            q, k = query
            still_open = key in first or key in last_path
            if still_open:
                out.append((q, k, key, len(frames) + 1, seen, below, True))
            answer = seen == (1 << k) - 1 and not below
            if answer and not still_open:
                out.append((q, k, key, len(frames) + 1, seen, False, False))
            if frames:
                frames[-1][1] |= seen
                frames[-1][2] |= below or answer

        for batch in batches:
            types = [batch.schema.field("query_id").type, pa.int32(), batch.schema.field("above").type.value_type, pa.int32(), pa.list_(pa.int64()), pa.bool_(), pa.bool_()]
            for q, k, parts, depth, above in zip(*(c.to_pylist() for c in batch.columns)):
                above = [tuple(x) if isinstance(x, list) else x for x in above]
                if (q, k) != query:
                    tail = frozenset(f[0] for f in frames)
                    while frames:
                        pop(tail)
                    query, first = (q, k), set(above)
                seen = sum(x << MASK_BITS * w for w, x in enumerate(parts))
                n = 0
                while n < min(len(frames), depth) and frames[n][0] == above[n]:
                    n += 1
                while len(frames) > n:
                    pop(frozenset())
                frames += [[key, 0, False] for key in above[n:]]
                frames[-1][1] |= seen
            if len(out) > 10_000:
                yield _batch(out, types)
                out.clear()
        tail = frozenset(f[0] for f in frames)
        while frames:
            pop(tail)
        if types:
            yield _batch(out, types)

    low = (1 << MASK_BITS) - 1

    def _batch(rows: list[tuple], types: list) -> pa.RecordBatch:
        rows = [(*r[:4], [r[4] >> MASK_BITS * w & low for w in _words_of(most)], *r[5:]) for r in rows]
        return pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], t) for c, t in enumerate(types)], ["query_id", "k", "key", "depth", "mask", "below", "open"])

    types = {f.name: f.dataType for f in merged.schema}
    rows = ordered.mapInArrow(run, f"query_id {types['query_id'].simpleString()}, k int, key {types['key'].simpleString()}, depth int, mask array<long>, below boolean, open boolean")
    settled = rows.where("open").groupBy("query_id", "k", "key", "depth").agg(_any_bits("mask", most).alias("mask"), F.max("below").alias("below"))
    spine = _full(settled, most).where("not below").select("query_id", "key", "depth")
    return drop_ancestors(rows.where("not open").select("query_id", "key", "depth").unionByName(spine), ["query_id"], ids)


def choose(words: DataFrame) -> DataFrame:
    """(query_id, engine): probe where the lead list is much shorter than the rest, else cursor."""
    by = words.groupBy("query_id").agg(F.min("n").alias("lead"), F.sum("n").alias("total"), F.count(F.lit(1)).alias("lists"))
    rest = F.col("total") - F.col("lead")
    return by.select("query_id", F.when(rest >= PROBE_FACTOR * F.col("lead") * (F.col("lists") - 1), "probe").otherwise("cursor").alias("engine"), "lead", "total")


def auto(index: TreeIndex, queries: DataFrame, core: bool, order: str, buffer: int | None) -> DataFrame:
    """Each query by the engine that suits its list lengths."""
    chosen = choose(Batch(index, queries, core, order).words)
    parts = []
    for name, run in (("probe", probe), ("cursor", cursor)):
        own = queries.join(chosen.where(F.col("engine") == name).select("query_id"), "query_id", "left_semi")
        parts.append(run(Batch(index, own, core, order), buffer))
    return reduce(DataFrame.unionByName, parts)


def roots(index: TreeIndex, queries: DataFrame, algorithm: str = "auto", lists: str = "full", order: str = "freq", buffer: int | None = None, strategy: str = "window", scope: int | None = None) -> DataFrame:
    """Smallest roots of every query.  scope: keep answers at this depth or below only."""
    if algorithm not in ALGORITHMS:
        raise ValueError(f"algorithm must be one of {ALGORITHMS}")
    if lists not in ("full", "core"):
        raise ValueError("lists must be full or core")
    core = lists == "core"
    if algorithm == "auto":
        found = auto(index, queries, core, order, buffer)
    else:
        batch = Batch(index, queries, core, order)
        found = {
            "brute": lambda: brute(batch), "declarative": lambda: declarative(batch), "declarative_nested": lambda: declarative_nested(batch),
            "fold": lambda: drop_ancestors(fold_candidates(batch), ["query_id"], batch.ids), "props": lambda: props(batch, strategy), "chain": lambda: chain(batch), "pairwise": lambda: chain(batch, in_order=True),
            "probe": lambda: probe(batch, buffer), "cursor": lambda: cursor(batch, buffer), "stack": lambda: stack(batch), "mask": lambda: mask(batch),
        }[algorithm]()
    return found if scope is None else found.where(F.col("depth") >= scope)
