"""Nearest list members at or before, and at or after, a probe: five physical strategies.

Probes are (query_id, i, key, depth), i the number of the list to search; lists
are (query_id, i, key, depth).  The result adds ``left`` and ``right``, structs of
key and depth, null where there is none.

As-of matches run inside key ranges; what stands next to a range is carried in
from a table of range ends, itself worked through in two levels, so that no list
is the business of one task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keytree.functions.ids import Ids

STRATEGIES = ("window", "directory", "cursor", "theta", "presence")
#: Most directory rows that are broadcast; beyond, blocks are found by an as-of match on their first keys.
BROADCAST_BLOCKS = 200_000
#: Most (query, list) rows that are broadcast.
BROADCAST_LISTS = 500_000
_GROUP = ["query_id", "i"]
_CARRIED = ["before_key", "before_depth", "after_key", "after_depth"]


def _earlier(by: list[str], *order: Column | str):
    """A window over the rows before the present one."""
    return Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)


def around(ends: DataFrame, by: list[str], ids: Ids, level: int, keep: str = "true") -> DataFrame:
    """(by, range, before, after) from (by, range, lo, hi): the last ``hi`` of earlier ranges and the first ``lo`` of later ones, of the ranges to keep."""
    placed = ends.withColumn("coarse", ids.coarse(F.col("range"), level))
    told = lambda name, window: F.last(name, ignorenulls=True).over(window)
    inside = placed.withColumn("near_before", told("hi", _earlier([*by, "coarse"], "range"))).withColumn("near_after", told("lo", _earlier([*by, "coarse"], F.desc("range"))))
    tops = placed.groupBy(*by, "coarse").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    tops = tops.select(*by, "coarse", told("hi", _earlier(by, "coarse")).alias("far_before"), told("lo", _earlier(by, F.desc("coarse"))).alias("far_after"))
    both = inside.where(keep).join(tops, [*by, "coarse"])
    return both.select(*by, "range", F.coalesce("near_before", "far_before").alias("before"), F.coalesce("near_after", "far_after").alias("after"))


def _edges(rows: DataFrame, by: list[str], ids: Ids, level: int) -> DataFrame:
    member = F.when(F.col("member") == 0, F.struct("key", "depth"))
    ends = rows.groupBy(*by, "range").agg(F.min(member).alias("lo"), F.max(member).alias("hi"), F.max("member").alias("asked"))
    return around(ends, by, ids, level, "asked = 1")


def _both(probes: DataFrame, lists: DataFrame, by: list[str], ids: Ids, level: int) -> DataFrame:
    members = lists.select(*by, "key", "depth", F.lit(0).alias("member"))
    wanted = probes.select(*by, "key", "depth", F.lit(1).alias("member")).distinct()
    return members.unionByName(wanted).withColumn("range", ids.prefix(F.col("key"), F.lit(level)))


def _beside(by: list[str]) -> tuple[Column, Column]:
    """The last member at or before, and the first at or after, each row; a member stands before a probe of its key."""
    member = F.when(F.col("member") == 0, F.struct("key", "depth"))
    return F.last(member, ignorenulls=True).over(_earlier(by, "key", "member")), F.last(member, ignorenulls=True).over(_earlier(by, F.desc("key"), "member"))


def match_window(probes: DataFrame, lists: DataFrame, ids: Ids, level: int = 4, by: list[str] = _GROUP) -> DataFrame:
    """Sorted union inside key ranges, with the members next to each range carried in."""
    level = min(level, ids.depth)
    rows = _both(probes, lists, by, ids, level)
    left, right = _beside([*by, "range"])
    found = rows.withColumn("left", left).withColumn("right", right).where("member = 1").join(_edges(rows, by, ids, level), [*by, "range"])
    return found.select(*by, "key", "depth", F.coalesce("left", "before").alias("left"), F.coalesce("right", "after").alias("right"))


def match_theta(probes: DataFrame, lists: DataFrame, ids: Ids) -> DataFrame:
    """Inequality join, for small inputs: an independent check of the others."""
    m = lists.select(*_GROUP, F.struct("key", "depth").alias("m"))
    wanted = probes.select(*_GROUP, "key", "depth").distinct()
    both = wanted.join(m, _GROUP, "left")
    return both.groupBy(*_GROUP, "key", "depth").agg(F.max(F.when(F.col("m.key") <= F.col("key"), F.col("m"))).alias("left"), F.min(F.when(F.col("m.key") >= F.col("key"), F.col("m"))).alias("right"))


def _sortable(column: pa.Array) -> np.ndarray:
    """Keys as a numpy array that searches in their order."""
    if pa.types.is_integer(column.type):
        return column.to_numpy(zero_copy_only=False)
    out = np.empty(len(column), object)
    out[:] = [tuple(x) if isinstance(x, list) else x for x in column.to_pylist()]
    return out


def _located(wanted: DataFrame, held: DataFrame) -> DataFrame:
    """``wanted`` (word, key ...) with block_no, the one block where its neighbours stand: binary search in a broadcast directory."""
    table = held.select("word", "block_no", F.col("first.key").alias("key")).toArrow()
    order = np.lexsort((table.column("block_no").to_numpy(), table.column("word").combine_chunks().dictionary_encode().indices.to_numpy()))
    table = table.take(pa.array(order)).combine_chunks()
    starts: dict[str, np.ndarray] = {}
    keys, words = _sortable(table.column("key").combine_chunks()) if table.num_rows else np.zeros(0), table.column("word").to_pylist()
    cuts = [k for k in range(len(words)) if k == 0 or words[k] != words[k - 1]]
    for a, b in zip(cuts, [*cuts[1:], len(words)]):
        starts[words[a]] = keys[a:b]
    shared = wanted.sparkSession.sparkContext.broadcast(starts)
    names = wanted.columns
    at_word, at_key = names.index("word"), names.index("key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for b in batches:
            if not b.num_rows:
                continue
            coded = b.column(at_word).dictionary_encode()
            code, key = coded.indices.to_numpy(), _sortable(b.column(at_key))
            block = np.zeros(b.num_rows, np.int32)
            for c, word in enumerate(coded.dictionary.to_pylist()):
                rows = np.flatnonzero(code == c)
                block[rows] = np.maximum(np.searchsorted(own[word], key[rows], "right") - 1, 0)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(block)], [*names, "block_no"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in wanted.schema)
    return wanted.mapInArrow(run, f"{schema}, block_no int")


def _located_far(wanted: DataFrame, held: DataFrame, ids: Ids, level: int = 4) -> DataFrame:
    """The same against a directory of any size: an as-of match on the blocks' first keys."""
    firsts = held.select("word", F.col("first.key").alias("key"), F.col("block_no").alias("depth"))
    found = match_window(wanted.select("word", "key", "depth"), firsts, ids, level, ["word"])
    place = found.select("word", "key", "depth", F.coalesce("left.depth", F.lit(0)).alias("block_no"))
    return wanted.join(place, ["word", "key", "depth"])


def match_directory(probes: DataFrame, words: DataFrame, directory: DataFrame, blocks: DataFrame, ids: Ids) -> DataFrame:
    """Index lookup: the directory names the one block that a probe needs, and only hit blocks are opened.

    words: (query_id, i, word).  One block serves both sides, as the directory
    already holds the first member of the next one.
    """
    small = words.limit(BROADCAST_LISTS + 1).count() <= BROADCAST_LISTS
    hint = F.broadcast if small else (lambda df: df)
    held = directory.join(hint(words.select("word").distinct()), "word").select("word", "block_no", "first")
    wanted = probes.select(*_GROUP, "key", "depth").distinct().join(hint(words), _GROUP)
    located = _located(wanted, held) if held.limit(BROADCAST_BLOCKS + 1).count() <= BROADCAST_BLOCKS else _located_far(wanted, held, ids)
    hit = located.select("word", "block_no").distinct()
    following = held.select("word", (F.col("block_no") - 1).alias("block_no"), F.col("first").alias("following"))
    opened = blocks.select("word", "block_no", "rows").join(hit, ["word", "block_no"], "left_semi").select("word", "block_no", F.explode("rows").alias("m"))
    nobody = [F.lit(None).cast(located.schema[c].dataType).alias(c) for c in _GROUP]
    members = opened.select(*nobody, "word", "block_no", F.col("m.key").alias("key"), F.col("m.depth").alias("depth"), F.lit(0).alias("member"))
    rows = members.unionByName(located.withColumn("member", F.lit(1)))
    left, right = _beside(["word", "block_no"])
    found = rows.withColumn("left", left).withColumn("right", right).where("member = 1").join(following, ["word", "block_no"], "left")
    return found.select(*_GROUP, "key", "depth", "left", F.coalesce("right", "following").alias("right"), "word", "block_no")


def match_cursor(probes: DataFrame, lists: DataFrame, ids: Ids, level: int = 4) -> DataFrame:
    """One forward pass per key range that holds a probe; members of other ranges are never merged."""
    level = min(level, ids.depth)
    rows = _both(probes, lists, _GROUP, ids, level)
    edges = _edges(rows, _GROUP, ids, level)
    # what stands next to a range travels beside its rows; they are dealt by range once more, as a join may be split
    dealt = rows.join(edges, [*_GROUP, "range"]).repartition("query_id", "i", "range")
    once = dealt.groupBy(*_GROUP, "range", "key", "depth", "before", "after").agg((F.min("member") == 0).alias("held"), (F.max("member") == 1).alias("asked"))
    place = F.concat_ws(".", F.col("range").cast("array<string>")) if ids.kind == "array" else F.col("range")
    merged = once.select(*_GROUP, place.alias("range"), "key", "depth", "held", "asked", "before.key", "before.depth", "after.key", "after.depth").toDF(*_GROUP, "range", "key", "depth", "held", "asked", *_CARRIED).sortWithinPartitions("query_id", "i", "range", "key")
    types = {f.name: f.dataType.simpleString() for f in merged.schema}
    names = ["query_id", "i", "key", "depth", "left_key", "left_depth", "right_key", "right_depth", *_CARRIED]

    def beside(rows: pa.Table, opens: np.ndarray) -> pa.RecordBatch:
        """The asked rows of whole ranges with their neighbours; ``opens``: where a range begins."""
        n = rows.num_rows
        at = np.arange(n)
        first = np.maximum.accumulate(np.where(opens, at, 0))
        ends = np.append(np.flatnonzero(opens)[1:], n)
        last = np.repeat(ends, np.diff(np.append(np.flatnonzero(opens), n)))
        held = rows.column("held").to_numpy()
        left = np.maximum.accumulate(np.where(held, at, -1))
        right = np.minimum.accumulate(np.where(held, at, n)[::-1])[::-1]
        asked = np.flatnonzero(rows.column("asked").to_numpy())
        left, right, first, last = (x[asked] for x in (left, right, first, last))
        rows = rows.combine_chunks()
        take = lambda name, where, gone=None: rows.column(name).take(pa.array(where, mask=gone)).combine_chunks()
        cols = [take(c, asked) for c in ("query_id", "i", "key", "depth")]
        for where, gone in ((left, left < first), (right, right >= last)):
            cols += [take(c, where, gone) for c in ("key", "depth")]
        cols += [take(c, asked) for c in _CARRIED]
        return pa.RecordBatch.from_arrays([c.chunk(0) if isinstance(c, pa.ChunkedArray) else c for c in cols], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            if waiting and all(waiting[-1].column(c)[-1] == batch.column(c)[-1] for c in ("query_id", "i", "range")):
                waiting.append(batch)  # still the same range
                continue
            rows = pa.Table.from_batches([*waiting, batch]).combine_chunks()
            opens = _changes(rows)
            cut = int(np.flatnonzero(opens)[-1])
            if cut:
                yield beside(rows.slice(0, cut), opens[:cut])
            waiting = rows.slice(cut).to_batches()
        if waiting:
            rows = pa.Table.from_batches(waiting).combine_chunks()
            yield beside(rows, _changes(rows))

    own = f"query_id {types['query_id']}, i {types['i']}, key {types['key']}, depth int"
    flat = merged.mapInArrow(run, ", ".join([own, *(f"{s}_key {types['key']}, {s}_depth int" for s in ("left", "right", "before", "after"))]))
    side = lambda s: F.when(F.col(f"{s}_key").isNotNull(), F.struct(F.col(f"{s}_key").alias("key"), F.col(f"{s}_depth").alias("depth")))
    return flat.select(*_GROUP, "key", "depth", F.coalesce(side("left"), side("before")).alias("left"), F.coalesce(side("right"), side("after")).alias("right"))


def _changes(rows: pa.Table) -> np.ndarray:
    """Whether a row begins another (query, list, range) than the row before it."""
    out = np.ones(rows.num_rows, bool)
    differ = [pc.not_equal(c.slice(1), c.slice(0, rows.num_rows - 1)).to_numpy(zero_copy_only=False) for c in (rows.column(x).combine_chunks() for x in ("query_id", "i", "range"))] if rows.num_rows > 1 else []
    if differ:
        out[1:] = np.logical_or.reduce(differ)
    return out


def presence_depths(probes: DataFrame, lists: DataFrame, ids: Ids) -> DataFrame:
    """(query_id, i, key, depth, r): depth of the deepest ancestor-or-self of a probe above some member; equalities only."""
    up = lambda df: df.select(*_GROUP, "key", "depth", F.explode(ids.path(F.col("key"), F.col("depth"))).alias("p")).select(*_GROUP, "key", "depth", F.col("p.key").alias("at"), F.col("p.depth").alias("r"))
    present = up(lists).select(*_GROUP, "at").distinct()
    return up(probes.select(*_GROUP, "key", "depth").distinct()).join(present, [*_GROUP, "at"], "left_semi").groupBy(*_GROUP, "key", "depth").agg(F.max("r").alias("r"))


def meeting_depths(matches: DataFrame, ids: Ids) -> DataFrame:
    """(query_id, i, key, depth, r): the deeper of the LCAs with both matches; probes without a match have none."""
    r = F.greatest(*(ids.lca_depth(F.col("key"), F.col("depth"), F.col(f"{s}.key"), F.col(f"{s}.depth")) for s in ("left", "right")))
    return matches.select(*_GROUP, "key", "depth", r.alias("r")).where("r is not null")
