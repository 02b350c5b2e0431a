"""Exact self-join of word-shingle sets by Jaccard similarity, as components.

Tokens (64-bit shingle hashes) are dealt by hash range into ``m`` segments, with
``m`` fixed per size band.  Two sets that reach the threshold differ in at most H
tokens, so by pigeonhole they agree on a segment once enough segments are
indexed.  Per band the cheaper of two layouts is taken: plain segments (each
absorbs no difference), or segments with their one-deletion neighbourhoods (each
absorbs one).  Segments of one token say little and empty ones nothing: a set
indexes its larger segments first, then those of one token, then empty ones, each
in order of place, as many as the guarantee asks.  It holds, as equal segments are
equally large on both sides: each difference moves a shared segment down by one
rank at most.

Equal sets are collapsed first.  The index is shuffled once and only the entries
that sets share are kept.  Candidate blocks are then worked through a hub (the
member that shares most) instead of by all pairs; pairs inside one component need
no test; what remains between components is tested in full, from one block of those
with the same members, and not again where the pair's last signatures show that it
met before.  Sizes and parities
of hashed cells, of which long sets have more, bound a difference from below and
rule out most candidates; the sets of the others are fetched and every link is
verified on them whole.

Edge cases: null or blank text gives an empty set that links with nothing; a
text of fewer words than a shingle is one shingle; rows with the same doc_id are
one node; a null doc_id is reported with a null component; an empty table gives
no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keytree.llm import arrays
from keytree.llm.components import connected_components
from keytree.llm.id_filter import held, narrowed
from keytree.llm.state import Tables, cut, parallelism

#: Rows that a useless (near-empty) segment is taken to cost, against one row of index.
_COLLISION_COST = 16.0
_SLACK = 1.5
#: Bytes of text that are indexed at once, about.
_SLICE = 3 << 20
#: Most index entries of one Arrow batch.
_ENTRIES = 1 << 18
#: 64-bit words of the cell parities that are tested inside joins.
_PARITY_WORDS = 8
#: Signatures of a set that are known beside each of its entries, to see whether a pair met before.
_BEFORE = 16
#: Cells of the longer parities, per token of a set; rounded up to a power of two.
_CELLS_PER_TOKEN = 4


def shingle_sets(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each row, concatenated, and the n+1 bounds."""
    raw, offsets = arrays.text_bytes(column)
    words = arrays.Words(raw, offsets, lower=True)
    first, h = words.first, words.hash
    n = np.diff(first)
    take = np.where(n == 0, 0, np.maximum(n - width + 1, 1))
    bounds = np.concatenate([[0], np.cumsum(take)])
    at = np.arange(bounds[-1]) + np.repeat(first[:-1] - bounds[:-1], take)
    length = np.repeat(np.minimum(n, width), take)
    out = np.zeros(len(at), np.uint64)
    for j in range(width):
        inside = j < length
        out[inside] = out[inside] * np.uint64(0xD6E8FEB86659FD93) + h[at[inside] + j]
    out = arrays.mix(out + length.astype(np.uint64))
    for a, b in zip(bounds[:-1], bounds[1:]):
        out[a:b].sort()
    keep = np.ones(len(out), bool)
    keep[1:] = out[1:] != out[:-1]
    keep[bounds[:-1][take > 0]] = True
    kept = np.concatenate([[0], np.cumsum(keep)])
    return out[keep], kept[bounds]


@lru_cache(maxsize=256)
def band_layout(band: int, num: int, den: int) -> tuple[int, bool]:
    """Segments of a band and whether they carry deletion neighbourhoods: the cheaper for a set of middling size."""
    low, high = 1 << band, (2 << band) - 1
    most = high * (den - num) // num + 1
    plain, deleting = max(1, math.ceil(most * _SLACK)), max(1, math.ceil(most / 2))
    size = (low + high) / 2
    need = size * (den - num) // num + 1
    cost_plain = need * (1 + _COLLISION_COST * math.exp(-size / plain))
    cost_deleting = math.ceil(need / 2) * (1 + size / deleting + _COLLISION_COST * math.exp(-size / deleting))
    return (plain, False) if cost_plain <= cost_deleting else (deleting, True)


def signatures(tokens: np.ndarray, bounds: np.ndarray, num: int, den: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(set number, signature, is a deletion) of all sets; sets that can only link with equal ones have none."""
    n = np.diff(bounds)
    differ = n * (den - num) // num
    own = np.flatnonzero(differ > 0)
    band = np.zeros(len(n), np.int64)
    band[own] = np.floor(np.log2(n[own])).astype(np.int64)
    below = own[(band[own] > 0) & (n[own] * num <= ((1 << band[own]) - 1) * den)]  # may link with a set of the band below
    rows, bands = np.concatenate([own, below]), np.concatenate([band[own], band[below] - 1])
    if not len(rows):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, bool)
    layout = {b: band_layout(int(b), num, den) for b in np.unique(bands)}
    m = np.array([layout[b][0] for b in bands], np.int64)
    deleting = np.array([layout[b][1] for b in bands], bool)
    # no pair of a band differs by more than its largest set may
    size, need = n[rows], np.minimum(differ[rows], ((2 << bands) - 1) * (den - num) // num) + 1

    start = np.concatenate([[0], np.cumsum(size)])
    tok = tokens[np.arange(start[-1]) + np.repeat(bounds[rows] - start[:-1], size)]
    cell0 = np.concatenate([[0], np.cumsum(m)])
    seg = ((tok >> np.uint64(32)) * np.repeat(m, size).astype(np.uint64) >> np.uint64(32)).astype(np.int64)
    cell = seg + np.repeat(cell0[:-1], size)  # never falls, as tokens are sorted
    value = arrays.mix(tok ^ np.uint64(0xA5A5A5A5DEADBEEF))
    count = np.bincount(cell, minlength=cell0[-1])
    upto = np.concatenate([[0], np.cumsum(count)])
    run = np.zeros(len(tok) + 1, np.uint64)
    np.cumsum(value, out=run[1:])
    total = run[upto[1:]] - run[upto[:-1]]
    owner = np.repeat(np.arange(len(rows)), m)
    place = np.arange(cell0[-1]) - cell0[:-1][owner]
    salt = arrays.mix((bands[owner].astype(np.uint64) << np.uint64(40)) + place.astype(np.uint64))

    rank, before = np.zeros(len(count), np.int64), np.zeros(len(rows), np.int64)
    for kind in (count >= 2, count == 1, count == 0):
        upto = np.concatenate([[0], np.cumsum(kind)])
        rank[kind] = (before[owner] + upto[1:] - upto[cell0[:-1]][owner])[kind]
        before += upto[cell0[1:]] - upto[cell0[:-1]]
    emit = np.where(deleting[owner], place < (need[owner] + 1) // 2, rank <= need[owner])
    at = np.flatnonzero(emit)
    out_row, out_sig, out_del = [rows[owner[at]]], [arrays.mix(total[at] + salt[at])], [np.zeros(len(at), bool)]
    lost = np.flatnonzero(deleting[owner[cell]] & emit[cell])
    if len(lost):
        c = cell[lost]
        out_row.append(rows[owner[c]])
        out_sig.append(arrays.mix(total[c] - value[lost] + salt[c]))
        out_del.append(np.ones(len(lost), bool))
    return np.concatenate(out_row), np.concatenate(out_sig), np.concatenate(out_del)


def _parity(tokens: np.ndarray) -> np.ndarray:
    """Bits (64-bit words): whether a cell holds an odd number of tokens.  Cells that differ need a token that differs."""
    cells = 64 * _PARITY_WORDS
    while cells < _CELLS_PER_TOKEN * len(tokens):
        cells *= 2
    odd = np.bincount(((tokens >> np.uint64(8)) & np.uint64(cells - 1)).astype(np.int64), minlength=cells) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.uint64)


def _folded(parity: np.ndarray, words: int) -> np.ndarray:
    """The parities of fewer cells: a cell's number modulo theirs."""
    while len(parity) > words:
        parity = parity[: len(parity) // 2] ^ parity[len(parity) // 2 :]
    return parity


def _digest(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in arrays.slices(whole, "text"):
                tokens, bounds = shingle_sets(batch.column(1), width)
                run1 = np.concatenate([[np.uint64(0)], np.cumsum(arrays.mix(tokens + np.uint64(1)))])
                run2 = np.concatenate([[np.uint64(0)], np.cumsum(arrays.mix(tokens ^ np.uint64(0x5DEECE66D1234567)))])
                sums = [pa.array((r[bounds[1:]] - r[bounds[:-1]]).view(np.int64)) for r in (run1, run2)]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(bounds).astype(np.int64)), *sums], ["doc_id", "n", "d1", "d2"])

    return run


def _held_slices(batches: Iterator[pa.RecordBatch], bits: np.ndarray | None) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        if bits is not None and whole.num_rows:
            ids = whole.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            whole = whole.filter(pa.array(held(ids, bits)))
        yield from arrays.slices(whole, "text", _SLICE)


def _entries(width: int, num: int, den: int, bits: np.ndarray | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _held_slices(batches, bits):
            row, sig, gone = signatures(*shingle_sets(batch.column(1), width), num, den)
            ids = batch.column(0).to_numpy(zero_copy_only=False)[row]
            for a in range(0, len(row), _ENTRIES):
                part = slice(a, a + _ENTRIES)
                yield pa.RecordBatch.from_arrays([pa.array(sig[part].view(np.int64)), pa.array(ids[part]), pa.array(gone[part])], ["sig", "id", "gone"])

    return run


def _traits(width: int, bits: np.ndarray | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _held_slices(batches, bits):
            tokens, bounds = shingle_sets(batch.column(1), width)
            odd = [_parity(tokens[a:b]) for a, b in zip(bounds[:-1], bounds[1:])]
            few = np.array([_folded(o, _PARITY_WORDS) for o in odd], np.uint64).reshape(len(odd), _PARITY_WORDS).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.diff(bounds).astype(np.int64)), *(pa.array(np.ascontiguousarray(few[:, k])) for k in range(_PARITY_WORDS)), pa.array([o.tobytes() for o in odd], pa.binary())],
                ["id", "n", *(f"p{k}" for k in range(_PARITY_WORDS)), "odd"],
            )

    return run


def _sets(width: int, bits: np.ndarray | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _held_slices(batches, bits):
            tokens, bounds = shingle_sets(batch.column(1), width)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([tokens[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:])], pa.binary())], ["id", "set"])

    return run


def _overlaps(num: int, den: int):
    """Keeps the pairs whose whole sets reach the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = np.zeros(b.num_rows, bool)
            for i, (x, y) in enumerate(zip(b.column(2), b.column(3))):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                if den * min(len(x), len(y)) < num * max(len(x), len(y)):
                    continue
                at = np.minimum(np.searchsorted(x, y), len(x) - 1)
                both = int((x[at] == y).sum())
                keep[i] = den * both >= num * (len(x) + len(y) - both)
            yield b.select(["u", "v"]).filter(pa.array(keep))

    return run


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    left = pairs.join(sets.select(F.col("id").alias("u"), F.col("set").alias("a")), "u")
    both = left.join(sets.select(F.col("id").alias("v"), F.col("set").alias("b")), "v")
    return both.select("u", "v", "a", "b").mapInArrow(_overlaps(num, den), "u long, v long")


def _possible(num: int, den: int):
    """Keeps the pairs whose long parities allow the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sizes = b.column(2).to_numpy() + b.column(3).to_numpy()
            keep = np.zeros(b.num_rows, bool)
            for i, (x, y) in enumerate(zip(b.column(4), b.column(5))):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                words = min(len(x), len(y))
                apart = int(np.bitwise_count(_folded(x, words) ^ _folded(y, words)).sum())
                keep[i] = (den + num) * apart <= (den - num) * int(sizes[i])
            yield b.select(["u", "v"]).filter(pa.array(keep))

    return run


_WORDS = [f"p{k}" for k in range(_PARITY_WORDS)]


def _near(num: int, den: int) -> str:
    """What sizes and short parities allow of a pair a, b."""
    apart = "+".join(f"bit_count({p}_a ^ {p}_b)" for p in _WORDS)
    return f"{den} * least(n_a, n_b) >= {num} * greatest(n_a, n_b) and {den + num} * ({apart}) <= {den - num} * (n_a + n_b)"


def _with(pairs: DataFrame, table: DataFrame, *columns: str) -> DataFrame:
    """The columns of both ends beside each pair, named after them and a, b."""
    for end, side in (("u", "a"), ("v", "b")):
        pairs = pairs.join(table.select(F.col("id").alias(end), *(F.col(c).alias(f"{c}_{side}") for c in columns)), end)
    return pairs


def _allowed(pairs: DataFrame, traits: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs (u, v) that the long parities allow."""
    both = _with(pairs, traits, "n", "odd").select("u", "v", "n_a", "n_b", "odd_a", "odd_b")
    return both.mapInArrow(_possible(num, den), "u long, v long").distinct()


def _mixed_blocks(placed: DataFrame) -> DataFrame:
    """Signatures whose sets lie in several components, one of those with the same entries (told by their number, ends and 128 bits)."""
    told = [F.count(F.lit(1)).alias("c"), F.min("id").alias("first"), F.max("id").alias("last"), F.bit_xor(F.xxhash64("id", "gone")).alias("x"), F.bit_xor(F.xxhash64("gone", "id")).alias("y")]
    mixed = placed.groupBy("sig").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), *told).where("lo != hi")
    return mixed.groupBy("c", "first", "last", "x", "y").agg(F.min("sig").alias("sig")).select("sig")


def _across(placed: DataFrame, traits: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs (u, v) of a block, in different components, that sizes and short parities allow; a pair of many blocks comes from few of them.

    A pair is left out where one of both sets' last signatures before the block's is the
    same: it met there.  At the smallest signature that it shares nothing can be, so each comes.
    """
    last = Window.partitionBy("id").orderBy("sig", "gone").rowsBetween(-_BEFORE, -1)
    # two deletions in one block are no meeting; nulls are not collected
    placed = placed.withColumn("before", F.collect_list(F.when(~F.col("gone"), F.col("sig"))).over(last)).join(traits.select("id", "n", *_WORDS), "id")
    a, b = (placed.select("sig", *(F.col(c).alias(f"{c}_{s}") for c in ("id", "gone", "component", "n", "before", *_WORDS))) for s in "ab")
    # tested inside the join, so that pairs that cannot reach the threshold are never rows
    fits = f"component_a < component_b and not (gone_a and gone_b) and {_near(num, den)} and not arrays_overlap(before_a, before_b)"
    return a.join(b, (a["sig"] == b["sig"]) & F.expr(fits)).select(F.least("id_a", "id_b").alias("u"), F.greatest("id_a", "id_b").alias("v"))


def similar_components(docs: DataFrame, width: int = 3, threshold: tuple[int, int] = (90, 100), key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_shingles, class_id, component_id) per row: class_id is the smallest doc_id with an equal set."""
    num, den = threshold
    if not 0 < num <= den or width < 1:
        raise ValueError("need 0 < threshold <= 1 and a width of at least 1")
    source = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    same = ["n", "d1", "d2"]
    tables = Tables(docs.sparkSession)
    told = tables.write(source.mapInArrow(_digest(width), "doc_id long, n long, d1 long, d2 long"))
    classes = tables.write(told.where("n > 0 and doc_id is not null").groupBy(*same).agg(F.min("doc_id").alias("id")))
    firsts, bits = narrowed(source.where("doc_id is not null"), classes.select("id").distinct())
    # one shuffle of the index serves both the count of a signature's sets and its entries
    entries = firsts.mapInArrow(_entries(width, num, den, bits), "sig long, id long, gone boolean").repartition(parallelism(docs.sparkSession), "sig")
    per = entries.groupBy("sig").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.bool_and("gone").alias("none"), F.count(F.lit(1)).alias("c")).where("lo != hi and not none").select("sig", "c")
    shared = tables.write(entries.join(per, "sig"))
    links = _links(tables, shared, source, width, num, den) if not shared.isEmpty() else None
    out = told.join(classes, same, "left").withColumn("id", F.coalesce("id", "doc_id"))
    if links is not None:
        out = out.join(connected_components(links, "u", "v"), out["id"] == F.col("node"), "left")
    else:
        out = out.withColumn("component", F.lit(None).cast("long"))
    home = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.col("id").alias("class_id"), home.alias("component_id"))


def _links(tables: Tables, shared: DataFrame, source: DataFrame, width: int, num: int, den: int) -> DataFrame:
    source = source.where("doc_id is not null")

    def described(function, ids: DataFrame, schema: str) -> DataFrame:
        own, bits = narrowed(source, ids)
        return tables.write(own.mapInArrow(function(width, bits), schema).join(ids, "id", "left_semi").dropDuplicates())

    def verified(pairs: DataFrame) -> DataFrame:
        """Only the sets of the pairs' ends are moved."""
        sets = described(_sets, pairs.select(F.explode(F.array("u", "v")).alias("id")).distinct(), "id long, set binary")
        found = tables.write(_verified(pairs, sets, num, den).distinct())
        tables.drop(sets)
        return found

    weight = tables.write(shared.groupBy("id").agg(F.sum("c").alias("deg")))
    traits = described(_traits, weight.select("id"), f"id long, n long, {', '.join(f'{p} long' for p in _WORDS)}, odd binary")

    # each signature's sets against its hub, the one that shares most
    hubs = shared.where(~F.col("gone")).join(weight, "id").groupBy("sig").agg(F.max(F.struct("deg", "id")).alias("hub"))
    spokes = tables.write(shared.join(hubs, "sig").where("id != hub.id").select(F.least("id", "hub.id").alias("u"), F.greatest("id", "hub.id").alias("v")).distinct())
    # no aggregation behind the joins, so that those on a hub can be split
    short = _with(spokes, traits, "n", *_WORDS).where(F.expr(_near(num, den))).select("u", "v")
    links = verified(tables.write(_allowed(tables.write(short), traits, num, den)))
    parts = cut(connected_components(links, "u", "v"))

    # blocks that still span components: every pair across them that sizes and parities allow
    placed = shared.join(parts.withColumnRenamed("node", "id"), "id", "left").withColumn("component", F.coalesce("component", "id"))
    placed = tables.write(placed.join(_mixed_blocks(placed), "sig").select("sig", "id", "gone", "component"))
    tables.drop(shared)
    if placed.isEmpty():
        return links
    across = _across(placed, traits, num, den).distinct()
    across = tables.write(across.join(spokes, ["u", "v"], "left_anti"))
    more = tables.write(_allowed(across, traits, num, den))
    if more.isEmpty():
        return links
    return links.unionByName(verified(more))
