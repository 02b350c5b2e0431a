"""Document fingerprints: a Merkle tree over sections, paragraphs and chunks.

Blank lines part sections, line feeds part paragraphs, and a paragraph is cut
into chunks where the hash of a word says so (so an edit moves no cut but its
own).  A paragraph's node hashes its bytes and a section's and the root's node
hash their children, so equal roots mean equal texts.  The serialised tree keeps
32 bits of each chunk: two trees are compared top-down, equal branches are taken
whole, and only differing ones are opened to find what they still share.

    fingerprint = root hex ":" base64(sections)
    section     = node(8) paragraphs(varint) { node(8) chunks(varint) { chunk(4) words(varint) } }

Edge cases: null and empty texts share one fingerprint of no section; repeated
rows have equal fingerprints; an empty table gives no rows; rows with a null
identifier come last in descending order; rows that share an identifier, or have
none, follow one another by a hash of their texts.
"""

from __future__ import annotations

import base64
import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays
from keytree.llm.state import cut, parallelism

#: One word in so many ends a chunk.
CHUNK_WORDS = 6


def _node(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=8).digest()


def _varint(n: int) -> bytes:
    out = bytearray()
    while n >= 0x80:
        out.append(n & 0x7F | 0x80)
        n >>= 7
    out.append(n)
    return bytes(out)


def trees(column: pa.Array) -> list[list[tuple[bytes, list[tuple[bytes, list[tuple[int, int]]]]]]]:
    """Per text its sections: (node, [(paragraph node, [(chunk digest, words)])])."""
    raw, offsets = arrays.text_bytes(column)
    words = arrays.Words(raw, offsets)
    line_feeds = np.flatnonzero(raw == 10)
    # a chunk ends with a chosen word, with the last word of a paragraph, and with the text
    ends = (words.hash >> np.uint64(40)) % np.uint64(CHUNK_WORDS) == 0
    if len(words.end):
        line = np.searchsorted(line_feeds, words.start)
        row = np.searchsorted(offsets, words.start, "right")
        ends[:-1] |= (line[1:] != line[:-1]) | (row[1:] != row[:-1])
        ends[-1] = True
    stop = np.flatnonzero(ends) + 1
    begin = np.concatenate([[0], stop[:-1]]) if len(stop) else stop
    # order matters inside a chunk: words are weighed by their place
    place = np.arange(len(words.hash)) - np.repeat(begin, stop - begin)
    weighed = arrays.mix(words.hash + (place.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))
    run = np.concatenate([[np.uint64(0)], np.cumsum(weighed)])
    digest = (arrays.mix(run[stop] - run[begin]) >> np.uint64(32)).tolist()
    count = (stop - begin).tolist()
    chunk_at = words.start[begin] if len(begin) else begin

    out = []
    for r in range(len(column)):
        a, b = int(offsets[r]), int(offsets[r + 1])
        sections, paragraphs = [], []
        if b > a:
            cuts = line_feeds[np.searchsorted(line_feeds, a) : np.searchsorted(line_feeds, b)].tolist()
            edges = [a, *(c + 1 for c in cuts), b + 1]
            firsts = np.searchsorted(chunk_at, edges).tolist()
            firsts[-1] = int(np.searchsorted(chunk_at, b))
            for s, e, i, j in zip(edges[:-1], edges[1:], firsts[:-1], firsts[1:]):
                text = raw[s : e - 1].tobytes()
                if not text.strip() and paragraphs:  # a blank line ends the section and stays with it
                    paragraphs.append((_node(text), []))
                    sections.append(paragraphs)
                    paragraphs = []
                else:
                    paragraphs.append((_node(text), list(zip(digest[i:j], count[i:j]))))
            if paragraphs:
                sections.append(paragraphs)
        out.append([(_node(b"S" + b"".join(n for n, _ in s)), s) for s in sections])
    return out


def serialise(tree: list) -> str:
    body = bytearray()
    for node, paragraphs in tree:
        body += node + _varint(len(paragraphs))
        for p, chunks in paragraphs:
            body += p + _varint(len(chunks))
            for digest, n in chunks:
                body += digest.to_bytes(4, "little") + _varint(n)
    root = hashlib.blake2b(b"R" + b"".join(n for n, _ in tree), digest_size=16).hexdigest()
    return root + ":" + base64.b64encode(body).decode()


def parse(fingerprint: str) -> tuple[str, list]:
    root, _, rest = fingerprint.partition(":")
    data, at = base64.b64decode(rest), 0

    def number() -> int:
        nonlocal at
        n = shift = 0
        while True:
            b = data[at]
            at += 1
            n |= (b & 0x7F) << shift
            if b < 0x80:
                return n
            shift += 7

    tree = []
    while at < len(data):
        node, at = data[at : at + 8], at + 8
        paragraphs = []
        for _ in range(number()):
            p, at = data[at : at + 8], at + 8
            chunks = []
            for _ in range(number()):
                d, at = int.from_bytes(data[at : at + 4], "little"), at + 4
                chunks.append((d, number()))
            paragraphs.append((p, chunks))
        tree.append((node, paragraphs))
    return root, tree


def _words(paragraphs: list) -> int:
    return sum(n for _, chunks in paragraphs for _, n in chunks)


def likeness(a: list, b: list) -> float:
    """Words in shared branches, twice, over the words of both; 1 for equal trees."""
    if [n for n, _ in a] == [n for n, _ in b]:
        return 1.0
    total = sum(_words(p) for _, p in a) + sum(_words(p) for _, p in b)
    if not total:
        return 0.0
    common = Counter(n for n, _ in a) & Counter(n for n, _ in b)
    shared, sides = 0, []
    for k, tree in enumerate((a, b)):
        left, opened = Counter(common), []
        for node, paragraphs in tree:
            if left[node]:
                left[node] -= 1
                shared += _words(paragraphs) * (k == 0)
            else:
                opened += paragraphs
        sides.append(opened)
    common = Counter(n for n, _ in sides[0]) & Counter(n for n, _ in sides[1])
    leaves = []
    for k, paragraphs in enumerate(sides):
        left, opened = Counter(common), Counter()
        for node, chunks in paragraphs:
            if left[node]:
                left[node] -= 1
                shared += sum(n for _, n in chunks) * (k == 0)
            else:
                opened.update(chunks)
        leaves.append(opened)
    shared += sum(n * times for (_, n), times in (leaves[0] & leaves[1]).items())
    return 2 * shared / total


def differing(a: str, b: str) -> list[tuple[int, int]]:
    """(section, paragraph) places in ``a`` whose branch does not stand at the same place in ``b``; none for equal texts."""
    (root_a, left), (root_b, right) = parse(a), parse(b)
    if root_a == root_b:
        return []
    found = []
    for i, (node, paragraphs) in enumerate(left):
        other = right[i] if i < len(right) else (b"", [])
        if node != other[0]:
            found += [(i, j) for j, (p, _) in enumerate(paragraphs) if j >= len(other[1]) or p != other[1][j][0]]
    return found


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, fingerprint) per row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in arrays.slices(whole, "text", 2 << 20):
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([serialise(t) for t in trees(batch.column(1))], pa.string())], ["doc_id", "fingerprint"])

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


def edited_fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document: its fingerprint, that of its edited text, and their likeness; and likeness to the next document.

    The next document stands next in descending key order (after the last, the
    first).  Ranges of keys go to tasks, and the last document of a range travels
    to the range below it as well, so the text is shuffled once.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    ids = rows.select("doc_id")
    stats = ids.agg(F.count(F.lit(1)), F.min("doc_id"), F.max("doc_id")).first()
    if not stats[0]:
        return spark.createDataFrame([], _EDITED)
    n = min(4 * parallelism(spark), max(1, stats[0] // 64))
    bounds = ids.where("doc_id is not null").agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 10_000)).first()[0] if n > 1 else []
    bounds = sorted(set(bounds or []))
    # range number: 0 holds the largest keys; null keys stand after all others
    place = F.lit(len(bounds)) - _below(F.col("doc_id"), bounds)
    # rows without a key follow one another by their hash, and are parted by it
    among = F.least(F.lit(n - 1), F.floor((F.lit(0.5) - F.xxhash64("text") / F.lit(2.0**64)) * n))
    placed = rows.withColumn("r", F.when(F.col("doc_id").isNull(), F.lit(len(bounds) + 1) + among).otherwise(place).cast("int"))
    ends = placed.groupBy("r").agg(F.max(F.struct(F.coalesce(F.col("doc_id"), F.lit(-(1 << 63))), F.xxhash64("text"))).alias("first")).orderBy("r").collect()
    # the first document of every range (at most 4 x tasks of them) follows the last one of the range before
    used = [e["r"] for e in ends]
    before = {r: used[i - 1] for i, r in enumerate(used)}
    heads = spark.createDataFrame([(e["r"], e["first"][0], e["first"][1], before[e["r"]]) for e in ends], "r int, k long, x long, to int")
    k = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    carried = placed.alias("p").join(F.broadcast(heads.alias("h")), (F.col("p.r") == F.col("h.r")) & (k == F.col("h.k")) & (F.xxhash64("p.text") == F.col("h.x"))).select("p.doc_id", "p.text", F.col("h.to").alias("r"), F.lit(True).alias("carry"))
    both = placed.withColumn("carry", F.lit(False)).unionByName(carried).withColumn("x", F.xxhash64("text"))
    ordered = both.repartition(max(len(used), 1), "r").sortWithinPartitions("r", "carry", F.col("doc_id").desc_nulls_last(), F.col("x").desc())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []  # rows that wait for their next document
        size = 0

        def judge(last: tuple | None) -> pa.RecordBatch:
            texts = [h[1] for h in held] + ([last[1]] if last else [])
            own, nxt = texts[: len(texts) - 1], texts[1:]
            edited = [t[: len(t) - len(t) // 2] + u[: len(t) // 2] for t, u in zip(own, nxt)]
            base = trees(pa.array(texts, pa.large_string()))
            after = trees(pa.array(edited, pa.large_string()))
            cols = [
                pa.array([h[0] for h in held[: len(own)]], pa.int64()),
                pa.array([len(t) for t in own], pa.int64()),
                pa.array([hashlib.sha256(t.encode()).hexdigest() for t in edited]),
                pa.array([serialise(t) for t in base[: len(own)]]),
                pa.array([serialise(t) for t in after]),
                pa.array([likeness(a, b) for a, b in zip(base, after)], pa.float64()),
                pa.array([likeness(a, b) for a, b in zip(base[:-1], base[1:])], pa.float64()),
            ]
            return pa.RecordBatch.from_arrays(cols, [f.split()[0] for f in _EDITED.split(", ")])

        for batch in batches:
            for doc, text, r, carry in zip(*(batch.column(i) for i in range(4))):
                row = (doc.as_py(), text.as_py(), r.as_py(), carry.as_py())
                if row[3]:
                    if held and held[0][2] == row[2]:
                        yield judge(row)
                    held, size = [], 0
                    continue
                held.append(row)
                size += len(row[1])
                if size > 1 << 21 and len(held) > 1:
                    yield judge(None)
                    held, size = held[-1:], len(held[-1][1])

    return ordered.select("doc_id", "text", "r", "carry").mapInArrow(run, _EDITED)


_EDITED = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _below(column, bounds: list[int]):
    """How many bounds are smaller than the value."""
    sorted_bounds = np.array(bounds, np.int64)

    @F.pandas_udf("int")
    def place(keys: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(sorted_bounds, keys.fillna(0).to_numpy(np.int64), "left").astype(np.int32))

    return place(F.coalesce(column, F.lit(0)))
