"""Cross-entropy difference of documents under two matched n-gram models.

Both models are word bigrams interpolated with unigrams over one shared
vocabulary, counted with the same smoothing: one on the target documents, one on
all.  A document's score is its mean loss per token under the target model less
that under the background model: the lower, the more it resembles the target.

Every word, context and (previous word, word) pair of the corpus is counted on its
own, so what is gathered grows with the corpus.  Documents are dealt in chunks of
bounded size.  A chunk counts its own n-grams and deals them by key range; each
range adds the chunks up and returns to each chunk the sums of its own n-grams.

An n-gram is known by 64 bits (``arrays`` hashes of its words, mixed): among 10^9
different ones, 0.03 pairs are expected to share a key.

Edge cases: null or blank text has no token and null losses; without target
documents both models agree and every score is 0; repeated rows are counted and
scored alike; a null identifier is scored but never a target; an empty table
gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays
from keytree.llm.state import cut, parallelism

#: Bytes of text, about, in a chunk and behind the counts of a range of keys.
CHUNK_BYTES, RANGE_BYTES = 4 << 20, 4 << 20

_WORD, _PAIR = np.uint64(0xD6E8FEB86659FD93), np.uint64(0x9E3779B97F4A7C15)


def _grams(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Per token the keys of its word, of the word before it (0 at a text's start) and of the pair; and the rows' bounds."""
    words = arrays.Words(*arrays.text_bytes(column), lower=True)
    h = words.hash
    before = np.zeros(len(h), np.uint64)
    before[1:] = h[:-1]
    opens = words.first[:-1][np.diff(words.first) > 0]
    before[opens] = 0
    return arrays.mix(h ^ _WORD), arrays.mix(before ^ _WORD), arrays.mix(before * _PAIR + h), words.first


@dataclass(frozen=True)
class NGrams:
    """Counts over the shared vocabulary; ``total`` and ``size`` (tokens, different words) where the arrays hold a part of it."""

    unigram: np.ndarray
    context: np.ndarray
    bigram: np.ndarray
    total: float | None = None
    size: int | None = None

    def losses(self, token: np.ndarray, context: np.ndarray, pair: np.ndarray, trust: float = 4.0) -> np.ndarray:
        """-ln p of each token: the bigram estimate, backed by ``trust`` pseudo-counts of the add-one unigram estimate."""
        total = self.unigram.sum(dtype=np.float64) if self.total is None else self.total
        size = len(self.unigram) if self.size is None else self.size
        single = (self.unigram[token] + 1.0) / (total + size)
        return -np.log((self.bigram[pair] + trust * single) / (self.context[context] + trust))


@dataclass(frozen=True)
class Totals:
    """Different words of all rows, tokens of all rows and of the target rows."""

    words: int
    tokens: int
    target_tokens: int


def _counted(docs: pa.Table, targets: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], np.ndarray, np.ndarray]:
    """The chunk's keys in order; their counts over all rows and over target rows, as n-grams and then as contexts; each token's three places; the rows' bounds."""
    *grams, first = _grams(docs.column("text").combine_chunks())
    ids = docs.column("doc_id").combine_chunks()
    wanted = np.isin(ids.fill_null(0).to_numpy(zero_copy_only=False), targets) & ids.is_valid().to_numpy(zero_copy_only=False)
    keys, at = np.unique(np.concatenate(grams), return_inverse=True)
    at = at.reshape(3, -1)
    in_target = np.repeat(wanted, np.diff(first))
    tally = lambda i: np.bincount(i, minlength=len(keys))
    word, context, pair = at
    counts = [tally(word) + tally(pair), tally(word[in_target]) + tally(pair[in_target]), tally(context), tally(context[in_target])]
    return keys, counts, at, first


def _pack_counts(*counts: np.ndarray) -> bytes:
    """Compressed after its length: by column a byte for each count, then those of 255 and more in full."""
    if not counts:
        return b""
    raw = b"".join(np.minimum(c, 255).astype(np.uint8).tobytes() + c[c >= 255].astype(np.uint64).tobytes() for c in counts)
    return np.uint64(len(raw)).tobytes() + pa.compress(raw, "zstd", asbytes=True)


def _counts_at(blob: np.ndarray, at: int, n: int) -> list[np.ndarray]:
    """The columns of n counts that ``_pack_counts`` put from a place to the blob's end."""
    out: list[np.ndarray] = []
    if at == len(blob):
        return out
    size = int(blob[at : at + 8].copy().view(np.uint64)[0])
    blob, at = np.frombuffer(pa.decompress(blob[at + 8 :].tobytes(), size, "zstd", asbytes=True), np.uint8), 0
    while at < len(blob):
        c = blob[at : at + n].astype(np.int64)
        large = np.flatnonzero(c == 255)
        at += n
        c[large] = blob[at : at + 8 * len(large)].copy().view(np.uint64)
        at += 8 * len(large)
        out.append(c)
    return out


def _pack(keys: np.ndarray, *counts: np.ndarray) -> bytes:
    """Keys in order as their number, byte width, first and differences; then their counts."""
    gaps = np.diff(keys)
    width = (int(gaps.max()).bit_length() + 7) // 8 if len(gaps) else 0
    head = np.array([len(keys), width, keys[0]], np.uint64)
    return head.tobytes() + np.ascontiguousarray(gaps.view(np.uint8).reshape(-1, 8)[:, :width]).tobytes() + _pack_counts(*counts)


def _unpack(blob: np.ndarray) -> tuple[np.ndarray, ...]:
    n, width, first = (int(x) for x in blob[:24].copy().view(np.uint64))
    steps = np.zeros((n, 8), np.uint8)
    at = 24 + (n - 1) * width
    steps[1:, :width] = blob[24:at].reshape(n - 1, width)
    steps[0] = np.array([first], np.uint64).view(np.uint8)
    return np.cumsum(steps.reshape(-1).view(np.uint64), dtype=np.uint64), *_counts_at(blob, at, n)


def _ends(keys: np.ndarray, ranges: np.ndarray) -> list[int]:
    """Where each range begins among keys in order, and their end."""
    return [0, *np.searchsorted(keys, ranges).tolist(), len(keys)]


def _blobs(column: pa.ChunkedArray) -> list[np.ndarray]:
    return [np.frombuffer(b.as_buffer(), np.uint8) for b in column]


def totals(rows: DataFrame, ids: DataFrame, ranges: np.ndarray) -> Totals:
    """Of ``rows`` (doc_id, text) and the distinct target ``ids`` (doc_id); different words are told apart in key ranges."""

    def told(seen: np.ndarray) -> Iterator[pa.RecordBatch]:
        bounds = _ends(seen, ranges)
        parts = [(r, _pack(seen[a:b])) for r, (a, b) in enumerate(zip(bounds[:-1], bounds[1:])) if a < b]
        if parts:
            part, blob = zip(*parts)
            none = pa.nulls(len(parts), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(blob, pa.binary()), none, none], ["part", "blob", "doc_id", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(0, np.uint64)
        for whole in batches:
            for batch in arrays.slices(whole, "text", CHUNK_BYTES):
                word, _, _, first = _grams(batch.column(1))
                k = batch.num_rows
                yield pa.RecordBatch.from_arrays([pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary()), batch.column(0), pa.array(np.diff(first))], ["part", "blob", "doc_id", "n"])
                seen = np.union1d(seen, word)
                if len(seen) > 1 << 20:
                    yield from told(seen)
                    seen = seen[:0]
        yield from told(seen)

    def different(words: pa.Table) -> pa.Table:
        return pa.table({"n": [len(np.unique(np.concatenate([_unpack(b)[0] for b in _blobs(words.column("blob"))])))]})

    got = cut(rows.mapInArrow(run, "part int, blob binary, doc_id long, n long"))
    words = got.where("part is not null").select("part", "blob").groupBy("part").applyInArrow(different, "n long")
    lengths = got.where("part is null").select("doc_id", "n")
    return Totals(*(x.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] for x in (words, lengths, lengths.join(ids, "doc_id", "left_semi"))))


def _targets(notes: pa.Table) -> np.ndarray:
    return notes.column("doc_id").drop_null().to_numpy()


def cross_entropy_difference(docs: DataFrame, target_ids: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_tokens, target_loss, background_loss and score (their difference) per row."""
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    ids = target_ids.select(F.col(target_ids.columns[0]).cast("long").alias("doc_id")).where("doc_id is not null").distinct()
    n_bytes = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n = max(parallelism(docs.sparkSession), n_bytes // CHUNK_BYTES + 1)
    place = lambda *c: F.pmod(F.xxhash64(*c), F.lit(n)).cast("int").alias("chunk")
    dealt = rows.select(F.when(F.col("doc_id").isNull(), place("text")).otherwise(place("doc_id")).alias("chunk"), "doc_id", "text").groupBy("chunk")
    asked = ids.select(place("doc_id"), F.lit(None).cast("int").alias("part"), "doc_id", F.lit(None).cast("binary").alias("blob"))
    n_parts = max(parallelism(docs.sparkSession), n_bytes // RANGE_BYTES + 1)
    ranges = np.array([(i << 64) // n_parts for i in range(1, n_parts)], np.uint64)
    known = totals(rows, ids, ranges)

    def count(docs: pa.Table, notes: pa.Table) -> pa.Table:
        out: list[tuple[int, int, bytes]] = []
        if docs.num_rows:
            keys, counts, _, _ = _counted(docs, _targets(notes))
            chunk, bounds = docs.column("chunk")[0].as_py(), _ends(keys, ranges)
            out = [(r, chunk, _pack(keys[a:b], *(c[a:b] for c in counts))) for r, (a, b) in enumerate(zip(bounds[:-1], bounds[1:])) if a < b]
        part, chunk, blob = zip(*out) if out else ((), (), ())
        return pa.table({"part": pa.array(part, pa.int32()), "chunk": pa.array(chunk, pa.int32()), "blob": pa.array(blob, pa.binary())})

    def add(counts: pa.Table) -> pa.Table:
        parts = [_unpack(b) for b in _blobs(counts.column("blob"))]
        bounds = np.cumsum([0, *(len(p[0]) for p in parts)])
        keys, *columns = (np.concatenate(x) for x in zip(*parts))
        del parts
        at = np.unique(keys, return_inverse=True)[1]
        sums = [np.bincount(at, c).astype(np.int64)[at] for c in columns]
        blobs = [_pack_counts(*(x[a:b] for x in sums)) for a, b in zip(bounds[:-1], bounds[1:])]
        return pa.table([counts.column("chunk"), counts.column("part"), pa.nulls(len(blobs), pa.int64()), pa.array(blobs, pa.binary())], ["chunk", "part", "doc_id", "blob"])

    def score(docs: pa.Table, notes: pa.Table) -> pa.Table:
        keys, counts, (token, context, pair), first = _counted(docs, _targets(notes))
        sums, bounds = notes.filter(pc.is_valid(notes.column("blob"))), _ends(keys, ranges)
        for part, blob in zip(sums.column("part").to_pylist(), _blobs(sums.column("blob"))):
            a, b = bounds[part : part + 2]
            for c, got in zip(counts, _counts_at(blob, 0, b - a), strict=True):
                c[a:b] = got
        length = np.diff(first)
        mean = []
        for grams, contexts, total in ((counts[1], counts[3], known.target_tokens), (counts[0], counts[2], known.tokens)):
            losses = NGrams(grams, contexts, grams, float(total), known.words).losses(token, context, pair)
            mean.append(np.where(length > 0, arrays.row_sums(losses, first) / np.maximum(length, 1), np.nan))
        if not known.target_tokens:
            mean[0] = mean[1]  # nothing tells the models apart
        cols = [pa.array(x, from_pandas=True) for x in (*mean, mean[0] - mean[1])]
        return pa.table([docs.column("doc_id").combine_chunks(), pa.array(length), *cols], ["doc_id", "n_tokens", "target_loss", "background_loss", "score"])

    counts = dealt.cogroup(asked.groupBy("chunk")).applyInArrow(count, "part int, chunk int, blob binary")
    sums = counts.groupBy("part").applyInArrow(add, "chunk int, part int, doc_id long, blob binary")
    notes = sums.unionByName(asked).groupBy("chunk")
    return dealt.cogroup(notes).applyInArrow(score, "doc_id long, n_tokens long, target_loss double, background_loss double, score double")
