"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training is one pass that counts (language, bucket) pairs inside each task and
sums them; the result has at most languages x buckets cells, whatever the input.
Scoring hashes every distinct word of a batch once, reads the broadcast
log-probability matrix per n-gram, and adds word scores up to documents.
Both passes take a few MB of text at once and the n-grams of some thousand words
at once, as two workers stand beside an executor's heap; where the text or the
words are parted changes no count, and a score by rounding only.

Edge cases: null text or text without a letter is ``und`` with score 0; rows
with a null label or null text train nothing; an untrained model answers
``und``; ties go to the first label in code point order; repeated rows are
judged alike; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays

BUCKETS = 1 << 16
ORDERS = (1, 2, 3, 4)
#: The matrix that is broadcast has at most so many cells; beyond, buckets are folded in halves.
MAX_CELLS = 1 << 25
#: Bytes of text that are counted or scored at once; bytes of distinct words whose n-grams, and labels whose word counts or scores, are held at once.
TEXT_AT_ONCE, WORDS_AT_ONCE, LABELS_AT_ONCE = 2 << 20, 1 << 17, 16


def _word_grams(words: arrays.Words, index: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(word number, bucket) of every n-gram of the words at ``index``, with a blank at both ends of a word."""
    raw = words.raw
    text = b" ".join(raw[a:b].tobytes() for a, b in zip(words.start[index], words.end[index])).decode("utf-8", "replace").lower()
    code = np.frombuffer((" " + text + " ").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    blank = code == 0x20
    owner = np.cumsum(blank) - 1  # a word's leading blank belongs to it
    out_w, out_b = [], []
    for n in ORDERS:
        if len(code) < n:
            break
        h = np.full(len(code) - n + 1, n, np.uint64)
        inner = np.zeros(len(h), bool)
        for j in range(n):
            h = h * np.uint64(0x100000001B3) + code[j : len(code) - n + 1 + j]
            if 0 < j < n - 1:
                inner |= blank[j : len(code) - n + 1 + j]
        if n == 1:
            inner |= blank
        elif n == 2:
            inner |= blank[:-1] & blank[1:]
        at = np.flatnonzero(~inner)
        out_w.append(owner[at])
        out_b.append((arrays.mix(h[at]) & np.uint64(buckets - 1)).astype(np.int64))
    return np.concatenate(out_w), np.concatenate(out_b)


def _parts(words: arrays.Words, index: np.ndarray) -> Iterator[slice]:
    """``index`` in runs of about ``WORDS_AT_ONCE`` bytes of words."""
    upto = np.cumsum(words.end[index] - words.start[index] + 1)
    at = 0
    while at < len(index):
        stop = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + WORDS_AT_ONCE, "right")))
        yield slice(at, stop)
        at = stop


def _counts(names: np.ndarray, lang: np.ndarray, column: pa.Array, buckets: int, seen: dict[str, np.ndarray]) -> None:
    """Adds the n-grams of the rows to the counts of their labels; row r has label names[lang[r]]."""
    words = arrays.Words(*arrays.text_bytes(column))
    if not len(words.hash):
        return
    index, inverse = _distinct(words)
    of_word = np.repeat(lang, np.diff(words.first))
    for low in range(0, len(names), LABELS_AT_ONCE):
        some = names[low : low + LABELS_AT_ONCE]
        times = [np.bincount(inverse[of_word == low + k], minlength=len(index)) for k in range(len(some))]
        for part in _parts(words, index):
            owner, bucket = _word_grams(words, index[part], buckets)
            for name, n in zip(some, times):
                seen.setdefault(name, np.zeros(buckets))
                seen[name] += np.bincount(bucket, weights=n[part][owner], minlength=buckets)


def _distinct(words: arrays.Words) -> tuple[np.ndarray, np.ndarray]:
    _, index, inverse = np.unique(words.hash, return_index=True, return_inverse=True)
    return index, inverse


@dataclass(frozen=True)
class Model:
    labels: list[str]
    weight: np.ndarray  # buckets x labels, log probabilities
    prior: np.ndarray

    @staticmethod
    def train(labelled: DataFrame, text: str = "text", label: str = "lang", buckets: int = BUCKETS, smoothing: float = 0.5) -> Model:
        """Counts over all rows of ``labelled`` that have a text and a label; ``buckets`` is a power of two."""
        if buckets < 1 or buckets & (buckets - 1):
            raise ValueError("buckets must be a power of two")

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            seen: dict[str, np.ndarray] = {}
            docs: dict[str, int] = {}
            for whole in batches:
                for batch in arrays.slices(whole, "text", TEXT_AT_ONCE):
                    names, lang = np.unique(np.array(batch.column(1).to_pylist(), object).astype(str), return_inverse=True)
                    for name, c in zip(names, np.bincount(lang, minlength=len(names))):
                        docs[name] = docs.get(name, 0) + int(c)
                    _counts(names, lang, batch.column(0), buckets, seen)
            for name, n in docs.items():
                c = seen.get(name, np.zeros(0))
                at = np.flatnonzero(c)
                yield pa.RecordBatch.from_arrays([pa.array([name] * (len(at) + 1), pa.string()), pa.array([-1, *at], pa.int64()), pa.array([float(n), *c[at]])], ["lang", "bucket", "c"])

        rows = labelled.select(F.col(text).alias("text"), F.col(label).cast("string").alias("lang")).where("text is not null and lang is not null")
        got = rows.mapInArrow(count, "lang string, bucket long, c double").groupBy("lang", "bucket").agg(F.sum("c").alias("c"))
        cells = got.toArrow()
        names = sorted(set(cells.column("lang").to_pylist()))
        while len(names) * buckets > MAX_CELLS and buckets > 1:
            buckets //= 2  # many labels: as if hashed into fewer buckets
        number = {x: k for k, x in enumerate(names)}
        table, prior = np.zeros((buckets, len(names))), np.zeros(len(names))
        lang = np.array([number[x] for x in cells.column("lang").to_pylist()], np.int64)
        bucket, c = cells.column("bucket").to_numpy(), cells.column("c").to_numpy()
        prior[lang[bucket < 0]] = c[bucket < 0]
        np.add.at(table, (bucket[bucket >= 0] & (buckets - 1), lang[bucket >= 0]), c[bucket >= 0])
        weight = np.log(table + smoothing) - np.log(table.sum(0) + smoothing * buckets)
        return Model(names, weight.astype(np.float32), np.log((prior + 1) / (prior + 1).sum()))

    def predict(self, docs: DataFrame, text: str, keep: list[str], low: float = 0.0, names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
        """``keep`` columns with, under ``names``, the predicted label and its posterior; below ``low`` the answer is ``und``."""
        model = docs.sparkSession.sparkContext.broadcast(self)
        kept, n_keep = docs.select(*keep), len(keep)
        # a text that is kept goes to the workers once
        at, name = (keep.index(text), text) if keep.count(text) == 1 == kept.columns.count(text) else (n_keep, "__text_of_prediction")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own = model.value
            for whole in batches:
                for batch in arrays.slices(whole, name, TEXT_AT_ONCE):
                    score = own._log_scores(batch.column(at))
                    best = score.argmax(1) if len(own.labels) else np.zeros(batch.num_rows, int)
                    p = 1 / np.exp(score - score.max(1, keepdims=True)).sum(1) if len(own.labels) else np.zeros(batch.num_rows)
                    sure = _has_letter(batch.column(at)) & (p >= low) & bool(own.labels)
                    told = [own.labels[b] if s else "und" for b, s in zip(best, sure)]
                    yield pa.RecordBatch.from_arrays([*batch.columns[:n_keep], pa.array(told, pa.string()), pa.array(np.where(sure, p, 0.0))], [*keep, *names])

        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema)
        sent = kept if at < n_keep else docs.select(*keep, F.col(text).alias(name))
        return sent.mapInArrow(run, f"{schema}, `{names[0]}` string, `{names[1]}` double")

    def _log_scores(self, column: pa.Array) -> np.ndarray:
        words = arrays.Words(*arrays.text_bytes(column))
        total = np.tile(self.prior, (len(column), 1))
        if len(words.hash) and len(self.labels):
            index, inverse = _distinct(words)
            for low in range(0, len(self.labels), LABELS_AT_ONCE):
                per_word = np.zeros((len(self.labels[low : low + LABELS_AT_ONCE]), len(index)))
                for part in _parts(words, index):
                    owner, bucket = _word_grams(words, index[part], len(self.weight))
                    for k, own in enumerate(per_word, low):
                        own[part] = np.bincount(owner, weights=self.weight[bucket, k], minlength=part.stop - part.start)
                for k, own in enumerate(per_word, low):
                    total[:, k] += arrays.row_sums(own[inverse], words.first)
        return total


def _has_letter(column: pa.Array) -> np.ndarray:
    raw, offsets = arrays.text_bytes(column)
    ascii_letter = ((raw | 0x20) >= 0x61) & ((raw | 0x20) <= 0x7A)
    full = np.diff(offsets) > 0
    found = np.zeros(len(full), bool)
    if full.any():
        found[full] = np.logical_or.reduceat(ascii_letter, offsets[:-1][full])
    for i in np.flatnonzero(~found & full):
        found[i] = any(c.isalpha() for c in raw[offsets[i] : offsets[i + 1]].tobytes().decode("utf-8", "replace"))
    return found


def held_out(key: Column, folds: int = 5) -> Column:
    """Fold 0 of crc32(key as text); a null key counts as held out."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % folds == 0
