"""A membership filter of bounded size for 64-bit ids, to keep rows out of a shuffle that an exact join follows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays

#: Most bits of a filter (8 MB), whatever the number of ids.
FILTER_BITS = 1 << 26


def _spots(ids: np.ndarray, n_bits: int) -> np.ndarray:
    return (arrays.mix(ids.view(np.uint64)) % np.uint64(n_bits)).astype(np.int64)


def held(ids: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Whether each id may be a member; false hits happen, misses do not."""
    at = _spots(ids, len(bits) * 64)
    return (bits[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) == 1


def id_filter(ids: DataFrame) -> np.ndarray:
    """One hash bit per id of the single long column of ``ids``."""
    n_bits = min(FILTER_BITS, 1 << max(12, (16 * ids.count()).bit_length()))

    def spots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = _spots(b.column(0).to_numpy(zero_copy_only=False).astype(np.int64), n_bits)
            yield pa.RecordBatch.from_arrays([pa.array(at >> 6), pa.array((np.uint64(1) << (at & 63).astype(np.uint64)).view(np.int64))], ["w", "b"])

    words = ids.mapInArrow(spots, "w long, b long").groupBy("w").agg(F.bit_or("b").alias("b")).toArrow()
    bits = np.zeros(n_bits // 64, np.uint64)
    bits[words.column("w").to_numpy()] = words.column("b").to_numpy().astype(np.int64).view(np.uint64)
    return bits


def narrowed(rows: DataFrame, ids: DataFrame) -> tuple[DataFrame, np.ndarray | None]:
    """Rows whose ``doc_id`` may be among ``ids`` (column id): with a filter to test them by or, where one would be too full, semi-joined."""
    if ids.count() * 4 > FILTER_BITS:
        return rows.join(ids.withColumnRenamed("id", "doc_id"), "doc_id", "left_semi"), None
    return rows, id_filter(ids)
