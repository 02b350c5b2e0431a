"""Token ids in sorted-string-table shards.

A shard holds documents in key order.  Keys are order-preserving bytes of the
identifier, prefix-compressed against their predecessor inside a block; values
are little-endian token ids.  Behind the compressed blocks stand a sparse index
(first key, offset and length of each block), a Bloom filter over keys and a
fixed-size footer, so a lookup reads the footer, one index and one block.

    shard  = block* index bloom footer
    block  = zstd(entry*)    entry = shared, unshared, value bytes (varints), key tail, value
    footer = index offset, index length, bloom offset, bloom length, documents, ids, raw size of the largest block, id width, magic

Edge cases: null text is empty and keeps its end id; a null identifier sorts
first under the empty key; repeated identifiers keep one entry each, in the order
of a hash of their texts; an empty table writes no shard.  A shard is written under a name of its
own attempt and then renamed, so a repeated task replaces it whole.
"""

from __future__ import annotations

import os
import posixpath
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keytree.llm import arrays
from keytree.llm.pieces import Memo, Pieces, rows_with
from keytree.llm.state import cut, shared_dir

MAGIC = b"KTSST001"
_FOOTER = struct.Struct("<QQQQQQQB7x8s")
BLOCK_BYTES = 32 << 10
SHARD_BYTES = 64 << 20
_BLOOM_HASHES, _BLOOM_BITS = 7, 10
_CODEC = pa.Codec("zstd", compression_level=1)


def key_bytes(identifier: int | None) -> bytes:
    return b"" if identifier is None else struct.pack(">Q", (identifier + (1 << 63)) & ((1 << 64) - 1))


def key_value(key: bytes) -> int | None:
    return None if not key else struct.unpack(">Q", key)[0] - (1 << 63)


def _varint(n: int, out: bytearray) -> None:
    while n >= 0x80:
        out.append(n & 0x7F | 0x80)
        n >>= 7
    out.append(n)


def _read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 0x7F) << shift
        if b < 0x80:
            return n, at
        shift += 7


def _bloom_spots(key: bytes, bits: int) -> list[int]:
    a, b = zlib.crc32(key), zlib.crc32(key[::-1] + b"\x01")
    return [(a + i * (b | 1) + i * i) % bits for i in range(_BLOOM_HASHES)]


class ShardWriter:
    def __init__(self, out, width: int):
        self.out, self.width = out, width
        self.block, self.last, self.index, self.keys = bytearray(), b"", [], []
        self.at = self.n = self.ids = self.largest = 0
        self.block_first: bytes | None = None

    def add(self, key: bytes, ids: np.ndarray) -> None:
        if len(ids) and int(ids.max()) >> 8 * self.width:
            raise ValueError(f"id {int(ids.max())} needs more than {self.width} bytes")
        value = ids.astype(f"<u{self.width}").tobytes()
        if self.block_first is None:
            self.block_first, self.last = key, b""
        shared = len(os.path.commonprefix([key, self.last]))
        for n in (shared, len(key) - shared, len(value)):
            _varint(n, self.block)
        self.block += key[shared:]
        self.block += value
        self.last = key
        self.keys.append(key)
        self.n += 1
        self.ids += len(ids)
        if len(self.block) >= BLOCK_BYTES:
            self._flush()

    def _flush(self) -> None:
        if self.block_first is None:
            return
        packed = _CODEC.compress(bytes(self.block), asbytes=True)
        self.out.write(packed)
        self.index.append((self.block_first, self.at, len(packed), len(self.block)))
        self.largest = max(self.largest, len(self.block))
        self.at += len(packed)
        self.block, self.block_first = bytearray(), None

    def close(self) -> None:
        self._flush()
        index = bytearray()
        for first, at, size, raw in self.index:
            for n in (len(first), at, size, raw):
                _varint(n, index)
            index += first
        bits = max(64, len(self.keys) * _BLOOM_BITS)
        bloom = np.zeros(bits, bool)
        for key in self.keys:
            bloom[_bloom_spots(key, bits)] = True
        packed = np.packbits(bloom).tobytes()
        self.out.write(bytes(index))
        self.out.write(struct.pack("<Q", bits) + packed)
        self.out.write(_FOOTER.pack(self.at, len(index), self.at + len(index), 8 + len(packed), self.n, self.ids, self.largest, self.width, MAGIC))


class ShardReader:
    def __init__(self, path: str):
        fs, at = pafs.FileSystem.from_uri(path)
        self.file = fs.open_input_file(at)
        size = self.file.size()
        self.index_at, self.index_len, self.bloom_at, self.bloom_len, self.n, self.ids, self.largest, self.width, magic = _FOOTER.unpack(self._at(size - _FOOTER.size, _FOOTER.size))
        if magic != MAGIC:
            raise ValueError(f"{path} is no shard of this format")
        data, at, self.index = self._at(self.index_at, self.index_len), 0, []
        while at < len(data):
            numbers = []
            for _ in range(4):
                n, at = _read_varint(data, at)
                numbers.append(n)
            self.index.append((data[at : at + numbers[0]], *numbers[1:]))
            at += numbers[0]

    def _at(self, offset: int, size: int) -> bytes:
        self.file.seek(offset)
        return self.file.read(size)

    def _block(self, i: int) -> Iterator[tuple[bytes, np.ndarray]]:
        _, offset, size, raw = self.index[i]
        data, at, key = _CODEC.decompress(self._at(offset, size), raw, asbytes=True), 0, b""
        while at < len(data):
            shared, at = _read_varint(data, at)
            tail, at = _read_varint(data, at)
            length, at = _read_varint(data, at)
            key = key[:shared] + data[at : at + tail]
            at += tail
            yield key, np.frombuffer(data, f"<u{self.width}", length // self.width, at)
            at += length

    def __iter__(self) -> Iterator[tuple[bytes, np.ndarray]]:
        for i in range(len(self.index)):
            yield from self._block(i)

    def may_hold(self, key: bytes) -> bool:
        data = self._at(self.bloom_at, self.bloom_len)
        bits, = struct.unpack_from("<Q", data)
        return all(data[8 + (s >> 3)] >> (7 - (s & 7)) & 1 for s in _bloom_spots(key, bits))

    def get(self, identifier: int | None) -> list[np.ndarray]:
        """The ids of every document under ``identifier``: Bloom filter, binary search in the index, then blocks that can hold it."""
        key = key_bytes(identifier)
        if not self.may_hold(key):
            return []
        low, high = 0, len(self.index)
        while low < high:
            middle = (low + high) // 2
            if self.index[middle][0] < key:
                low = middle + 1
            else:
                high = middle
        found = []
        for i in range(max(low - 1, 0), len(self.index)):
            if self.index[i][0] > key:
                break
            found += [v for k, v in self._block(i) if k == key]
        return found


# --- encoding ---

#: White space outside ASCII ends in these UTF-8 bytes; a text that has it, or one of the tokenizer's added tokens, is encoded whole, as a token may reach over its words.
_WIDE_SPACE = [b"\xc2\x85", b"\xc2\xa0", b"\xe1\x9a\x80", b"\xe2\x80", b"\xe2\x81\x9f", b"\xe3\x80\x80", b"\x1c", b"\x1d", b"\x1e", b"\x1f"]


@lru_cache(maxsize=2)
def _tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    import json

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    pre = spec.get("pre_tokenizer") or {}
    cuttable = spec.get("normalizer") is None and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True)
    added = [a["content"].encode() for a in spec.get("added_tokens") or []]
    return t, cuttable, Memo(), [*_WIDE_SPACE, *added]


def encode_column(column: pa.Array, path: str) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all rows and their n+1 bounds; equal to encoding each text whole."""
    tokenizer, cuttable, memo, uncut = _tokenizer(path)

    def plain(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        got = [e.ids for e in tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        bounds = np.concatenate([[0], np.cumsum([len(x) for x in got], dtype=np.int64)]).astype(np.int64)
        return np.fromiter((i for x in got for i in x), np.uint32, bounds[-1]), bounds

    if not cuttable:
        return plain(["" if x is None else x for x in column.to_pylist()])
    pieces = Pieces(column, punctuation=True)
    flat, bounds = memo.ids(pieces, lambda new: plain([x.decode("utf-8") for x in pieces.distinct(new)]))
    ids, rows = pieces.gather(flat, bounds)
    odd = rows_with(pieces.raw, pieces.offsets, uncut)
    if odd:
        parts = [ids[rows[r] : rows[r + 1]] for r in range(len(column))]
        for r in odd:
            parts[r] = plain([pieces.raw[pieces.offsets[r] : pieces.offsets[r + 1]].tobytes().decode("utf-8")])[0]
        ids, rows = np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
    return ids, rows


def id_width(tokenizer: str, end_id: int = 0) -> int:
    """Bytes that hold every id of a vocabulary: 1, 2 or 4."""
    most = max(_tokenizer(tokenizer)[0].get_vocab_size(with_added_tokens=True) - 1, end_id)
    return next(w for w in (1, 2, 4) if most < 1 << 8 * w)


def write_shards(docs: DataFrame, path: str, tokenizer: str, width: int | None = None, end_id: int = 0, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Encodes and writes all documents in ascending key order; the manifest, one row per shard, in order.

    width: bytes of an id, by default as many as the vocabulary needs; an id beyond it is an error.
    """
    width = width or id_width(tokenizer, end_id)
    if width not in (1, 2, 4):
        raise ValueError("an id has 1, 2 or 4 bytes")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        fs, root = pafs.FileSystem.from_uri(path)
        fs.create_dir(root, recursive=True)
        done, shard, stream, temp = [], None, None, ""

        def finish() -> None:
            shard.close()
            stream.close()
            name = f"shard-{part:06d}-{len(done):04d}.sst"
            fs.move(temp, posixpath.join(root, name))
            done.append((part, len(done), posixpath.join(path, name), shard.n, shard.ids))

        for whole in batches:
            for batch in arrays.slices(whole, "text", 3 << 20):
                ids, rows = encode_column(batch.column(1), tokenizer)
                for i, doc in enumerate(batch.column(0).to_pylist()):
                    if shard is None:
                        temp = posixpath.join(root, f".{uuid.uuid4().hex}.tmp")
                        stream = fs.open_output_stream(temp)
                        shard = ShardWriter(stream, width)
                    shard.add(key_bytes(doc), np.append(ids[rows[i] : rows[i + 1]], np.uint32(end_id)))
                    if shard.at >= SHARD_BYTES:
                        finish()
                        shard = None
        if shard is not None:
            finish()
        yield pa.RecordBatch.from_arrays([pa.array([d[c] for d in done], t) for c, t in enumerate((pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64()))], ["part", "seq", "path", "n", "ids"])

    # the hash parts rows that share an identifier, or have none
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("x"))
    rows = rows.repartitionByRange("doc_id", "x").sortWithinPartitions("doc_id", "x", "text").select("doc_id", "text")
    return cut(rows.mapInArrow(run, "part int, seq int, path string, n long, ids long"))


def read_shards(manifest: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, ids) of every document in the shards; ids are little-endian 32-bit."""
    # one row per shard of 64 MB: the running sum over shards stays small
    order = Window.orderBy("part", "seq")
    placed = manifest.withColumn("base", F.sum("ids").over(order) - F.col("ids")).repartition("path")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path, base in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                rows, size = [], 0
                for k, ids in ShardReader(path):
                    data = ids.astype("<u4").tobytes()
                    rows.append((key_value(k), base, len(ids), zlib.crc32(data), data))
                    base += len(ids)
                    size += len(data)
                    if size > 8 << 20:
                        yield _rows(rows)
                        rows, size = [], 0
                if rows:
                    yield _rows(rows)

    return placed.select("path", "base").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], t) for c, t in enumerate(types)], ["doc_id", "start", "n_tokens", "ids_crc32", "ids"])


def new_folder(spark: SparkSession) -> str:
    """A fresh folder for shards under the shared one."""
    return posixpath.join(shared_dir(spark), f"shards-{uuid.uuid4().hex}")
