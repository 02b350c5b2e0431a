"""Unigram segmentation by Viterbi over a double-array trie, with byte fallback, and its decoding.

Pieces carry log scores.  A vocabulary file that holds ranks instead of log
probabilities (pieces listed from the most to the least wanted) is read by
Zipf's law: the score of the piece of rank r is -ln(r + 1).  All distinct words
of a batch run through the trie together, one byte column at a time, so the
Viterbi recurrence is a handful of array operations for thousands of words.

Text is normalised as the piece model asks: a blank becomes the white-space
marker and one marker is put in front.  A character that no piece covers costs
ten below the lowest score and is spelled as its UTF-8 bytes.  Ties keep the
candidate that begins first.

Edge cases: null or empty text has no piece and decodes to the empty text;
repeated rows are encoded alike; text that holds the marker itself decodes to
blanks (``round_trip`` is false); an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays
from keytree.llm.pieces import Memo, Pieces, rows_with

MARKER = "▁"
_MARK = MARKER.encode()
UNKNOWN_PENALTY = 10.0
#: Bytes of padded words that run through the trie at once.
_AT_ONCE = 1 << 19
#: Words of more bytes go one at a time, all their beginnings through the trie together.
_LONG, _BEGINNINGS = 2048, 1 << 16


def double_array(keys: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """base, check and value arrays of the trie of ``keys``: node t follows s by byte c if t = base[s] + c + 1 and check[t] = s."""
    tree: list[dict[int, int]] = [{}]
    value = [-1]
    for number, key in enumerate(keys):
        at = 0
        for c in key:
            nxt = tree[at].get(c)
            if nxt is None:
                nxt = len(tree)
                tree[at][c] = nxt
                tree.append({})
                value.append(-1)
            at = nxt
        value[at] = number
    base, check, out = array("i", [0]), array("i", [-1]), array("i", [-1])
    used = bytearray([1])  # slots taken
    free = 0

    def grow(to: int) -> None:
        if to > len(used):
            more = to - len(used) + len(used) // 2
            used.extend(bytes(more))
            base.extend([0] * more), check.extend([-1] * more), out.extend([-1] * more)

    level = [(0, 0)]
    while level:
        below = []
        level.sort(key=lambda x: -len(tree[x[0]]))  # wide nodes while there is room, the rest into the gaps
        for node, slot in level:
            out[slot] = value[node]
            children = sorted(tree[node])
            if not children:
                continue
            grow(free + 600)
            free = used.find(0, free)
            at, tries = free, 0
            while True:
                b = at - 1 - children[0]
                grow(at + 600)
                if b >= 0 and not any(used[b + 1 + c] for c in children):
                    break
                tries += 1
                at = used.find(0, at + 1) if tries < 500 else max(at + 1, used.rfind(1) + 1)
            base[slot] = b
            for c in children:
                used[b + 1 + c] = 1
                check[b + 1 + c] = slot
                below.append((tree[node][c], b + 1 + c))
        level = below
    end = used.rfind(1) + 1
    tables = (np.frombuffer(x, np.int32)[:end] for x in (base, check, out))
    return tuple(np.concatenate([x, np.full(260, -1, np.int32)]) for x in tables)  # every step from a node stays inside


@dataclass
class Vocabulary:
    """Pieces by id; ``score`` log scores; ``byte_id`` ids of the 256 byte pieces (-1: none); ``unknown`` id."""

    pieces: list[str]
    score: np.ndarray
    normal: np.ndarray
    byte_id: np.ndarray
    unknown: int
    trie: tuple[np.ndarray, np.ndarray, np.ndarray] = field(init=False)

    def __post_init__(self) -> None:
        ids = np.flatnonzero(self.normal)
        self.trie = double_array([self.pieces[i].encode() for i in ids])
        base, check, value = self.trie
        self.trie = base, check, np.where(value >= 0, ids[value].astype(np.int32), -1)
        self.unknown_score = np.float32(self.score[ids].min() - UNKNOWN_PENALTY)
        spelled = [p.replace(MARKER, " ").encode() for p in self.pieces]
        for b, i in enumerate(self.byte_id):
            if i >= 0:
                spelled[i] = bytes([b])
        for i in np.flatnonzero(~self.normal):
            if i not in set(self.byte_id):
                spelled[i] = " ⁇ ".encode() if i == self.unknown else b""
        self.spelling = np.frombuffer(b"".join(spelled), np.uint8)
        self.spelling_at = np.concatenate([[0], np.cumsum([len(s) for s in spelled])])
        # cutting before white space is safe unless a piece goes on from another character into it
        into = {p[i] for p in (self.pieces[i] for i in ids) for i in range(1, len(p)) if p[i] in "\t\n\v\f\r" + MARKER and p[i - 1] not in "\t\n\v\f\r" + MARKER}
        self.cuttable = MARKER not in into
        self.uncut = [c.encode() for c in sorted(into)]

    @staticmethod
    def load(path: str, zipf: bool = True) -> Vocabulary:
        """From a SentencePiece model file; ``zipf``: its scores are ranks."""
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        pieces = [sp.id_to_piece(i) for i in range(n)]
        normal = np.array([not (sp.is_control(i) or sp.is_byte(i) or sp.is_unknown(i) or sp.is_unused(i)) for i in range(n)])
        score = np.array([sp.get_score(i) for i in range(n)], np.float32)
        if zipf:
            rank = np.zeros(n)
            ids = np.flatnonzero(normal)
            rank[ids[np.argsort(-score[ids], kind="stable")]] = np.arange(len(ids))
            score = (-np.log(rank + 1)).astype(np.float32)
        byte_id = np.full(256, -1)
        for i in range(n):
            if sp.is_byte(i):
                byte_id[int(pieces[i][1:-1], 16)] = i
        return Vocabulary(pieces, score, normal, byte_id, sp.unk_id())

    def segment(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids and bounds of normalised byte strings."""
        size = np.array([len(w) for w in words], np.int64)
        order = np.argsort(size, kind="stable")
        parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        at, short = 0, int((size <= _LONG).sum())
        while at < len(order):
            if at >= short:
                own = self._long(words[order[at]])
                parts.append((own, np.array([len(own)]), None))
                at += 1
                continue
            n = max(1, min(short - at, _AT_ONCE // max(1, int(size[order[at]]))))
            while n > 1 and size[order[at + n - 1]] * n > 2 * _AT_ONCE:
                n = max(1, n // 2)
            some = order[at : at + n]
            parts.append(self._viterbi([words[i] for i in some], size[some]))
            at += n
        # parts hold (word, id) in word order; bring them back to the order asked for
        count = np.zeros(len(words), np.int64)
        flats, at = [], 0
        for ids, n_ids, _ in parts:
            count[order[at : at + len(n_ids)]] = n_ids
            at += len(n_ids)
            flats.append(ids)
        flat = np.concatenate(flats) if flats else np.zeros(0, np.uint32)
        begin = np.zeros(len(words), np.int64)
        begin[order] = np.cumsum(count[order]) - count[order]
        bounds = np.concatenate([[0], np.cumsum(count)])
        return flat[np.arange(bounds[-1]) + np.repeat(begin - bounds[:-1], count)], bounds

    def _viterbi(self, words: list[bytes], size: np.ndarray) -> tuple[np.ndarray, np.ndarray, None]:
        n, width = len(words), int(size.max())
        text = np.zeros((n, width + 1), np.uint8)
        inside = np.arange(width + 1) < size[:, None]
        text[inside] = np.frombuffer(b"".join(words), np.uint8)
        text = np.ascontiguousarray(text.T)
        char = ((text & 0xC0) != 0x80) & inside.T  # a character begins here
        length = np.where(text < 0x80, 1, np.where(text < 0xE0, 2, np.where(text < 0xF0, 3, 4)))
        base, check, value = self.trie
        best = np.full((width + 1, n), -np.inf, np.float32)
        best[0] = 0
        came = np.zeros((width + 1, n), np.int32)
        piece = np.full((width + 1, n), -1, np.int32)
        for s in range(width):
            rows = np.flatnonzero(char[s])
            if not len(rows):
                continue
            start = best[s, rows]
            node = np.zeros(len(rows), np.int32)
            single = np.zeros(n, bool)
            left, e = rows, s
            while len(left):
                step = base[node] + 1 + text[e, left]
                ok = (check[step] == node) & (e < size[left])
                left, node, start = left[ok], step[ok], start[ok]
                e += 1
                got = value[node]
                hit = np.flatnonzero(got >= 0)
                if len(hit):
                    r = left[hit]
                    score = start[hit] + self.score[got[hit]]
                    better = score > best[e, r]
                    r, hit = r[better], hit[better]
                    best[e, r] = score[better]
                    came[e, r] = s
                    piece[e, r] = got[hit]
                    whole = left[got >= 0]
                    single[whole[length[s, whole] == e - s]] = True
                if e >= width:
                    break
            bare = rows[~single[rows]]
            if len(bare):
                stop = np.minimum(s + length[s, bare], size[bare])
                score = best[s, bare] + self.unknown_score
                better = score > best[stop, bare]
                r, stop = bare[better], stop[better]
                best[stop, r] = score[better]
                came[stop, r] = s
                piece[stop, r] = -1
        # walk back all words together
        row, end = np.arange(n), size.copy()
        out_row, out_end, out_id = [], [], []
        live = end > 0
        row, end = row[live], end[live]
        while len(row):
            p, s = piece[end, row], came[end, row].astype(np.int64)
            known = p >= 0
            out_row.append(row[known])
            out_end.append(end[known])
            out_id.append(p[known])
            for r, a, b in zip(row[~known], s[~known], end[~known]):
                spelled = self.byte_id[text[a:b, r]]
                if (spelled < 0).any():
                    out_row.append(np.array([r])), out_end.append(np.array([b])), out_id.append(np.array([self.unknown]))
                else:
                    out_row.append(np.full(b - a, r)), out_end.append(np.arange(a + 1, b + 1)), out_id.append(spelled)
            live = s > 0
            row, end = row[live], s[live]
        if not out_row:
            return np.zeros(0, np.uint32), np.zeros(n, np.int64), None
        r, e, i = (np.concatenate(x) for x in (out_row, out_end, out_id))
        order = np.lexsort((e, r))
        return i[order].astype(np.uint32), np.bincount(r, minlength=n), None

    def _long(self, word: bytes) -> np.ndarray:
        """One long word: memory in proportion to its length, in windows of beginnings."""
        n = len(word)
        text = np.frombuffer(word + b"\0", np.uint8)
        begins = np.flatnonzero((text[:n] & 0xC0) != 0x80)
        base, check, value = self.trie
        best = [0.0] + [-np.inf] * n
        came, piece = np.zeros(n + 1, np.int64), np.full(n + 1, -1, np.int64)
        for w in range(0, len(begins), _BEGINNINGS):
            first = begins[w : w + _BEGINNINGS]
            width = np.diff(np.append(begins[w : w + _BEGINNINGS + 1], n))[: len(first)]
            single = np.zeros(len(first), bool)
            at, node, e = np.arange(len(first)), np.zeros(len(first), np.int32), first
            found = []
            while len(at):
                step = base[node] + 1 + text[e]
                ok = (check[step] == node) & (e < n)
                at, node, e = at[ok], step[ok], e[ok] + 1
                hit = value[node] >= 0
                found.append((first[at[hit]], e[hit], value[node[hit]].astype(np.int64)))
                single[at[hit]] |= (e - first[at])[hit] == width[at[hit]]
            bare = np.flatnonzero(~single)
            found.append((first[bare], first[bare] + width[bare], np.full(len(bare), -1, np.int64)))
            s, e, p = (np.concatenate(x) for x in zip(*found))
            order = np.argsort(s, kind="stable")
            s, e, p = s[order], e[order], p[order]
            score = np.where(p >= 0, self.score[p], self.unknown_score).astype(np.float64)
            for a, b, c, x in zip(s.tolist(), e.tolist(), p.tolist(), score.tolist()):
                x += best[a]
                if x > best[b]:
                    best[b], came[b], piece[b] = x, a, c
        out, end = [], n
        came, piece = came.tolist(), piece.tolist()
        while end > 0:
            a = came[end]
            if piece[end] >= 0:
                out.append(piece[end])
            else:
                spelled = self.byte_id[text[a:end]]
                out += [self.unknown] if (spelled < 0).any() else spelled[::-1].tolist()
            end = a
        return np.array(out[::-1], np.uint32)

    def encode(self, column: pa.Array, memo: Memo) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows and their bounds."""
        if not self.cuttable:
            texts = ["" if x is None else x for x in column.to_pylist()]
            return self.segment([(MARKER + x.replace(" ", MARKER)).encode() if x else b"" for x in texts])
        pieces = Pieces(column)

        def fresh(new: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            opening = pieces.opening[pieces.index[new]]
            return self.segment([(_MARK if o else b"") + w.replace(b" ", _MARK) for w, o in zip(pieces.distinct(new), opening)])

        ids, bounds = pieces.gather(*memo.ids(pieces, fresh))
        odd = rows_with(pieces.raw, pieces.offsets, self.uncut)
        if odd:
            raw = pieces.raw
            whole, at = self.segment([_MARK + raw[a:b].tobytes().replace(b" ", _MARK) for a, b in ((pieces.offsets[r], pieces.offsets[r + 1]) for r in odd)])
            parts = [ids[a:b] for a, b in zip(bounds[:-1], bounds[1:])]
            for k, r in enumerate(odd):
                parts[r] = whole[at[k] : at[k + 1]]
            ids, bounds = np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        return ids, bounds

    def decode(self, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """UTF-8 bytes of all rows and their bounds; the marker in front is dropped."""
        size = np.diff(self.spelling_at)[ids]
        upto = np.concatenate([[0], np.cumsum(size)])
        at = np.arange(upto[-1]) + np.repeat(self.spelling_at[:-1][ids] - upto[:-1], size)
        raw = self.spelling[at]
        rows = upto[bounds]
        drop = rows[:-1][(np.diff(rows) > 0)]
        drop = drop[raw[drop] == 0x20]
        keep = np.ones(len(raw), bool)
        keep[drop] = False
        return raw[keep], np.concatenate([[0], np.cumsum(keep)])[rows]


_memos: dict[str, Memo] = {}


def encode(docs: DataFrame, path: str, zipf: bool = True, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_tokens, n_bytes_spelled, ids_crc32 (32-bit little-endian), round_trip and ids per row."""
    name = f"{path}:{zipf}"
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(path, zipf))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        memo = _memos.setdefault(name, Memo())
        spelled = np.zeros(len(vocabulary.pieces), np.int64)
        spelled[vocabulary.byte_id[vocabulary.byte_id >= 0]] = 1
        for whole in batches:
            for batch in arrays.slices(whole, "text", 3 << 20):
                ids, bounds = vocabulary.encode(batch.column(1), memo)
                raw, offsets = arrays.text_bytes(batch.column(1))
                back, at = vocabulary.decode(ids, bounds)
                same = [np.array_equal(raw[a:b], back[c:d]) for a, b, c, d in zip(offsets[:-1], offsets[1:], at[:-1], at[1:])]
                crc = [zlib.crc32(ids[a:b].astype("<u4").tobytes()) for a, b in zip(bounds[:-1], bounds[1:])]
                lists = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids.astype(np.int32)))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(bounds)), pa.array(arrays.row_sums(spelled[ids], bounds)), pa.array(crc, pa.int64()), pa.array(same, pa.bool_()), lists], ["doc_id", "n_tokens", "n_bytes_spelled", "ids_crc32", "round_trip", "ids"])

    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_tokens long, n_bytes_spelled long, ids_crc32 long, round_trip boolean, ids array<int>")
