"""Node ids in preorder: three encodings of a path of sibling ordinals with one interface.

``LongIds`` packs a path into 63 bits, ``ByteIds`` into bytes where that does not
suffice, ``ArrayIds`` leaves it an array (the uncompressed form).  In each, the
natural order is preorder, an ancestor is smaller than its descendants, and
``prefix`` gives the ancestor at a depth, so that "covers" is an equality.  The
root has depth 1.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


COARSE_BITS = 12


def _at(values: list[int], depth: Column | int) -> Column:
    return F.lit(values[depth - 1]) if isinstance(depth, int) else F.element_at(F.array(*[F.lit(v) for v in values]), depth.cast("int"))


@dataclass(frozen=True)
class Ids:
    """``largest``: the greatest ordinal of each level, the root's first."""

    largest: tuple[int, ...]

    @property
    def depth(self) -> int:
        return len(self.largest)

    def covers(self, a: Column, depth_a: Column, b: Column, depth_b: Column) -> Column:
        """a is b or an ancestor of b."""
        return (depth_a <= depth_b) & (self.prefix(b, depth_a) == a)

    def lca_depth(self, a: Column, depth_a: Column, b: Column, depth_b: Column) -> Column:
        """Depth of the lowest common ancestor; null if either is null."""
        same = reduce(lambda x, y: x + y, [F.when(self._agree(a, b, level), 1).otherwise(0) for level in range(1, self.depth + 1)])
        return F.when(a.isNotNull() & b.isNotNull(), F.least(depth_a, depth_b, same))

    def lca(self, a: Column, depth_a: Column, b: Column, depth_b: Column) -> Column:
        return self.prefix(a, self.lca_depth(a, depth_a, b, depth_b))

    def path(self, key: Column, depth: Column, first: Column | int = 1, last: Column | None = None) -> Column:
        """struct(depth, key) of the ancestors-or-self between two depths; empty if first > last."""
        last = depth if last is None else last
        low = F.lit(first) if isinstance(first, int) else first
        steps = F.when(low <= last, F.sequence(low.cast("int"), last.cast("int"))).otherwise(F.array().cast("array<int>"))
        return F.transform(steps, lambda d: F.struct(d.alias("depth"), self.prefix(key, d).alias("key")))


class LongIds(Ids):
    kind = "packed"

    @property
    def widths(self) -> list[int]:
        """Bits of each level; a stored component is the ordinal + 1, so that 0 means absent."""
        return [(n + 1).bit_length() for n in self.largest]

    @property
    def shifts(self) -> list[int]:
        w = self.widths
        return [sum(w[i + 1 :]) for i in range(len(w))]

    def pack(self, path: Column) -> Column:
        parts = [F.call_function("shiftleft", F.coalesce(F.get(path, F.lit(i)) + 1, F.lit(0)).cast("long"), F.lit(s)) for i, s in enumerate(self.shifts)]
        return reduce(lambda x, y: x + y, parts)

    def prefix(self, key: Column, depth: Column | int) -> Column:
        s = _at(self.shifts, depth)
        return F.call_function("shiftleft", F.call_function("shiftright", key, s), s)

    def high(self, key: Column, depth: Column | int) -> Column:
        """The last id of the subtree."""
        return key + F.call_function("shiftleft", F.lit(1).cast("long"), _at(self.shifts, depth)) - 1

    def next_sibling(self, key: Column, depth: Column | int) -> Column:
        return self.high(key, depth) + 1

    def coarse(self, key: Column, level: int) -> Column:
        """A value that never falls along the ids of a level and is shared by up to 2^COARSE_BITS siblings."""
        return F.call_function("shiftright", key, F.lit(min(self.shifts[level - 1] + COARSE_BITS, 62)))

    def _agree(self, a: Column, b: Column, level: int) -> Column:
        return a.bitwiseXOR(b) < F.lit(1 << self.shifts[level - 1])

    def components(self, key: Column) -> list[Column]:
        return [F.call_function("shiftright", key, F.lit(s)).bitwiseAND(F.lit((1 << w) - 1)) - 1 for s, w in zip(self.shifts, self.widths)]

    def dewey(self, key: Column) -> Column:
        return F.concat_ws(".", *[F.when(c >= 0, c.cast("string")) for c in self.components(key)])


class ByteIds(Ids):
    kind = "binary"

    @property
    def widths(self) -> list[int]:
        """Whole bytes of each level."""
        return [max(1, ((n + 1).bit_length() + 7) // 8) for n in self.largest]

    @property
    def ends(self) -> list[int]:
        w = self.widths
        return [sum(w[: i + 1]) for i in range(len(w))]

    def pack(self, path: Column) -> Column:
        parts = [F.when(F.size(path) > i, F.unhex(F.lpad(F.hex(F.get(path, F.lit(i)).cast("long") + 1), 2 * w, "0"))).otherwise(F.lit(b"")) for i, w in enumerate(self.widths)]
        return F.concat(*parts)

    def prefix(self, key: Column, depth: Column | int) -> Column:
        return F.substring(key, 1, self.ends[depth - 1]) if isinstance(depth, int) else F.substr(key, F.lit(1), _at(self.ends, depth))

    def high(self, key: Column, depth: Column | int) -> Column:
        return F.concat(key, F.lit(b"\xff" * (self.ends[-1] + 1)))

    next_sibling = high  # the first id after the subtree lies above it

    def coarse(self, key: Column, level: int) -> Column:
        return F.substring(key, 1, self.ends[level - 1] - 1)

    def _agree(self, a: Column, b: Column, level: int) -> Column:
        end = self.ends[level - 1]
        return (F.length(a) >= end) & (F.substring(a, 1, end) == F.substring(b, 1, end))

    def components(self, key: Column) -> list[Column]:
        return [F.conv(F.hex(F.substring(key, e - w + 1, w)), 16, 10).cast("long") - 1 for e, w in zip(self.ends, self.widths)]

    def dewey(self, key: Column) -> Column:
        return F.concat_ws(".", *[F.when(F.length(key) >= e, c.cast("string")) for e, c in zip(self.ends, self.components(key))])


class ArrayIds(Ids):
    kind = "array"

    def pack(self, path: Column) -> Column:
        return path.cast("array<bigint>")

    def prefix(self, key: Column, depth: Column | int) -> Column:
        return F.slice(key, 1, depth)

    def high(self, key: Column, depth: Column | int) -> Column:
        return F.concat(key, F.array(F.lit((1 << 63) - 1)))

    next_sibling = high

    def coarse(self, key: Column, level: int) -> Column:
        return F.concat(F.slice(key, 1, level - 1), F.transform(F.slice(key, level, 1), lambda x: F.call_function("shiftright", x, F.lit(COARSE_BITS))))

    def _agree(self, a: Column, b: Column, level: int) -> Column:
        return (F.size(a) >= level) & (F.slice(a, 1, level) == F.slice(b, 1, level))

    def dewey(self, key: Column) -> Column:
        return F.concat_ws(".", key.cast("array<string>"))


def ids_for(nodes: DataFrame, kind: str = "packed") -> Ids:
    """The level table of a tree (a row per level) as an encoding; more than 63 bits fall back to bytes."""
    rows = level_table(nodes).collect()
    largest = tuple(r["max_ordinal"] for r in sorted(rows, key=lambda r: r["level"]))
    if kind == "array":
        return ArrayIds(largest)
    packed = LongIds(largest)
    return packed if kind == "packed" and sum(packed.widths) <= 63 else ByteIds(largest)


def level_table(nodes: DataFrame) -> DataFrame:
    """level, max_ordinal, width (bits for ordinal + 1) and paper_width (bits for the ordinal alone), from the paths of a tree."""
    by = nodes.groupBy(F.size("path").alias("level")).agg(F.max(F.element_at("path", -1)).alias("max_ordinal"))
    return by.select("level", "max_ordinal", F.length(F.bin(F.col("max_ordinal") + 1)).alias("width"), F.length(F.bin("max_ordinal")).alias("paper_width"))


def lca_of_group(keys: Column, ids: Ids) -> Column:
    """LCA of all ids in a group, as an aggregate: all ids between the smallest and the largest share their common prefix."""
    low, high = F.min(keys), F.max(keys)
    return F.struct(low.alias("low"), high.alias("high"))
