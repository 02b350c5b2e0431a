"""Reference kernels over in-memory sorted lists of paths (tuples), with operation counters.

These follow one query step by step; the distributed engines use them inside
partitions or are tested against them.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Iterable, Iterator
from itertools import product
from math import ceil, log2

Path = tuple[int, ...]


def lca(a: Path | None, b: Path | None) -> Path | None:
    if a is None or b is None:
        return None
    n = 0
    for x, y in zip(a, b):
        if x != y:
            break
        n += 1
    return a[:n]


def covers(a: Path, b: Path) -> bool:
    return b[: len(a)] == a


def deeper(a: Path | None, b: Path | None) -> Path | None:
    if a is None or b is None:
        return b if a is None else a
    return a if len(a) >= len(b) else b


def without_ancestors(nodes: Iterable[Path]) -> list[Path]:
    own = sorted(set(nodes))
    return [v for v, w in zip(own, [*own[1:], None]) if w is None or not covers(v, w)]


def all_lcas_brute(lists: list[list[Path]]) -> list[Path]:
    """Every LCA of one node per list."""
    out = set()
    for combination in product(*lists):
        v: Path | None = combination[0]
        for u in combination[1:]:
            v = lca(v, u)
        out.add(v)
    return sorted(out)


def roots_brute(lists: list[list[Path]]) -> list[Path]:
    return without_ancestors(all_lcas_brute(lists))


class Probe:
    """Matches by binary search."""

    def __init__(self, members: list[Path], counts: Counter, block: int = 200):
        self.members, self.counts, self.block = members, counts, block
        self.touched: set[int] = set()

    def both(self, v: Path) -> tuple[Path | None, Path | None]:
        m = self.members
        at = bisect_left(m, v)
        self.counts["comparisons"] += max(1, ceil(log2(len(m) + 1)))
        self.counts["lookups"] += 2
        right = m[at] if at < len(m) else None
        left = right if right == v else (m[at - 1] if at else None)
        self.touched.update(i // self.block for i in (at - 1, at) if 0 <= i < len(m))
        return left, right


class Cursor:
    """Matches by a position that only moves forward."""

    def __init__(self, members: list[Path], counts: Counter, block: int = 200):
        self.members, self.counts, self.block = members, counts, block
        self.at = 0
        self.touched: set[int] = set()

    def both(self, v: Path) -> tuple[Path | None, Path | None]:
        m = self.members
        assert not (self.at and m[self.at - 1] > v), "a cursor was asked to move back"
        while self.at < len(m) and m[self.at] < v:
            self.at += 1
            self.counts["comparisons"] += 1
        self.counts["comparisons"] += 1
        right = m[self.at] if self.at < len(m) else None
        left = right if right == v else (m[self.at - 1] if self.at else None)
        self.touched.update(range((min(self.at, len(m) - 1) if m else -1) // self.block + 1))
        return left, right


class Stage:
    """Candidates through one list: meet, discard out-of-order results (also across buffers)."""

    def __init__(self, finder: Probe | Cursor, counts: Counter):
        self.finder, self.counts = finder, counts
        self.last: Path | None = None

    def run(self, chunk: list[Path]) -> list[Path]:
        out: list[Path] = []
        for v in chunk:
            if self.last is not None and v < self.last and isinstance(self.finder, Cursor):
                continue
            left, right = self.finder.both(v)
            self.counts["lca_ops"] += 2
            self.counts["deeper_ops"] += 1
            x = deeper(lca(v, left), lca(v, right))
            if x is None or self.last is not None and x <= self.last:
                continue  # the candidate again, or earlier than it: an ancestor
            if out and covers(out[-1], x):
                out.pop()
            out.append(x)
            self.last = x
        return out


def eager_roots(lists: list[list[Path]], buffer: int | None = None, finder: type = Probe, counts: Counter | None = None, block: int = 200) -> Iterator[Path]:
    """Smallest roots in document order, emitted while the lead list is read in buffers of ``buffer`` nodes."""
    counts = counts if counts is not None else Counter()
    lead, rest = lists[0], lists[1:]
    if buffer is not None and buffer < 1:
        raise ValueError("a buffer holds at least one node")
    if not all(lists):
        return
    finders = [finder(s, counts, block) for s in rest]
    stages = [Stage(f, counts) for f in finders]
    size = buffer or max(1, len(lead))
    pending: Path | None = None
    for at in range(0, len(lead), size):
        chunk = lead[at : at + size]
        counts["peak_nodes"] = max(counts["peak_nodes"], 2 + len(chunk))
        for stage in stages:
            chunk = stage.run(chunk)
        for x in chunk:
            if pending is None or covers(pending, x):
                pending = x  # the candidate was an ancestor-or-self
            elif x > pending:
                counts["answers"] += 1
                yield pending
                pending = x
            # else x is earlier: an ancestor of the candidate
    if pending is not None:
        counts["answers"] += 1
        yield pending
    counts["blocks"] += ceil(len(lead) / block) + sum(len(f.touched) for f in finders)


def stack_roots(lists: list[list[Path]], sticky: bool = True, counts: Counter | None = None) -> list[Path]:
    """Sort-merge over one stack of (component, words seen, answer below).  sticky=False forgets answers below, as in print."""
    counts = counts if counts is not None else Counter()
    full = (1 << len(lists)) - 1
    merged = sorted((v, 1 << i) for i, s in enumerate(lists) for v in s)
    out: list[Path] = []
    stack: list[list] = []  # [component, mask, below]

    def pop() -> None:
        path = tuple(e[0] for e in stack)
        _, mask, below = stack.pop()
        if mask == full and not below:
            out.append(path)
            if sticky:
                below = True
            else:
                mask = 0
                for e in stack:
                    e[1] = 0
        if stack:
            stack[-1][1] |= mask
            stack[-1][2] |= below

    for v, bit in merged:
        n = 0
        while n < min(len(stack), len(v)) and stack[n][0] == v[n]:
            n += 1
        counts["lca_ops"] += 1
        counts["comparisons"] += len(lists)
        while len(stack) > n:
            pop()
        stack += [[c, 0, False] for c in v[n:]]
        stack[-1][1] |= bit
        counts["peak_nodes"] = max(counts["peak_nodes"], len(stack))
    while stack:
        pop()
    return sorted(out)


def is_lca(v: Path, child: Path, lists: list[list[Path]], check: str = "exact") -> bool:
    """Whether v, proper ancestor of a smallest root through ``child``, is an LCA of some choice of nodes."""
    uncle = (*child[:-1], child[-1] + 1)
    for s in lists:
        at = bisect_left(s, v)
        after = bisect_left(s, uncle)
        if after < len(s) and covers(v, s[after]):
            return True
        if check == "exact":
            if at < len(s) and s[at] < child:
                return True
        else:  # as in print: anything below v to the left of the uncle's path, the child's own subtree included
            at = bisect_right(s, v)
            if at < len(s) and covers(v, s[at]) and s[at] < uncle and s[at] != child:
                return True
    return False


def all_lcas_stream(lists: list[list[Path]], check: str = "exact", buffer: int | None = None) -> Iterator[Path]:
    """Smallest roots as they come, each followed by those of its ancestors that no later root lies below and that pass the check."""
    if len(lists) == 1:
        yield from sorted(set(lists[0]))
        return
    before: Path | None = None
    for r in eager_roots(lists, buffer):
        if before is not None:
            yield from (before[:d] for d in range(len(before) - 1, len(lca(before, r)), -1) if is_lca(before[:d], before[: d + 1], lists, check))
        yield r
        before = r
    if before is not None:
        yield from (before[:d] for d in range(len(before) - 1, 0, -1) if is_lca(before[:d], before[: d + 1], lists, check))


def all_lcas_walk(lists: list[list[Path]], check: str = "exact") -> list[Path]:
    """Smallest roots, and those of their ancestors, each examined once, that pass the check."""
    return sorted(all_lcas_stream(lists, check))
