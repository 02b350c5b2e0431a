"""Worked examples, random trees against brute force, and the readings that are known to be wrong."""

import random
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from keytree.operators.kernels import Cursor, Probe, all_lcas_brute, all_lcas_stream, all_lcas_walk, covers, deeper, eager_roots, lca, roots_brute, stack_roots, without_ancestors
from keytree.plans.costs import counted
from keytree.sources.trees import SCHOOL, dotted

JOHN, BEN, CLASS = ([dotted(i) for i in SCHOOL[w]] for w in ("john", "ben", "class"))


def show(paths):
    return [".".join(map(str, p)) for p in paths]


@pytest.mark.parametrize("finder", [Probe, Cursor])
@pytest.mark.parametrize("buffer", [1, 2, 3, None])
def test_worked_examples(finder, buffer):
    assert show(eager_roots([JOHN, BEN], buffer, finder)) == ["0.1.1", "0.1.2", "0.2.0.0"]
    assert show(eager_roots([JOHN, BEN, CLASS], buffer, finder)) == ["0.1.1", "0.1.2"]
    fewer = [b for b in BEN if b != dotted("0.2.0.0.1")]
    assert show(eager_roots([JOHN, fewer, CLASS], buffer, finder)) == ["0.1.1", "0.1.2"]


def test_per_lead_results_in_order():
    found = []
    for v in JOHN:
        left, right = Probe(BEN, Counter()).both(v)
        found.append(deeper(lca(v, left), lca(v, right)))
    assert show(found) == ["0", "0.1", "0.1.1", "0.1.2", "0.2.0.0"]


def test_all_lcas_of_the_example():
    assert show(all_lcas_walk([JOHN, BEN])) == ["0", "0.1", "0.1.1", "0.1.2", "0.2.0.0"]
    assert show(all_lcas_walk([JOHN, BEN, CLASS])) == ["0", "0.1", "0.1.1", "0.1.2"]


def test_primitives():
    assert show([lca(dotted("0.1.1.1.0"), dotted("0.1.1.2.0"))]) == ["0.1.1"]
    assert lca(None, (0,)) is None and deeper(None, (0,)) == (0,) and dotted("0.1.0.0.0") < dotted("0.1.1.1")


paths = st.lists(st.integers(0, 2), max_size=4).map(lambda x: (0, *x))
lists = st.lists(st.lists(paths, min_size=1, max_size=6, unique=True).map(sorted), min_size=1, max_size=4)


@settings(max_examples=400, deadline=None)
@given(lists, st.sampled_from([1, 2, 3, None]))
def test_kernels_agree_with_brute_force(given_lists, buffer):
    truth = roots_brute(given_lists)
    short_first = sorted(given_lists, key=len)
    for order in (short_first, given_lists):
        assert list(eager_roots(order, buffer)) == truth
        assert list(eager_roots(order, buffer, Cursor)) == truth
    assert stack_roots(given_lists) == truth
    assert list(eager_roots([without_ancestors(x) for x in short_first])) == truth  # core lists
    assert all_lcas_walk(given_lists) == all_lcas_brute(given_lists)


@settings(max_examples=200, deadline=None)
@given(lists)
def test_shallowest_of_separate_meetings_equals_the_fold(given_lists):
    lead, rest = given_lists[0], given_lists[1:]
    found = set()
    for v in lead:
        met = [deeper(*(lca(v, m) for m in Probe(s, Counter()).both(v))) for s in rest]
        best = min([len(v), *(len(m) for m in met)])
        found.add(v[:best])
        folded = v
        for s in rest:
            folded = deeper(*(lca(folded, m) for m in Probe(s, Counter()).both(folded)))
        assert folded == v[:best]
    assert without_ancestors(found) == roots_brute(given_lists)


def test_defective_readings_are_wrong_where_expected():
    assert stack_roots([[dotted("0.0"), dotted("0.2")], [dotted("0.0"), dotted("0.1")]]) == [(0, 0)]
    assert stack_roots([[dotted("0.0"), dotted("0.2")], [dotted("0.0"), dotted("0.1")]], sticky=False) == [(0,), (0, 0)]
    a, b = [dotted("0.0.0"), dotted("0.0.1")], [dotted("0.0.1")]
    assert show(all_lcas_walk([a, b])) == ["0.0", "0.0.1"] and "0" in show(all_lcas_walk([a, b], "printed"))
    assert show(all_lcas_walk([[(0,), (0, 1)], [(0, 1)]])) == ["0", "0.1"]
    chunked = [[dotted(x) for x in ("0.0.0", "0.1", "0.3")], sorted(dotted(x) for x in ("0", "0.0.1", "0.2.1"))]
    for p in (1, 2, 3):
        assert show(eager_roots(chunked, p)) == ["0.0"]


def test_cost_claims():
    rng = random.Random(0)
    leaves = sorted({(0, rng.randrange(40), rng.randrange(40), rng.randrange(40)) for _ in range(30_000)})
    short = sorted(rng.sample(leaves, 20))
    runs = {}
    for n in (100, 1000, 10_000):
        long = sorted(rng.sample(leaves, n))
        runs[n] = {e: counted([short, long], e) for e in ("probe", "cursor", "stack")}
        p, c, s = (runs[n][e] for e in ("probe", "cursor", "stack"))
        assert p["answers"] == c["answers"] == s["answers"]
        assert p["lookups"] <= 2 * len(short) and c["lca_ops"] <= s["lca_ops"] + 2 * len(short)
        assert p["blocks"] <= s["blocks"]
    assert runs[10_000]["probe"]["comparisons"] < 4 * runs[100]["probe"]["comparisons"]  # nearly flat
    assert 50 < runs[10_000]["cursor"]["comparisons"] / runs[100]["cursor"]["comparisons"] < 150  # linear
    assert runs[10_000]["stack"]["lca_ops"] > 50 * runs[100]["stack"]["lca_ops"]
    assert counted([short, leaves], "probe", 1)["peak_nodes"] == 3


def test_covers_and_empty():
    assert covers((0,), (0, 1)) and not covers((0, 1), (0,))
    assert list(eager_roots([[], [(0,)]])) == []
    with pytest.raises(ValueError):
        list(eager_roots([[(0,)]], 0))


def test_a_cursor_stops_where_the_lead_runs_out():
    """With no partner below 0.2, nothing sends the cursor over the class list past 0.1.2."""
    made = []

    class Watched(Cursor):
        def __init__(self, *args):
            super().__init__(*args)
            made.append(self)

    fewer = [b for b in BEN if b != dotted("0.2.0.0.1")]
    assert show(eager_roots([JOHN, fewer, CLASS], 1, Watched)) == ["0.1.1", "0.1.2"]
    assert show([made[1].members[made[1].at]]) == ["0.1.2"]


@settings(max_examples=300, deadline=None)
@given(lists, st.sampled_from([1, 3, None]))
def test_streamed_lcas_come_once_each(given_lists, buffer):
    found = list(all_lcas_stream(given_lists, buffer=buffer))
    assert len(found) == len(set(found)) and sorted(found) == all_lcas_brute(given_lists)


def test_lcas_come_before_the_lead_list_is_read():
    lead = [(0, i, 0) for i in range(1000)]
    other = [(0, i, 1) for i in range(1000)]
    asked = []

    class Counted(list):
        def __getitem__(self, at):
            asked.append(at)
            return super().__getitem__(at)

    stream = all_lcas_stream([Counted(lead), other], buffer=2)
    assert next(stream) == (0, 0) and max(a.stop for a in asked if isinstance(a, slice)) <= 4
