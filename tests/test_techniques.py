"""One-dimensional encodings by brute force on the driver."""

import itertools
import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from axiscube.operators.costs import closed_form
from axiscube.techniques.core import (
    Anchored,
    Coeff,
    Local,
    LowerBound,
    Nested,
    Prefix,
    Raw,
    averaging,
    bit_tree,
    check_complete,
    encoding_from_hierarchy,
    equal_sizes,
    make,
    register_encoding,
)
from axiscube.workloads import LINE, aligned, calendar_encodings, unaligned


def kinds(n):
    out = [Raw(n), Prefix(n), Anchored(n), Nested(n), Local(n), bit_tree(n), Nested(n, fanout=3), Anchored(n, 2), Anchored(n, sizes=equal_sizes(n, max(1, n // 3)), heads="last"), Nested(n, heads="last")]
    return out + ([Local(n, t) for t in (2, 3)] if n > 3 else [])


EXAMPLE = {
    "raw": (Raw(10), "4 1 7 0 2 9 5 3 8 6", {3, 4, 5, 6, 7}, set(), {4}),
    "prefix": (Prefix(10), "4 5 12 12 14 23 28 31 39 45", {7}, {2}, {4, 5, 6, 7, 8, 9}),
    "anchored": (Anchored(10, 3), "4 1 8 12 2 11 28 3 11 45", {6, 7}, {0, 2}, {4, 5, 6, 9}),
    "nested": (Nested(10), "4 1 7 8 2 23 5 3 16 6", {5, 6, 7}, {0, 1, 2}, {4, 5}),
    "local": (Local(10, sizes=[3, 4, 3]), "4 5 12 0 2 11 16 3 11 17", {6, 7}, set(), {4, 5, 6}),
}


@pytest.mark.parametrize("name", EXAMPLE)
def test_line_example(name):
    enc, stored, plus, minus, touched = EXAMPLE[name]
    assert enc.encode(LINE) == list(map(int, stored.split()))
    need = enc.needed_for(3, 7)
    assert {c for c, w in need.items() if w == 1} == plus and {c for c, w in need.items() if w == -1} == minus
    assert set(enc.touched_by(4)) == touched
    assert sum(w * enc.encode(LINE)[c] for c, w in need.items()) == 19


@pytest.mark.parametrize("n", [1, 2, 3, 4, 7, 9, 10, 16, 23])
def test_complete(n):
    assert all(check_complete(e) for e in kinds(n))


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 40), st.data())
def test_update_equals_encoding_again(n, data):
    enc = data.draw(st.sampled_from(kinds(n)))
    a = data.draw(st.lists(st.integers(-50, 50), min_size=n, max_size=n))
    u, dv = data.draw(st.integers(0, n - 1)), data.draw(st.integers(-9, 9))
    stored = enc.encode(a)
    for j, w in enc.touched_by(u).items():
        stored[j] += w * dv
    a[u] += dv
    assert stored == enc.encode(a)


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 30), st.data())
def test_any_lower_bound_is_complete(n, data):
    assert check_complete(LowerBound(n, [data.draw(st.integers(0, j)) for j in range(n)]))


def test_costs_are_counts():
    for n in (1, 2, 3, 8, 13):
        for e in kinds(n):
            ranges = [(x, y) for x in range(n) for y in range(x, n)]
            reads = [len(e.needed_for(x, y)) for x, y in ranges]
            assert e.worst_query() == max(reads) and math.isclose(e.avg_query(), sum(reads) / len(reads))
            ups = [len(e.touched_by(u)) for u in range(n)]
            assert e.worst_update() == max(ups) and math.isclose(e.avg_update(), sum(ups) / n)


@pytest.mark.parametrize("n", range(3, 131))
def test_published_worst_costs(n):
    for e in [Raw(n), Prefix(n), Anchored(n), Nested(n)] + [Local(n, t) for t in (2, 3, 5, n // 2) if 2 <= t < n]:
        q, u = closed_form(e)
        assert e.worst_query() <= q and e.worst_update() <= u
        if e.name in ("raw", "prefix", "local"):
            assert (e.worst_query(), e.worst_update()) == (q, u)


def test_square_axes_attain_the_published_anchored_costs():
    for r in range(3, 12):
        e = Anchored(r * r)
        assert (e.worst_query(), e.worst_update()) == (4, 2 * r - 2)


def test_tiny_axes_are_the_listed_exceptions():
    assert Nested(1).worst_query() == 1 and Nested(2).worst_update() == 2


# Worst query, average query, worst update, average update of the axes in use.
AXIS_COSTS = {
    5: {"raw": (5, 2.33, 1, 1), "anchored": (4, 2.07, 3, 2.2), "nested": (4, 2.13, 3, 1.8)},
    25: {"raw": (25, 9, 1, 1), "prefix": (2, 1.92, 25, 13), "anchored": (4, 3.15, 8, 4.2), "nested": (8, 4.69, 5, 2.56), "local": (6, 3.31, 5, 3)},
    50: {"prefix": (2, 1.96, 50, 25.5), "anchored": (4, 3.38, 13, 7.02), "nested": (10, 6.21, 6, 2.94), "local": (8, 4.11, 8, 4.08)},
    83: {"anchored": (4, 3.53, 17, 8.92), "nested": (12, 7.46, 6, 3.31), "local": (10, 4.84, 10, 5.12)},
    256: {"anchored": (4, 3.74, 30, 15.06), "nested": (16, 10.23, 8, 4.05)},
}


@pytest.mark.parametrize("n", AXIS_COSTS)
def test_axis_costs(n):
    for name, (q, qa, u, ua) in AXIS_COSTS[n].items():
        e = make(name, n)
        assert (e.worst_query(), round(e.avg_query(), 2), e.worst_update(), round(e.avg_update(), 2)) == (q, qa, u, ua)


def test_equal_blocks_minimise_local_updates():
    for n in range(4, 11):
        for t in range(2, n):
            best = min(max(s) for s in itertools.product(range(1, n + 1), repeat=t) if sum(s) == n) if t <= 4 else -(-n // t)
            assert Local(n, t).worst_update() == best


def test_aliases():
    for n in (2, 5, 12):
        assert Local(n, 1).los().tolist() == Prefix(n).los().tolist() == Anchored(n, 1).los().tolist()
        assert Local(n, n).los().tolist() == Raw(n).los().tolist()


def test_calendar_blocks_pay_only_with_heads_on_last_days():
    encs = calendar_encodings()
    months, days = aligned(), unaligned()

    def cost(name, ranges):
        c = [len(encs[name].needed_for(x, y)) for x, y in ranges]
        return sum(c) / len(c), max(c)

    assert cost("anchored_month_last", months)[1] <= 3 and cost("anchored_month_last", months)[0] < 2.1
    assert cost("anchored_month_first", months)[0] > 3.9
    assert cost("nested_calendar_last", months)[0] < cost("nested_calendar_first", months)[0] < cost("nested", months)[0]
    assert encs["nested_calendar_last"].worst_update() < 50 < encs["anchored"].worst_update() == 97
    assert cost("raw", days) == (30, 30)


def test_matrices():
    e = averaging(8)
    assert check_complete(e)
    assert e.worst_update() > Nested(8).worst_update() - 1
    with pytest.raises(ValueError):
        Coeff(2, [[1, 1], [2, 2]])


def test_hierarchies_and_registration():
    e = encoding_from_hierarchy("nested", 25, [[0, 5, 10, 15, 20]])
    assert check_complete(e) and e.worst_query() <= 8
    register_encoding("mine", lambda n: LowerBound(n, lambda j: max(0, j - 1)))
    assert check_complete(make("mine", 9))


def test_refusals():
    for bad in (lambda: Raw(0), lambda: Nested(4, fanout=1), lambda: Local(5, sizes=[2, 2]), lambda: LowerBound(3, [0, 2, 0])):
        with pytest.raises(ValueError):
            bad()
    with pytest.raises(IndexError):
        Prefix(4).needed_for(0, 4)
    assert Prefix(4).needed_for(3, 2) == {}


@settings(max_examples=40, deadline=None)
@given(st.data())
def test_any_composition_answers_any_box(data):
    """Up to four axes, each with an encoding of its own: stored cells, weights and costs of random boxes and updates."""
    import numpy as np

    from axiscube.domain import CubeSpec, axes
    from axiscube.measures import Measure
    from axiscube.operators.query import cell_list, query_cost
    from axiscube.operators.update import touched

    d = data.draw(st.integers(1, 4))
    shape = [data.draw(st.integers(1, 6)) for _ in range(d)]
    encs = tuple(data.draw(st.sampled_from(kinds(n))) for n in shape)
    spec = CubeSpec(axes(*[(f"a{i}", n) for i, n in enumerate(shape)]), (Measure("sum", "v", "v"),), encs)
    source = np.array(data.draw(st.lists(st.integers(-99, 99), min_size=spec.size, max_size=spec.size)), np.int64).reshape(shape)

    def stored(a):
        for i in data.draw(st.permutations(range(d))):
            a = np.apply_along_axis(lambda x, e=encs[i]: np.array(e.encode(x.tolist()), np.int64), i, a)
        return a

    cube = stored(source)
    box = [tuple(sorted((data.draw(st.integers(0, n - 1)), data.draw(st.integers(0, n - 1))))) for n in shape]
    cells = cell_list(spec, box)
    assert sum(cube.ravel()[a] * w for a, w in cells) == source[tuple(slice(x, y + 1) for x, y in box)].sum()
    assert len(cells) == query_cost(spec, box) == math.prod(len(e.needed_for(*b)) for e, b in zip(encs, box, strict=True))
    at = tuple(data.draw(st.integers(0, n - 1)) for n in shape)
    source[at] += 7
    assert (stored(source) != cube).sum() == touched(spec, at)


def test_costs_of_long_axes_are_exact():
    """The closed forms of prefix sums at 6,000 cells, and counts of all ranges at 1,500 cells."""
    n = 6000
    assert Prefix(n).worst_query() == 2 and math.isclose(Prefix(n).avg_query(), 2 - 2 / (n + 1))
    for e in (Anchored(1500), Nested(1500), bit_tree(1500)):
        costs = e.range_costs()
        assert e.worst_query() == costs.max() and math.isclose(e.avg_query(), costs.sum() / (1500 * 1501 / 2))


def test_batches_of_c1_answer_the_whole_query_set(spark, sf):
    from axiscube import queries as q

    for name in ("avg_c1", "lateral_c1"):
        assert q.queries()[name](spark, sf).count() == len(q.Q1)
