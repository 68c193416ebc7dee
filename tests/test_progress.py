import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pacedjoin.functions.progress import AdaptivePT, FixedPT, Mean, Percentile
from pacedjoin.plans.pacing import Admission, decide, interleave, min_success, misalignment
from pacedjoin.spec import JoinSpec, Marks, WindowBounds

AVERAGES = [2, 3, 1, 2, 4, 1, 3, 5, 3, 4, 7, 5, 6, 4, 8, 7]


@pytest.mark.parametrize(("growth", "k", "pt"), [("double", 4, 6.25), ("linear", 3, 19 / 3)])
def test_worked_example(growth, k, pt):
    machine = AdaptivePT(Mean(), n_windows=4, k_max=4, growth=growth)
    states = [machine.push({a: 1}) for a in AVERAGES]
    assert states[-1].k == k and states[-1].pt == pytest.approx(pt) and states[-1].ascending


def test_percentile_rank():
    assert Percentile(5)({1: 1, 2: 1}) == 1
    assert Percentile(50)({1: 1, 2: 1}) == 1
    assert Percentile(51)({1: 1, 2: 1}) == 2
    assert Percentile(100)({1: 3, 9: 1}) == 9


def test_success_bound():
    assert min_success(1) == pytest.approx(0.9801)
    assert min_success(5) == pytest.approx(0.9025)
    assert min_success(0) == 1 and min_success(100) == 0


def test_fixed_window_and_cap():
    fixed = FixedPT(2, Mean())
    assert fixed.push({4: 1}).pt is None and fixed.push({6: 1}).pt == 5 and fixed.push({0: 1}).pt == 5
    capped = AdaptivePT(Percentile(5), n_windows=2, k_max=1)
    capped.push({5: 1})
    s = capped.push({3: 1})
    assert s.capped and s.pt == 3


batches = st.lists(st.dictionaries(st.integers(0, 50), st.integers(1, 3), min_size=1, max_size=4), min_size=1, max_size=30)


@settings(max_examples=60, deadline=None)
@given(batches, st.integers(2, 4), st.integers(1, 4))
def test_estimates_never_fall_and_k_is_the_least_that_ascends(rows, n, k_max):
    machine, last = AdaptivePT(Percentile(10), n, k_max), None
    for h in rows:
        s = machine.push(h)
        if last is not None:
            assert s.pt >= last
        if s.ascending:
            assert machine.ascends(machine.windows(s.k)) and not any(machine.ascends(machine.windows(k)) for k in range(1, s.k))
        last = s.pt


@given(st.one_of(st.none(), st.integers(-100, 100)), st.one_of(st.none(), st.integers(-100, 100)), st.integers(-20, 20), st.integers(0, 5))
def test_never_both_paused(left, right, upper, slack):
    a = decide(Marks(left, right), upper, slack)
    assert a.left or a.right
    if left is not None and right is not None:
        gap = misalignment(Marks(left, right), upper)
        assert a == Admission(gap >= 0, gap <= slack)


series = st.lists(st.integers(0, 100), max_size=20).map(lambda x: [(i, v, 1) for i, v in enumerate(sorted(x))])


@given(series, series, st.integers(-10, 30))
def test_ledger_admits_every_batch_once_in_order(left, right, upper):
    steps = interleave(left, right, upper)
    assert [s[1] for s in steps if s[1] is not None] == list(range(len(left)))
    assert [s[2] for s in steps if s[2] is not None] == list(range(len(right)))
    assert [s[0] for s in steps] == list(range(1, len(steps) + 1))


def test_specs_are_checked():
    with pytest.raises(ValueError):
        WindowBounds(2, 1)
    with pytest.raises(ValueError):
        JoinSpec((), WindowBounds(0, 1))
    with pytest.raises(ValueError):
        JoinSpec(("k",), WindowBounds(0, 1), how="sideways")
    assert WindowBounds(-3, 5).mirrored() == WindowBounds(-5, 3)
