"""Derivations, guards and laws."""

import itertools
import random

import pytest

from earlyfold.functions import combiners as C
from earlyfold.plans import laws, rewrite
from earlyfold.plans.ir import Apply, Collapse, EachRun, Finish, FoldOf, Merge, MergeCollapse, PairFold, Relation, RunSort, Sort, Split, Then, Together, materialisations, scan_count

SUM_STEPS = ["expand definitions", "push into fold", "fuse runs", "expand inner sort", "push into inner fold", "drop singleton collapse", "collapse while merging", "collapse while merging"]
SUM, N = C.sum_of("b", "total"), C.count_rows("n")
R = Relation("r")


def test_sum_derivation_takes_the_known_steps():
    end, steps = rewrite.horizontal(rewrite.initial((SUM,), ("a",), R))
    assert [s.rule for s in steps] == SUM_STEPS
    # The published order of forms: pushed into the outer fold, fused per run, then the same inside the run's own sort.
    forms = [s.after for s in steps]
    c, m = "collapse[total by a]", "merge[a]"
    assert forms[0] == f"finish({c}(fold({m}, each(sort[a], split(r)))))"
    assert forms[1] == f"finish(fold(({c} after {m}), each({c}, each(sort[a], split(r)))))"
    assert forms[2] == f"finish(fold(({c} after {m}), each(({c} after sort[a]), split(r))))"
    assert forms[3] == f"finish(fold(({c} after {m}), each(({c} after fold-of({m})), split(r))))"
    assert forms[4] == f"finish(fold(({c} after {m}), each(fold-of(({c} after {m}), {c}), split(r))))"
    assert forms[5] == f"finish(fold(({c} after {m}), each(fold-of(({c} after {m})), split(r))))"
    assert all(s.guard for s in steps if s.rule not in ("expand definitions", "fuse runs"))
    fused = MergeCollapse((SUM,), ("a",))
    assert end == Finish((SUM,), PairFold(fused, EachRun(FoldOf(fused), Split(R))))
    assert rewrite.form(end) == "fused"


def test_average_scans_once_after_combination():
    start = rewrite.initial((SUM, N), ("a",), R)
    end, steps = rewrite.horizontal(start)
    assert steps[0].rule == "combine aggregates"
    assert (scan_count(start), scan_count(end)) == (2, 1)
    assert materialisations(end) == 0
    assert isinstance(end.child.fn, MergeCollapse) and end.child.fn.combiners == (SUM, N)


def test_average_is_taken_apart_and_scans_once():
    mean = C.avg_of("b", "mean")
    start = rewrite.average(mean, ("a",), R)
    end, steps = rewrite.horizontal(start)
    # Taken apart, each half expanded to its sort; one scan as soon as the two halves are combined.
    assert [s.rule for s in steps][:2] == ["unfold average", "combine aggregates"] and [s.rule for s in steps][2:] == SUM_STEPS
    assert steps[0].after.count("runsort") == 2 and steps[1].after.count("runsort") == 1
    assert isinstance(end, Finish) and end.combiners == (mean,) and rewrite.form(end) == "fused" and scan_count(end) == 1


def test_singletons_are_dropped_only_where_tuples_are_single():
    c = Collapse((SUM,), ("a",))
    assert rewrite.drop_singleton_collapse(FoldOf(Then(c, Merge(("a",))), c)) == FoldOf(Then(c, Merge(("a",))))
    assert rewrite.drop_singleton_collapse(EachRun(c, Split(R))) is None
    assert rewrite.collapse_merge(FoldOf(Then(c, Merge(("a",))), Sort(("a",)))) is None


def test_collapse_while_merging_needs_collapsed_inputs():
    raw = PairFold(Then(Collapse((SUM,), ("a",)), Merge(("a",))), EachRun(Sort(("a",)), Split(R)))
    assert rewrite.collapse_merge(raw) is None
    collapsed = PairFold(raw.fn, EachRun(Then(Collapse((SUM,), ("a",)), Sort(("a",))), Split(R)))
    assert rewrite.collapse_merge(collapsed) is not None


def test_unlawful_combiners_stay_on_two_passes():
    mean_of_means = C.user_combiner("m", SUM.states, SUM.finish)
    end, _ = rewrite.horizontal(rewrite.initial((mean_of_means,), ("a",), R))
    assert rewrite.form(end) == "two_pass"


def test_different_keys_or_inputs_are_not_combined():
    a, b = (Apply(Collapse((c,), (k,)), RunSort((k,), r)) for c, k, r in ((SUM, "a", R), (N, "b", R)))
    assert rewrite.combine_aggregates(Together((a, b))) is None
    b = Apply(Collapse((N,), ("a",)), RunSort(("a",), Relation("other")))
    assert rewrite.combine_aggregates(Together((a, b))) is None


def collapse(run):
    return [(k, sum(v for _, v in g)) for k, g in itertools.groupby(run, key=lambda x: x[0])]


def merge(x, y):
    return sorted([*y, *x], key=lambda t: t[0])


def test_sum_distributes_over_merge_and_mean_does_not():
    r = random.Random(3)
    runs = [sorted((r.choice("abc"), r.randrange(9)) for _ in range(r.randrange(7))) for _ in range(12)]
    assert laws.distributes(collapse, merge, runs)
    mean = lambda run: [(k, sum(vs) / len(vs)) for k, g in itertools.groupby(run, key=lambda x: x[0]) for vs in [[v for _, v in g]]]
    assert not laws.distributes(mean, merge, runs)


def test_laws_by_example():
    assert laws.associative(lambda a, b: a + b, range(4)) and laws.commutative(max, range(4))
    assert not laws.associative(lambda a, b: (a + b) / 2, range(4)) and not laws.commutative(lambda a, b: a, range(3))


def test_fuse_refuses_repeated_names():
    with pytest.raises(ValueError):
        C.fuse(SUM, SUM)
