"""Checks of what the rules rest on, by example: a combiner's laws, and distribution of a collapse over a merge."""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable

Pair = Callable[[object, object], object]


def associative(f: Pair, samples: Iterable) -> bool:
    xs = list(samples)
    return all(f(f(a, b), c) == f(a, f(b, c)) for a, b, c in itertools.product(xs, repeat=3))


def commutative(f: Pair, samples: Iterable) -> bool:
    xs = list(samples)
    return all(f(a, b) == f(b, a) for a, b in itertools.product(xs, repeat=2))


def distributes(collapse: Callable[[list], list], merge: Callable[[list, list], list], sorted_runs: Iterable[list]) -> bool:
    """collapse(merge(x, y)) == collapse(merge(collapse(x), collapse(y))) on sorted runs."""
    runs = list(sorted_runs)
    return all(collapse(merge(x, y)) == collapse(merge(collapse(x), collapse(y))) for x, y in itertools.product(runs, repeat=2))
