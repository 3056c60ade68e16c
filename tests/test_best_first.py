"""The refinement runs until its bound says that nothing better is left."""

from __future__ import annotations

from aggwhy.model import Interval, Predicate
from aggwhy.search import best_first


class Flat:
    """Cells whose bound cuts nothing; one box alone scores."""

    def __init__(self, n: int, best: Predicate):
        self.domain, self.best = {"a": list(range(n)), "b": list(range(n))}, best

    def bound(self, p, c):
        return 2.0

    def score(self, p, c):
        return float(p == self.best)


def test_best_first_reaches_every_box():
    want = Predicate.of(a=Interval(17, 18), b=Interval(16, 18))
    found, seen = best_first(Flat(20, want), 0.5, 0.0, Predicate.of(a=Interval(0, 19), b=Interval(0, 19)))
    assert found is not None and found.pred == want and seen > 20000
    assert best_first(Flat(20, want), 0.5, 0.0, Predicate.of(a=Interval(0, 19), b=Interval(0, 19)), most=20000)[0] is None
