"""The merger, the best-first refinement over few ranged attributes, and what all searches share.

They work on unit cells (see scorer.Cells): the driver holds cells, candidates and incumbents, never rows. Searches over
any attributes are in lattice, the top-down search is in tree.
"""

from __future__ import annotations

import heapq
import itertools
import math
import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame

from .model import Interval, Predicate, Values
from .scorer import Cells


@dataclass
class Found:
    pred: Predicate
    influence: float


@dataclass
class Explained:
    """Ranked predicates (best first), counters of the work, and the trace of the best so far."""

    ranked: list[Found]
    metrics: dict = field(default_factory=dict)
    trace: list[tuple[float, str, float]] = field(default_factory=list)

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame([(k + 1, f.pred.to_sql(), float(f.influence)) for k, f in enumerate(self.ranked)], "rank int, predicate string, influence double")


def rank(found: list[Found], top: int = 10) -> list[Found]:
    """Best first; ties by fewer clauses, then by text; equal predicates once."""
    best: dict[Predicate, Found] = {}
    for f in found:
        if f.influence > -math.inf and (f.pred not in best or best[f.pred].influence < f.influence):
            best[f.pred] = f
    out: list[Found] = []
    order = lambda f: (-f.influence, len(f.pred.clauses))
    for _, tied in itertools.groupby(sorted(best.values(), key=order), order):
        if len(out) >= top:
            break
        tied = list(tied)
        out += sorted(tied, key=lambda f: f.pred.to_sql()) if len(tied) > 1 else tied  # texts may be long
    return out[:top]


def convergence_time(trace: list[tuple[float, str, float]]) -> float:
    """The earliest moment at which the final answer was the best so far."""
    return next((t for t, p, _ in trace if p == trace[-1][1]), math.nan) if trace else math.nan


def merge(preds: list[Predicate], score, steps: dict | None = None, quartile: float | None = None) -> list[Found]:
    """Greedy: predicates by score, each expanded by its best neighbour while the score rises. quartile: only the best
    quarter is expanded."""
    found = rank([Found(p, score(p)) for p in preds], len(preds))
    if not found:
        return []
    bar = np.quantile([f.influence for f in found], quartile) if quartile else -math.inf
    out = list(found)
    for seed in found:
        if seed.influence < bar or any(o.pred != seed.pred and o.pred.contains(seed.pred) and o.influence >= seed.influence for o in out):
            continue
        cur = seed
        while True:
            near = [cur.pred.merge(o.pred) for o in found if not cur.pred.contains(o.pred) and cur.pred.adjacent(o.pred, steps)]
            tried = [Found(p, score(p)) for p in dict.fromkeys(near)]
            best = max(tried, key=lambda f: (f.influence, f.pred.to_sql()), default=None)
            if best is None or best.influence <= cur.influence:
                break
            cur = best
        out.append(cur)
    return rank(out, len(out))


def merge_boxes(lo: np.ndarray, hi: np.ndarray, score, step: float = 0.0, quartile: float | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The same greedy over boxes held as arrays (one row each, over the same attributes): the neighbours of one step are
    scored in one call. Returns the given boxes and the grown ones with their scores."""
    s = score(lo, hi)
    order = np.lexsort((*hi.T[::-1], *lo.T[::-1], -s))
    order = order[s[order] > -np.inf]
    lo, hi, s = lo[order], hi[order], s[order]
    count = len(s)
    if not count:
        return lo, hi, s
    bar = np.quantile(s, quartile) if quartile else -np.inf
    grown_lo, grown_hi, grown_s = np.empty_like(lo), np.empty_like(hi), np.empty(count)
    made = 0
    for k in range(count):
        if s[k] < bar:
            break
        gl, gh = grown_lo[:made], grown_hi[:made]
        if ((gl <= lo[k]).all(1) & (gh >= hi[k]).all(1) & (grown_s[:made] >= s[k])).any():
            continue
        over = (lo[:k] <= lo[k]).all(1) & (hi[:k] >= hi[k]).all(1) & ((lo[:k] < lo[k]) | (hi[:k] > hi[k])).any(1)
        if over.any():
            continue
        cl, ch, cs = lo[k], hi[k], s[k]
        while True:
            near = (lo <= ch + step).all(1) & (hi >= cl - step).all(1) & ~((lo >= cl).all(1) & (hi <= ch).all(1))
            if not near.any():
                break
            both = np.unique(np.hstack([np.minimum(lo[near], cl), np.maximum(hi[near], ch)]), axis=0)
            nl, nh = np.hsplit(both, 2)
            got = score(nl, nh)
            i = int(np.argmax(got))
            if got[i] <= cs:
                break
            cl, ch, cs = nl[i], nh[i], got[i]
        grown_lo[made], grown_hi[made], grown_s[made] = cl, ch, cs
        made += 1
    return np.vstack([lo, grown_lo[:made]]), np.vstack([hi, grown_hi[:made]]), np.concatenate([s, grown_s[:made]])


def merge_units(cells: Cells, preds: list[Predicate], c: float, quartile: float | None = None, top: int = 1000) -> list[Found]:
    """merge() over unit-aligned predicates: by arrays where all clauses are ranges, else one by one. Returns the best
    `top`, grown from all of preds."""
    found, slow = [], []
    by_attrs: dict[tuple, list[Predicate]] = {}
    for p in preds:
        if cells._sums and all(isinstance(q, Interval) for _, q in p.clauses):
            by_attrs.setdefault(tuple(a for a, _ in p.clauses), []).append(p)
        else:
            slow.append(p)
    for attrs, own in by_attrs.items():
        where = [cells.dims.index(a) for a in attrs]
        domain = [np.array(cells.domain[a]) for a in attrs]
        size = np.array([len(cells.domain[a]) for a in cells.dims])

        def score(lo, hi, where=where, domain=domain, size=size):
            first, past = np.zeros((len(lo), len(size)), int), np.tile(size, (len(lo), 1))
            for k, w in enumerate(where):
                first[:, w], past[:, w] = np.searchsorted(domain[k], lo[:, k], "left"), np.searchsorted(domain[k], hi[:, k], "right")
            return cells.score_boxes(first, past, c)

        lo = np.array([[q.lo for _, q in p.clauses] for p in own], float)
        hi = np.array([[q.hi for _, q in p.clauses] for p in own], float)
        lo, hi, s = merge_boxes(lo, hi, score, 1.0, quartile)
        for k in np.argsort(-s, kind="stable")[:top]:
            ends = [(int(x), int(y)) if x == int(x) and y == int(y) else (float(x), float(y)) for x, y in zip(lo[k], hi[k], strict=True)]
            found.append(Found(Predicate.of(**{a: Interval(*e) for a, e in zip(attrs, ends, strict=True)}), float(s[k])))
    if slow:
        found += merge(slow, lambda p: cells.score(p, c), {a: 1.0 for a in cells.dims}, quartile)
    return rank(found, top)


def best_first(cells: Cells, c: float, incumbent: float, start: Predicate, most: int | None = None) -> tuple[Found | None, int]:
    """Subdivides the boxes inside start: a node holds, for each attribute, ranges of the low and the high end; its bound
    is that of its largest box. Exact for a non-negative additive change and v = +1, unless `most` nodes end it early."""
    dims = [a for a, q in start.clauses if isinstance(q, Interval)]
    fixed = {a: q for a, q in start.clauses if isinstance(q, Values)}
    units = {a: [x for x in cells.domain[a] if start.by[a].lo <= x <= start.by[a].hi] for a in dims}
    best, seen = None, 0

    def box(node, large):
        out = dict(fixed)
        for a, (l0, l1, h0, h1) in zip(dims, node, strict=True):
            lo, hi = (l0, h1) if large else (l1, h0)
            if lo > hi:
                return None
            out[a] = Interval(units[a][lo], units[a][hi])
        return Predicate.of(**out)

    def push(node):
        p = box(node, True)
        if p is not None and (b := cells.bound(p, c)) > incumbent:
            heapq.heappush(heap, (-b, next(tie), node))

    heap, tie = [], itertools.count()
    push(tuple((0, len(units[a]) - 1, 0, len(units[a]) - 1) for a in dims))
    while heap and (most is None or seen < most):
        b, _, node = heapq.heappop(heap)
        if -b <= incumbent:
            break
        seen += 1
        wide = max(range(len(dims)), key=lambda i: max(node[i][1] - node[i][0], node[i][3] - node[i][2]))
        l0, l1, h0, h1 = node[wide]
        if l0 == l1 and h0 == h1:
            p = box(node, True)
            s = cells.score(p, c)
            if s > incumbent:
                best, incumbent = Found(p, s), s
            continue
        if (s := cells.score(box(node, True), c)) > incumbent:
            best, incumbent = Found(box(node, True), s), s
        if l1 - l0 >= h1 - h0:
            m = (l0 + l1) // 2
            halves = [(l0, m, h0, h1), (m + 1, l1, h0, h1)]
        else:
            m = (h0 + h1) // 2
            halves = [(l0, l1, h0, m), (l0, l1, m + 1, h1)]
        for x in halves:
            push(node[:wide] + (x,) + node[wide + 1 :])
    return best, seen


def refined(cells: Cells, c: float, best: Found | None) -> tuple[Found | None, int]:
    """A box better than best, if there is one, and the nodes looked at: the best-first search over all ranged attributes.
    For non-negative additive changes with v = +1 and c up to 1, where it is exact; else it does nothing."""
    additive = bool((cells.top >= 0).all() and (cells.v[cells.is_out] > 0).all()) and cells.agg.name in {"sum", "count"}
    hull = Predicate.of(**{a: Interval(d[0], d[-1]) for a, d in cells.domain.items() if not isinstance(d[0], str)})
    if not additive or c > 1 or not hull.clauses:
        return None, 0
    more, nodes = best_first(cells, c, best.influence if best else -math.inf, hull)
    if more is None:
        return None, nodes
    own = {a: q for a, q in more.pred.clauses if (q.lo, q.hi) != (cells.domain[a][0], cells.domain[a][-1])}
    return (Found(Predicate.of(**own), more.influence) if own else None), nodes


def combine(out: list[Predicate], hold: list[Predicate], domain: dict[str, Interval | Values] | None = None) -> list[tuple[Predicate, bool]]:
    """Cells of the outlier side cut along those of the hold-out side, tagged with whether they touch one."""
    done = []
    for p in out:
        rest = [p]
        for h in hold:
            nxt = []
            for r in rest:
                both = r.intersect(h)
                if both is None:
                    nxt.append(r)
                    continue
                done.append((both, True))
                nxt += r.minus(h, domain)
            rest = nxt
        done += [(r, False) for r in rest]
    return done
