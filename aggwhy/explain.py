"""The main entry, and a session that keeps what does not depend on c."""

from __future__ import annotations

import math
import time

import numpy as np
from pyspark.sql import DataFrame

from . import lattice
from .aggregates import choose_partitioner
from .attrs import BINS, MOST_VALUES, Attribute, profile
from .lattice import Lattice
from .model import Interval, Labels, Predicate, QuerySpec, input_groups
from .operators.scan_search import scan_search
from .scorer import Cells
from .search import Explained, Found, rank, refined
from .tree import MOST_CODES, TreeSearch

METHODS = ("auto", "exhaustive", "anytime", "bottomup", "tree")


def explain(spec: QuerySpec, labels: Labels, dims: list[str], method: str = "auto", c: float = 1.0, lam: float = 0.5, session: Session | None = None, **options) -> Explained:
    """Ranked predicates over dims. method: auto, exhaustive, anytime, bottomup or tree."""
    session = session or Session(spec, labels, dims, lam)
    return session.explain(c, method, **options)


class Session:
    """One question: the labelled groups' rows are read once and kept, pruned, in the executors; units, tables, trees and
    merged boxes serve further values of c. What is kept changes the work, never what a search looks at: only the tree's
    merger starts from earlier boxes, in addition to its own seeds.

    kinds: attributes whose inferred kind is to be another one. order: attributes by importance; most_dims: how many of
    them are used. most_values: values of a discrete attribute that searches over units take, which the driver holds.
    reuse=False makes everything anew for each answer."""

    def __init__(self, spec: QuerySpec, labels: Labels, dims: list[str], lam: float = 0.5, reuse: bool = True, kinds: dict[str, str] | None = None, bins: int = BINS, order: list[str] | None = None, most_dims: int | None = None, mode: str = "delete", most_values: int = MOST_VALUES):
        if mode != "delete":
            raise ValueError("influence is defined by deleting rows; values are not perturbed")
        if order:
            dims = sorted(dims, key=lambda a: order.index(a) if a in order else len(order))
        self.spec, self.labels, self.dims, self.lam, self.reuse = spec, labels, list(dims)[:most_dims], lam, reuse
        self.kinds, self.bins, self.most_values = kinds, bins, most_values
        self.df = input_groups(spec, labels).persist()
        labels.validate(spec, self.df)  # reads the rows once, into the executors
        self.answers: dict[tuple, Explained] = {}
        self._domain = self._codes = self._cells = self._lattice = None
        self._trees: dict[tuple, TreeSearch] = {}

    def close(self) -> None:
        self.df.unpersist()
        if self._lattice is not None:
            self._lattice.close()

    @property
    def domain(self) -> dict[str, Attribute]:
        if self._domain is None:
            self._domain = profile(self.df, self.dims, self.kinds, self.bins, self.most_values)
        return self._domain

    def codes(self) -> dict[str, Attribute]:
        """The domain for a tree, which takes discrete attributes of many more values than the other searches."""
        if self._domain is not None:
            return self._domain
        if self._codes is None:
            self._codes = profile(self.df, self.dims, self.kinds, self.bins, MOST_CODES)
            if all(x.size <= self.most_values for x in self._codes.values()):
                self._domain = self._codes
        return self._codes

    def cells(self) -> Cells:
        """Unit cells of all attributes (ranged ones, few of them); continuous attributes appear by their bins."""
        if self._cells is None or not self.reuse:
            units = {a: x.unit() for a, x in self.domain.items() if x.kind == "continuous"}
            self._cells = Cells(self.df.withColumns(units) if units else self.df, self.spec.agg, list(self.domain), self.lam)
        return self._cells

    def lattice(self) -> Lattice:
        if self._lattice is None or not self.reuse:
            if self._lattice is not None:
                self._lattice.close()
            self._lattice = Lattice(self.df, self.spec.agg, self.domain, self.lam)
        return self._lattice

    def tree(self, **options) -> TreeSearch:
        key = tuple(sorted(options.items()))
        if key not in self._trees or not self.reuse:
            self._trees[key] = TreeSearch(self.df, self.spec.agg, self.codes(), self.lam, **options)
        return self._trees[key]

    def explain(self, c: float = 1.0, method: str = "auto", **options) -> Explained:
        """The answer at c. An answer given before is given again."""
        if method not in METHODS:
            raise ValueError(f"{method} is none of {METHODS}")
        if method == "auto":
            method = choose_partitioner(self.spec.agg, self.df)
        key = (method, float(c), tuple(sorted(options.items())))
        if key in self.answers and self.reuse:
            return self.answers[key]
        start = time.time()
        again = not self.spec.agg.removable or self.spec.agg.width > 1
        if again and method in {"exhaustive", "anytime"}:
            out = scan_search(self.df, self.spec.agg, self.dims, c, self.lam, **options)
        elif again:
            raise ValueError(f"{self.spec.agg.name} is searched by the exhaustive methods only")
        elif method == "exhaustive":
            out = lattice.exhaustive(self.lattice(), c, spark=self.spec.source.sparkSession, **options)
        elif method == "anytime":
            out = lattice.anytime(self.lattice(), c, **options)
        elif method == "bottomup":
            out = self._bottom_up(c, **options)
        else:
            merging = {k: options.pop(k) for k in ("quartile", "top") if k in options}
            out = self.tree(**options).explain(c, reuse=self.reuse, **merging)
        out.metrics["total_seconds"] = time.time() - start
        self.answers[key] = out
        return out

    def _bottom_up(self, c: float, prune: str = "safe", refine: bool = True, top: int = 10, **options) -> Explained:
        """Over few ranged attributes the answer is refined to the exact best box, unless the printed rules prune: by the
        slabs of a dense table that may hold a better one; best first where these hold over MOST_LOCAL boxes and the change
        is additive and non-negative."""
        lat = self.lattice()
        out = lattice.bottom_up(lat, c, prune, top, **options)
        if not refine or prune == "printed" or options.get("max_clauses") or len(self.domain) > 3 or not all(x.ranged for x in self.domain.values()):
            return out
        best = out.ranked[0] if out.ranked else None
        boxes = math.prod(x.size * (x.size + 1) / 2 for x in self.domain.values())
        if boxes > lattice.MOST_LOCAL and prune == "safe" and self.spec.agg.name in {"sum", "count"} and self.spec.agg.check(self.df):
            more, nodes = refined(self.cells(), c, best)
            found = [*out.ranked, *([Found(self._real(more.pred), more.influence)] if more else [])]
        else:
            more, nodes = lattice.improved(lat, c, best)
            found = [*out.ranked, *more]
        return Explained(rank(found, top), {**out.metrics, "nodes": nodes})

    def _real(self, pred: Predicate) -> Predicate:
        """A predicate over bins as one over values."""
        out = {}
        for a, q in pred.clauses:
            x = self.domain[a]
            if x.kind == "continuous" and isinstance(q, Interval):
                at = np.arange(x.size)
                q = x.clause((at >= q.lo) & (at <= q.hi))
            if q is not None:
                out[a] = q
        return Predicate.of(**out)

    def sweep(self, cs: list[float], method: str = "auto", **options) -> DataFrame:
        """(c, rank, predicate, influence) for each c, highest first."""
        rows = []
        for c in sorted(cs, reverse=True):
            got = self.explain(c, method, **options)
            rows += [(float(c), k + 1, f.pred.to_sql(), float(f.influence)) for k, f in enumerate(got.ranked)]
        return self.spec.source.sparkSession.createDataFrame(rows, "c double, rank int, predicate string, influence double")
