"""The exhaustive search over rows: every conjunction is scored by scans, many predicates at a time.

It serves what unit cells cannot: aggregates that must run again (max, min, median, mode, black boxes) and vectors. It
is also the plain form of the exhaustive search, against which the searches on cells and the others are timed.
"""

from __future__ import annotations

import itertools
import math
import time
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scorer
from ..aggregates import Aggregate, BlackBox
from ..model import Interval, Predicate, Values
from ..search import Explained, Found, rank

MOST_VALUES = 64  # values up to which an attribute's own values are its units


def unit_clauses(df: DataFrame, a: str, bins: int = 15, max_values: int = 3) -> list[Interval | Values]:
    """Runs of an attribute's values (whole numbers, few of them) or of its bins of equal width; sets of up to max_values
    texts. Clauses that hold for the whole domain are left out. A text attribute with too many values is refused."""
    kind = df.schema[a].dataType.typeName()
    few = [r[0] for r in df.where(F.col(a).isNotNull()).select(a).distinct().limit(MOST_VALUES + 1).collect()]
    if kind in {"string", "boolean"}:
        if len(few) > MOST_VALUES:
            raise ValueError(f"{a} has over {MOST_VALUES} values: leave it out, or group its values first")
        return [Values(frozenset(s)) for k in range(1, min(max_values, len(few) - 1) + 1) for s in itertools.combinations(sorted(few), k)]
    if len(few) <= MOST_VALUES and kind in {"byte", "short", "integer", "long"}:
        ends = sorted(few)
        return [Interval(lo, hi) for i, lo in enumerate(ends) for hi in ends[i:] if (lo, hi) != (ends[0], ends[-1])]
    x = F.col(a).cast("double")
    low, high = df.where(~F.isnan(x)).agg(F.min(x), F.max(x)).first()
    if low is None or low == high:
        return []
    edge = [low + (high - low) * k / bins for k in range(bins)] + [high]
    return [Interval(edge[i], edge[j], j == bins) for i in range(bins) for j in range(i + 1, bins + 1) if j - i < bins]


def conjunctions(clauses: dict[str, list[Interval | Values]], max_clauses: int | None = None) -> Iterator[Predicate]:
    """Each conjunction once, the simple ones first: by the largest set of values, then by the number of clauses."""
    size = lambda c: len(c.items) if isinstance(c, Values) else 1
    for most in range(1, max((size(c) for own in clauses.values() for c in own), default=0) + 1):
        for k in range(1, (max_clauses or len(clauses)) + 1):
            for attrs in itertools.combinations(sorted(clauses), k):
                for combo in itertools.product(*([c for c in clauses[a] if size(c) <= most] for a in attrs)):
                    if max(map(size, combo)) == most:
                        yield Predicate(tuple(zip(attrs, combo, strict=True)))


def scan_search(df: DataFrame, agg: Aggregate, dims: list[str], c: float = 1.0, lam: float = 0.5, top: int = 10, bins: int = 15, max_values: int = 3, max_clauses: int | None = None, budget_s: float | None = None, max_predicates: int | None = None) -> Explained:
    """The best predicates over the labelled rows. One scan scores BATCH predicates; the driver holds one batch and the
    best so far. It stops at the budget or after max_predicates if given; metrics tell whether it came to the end."""
    start = time.time()
    stream = conjunctions({a: unit_clauses(df, a, bins, max_values) for a in dims}, max_clauses)
    score = scorer.recompute if isinstance(agg, BlackBox) else scorer.medians if agg.name == "median" else scorer.conditional
    rows, n_out = df.persist(), df.where("label = 'outlier'").select("g").distinct().count()
    best, trace, done, complete = [], [], 0, False
    while budget_s is None or time.time() - start < budget_s:
        own = list(itertools.islice(stream, min(scorer.BATCH, max_predicates - done) if max_predicates else scorer.BATCH))
        if not own:
            complete = not max_predicates or done < max_predicates or next(stream, None) is None
            break
        got = score(rows, agg, own, c, lam, n_out).where("influence IS NOT NULL").orderBy(F.desc("influence"), "pred_id").limit(top).collect()
        done += len(own)
        before = best[0].influence if best else -math.inf
        best = rank([*best, *(Found(own[r.pred_id], r.influence) for r in got)], top)
        if best and best[0].influence > before:
            trace.append((time.time() - start, best[0].pred.to_sql(), best[0].influence))
    rows.unpersist()
    return Explained(best, {"scored": done, "complete": complete, "seconds": time.time() - start}, trace)
