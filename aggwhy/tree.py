"""The top-down search: trees over the influence of single rows, one for the outliers and one for the hold-outs, cut along
each other, and a merger that scores from the cells' summaries without reading rows.

Both trees grow together, a level in a job. Histograms are made and their best cuts picked in Spark; the driver gets one
row for each open node and attribute."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .aggregates import Aggregate
from .attrs import Attribute
from .lattice import Groups
from .marks import LISTED, Marks, lookup
from .model import Interval, Predicate, Values
from .scorer import conditional, tuple_influence
from .search import Explained, Found, combine, rank

MOST_CODES = 2_000_000  # values of a discrete attribute that the driver holds for a tree; beyond, an error
_CUT = "node int, attr string, score double, at int, first binary, n double, spread double, top double, n_left double, n_right double, abs_left double, abs_right double"


def initial_rate(n: int, eps: float, conf: float = 0.95) -> float:
    """Smallest rate with which a sample of n rows holds one of the eps * n influential rows with chance conf."""
    return min(1.0, math.log(1 - conf) / (n * math.log(1 - eps)))


def child_rates(rate: float, n: tuple[float, float], influence: tuple[float, float], least: int = 0) -> tuple[float, float]:
    """Sampling rates of two children: the parent's sample (n: its rows in each child) is dealt out by their shares of its
    influence (absolute values, so that signs don't cancel); by halves if there is none. At least `least` rows, rate 1 at
    most."""
    sample, total = sum(n), sum(influence)
    out = []
    for rows, inf in zip(n, influence, strict=True):
        whole = rows / rate  # rows of the child in the data
        share = inf / total if total > 0 else 0.5
        out.append(min(1.0, max(share * sample, least) / whole) if whole else 1.0)
    return out[0], out[1]


def threshold(inf_max: float, low: float, high: float, tau: tuple[float, float, float] = (0.05, 0.25, 0.5)) -> float:
    """Spread that a node may keep: tau_min of the range where its largest influence is high, rising to tau_max as that
    falls to the inflection p."""
    t_min, t_max, p = tau
    if high <= low:
        return 0.0
    slope = (t_max - t_min) / ((1 - p) * (high - low))
    return (high - low) * min(t_max, t_min + slope * max(0.0, high - inf_max))


def members(bits: int, size: int) -> np.ndarray:
    """The mask of a set of codes."""
    return np.unpackbits(np.frombuffer(bits.to_bytes(size // 8 + 1, "little"), np.uint8), count=size, bitorder="little").astype(bool)


def code_bits(codes: np.ndarray, size: int) -> int:
    mask = np.zeros(size, bool)
    mask[codes] = True
    return int.from_bytes(np.packbits(mask, bitorder="little").tobytes(), "little")


@dataclass(frozen=True)
class Codes:
    """Values of a discrete attribute by their codes, as the bits of one number: trees over many values hold many sets."""

    bits: int

    def within(self, o: Codes) -> bool:
        return not self.bits & ~o.bits

    def merge(self, o: Codes) -> Codes:
        return Codes(self.bits | o.bits)

    def meet(self, o: Codes) -> Codes | None:
        both = self.bits & o.bits
        return Codes(both) if both else None

    def touches(self, o: Codes, step: float = 0.0) -> bool:
        return True

    def without(self, o: Codes) -> Codes | None:
        left = self.bits & ~o.bits
        return Codes(left) if left else None


class CodeTests:
    """SQL of sets of codes over coded rows: short sets are listed, others are marks that the rows get."""

    def __init__(self, domain: dict[str, Attribute]):
        self.domain, self.marks = domain, {}

    def test(self, a: str, bits: int) -> str:
        size = self.domain[a].size
        if bits.bit_count() <= LISTED:
            return f"x_{a} IN ({', '.join(map(str, np.flatnonzero(members(bits, size))))})"
        if a not in self.marks:
            self.marks[a] = Marks(f"x_{a}", pa.array(np.arange(size, dtype=np.int32)))
        return self.marks[a].test(bits, lambda: members(bits, size))

    def clauses(self, box: Predicate) -> str:
        return " AND ".join(self.test(a, q.bits) if isinstance(q, Codes) else q.sql(a) for a, q in box.clauses) or "TRUE"

    def onto(self, rows: DataFrame) -> DataFrame:
        for m in self.marks.values():
            rows = m.onto(rows)
        return rows


@dataclass
class Node:
    """ranges: ends of continuous attributes, first and last place of ordinal ones; sets: codes of discrete ones, as bits.
    Only attributes that a split has used."""

    ranges: dict[str, tuple[float, float]] = field(default_factory=dict)
    sets: dict[str, int] = field(default_factory=dict)
    rate: float = 1.0
    split: tuple | None = None  # attribute, cut or codes, left, right


class Trees:
    """nodes[0] is the root of the outliers' tree, nodes[1] that of the hold-outs'. knots: quantiles of the continuous
    attributes that are cut by their rank, from 0 to 1, in place of their value."""

    def __init__(self, domain: dict[str, Attribute], knots: dict[str, np.ndarray] | None = None):
        self.domain, self.nodes, self.knots = domain, [Node(), Node()], knots or {}

    def start(self, a: str) -> tuple[float, float]:
        return (0.0, 1.0) if a in self.knots else (self.domain[a].lo, self.domain[a].hi)

    def real(self, a: str, x: float) -> float:
        k = self.knots.get(a)
        return x if k is None else float(np.interp(x, np.linspace(0, 1, len(k)), k))

    def route(self, at: int, end, tests: CodeTests | None = None) -> str:
        """The tree below a node as nested conditions: a row is compared once a level. end(node): SQL of a leaf. tests: for
        sets of codes; without it they are listed."""
        node = self.nodes[at]
        if node.split is None:
            return end(at)
        a, cut, left, right = node.split
        kind = self.domain[a].kind
        test = f"x_{a} < {float(cut)!r}D" if kind == "continuous" else f"x_{a} <= {cut}" if kind == "ordinal" else tests.test(a, cut) if tests else f"x_{a} IN ({', '.join(map(str, np.flatnonzero(members(cut, self.domain[a].size))))})"
        return f"IF({test}, {self.route(left, end, tests)}, {self.route(right, end, tests)})"

    def leaves(self, at: int) -> list[int]:
        node = self.nodes[at]
        return [at] if node.split is None else self.leaves(node.split[2]) + self.leaves(node.split[3])

    def cut(self, at: int, a: str, pos: int, first: bytes, width: int) -> tuple[int, int]:
        node, attr = self.nodes[at], self.domain[a]
        one, two = (Node(dict(node.ranges), dict(node.sets), node.rate) for _ in range(2))
        if attr.kind == "continuous":
            lo, hi = node.ranges.get(a, self.start(a))
            cut = lo + (pos + 1) * (hi - lo) / width
            one.ranges[a], two.ranges[a] = (lo, cut), (cut, hi)
        elif attr.kind == "ordinal":
            lo, hi = node.ranges.get(a, (0, attr.size - 1))
            cut = pos
            one.ranges[a], two.ranges[a] = (lo, pos), (pos + 1, hi)
        else:
            own = node.sets.get(a, (1 << attr.size) - 1)
            cut = code_bits(np.frombuffer(first, np.int32), attr.size)
            one.sets[a], two.sets[a] = cut, own & ~cut
        left = len(self.nodes)
        self.nodes += [one, two]
        node.split = (a, cut, left, left + 1)
        return left, left + 1

    def box(self, at: int) -> Predicate:
        """All clauses of a node, also on attributes that it does not narrow further than the domain; discrete values by
        their codes."""
        out = {}
        for a, (lo, hi) in self.nodes[at].ranges.items():
            attr = self.domain[a]
            if attr.kind == "continuous":
                out[a] = Interval(self.real(a, lo), self.real(a, hi), hi == self.start(a)[1])
            else:  # half open too, so that boxes cut along each other share no value
                last = int(hi) + 1 == attr.size
                out[a] = Interval(attr.values[int(lo)], attr.values[-1 if last else int(hi) + 1], last)
        for a, bits in self.nodes[at].sets.items():
            out[a] = Codes(bits)
        return Predicate.of(**out)

    def named(self, box: Predicate) -> Predicate:
        """A box with values in place of codes."""
        name = lambda a, q: Values(frozenset(self.domain[a].values[k] for k in np.flatnonzero(members(q.bits, self.domain[a].size))))
        return Predicate.of(**{a: name(a, q) if isinstance(q, Codes) else q for a, q in box.clauses})

    def predicate(self, at: int) -> Predicate:
        return self.named(self.box(at))


def quantiles(rows: DataFrame, domain: dict[str, Attribute], count: int = 256) -> dict[str, np.ndarray]:
    """Distinct quantiles of the continuous attributes, by one pass with bounded sketches."""
    own = [a for a, x in domain.items() if x.kind == "continuous" and x.hi > x.lo]
    if not own:
        return {}
    at = F.lit([k / count for k in range(count + 1)])
    got = rows.agg(*(F.percentile_approx(F.col(f"`{a}`").cast("double"), at, 10_000).alias(f"q{k}") for k, a in enumerate(own))).first()
    out = {}
    for k, a in enumerate(own):
        inner = [x for x in got[f"q{k}"] if x == x and domain[a].lo < x < domain[a].hi]
        out[a] = np.unique([domain[a].lo, *inner, domain[a].hi])
    return out


def coded(rows: DataFrame, domain: dict[str, Attribute], knots: dict[str, np.ndarray] | None = None) -> DataFrame:
    """rows with x_<attribute>: the value of a continuous attribute (its rank between 0 and 1, with knots), the place
    among the values of another one. Rows without a value in some attribute leave: no node's predicate can match them in
    full."""
    for a, attr in domain.items():
        if attr.kind == "continuous":
            x = F.col(f"`{a}`").cast("double")
            x = F.when(~F.isnan(x), x)
            if knots and a in knots:
                x = _rank(knots[a])(x)
            rows = rows.withColumn(f"x_{a}", x)
        else:
            values = pa.array(list(attr.values), to_arrow_type(rows.schema[a].dataType))
            rows = lookup(rows, a, values, {f"x_{a}": pa.array(np.arange(attr.size, dtype=np.int32))})
    return rows.where(reduce(lambda x, y: x & y, [F.col(f"x_{a}").isNotNull() for a in domain]))


def _rank(knots: np.ndarray):
    @F.pandas_udf("double")
    def rank_(x: pd.Series) -> pd.Series:
        at = np.interp(x.to_numpy(float), knots, np.linspace(0, 1, len(knots)))
        return pd.Series(at).where(x.notna().to_numpy())

    return rank_


def _best_cut(kinds: dict[str, str], width: int):
    """The best cut of one attribute in one node, from its histogram (one row for each group and bin), a group at a time:
    no table of groups and bins is held, which would be large for an attribute of many values."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        node, a = key
        bins, at = np.unique(pdf["bin"].to_numpy(), return_inverse=True)
        groups, g = np.unique(pdf["g"].to_numpy(), return_inverse=True)
        by_group = np.lexsort((at, g))
        at, first = at[by_group], np.searchsorted(g[by_group], np.arange(len(groups) + 1))
        n, s, q, ab = (pdf[c].to_numpy(float)[by_group] for c in ("n", "s", "q", "a"))
        B = len(bins)
        order = np.arange(B)
        if kinds[a] == "discrete":  # by mean influence: the best partition is then a prefix
            order = np.lexsort((bins, -(np.bincount(at, s, B) / np.bincount(at, n, B))))
        place = np.empty(B, np.int64)
        place[order] = np.arange(B)
        at = place[at]

        def runs(k):
            """Running counts, sums and sums of squares of a group over the ordered bins."""
            own = slice(first[k], first[k + 1])
            return (np.bincount(at[own], x[own], B).cumsum() for x in (n, s, q))

        def spread(k, x, y):
            with np.errstate(all="ignore"):
                return np.sqrt(np.maximum(0, np.nan_to_num(y / k - (x / k) ** 2)))

        worst, whole = np.full(B - 1, -np.inf), []
        for k in range(len(groups)):
            N, S, Q = runs(k)
            n_, s_, q_ = N[-1], S[-1], Q[-1]
            whole.append(spread(n_, s_, q_))
            left, right = spread(N, S, Q)[:-1], spread(n_ - N, s_ - S, q_ - Q)[:-1]
            worst = np.maximum(worst, (N[:-1] * left + (n_ - N)[:-1] * right) / n_)
        out = {"node": node, "attr": a, "score": None, "at": None, "first": None, "n": float(n.sum()), "spread": float(max(whole)), "top": float(pdf["m"].max()), "n_left": None, "n_right": None, "abs_left": None, "abs_right": None}
        if B > 1:
            k = int(np.argmin(worst))
            low = bins[order[: k + 1]]
            gap = int(low.max())
            if kinds[a] == "continuous":  # between two occupied bins, cut in the middle
                gap = (int(bins[k]) + int(bins[k + 1]) - 1) // 2
            out |= {"score": float(worst[k]), "at": gap, "first": low.astype(np.int32).tobytes() if kinds[a] == "discrete" else b"", "n_left": float(n[at <= k].sum()), "n_right": float(n[at > k].sum()), "abs_left": float(ab[at <= k].sum()), "abs_right": float(ab[at > k].sum())}
        return pd.DataFrame([out])

    return run


def grow(rows: DataFrame, domain: dict[str, Attribute], tau=(0.05, 0.25, 0.5), min_rows: int = 10, max_depth: tuple[int, int] = (12, 4), width: int = 32, sync: str = "max", epsilon: float | None = None, by_influence: bool = True, least: int = 30, knots: dict[str, np.ndarray] | None = None) -> tuple[Trees, dict]:
    """Trees over the coded rows with their influence (inf). One split serves all groups of a side: sync 'max' takes the
    worst group of a cut, 'union' treats all as one group. epsilon: sample so that a cluster of that share is caught;
    by_influence: children are then sampled by their share of the influence, at least `least` rows; else at one rate."""
    rows = rows.where("inf IS NOT NULL")
    ends = {r["label"]: r for r in rows.groupBy("label").agg(F.min("inf").alias("low"), F.max("inf").alias("high"), F.count("*").alias("n")).collect()}
    trees = Trees(domain, knots)
    if epsilon:
        draw = F.pmod(F.xxhash64("g", "val", *(f"x_{a}" for a in domain)), F.lit(1 << 30)) / F.lit(float(1 << 30))
        rows = rows.withColumn("draw", draw)
        for side, label in enumerate(("outlier", "holdout")):
            trees.nodes[side].rate = initial_rate(max(1, ends[label]["n"]), epsilon) if label in ends else 1.0
    kinds = {a: x.kind for a, x in domain.items()}
    live = [side for side, label in enumerate(("outlier", "holdout")) if label in ends]
    side_of = {0: "outlier", 1: "holdout"}
    read = jobs = 0
    for depth in range(max(max_depth)):
        live = [k for k in live if depth < max_depth[0 if side_of[k] == "outlier" else 1]]
        if not live:
            break
        slot = {k: i for i, k in enumerate(live)}
        end = lambda k: str(slot[k]) if k in slot else "CAST(NULL AS INT)"
        tests = CodeTests(domain)
        at = F.expr(f"IF(label = 'outlier', {trees.route(0, end, tests)}, {trees.route(1, end, tests)})")
        tagged = tests.onto(rows).withColumn("slot", at).where("slot IS NOT NULL")
        pick = lambda xs: F.expr(f"element_at(array({', '.join(f'{float(x)!r}D' for x in xs)}), slot + 1)")
        if epsilon:
            tagged = tagged.where(F.col("draw") < pick(trees.nodes[k].rate for k in live))
        cols = []
        for a, attr in domain.items():
            code = F.col(f"x_{a}")
            if attr.kind == "continuous":
                span = [trees.nodes[k].ranges.get(a, trees.start(a)) for k in live]
                code = F.greatest(F.lit(0), F.least(F.lit(width - 1), F.floor((code - pick(lo for lo, _ in span)) / pick((hi - lo) / width or 1.0 for lo, hi in span)).cast("int")))
            cols.append(F.struct(F.lit(a).alias("attr"), code.alias("bin")))
        node = F.expr(f"element_at(array({', '.join(map(str, live))}), slot + 1)").alias("node")
        group = F.col("g") if sync == "max" else F.lit(0).alias("g")
        long = tagged.select(node, group, "inf", F.explode(F.array(*cols)).alias("x")).select("node", "g", "inf", "x.*")
        hist = long.groupBy("node", "g", "attr", "bin").agg(F.count("*").alias("n"), F.sum("inf").alias("s"), F.sum(F.col("inf") * F.col("inf")).alias("q"), F.max("inf").alias("m"), F.sum(F.abs("inf")).alias("a"))
        cuts = hist.groupBy("node", "attr").applyInPandas(_best_cut(kinds, width), _CUT).collect()
        jobs += 1
        nxt = []
        by_node: dict[int, list] = {}
        for r in cuts:
            by_node.setdefault(r["node"], []).append(r)
        for k in live:
            own = by_node.get(k, [])
            if not own:
                continue
            read += own[0]["n"]
            e, rate = ends[side_of[k]], trees.nodes[k].rate
            enough = own[0]["n"] / rate > min_rows and own[0]["spread"] > threshold(own[0]["top"], e["low"], e["high"], tau)
            best = min((r for r in own if r["score"] is not None and r["score"] < own[0]["spread"]), key=lambda r: (r["score"], r["attr"]), default=None)
            if not enough or best is None:
                continue
            left, right = trees.cut(k, best["attr"], best["at"], best["first"], width)
            side_of[left] = side_of[right] = side_of[k]
            if epsilon and by_influence:
                rates = child_rates(rate, (best["n_left"], best["n_right"]), (best["abs_left"], best["abs_right"]), least)
                trees.nodes[left].rate, trees.nodes[right].rate = rates
            nxt += [left, right]
        live = nxt
    return trees, {"levels": jobs, "rows_read": int(read)}


@dataclass
class Cell:
    """A cell of the combined partitioning: box, and by group the rows, the state, and the value nearest the mean
    influence."""

    box: Predicate
    touches: bool
    trees: Trees
    rows: np.ndarray = None
    state: dict[str, np.ndarray] = None
    near: np.ndarray = None

    @property
    def pred(self) -> Predicate:
        return self.trees.named(self.box)


def cells(rows: DataFrame, trees: Trees, groups: Groups, loud_share: float = 0.5) -> list[Cell]:
    """The outliers' leaves cut along those hold-out leaves whose mean influence passes loud_share of the outliers'
    largest, each with its summary. Rows find their cell by the tree and then by the boxes of its leaf."""
    domain = trees.domain
    loud: list[Predicate] = []
    if trees.leaves(1) != [1]:
        top = rows.where("label = 'outlier'").agg(F.max("inf")).first()[0] or 0.0
        tests = CodeTests(domain)
        leaf = F.expr(trees.route(1, str, tests)).alias("leaf")
        means = tests.onto(rows.where("label = 'holdout'")).select(leaf, "g", "inf").groupBy("leaf", "g").agg(F.avg("inf").alias("m"))
        loud = [trees.box(r["leaf"]) for r in means.groupBy("leaf").agg(F.max("m").alias("m")).where(F.col("m") > loud_share * top).orderBy("leaf").collect()]
    whole = {a: Interval(x.lo, x.hi) if x.kind == "continuous" else Interval(x.values[0], x.values[-1]) if x.kind == "ordinal" else Codes((1 << x.size) - 1) for a, x in domain.items()}
    out: list[Cell] = []
    of: dict[int, list[int]] = {}
    for leaf in trees.leaves(0):
        for box, touches in combine([trees.box(leaf)], loud, whole):
            of.setdefault(leaf, []).append(len(out))
            out.append(Cell(box, touches, trees))
    tests = CodeTests(domain)

    def end(leaf: int) -> str:
        own = of.get(leaf, [])
        if len(own) == 1:
            return str(own[0])
        return "CASE " + " ".join(f"WHEN {tests.clauses(out[k].box)} THEN {k}" for k in own) + " END" if own else "CAST(NULL AS INT)"

    route = F.expr(trees.route(0, end, tests))
    tagged = tests.onto(rows).withColumn("cell", route).where("cell IS NOT NULL")
    agg = groups.agg
    means = tagged.groupBy("cell", "g").agg(*agg.state("val", prefix="c_"), F.count("*").alias("n"), F.avg("inf").alias("m"))
    near = tagged.join(F.broadcast(means), ["cell", "g"]).groupBy("cell", "g").agg(F.min_by("val", F.struct(F.abs(F.col("inf") - F.col("m")), "val")).cast("double").alias("near"))
    got = means.join(near, ["cell", "g"]).drop("m").toPandas()  # one row for each cell and labelled group
    G = len(groups.before)
    for c in out:
        c.rows, c.near, c.state = np.zeros(G), np.zeros(G), {p: np.zeros(G) for p in agg.parts}
    for r in got.itertuples():
        g, c = groups.keys[r.g], out[r.cell]
        c.rows[g], c.near[g] = r.n, r.near
        for p in agg.parts:
            c.state[p][g] = float(getattr(r, f"c_{p}"))
    return [c for c in out if c.rows.any()]


class Boxes:
    """The cells as arrays: ends of ranged attributes (ordinal ones by place, the end past the last), and membership in
    classes of discrete values that no split has parted. Scores any box from the cells that it meets, each counted with
    the share of its volume inside.

    proxy 'row' lets a cell stand for copies of its row nearest the mean influence, 'state' for its own state. density
    'own' relates a share to the cell's volume, 'printed' to that of the box for the cells inside it."""

    def __init__(self, parts: list[Cell], domain: dict[str, Attribute], groups: Groups, proxy: str = "state", density: str = "own"):
        if proxy not in {"row", "state"} or density not in {"own", "printed"}:
            raise ValueError("proxy is 'row' or 'state', density 'own' or 'printed'")
        self.parts, self.domain, self.groups, self.density = parts, domain, groups, density
        used = {a for x in parts for a, _ in x.box.clauses}
        self.ranged = [a for a in domain if a in used and domain[a].ranged]
        self.named = [a for a in domain if a in used and not domain[a].ranged]
        self.place = {a: {v: k for k, v in enumerate(domain[a].values)} for a in domain if domain[a].kind == "ordinal"}
        ends = [[self.ends(a, x.box.by.get(a)) for a in self.ranged] for x in parts]
        self.lo = np.array([[e[0] for e in own] for own in ends], float).reshape(len(parts), len(self.ranged))
        self.hi = np.array([[e[1] for e in own] for own in ends], float).reshape(len(parts), len(self.ranged))
        self.span = np.array([self.ends(a, None)[1] - self.ends(a, None)[0] or 1.0 for a in self.ranged])
        self.classes, self.weight, self.member = [], [], []
        for a in self.named:
            values = domain[a].values
            sets = [q.bits if (q := x.box.by.get(a)) else None for x in parts]
            masks = {b: members(b, len(values)) for b in dict.fromkeys(sets) if b is not None}
            kind = np.zeros(len(values), np.int64)
            for m in masks.values():  # parts the classes so far by one more set
                kind = np.unique(2 * kind + m, return_inverse=True)[1].ravel()
            one = np.unique(kind, return_index=True)[1]
            kinds, at = np.unique(np.array([masks[b][one] if b is not None else np.ones(len(one), bool) for b in sets]).T, axis=0, return_inverse=True)
            kind = at.ravel()[kind]
            count = np.bincount(kind, minlength=len(kinds))
            order = np.split(np.argsort(kind, kind="stable"), np.cumsum(count)[:-1])
            self.classes.append([[values[k] for k in own] for own in order])
            self.weight.append(count.astype(float))
            self.member.append(kinds.T.astype(bool))
        rows = np.array([x.rows for x in parts])
        if proxy == "state":
            self.state = {p: np.array([x.state[p] for x in parts]) for p in groups.agg.parts}
        else:
            near = np.array([x.near for x in parts])
            self.state = {p: x for p, x in {"n": rows, "s": rows * near, "q": rows * near * near}.items() if p in groups.agg.parts}
        self.rows = rows
        self.own = self._volume(self.hi - self.lo, [m @ w for m, w in zip(self.member, self.weight, strict=True)])

    def ends(self, a: str, q) -> tuple[float, float]:
        x = self.domain[a]
        if x.kind == "continuous":
            return (q.lo, q.hi) if q else (x.lo, x.hi)
        return (self.place[a][q.lo], self.place[a][q.hi] + int(q.closed)) if q else (0, x.size)

    def _volume(self, side: np.ndarray, sets: list[np.ndarray]) -> np.ndarray:
        out = np.maximum(side / self.span, 1e-9).prod(-1)
        for x, w in zip(sets, self.weight, strict=True):
            out = out * (x / w.sum())
        return out

    def score(self, lo: np.ndarray, hi: np.ndarray, sets: list[np.ndarray], c: float) -> np.ndarray:
        done = []
        for at in range(0, len(lo), 128):
            l, h = lo[at : at + 128, None, :], hi[at : at + 128, None, :]
            side = np.minimum(self.hi, h) - np.maximum(self.lo, l)
            meets = ((side > 0) | ((side == 0) & (self.lo == self.hi))).all(-1)
            both = [(s[at : at + 128] * w) @ m.T.astype(float) for s, w, m in zip(sets, self.weight, self.member, strict=True)]
            base = self.own[None, :]
            if self.density == "printed":
                inside = ((self.lo >= l) & (self.hi <= h)).all(-1)
                for b, m, w in zip(both, self.member, self.weight, strict=True):
                    inside &= b >= (m @ w) - 1e-9
                box = self._volume((h - l)[:, 0, :], [s[at : at + 128] @ w for s, w in zip(sets, self.weight, strict=True)])
                base = np.where(inside, box[:, None], base)
            share = np.where(meets, np.minimum(1.0, self._volume(np.maximum(side, 0), both) / base), 0.0)
            done.append(self.groups.score({p: share @ x for p, x in self.state.items()}, share @ self.rows, c))
        return np.concatenate(done) if done else np.zeros(0)

    def of(self, preds: list[Predicate]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        """Predicates as boxes; a class counts if one of its values is in the clause."""
        ends = [[self.ends(a, p.by.get(a)) for a in self.ranged] for p in preds]
        lo, hi = (np.array([[e[k] for e in own] for own in ends], float).reshape(len(preds), len(self.ranged)) for k in (0, 1))
        sets = [np.array([[a not in p.by or any(v in p.by[a].items for v in c) for c in cl] for p in preds], bool).reshape(len(preds), len(cl)) for a, cl in zip(self.named, self.classes, strict=True)]
        return lo, hi, sets

    def predicate(self, lo, hi, sets) -> Predicate:
        out = {}
        for a, x, y in zip(self.ranged, lo.tolist(), hi.tolist(), strict=True):
            attr = self.domain[a]
            if (x, y) == self.ends(a, None):
                continue
            out[a] = Interval(x, y, y == attr.hi) if attr.kind == "continuous" else Interval(attr.values[int(x)], attr.values[int(y) - 1])
        for a, cl, m in zip(self.named, self.classes, sets, strict=True):
            if not m.all():
                out[a] = Values(frozenset(v for c, on in zip(cl, m, strict=True) if on for v in c))
        return Predicate.of(**out)

    def merge(self, c: float, quartile: float | None = 0.75, starts: list[Predicate] = (), top: int = 30) -> tuple[list[Found], int]:
        """Cells of the top quartile (all, if None), each expanded by its best neighbour while the proxy influence rises;
        neighbours touch in all ranged attributes. starts: boxes merged at a higher c, expanded first; cells that they
        hold are not expanded again. Returns the best boxes and the number of scored ones."""
        lo, hi, sets = self.lo, self.hi, self.member
        s = self.score(lo, hi, sets, c)
        scored = len(s)
        fine = s[s > -np.inf]
        bar = np.quantile(fine, quartile) if quartile is not None and len(fine) else -np.inf
        out: list[tuple[float, np.ndarray, np.ndarray, list[np.ndarray]]] = []
        seeds = []
        if starts:
            wl, wh, ws = self.of(starts)
            seeds += [(x, wl[k], wh[k], [m[k] for m in ws]) for k, x in enumerate(self.score(wl, wh, ws, c))]
        seeds += [(s[k], lo[k], hi[k], [m[k] for m in sets]) for k in np.argsort(-s, kind="stable") if s[k] >= bar and s[k] > -np.inf]
        for x, l, h, ms in seeds:
            if any(o[0] >= x and (o[1] <= l).all() and (o[2] >= h).all() and all((m <= om).all() for m, om in zip(ms, o[3], strict=True)) for o in out):
                continue
            while True:
                inside = (lo >= l).all(1) & (hi <= h).all(1)
                for m, own in zip(sets, ms, strict=True):
                    inside &= (m <= own).all(1)
                near = np.flatnonzero((lo <= h + 1e-12).all(1) & (hi >= l - 1e-12).all(1) & ~inside)
                if not len(near):
                    break
                nl, nh, ns = np.minimum(lo[near], l), np.maximum(hi[near], h), [m[near] | own for m, own in zip(sets, ms, strict=True)]
                key = np.unique(np.hstack([nl, nh, *ns]), axis=0, return_index=True)[1]
                nl, nh, ns = nl[key], nh[key], [m[key] for m in ns]
                got = self.score(nl, nh, ns, c)
                scored += len(got)
                k = int(np.argmax(got))
                if got[k] <= x:
                    break
                x, l, h, ms = got[k], nl[k], nh[k], [m[k] for m in ns]
            out.append((x, l, h, ms))
        out += [(s[k], lo[k], hi[k], [m[k] for m in sets]) for k in np.argsort(-s, kind="stable")[:top] if s[k] > -np.inf]
        found, seen, last = [], set(), None
        for x, l, h, ms in sorted(out, key=lambda o: -o[0]):  # predicates of many values are large: only those that may be ranked
            if len(found) >= top and x < last:
                break
            key = (l.tobytes(), h.tobytes(), *(m.tobytes() for m in ms))
            if key not in seen and (pred := self.predicate(l, h, ms)).clauses:
                found.append(Found(pred, float(x)))
                last = x
            seen.add(key)
        return rank(found, top), scored


class TreeSearch:
    """The partitioning, kept for further values of c, and the boxes merged at each c so far."""

    def __init__(self, df: DataFrame, agg: Aggregate, domain: dict[str, Attribute], lam: float = 0.5, proxy: str = "state", density: str = "own", cuts: str = "width", **options):
        if cuts not in {"width", "quantile"}:
            raise ValueError("cuts are of equal 'width' or by 'quantile'")
        start = time.time()
        if wide := [a for a, x in domain.items() if x.size > MOST_CODES]:
            raise ValueError(f"{wide} have over {MOST_CODES} values: leave them out, or group their values first")
        if not domain:
            raise ValueError("no attribute is left for the tree")
        self.df, self.agg, self.lam, self.domain = df, agg, lam, domain
        self.groups = Groups(df, agg, lam)
        rows = tuple_influence(df, agg)
        rows = rows.withColumn("inf", F.when(F.col("label") == "outlier", F.col("inf")).otherwise(F.abs("inf")))
        knots = quantiles(rows, domain) if cuts == "quantile" else {}
        rows = coded(rows, domain, knots).persist()
        self.trees, self.work = grow(rows, domain, knots=knots, **options)
        self.parts = cells(rows, self.trees, self.groups)
        rows.unpersist()
        self.boxes = Boxes(self.parts, domain, self.groups, proxy, density) if self.parts else None
        self.merged: dict[tuple, list[Predicate]] = {}
        self.work["seconds"] = time.time() - start

    def explain(self, c: float = 1.0, quartile: float | None = 0.75, top: int = 10, reuse: bool = True) -> Explained:
        """Merges at c, from the boxes of the nearest higher c if there are, and scores the best ones exactly."""
        start = time.time()
        if self.boxes is None:
            return Explained([], {"leaves": 0, "scored": 0, "seconds": 0.0})
        higher = sorted(x for x, q in self.merged if q == quartile and x > c) if reuse else []
        warm = self.merged[higher[0], quartile] if higher else []
        found, scored = self.boxes.merge(c, quartile, warm, 3 * top)
        self.merged[c, quartile] = [f.pred for f in found[:top]]
        preds = [f.pred for f in found]
        exact = conditional(self.df, self.agg, preds, c, self.lam, int(self.groups.out.sum())).collect() if preds else []
        ranked = rank([Found(preds[r.pred_id], r.influence) for r in exact if r.influence is not None], top)
        return Explained(ranked, {"leaves": len(self.trees.leaves(0)), "cells": len(self.parts), "scored": scored, "rescored": len(preds), "warm": bool(warm), **{k: v for k, v in self.work.items() if k != "seconds"}, "grow_seconds": self.work["seconds"], "seconds": time.time() - start})
