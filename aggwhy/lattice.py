"""Searches over units of any attributes: tables of unit states by subsets of attributes, the exhaustive search by
matrices, and the bottom-up search with its pruning.

Spark aggregates the rows to units (one job for all subsets of a level, by grouping sets); the driver or the executors
score predicates from these tables, which grow with units, not with rows. Limits on their size raise an error."""

from __future__ import annotations

import itertools
import math
import time
from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .aggregates import Aggregate
from .attrs import Attribute, predicate, with_units
from .model import Predicate
from .scorer import combined, group_states, influence_column, tuple_influence
from .search import Explained, Found, rank
from .spaces import Spaces, placed

MOST_WIDE = 1000  # values of an attribute up to which greedy growth on the driver is quick
MOST_HELD = 20_000  # with a wider attribute, rows of a level's unit tables up to which the bottom-up search holds them on the driver; beyond (without one, beyond MOST_UNITS) the executors do
MOST_UNITS = 2_000_000  # rows of all unit tables of a level that the driver holds
MOST_DENSE = 20_000_000  # numbers of one dense table (a broadcast of 160 MB at most)
MOST_LOCAL = 4_000_000  # predicates up to which the driver scores them itself; beyond, the executors do


class Groups:
    """Labelled groups with their full states, and the influence of what a predicate removes from them."""

    def __init__(self, df: DataFrame, agg: Aggregate, lam: float = 0.5):
        got = group_states(df, agg).drop("before").toPandas().sort_values("g").reset_index(drop=True)
        self.agg, self.lam = agg, lam
        self.keys = {g: k for k, g in enumerate(got["g"])}
        self.out = (got["label"] == "outlier").to_numpy()
        self.v = got["v"].to_numpy(float)
        self.count = int(got["rows"].sum())
        self.full = {p: got[f"f_{p}"].to_numpy(float) for p in agg.parts}
        self.before = agg.number(self.full)

    def score(self, gone: dict[str, np.ndarray], n: np.ndarray, c: float, holdouts: bool = True) -> np.ndarray:
        """Influence of predicates from the states that they remove (arrays with the group as last axis). A predicate
        that leaves a result undefined is worth -inf."""
        with np.errstate(all="ignore"):
            delta = (self.before - self.agg.number({p: self.full[p] - gone[p] for p in self.agg.parts})) * self.v
            inf = np.where(n > 0, delta / np.maximum(n, 1) ** c, 0.0)
            one = self.lam * inf[..., self.out].sum(-1) / self.out.sum()
            if holdouts:
                one = one - (1 - self.lam) * np.abs(inf[..., ~self.out]).max(-1, initial=0.0)
        return np.where(np.isnan(inf).any(-1), -np.inf, one)

    def bound(self, gone: dict[str, np.ndarray], top: np.ndarray, c: float) -> np.ndarray:
        """What no set of rows inside can exceed, for a non-negative additive change and v = +1."""
        with np.errstate(all="ignore"):
            delta = np.maximum((self.before - self.agg.number({p: self.full[p] - gone[p] for p in self.agg.parts})) * self.v, 0)
        top = np.maximum(top, 0)
        best = delta ** (1 - c) * top**c if c <= 1 else top
        return self.lam * best[..., self.out].sum(-1) / self.out.sum()


@dataclass
class Units:
    """The occupied units of a subset of attributes: codes (unit x attribute), and by unit and group the state, the rows
    and the largest influence of one row."""

    dims: tuple[str, ...]
    codes: np.ndarray
    state: dict[str, np.ndarray]
    rows: np.ndarray
    top: np.ndarray

    def take(self, at) -> Units:
        return Units(self.dims, self.codes[at], {p: x[at] for p, x in self.state.items()}, self.rows[at], self.top[at])


class Lattice:
    """Unit tables over the labelled rows. Tables once made serve every value of c."""

    def __init__(self, df: DataFrame, agg: Aggregate, domain: dict[str, Attribute], lam: float = 0.5):
        if not agg.removable or agg.width > 1:
            raise ValueError("unit tables need a removable aggregate of one number")
        self.domain, self.agg, self.groups = domain, agg, Groups(df, agg, lam)
        self.df = with_units(tuple_influence(df, agg), domain)
        self.kept: dict[tuple[str, ...], Units] = {}
        self.spread: dict[tuple[tuple[str, ...], ...], Spaces] = {}
        self.coded: DataFrame | None = None
        self.jobs = 0

    def bound(self, subsets: Iterable[tuple[str, ...]]) -> int:
        """What the rows of the subsets' unit tables cannot exceed."""
        return sum(int(min(self.groups.count, math.prod(self.domain[a].size + 1 for a in s) * len(self.groups.keys))) for s in subsets)

    def spaces(self, subsets: list[tuple[str, ...]]) -> Spaces:
        """The units of the subsets, kept in the executors."""
        if self.coded is None:
            numbers = self.df.sparkSession.createDataFrame([(g, k) for g, k in self.groups.keys.items()], f"_g {self.df.schema['g'].dataType.simpleString()}, gi int")
            rows = placed(self.df.join(F.broadcast(numbers), self.df["g"] == F.col("_g")), self.domain, {a: f"u_{a}" for a in self.domain})  # one row for a labelled group
            one = self.agg.single("val")
            self.coded = rows.select("gi", F.col("inf").cast("double").alias("inf"), *(one[p].cast("double").alias(f"s_{p}") for p in self.agg.parts), *(f"x_{a}" for a in self.domain)).persist()
        key = tuple(subsets)
        if key not in self.spread:
            self.jobs += 1
            self.spread[key] = Spaces(self.coded, self.groups, self.domain, list(subsets), self.bound(subsets))
        return self.spread[key]

    def close(self) -> None:
        for x in self.spread.values():
            x.close()
        if self.coded is not None:
            self.coded.unpersist()
        self.spread, self.coded = {}, None

    def tables(self, subsets: Iterable[tuple[str, ...]]) -> dict[tuple[str, ...], Units]:
        """The units of each subset; those not made yet come from one job."""
        subsets = [tuple(s) for s in subsets]
        new = [s for s in dict.fromkeys(subsets) if s not in self.kept]
        if new:
            self._make(new)
        return {s: self.kept[s] for s in subsets}

    def _make(self, subsets: list[tuple[str, ...]]) -> None:
        self.jobs += 1
        dims = sorted({a for s in subsets for a in s})
        keys = ["g", *(f"u_{a}" for a in dims)]
        sets = [["g", *(f"u_{a}" for a in s)] for s in subsets]
        states = [*self.agg.state("val", prefix="c_"), F.count("*").alias("rows"), F.max("inf").alias("top"), F.grouping_id().alias("gid")]
        got = self.df.groupingSets(sets, *keys).agg(*states).limit(MOST_UNITS + 1).toPandas()
        if len(got) > MOST_UNITS:
            raise ValueError(f"over {MOST_UNITS} units: use fewer attributes, fewer bins, or the tree")
        n = len(keys)
        for s in subsets:
            gid = sum(1 << (n - 1 - k) for k, x in enumerate(keys) if x != "g" and x[2:] not in s)
            self.kept[s] = self._units(s, got[got["gid"] == gid])

    def best_values(self, subsets: list[tuple[str, ...]], c: float, top: int) -> tuple[list[tuple[float, dict]], int]:
        """The best conjunctions of single values, one of each attribute of a subset, and how many there are: scored in the
        executors, a row for each unit. The driver gets the best ones."""
        self.jobs += 1
        dims = sorted({a for s in subsets for a in s})
        keys = ["g", *(f"u_{a}" for a in dims)]
        own = {s: sum(1 << (len(keys) - 1 - k) for k, x in enumerate(keys) if x != "g" and x[2:] not in s) for s in subsets}
        states = [*self.agg.state("val", prefix="c_"), F.count("*").alias("n"), F.grouping_id().alias("gid")]
        units = self.df.groupingSets([["g", *(f"u_{a}" for a in s)] for s in subsets], *keys).agg(*states)
        valued = lambda a: F.col(f"u_{a}").isNotNull() & (~F.isnan(f"u_{a}") if self.df.schema[f"u_{a}"].dataType.typeName() in {"float", "double"} else F.lit(True))
        for k, a in enumerate(dims, 1):  # a clause on NULL holds for no row
            units = units.where((F.col("gid").bitwiseAND(F.lit(1 << (len(keys) - 1 - k))) != 0) | valued(a))
        full = F.broadcast(group_states(self.df, self.agg).drop("rows"))
        inf = influence_column(F.col("before"), self.agg.formula(self.agg.removed("f_", "c_")), F.col("v"), F.col("n"), c)
        unit = F.struct("gid", *keys[1:]).alias("pred_id")
        per = units.join(full, "g").select(unit, "label", "n", inf.alias("inf"))
        scored = combined(per, self.groups.lam, int(self.groups.out.sum())).select("pred_id.*", "influence").persist()
        count = scored.count()
        order = [F.desc("influence"), F.desc(F.bit_count("gid")), "gid", *keys[1:]]
        got = scored.where("influence IS NOT NULL AND NOT isnan(influence)").orderBy(*order).limit(top).collect()
        scored.unpersist()
        of = {gid: s for s, gid in own.items()}
        return [(float(r["influence"]), {a: r[f"u_{a}"] for a in of[r["gid"]]}) for r in got], count

    def _units(self, s: tuple[str, ...], rows: pd.DataFrame) -> Units:
        G = len(self.groups.keys)
        code = np.stack([self.domain[a].codes(rows[f"u_{a}"].to_list()) for a in s], 1) if len(rows) else np.zeros((0, len(s)), np.int64)
        g = np.array([self.groups.keys[x] for x in rows["g"]], np.int64)
        codes, at = np.unique(code, axis=0, return_inverse=True)
        at = at.ravel()

        def spread(x):
            out = np.zeros((len(codes), G))
            out[at, g] = np.asarray(x, float)
            return out

        top = np.full((len(codes), G), -np.inf)
        top[at, g] = rows["top"].to_numpy(float)
        return Units(s, codes, {p: spread(rows[f"c_{p}"]) for p in self.agg.parts}, spread(rows["rows"]), top)


# --- exhaustive -------------------------------------------------------------------------------------------------------


def clause_masks(a: Attribute, max_values: int) -> np.ndarray:
    """Rows of units: every run of a ranged attribute, every set of up to max_values units of a discrete one; the first
    row holds for all, NULL (the last column) included, and stands for no clause."""
    n, out = a.size, []
    if a.ranged:
        for lo in range(n):
            for hi in range(lo, n):
                if hi - lo + 1 < n:
                    out.append((lo, hi + 1))
        m = np.zeros((len(out) + 1, n + 1))
        for k, (lo, hi) in enumerate(out, 1):
            m[k, lo:hi] = 1
    else:
        for k in range(1, min(max_values, n - 1) + 1):
            out += itertools.combinations(range(n), k)
        m = np.zeros((len(out) + 1, n + 1))
        for k, own in enumerate(out, 1):
            m[k, list(own)] = 1
    m[0] = 1
    return m


class _Dense:
    """All conjunctions over a few attributes from one dense table, a slab of them at a time: the clauses of all
    attributes but the last two are fixed in turn, those of the last two are summed by two matrix products."""

    def __init__(self, units: Units, domain: dict[str, Attribute], groups: Groups, max_values: int):
        self.dims, self.groups = units.dims, groups
        shape = tuple(domain[a].size + 1 for a in units.dims)
        self.masks = [clause_masks(domain[a], max_values) for a in units.dims]
        at = tuple(units.codes.T)
        self.tables = {}
        for p, x in {**units.state, "rows": units.rows}.items():
            t = np.zeros((*shape, x.shape[1]))
            t[at] = x
            self.tables[p] = np.moveaxis(t, -1, 0)  # group first

    @property
    def count(self) -> int:
        return math.prod(len(m) for m in self.masks) - 1

    def heads(self) -> int:
        return len(self.masks[0]) if len(self.masks) > 2 else 1

    def best(self, head: int, c: float, top: int) -> list[tuple[float, tuple[int, ...]]]:
        """(score, clause numbers) of the best conjunctions with clause `head` on the first attribute (if there are more
        than two attributes)."""
        lead = len(self.masks) - 2
        rest = [range(len(m)) for m in self.masks[1:lead]] if lead > 0 else []
        tables = self.tables
        if lead > 0:
            tables = {p: np.tensordot(t, self.masks[0][head], (1, 0)) for p, t in tables.items()}
        found: list[tuple[float, tuple[int, ...]]] = []
        bar = -np.inf
        for mid in itertools.product(*rest):
            now = tables
            for k, i in enumerate(mid, 1):
                now = {p: np.tensordot(t, self.masks[k][i], (1, 0)) for p, t in now.items()}
            last = self.masks[max(0, lead) :]
            gone = {}
            for p, t in now.items():
                x = np.tensordot(t, last[0], (1, 1))  # group, (unit,) clause
                gone[p] = np.moveaxis(np.tensordot(x, last[1], (1, 1)) if len(last) > 1 else x, 0, -1)
            n = gone.pop("rows")
            n = np.round(n)
            s = np.where(n.any(-1), self.groups.score(gone, n, c), -np.inf)  # a predicate without rows explains nothing
            flat = s.ravel()
            k = np.argpartition(-flat, min(top, len(flat) - 1))[: top + 1]
            for i in k[flat[k] >= bar].tolist():
                own = (*([head] if lead > 0 else []), *mid, *map(int, np.unravel_index(i, s.shape)))
                if any(own) and flat[i] > -np.inf:
                    found.append((float(flat[i]), own))
            found = sorted(found, key=lambda x: (-x[0], x[1]))[:top]
            if len(found) == top:
                bar = found[-1][0]
        return found

    def clause_masks(self, own: tuple[int, ...]) -> dict[str, np.ndarray]:
        return {a: self.masks[k][i][:-1] > 0 for k, (a, i) in enumerate(zip(self.dims, own, strict=True)) if i}


def exhaustive(lat: Lattice, c: float = 1.0, max_clauses: int | None = None, max_values: int = 3, top: int = 10, spark=None) -> Explained:
    """Every conjunction of at most one clause on each attribute. With all attributes in one dense table of a checked
    size, one table serves all; else each subset of max_clauses attributes has its own. Discrete attributes too large for
    sets there take single values, which the executors score. Beyond MOST_LOCAL predicates the executors share the work."""
    start, found, scored, complete = time.time(), [], 0, True
    dims, G = list(lat.domain), len(lat.groups.keys)
    dense = lambda s: math.prod(lat.domain[a].size + 1.0 for a in s) * G <= MOST_DENSE
    sets = lambda a: 1 if a.ranged else sum(math.comb(a.size, k) for k in range(1, max_values + 1))
    whole = (max_clauses is None or max_clauses >= len(dims)) and dense(dims) and all(sets(a) <= 5000 for a in lat.domain.values())
    if not whole and max_clauses is None:
        raise ValueError("too many units for one table of all attributes: give max_clauses")
    subsets = [tuple(dims)] if whole else [s for k in range(1, max_clauses + 1) for s in itertools.combinations(dims, k)]
    most_of = lambda s: max((m for m in range(1, max_values + 1) if math.prod(sum(math.comb(lat.domain[a].size, k) for k in range(1, m + 1)) if not lat.domain[a].ranged else lat.domain[a].size ** 2 / 2 for a in s) <= 5e8), default=0)
    discrete = lambda s: not any(lat.domain[a].ranged for a in s)
    # single values alone, or no table: the units are the predicates
    single = [] if whole else [s for s in subsets if not dense(s) or not most_of(s) or max_values == 1 and discrete(s)]
    if single:
        got, count = lat.best_values(single, c, top)
        scored += count
        complete &= max_values == 1 and all(map(discrete, single))
        found += [Found(predicate(lat.domain, {a: lat.domain[a].codes([x]) == np.arange(lat.domain[a].size) for a, x in own.items()}), sc) for sc, own in got]
        found = rank([f for f in found if f.pred.clauses], top)
    rest = [s for s in subsets if s not in set(single)]
    for s, units in lat.tables(rest).items():
        most = most_of(s)
        table = _Dense(units, lat.domain, lat.groups, most)
        complete &= most == max_values or all(lat.domain[a].ranged for a in s)
        scored += table.count
        if spark is not None and table.count > MOST_LOCAL and table.heads() > 1:
            got = _spread(spark, table, c, top)
        else:
            got = [x for h in range(table.heads()) for x in table.best(h, c, top)]
        found += [Found(predicate(lat.domain, table.clause_masks(own)), sc) for sc, own in got]
        found = rank([f for f in found if f.pred.clauses], top)
    return Explained(found, {"scored": scored, "complete": complete, "jobs": lat.jobs, "seconds": time.time() - start})


def improved(lat: Lattice, c: float, best: Found | None, top: int = 1) -> tuple[list[Found], int]:
    """Boxes over all attributes (ranged ones, few of them) that beat best, and the slabs scored. Slabs fix the clause of
    the first of three attributes; one whose bound stays below the best so far is left out. The bound holds for sums and
    counts of any sign with v = +1 and c up to 1: positive units alone, or rows of the largest influence."""
    dims, groups = tuple(lat.domain), lat.groups
    units = lat.tables([dims])[dims]
    real = (units.codes < [lat.domain[a].size for a in dims]).all(1)
    table, bar, found, seen = _Dense(units, lat.domain, groups, 1), best.influence if best else -math.inf, [], 0
    bounded = c <= 1 and lat.agg.name in {"sum", "count"} and bool((groups.v[groups.out] > 0).all())
    part = lat.agg.parts[-1]
    for head in range(table.heads()):
        if bounded and head:
            own = units.take(np.flatnonzero(real & (table.masks[0][head][units.codes[:, 0]] > 0)))
            if not len(own.rows) or groups.bound({**{p: x.sum(0) for p, x in own.state.items()}, part: np.maximum(own.state[part], 0).sum(0)}, own.top.max(0), c) < bar:
                continue
        seen += 1
        for score, clauses in table.best(head, c, top):
            if score > bar:
                found.append(Found(predicate(lat.domain, table.clause_masks(clauses)), score))
                bar = max(bar, score) if top == 1 else bar
    return rank([f for f in found if f.pred.clauses], top), seen


def _spread(spark, table: _Dense, c: float, top: int) -> list[tuple[float, tuple[int, ...]]]:
    """The slabs dealt to the executors; each sends its best."""

    def run(batches):
        for b in batches:
            rows = [(s, list(own)) for h in b["head"] for s, own in table.best(int(h), c, top)]
            yield pd.DataFrame({"score": [r[0] for r in rows], "own": [r[1] for r in rows]})

    heads = spark.createDataFrame([(h,) for h in range(table.heads())], "head int").repartition(min(table.heads(), 4 * spark.sparkContext.defaultParallelism))
    got = heads.mapInPandas(run, "score double, own array<int>").orderBy(F.desc("score"), "own").limit(top).collect()
    return [(r["score"], tuple(r["own"])) for r in got]


def anytime(lat: Lattice, c: float = 1.0, budget_s: float = 2400, log_every_s: float = 10, max_predicates: int | None = None, max_values: int = 3, max_clauses: int | None = None) -> Explained:
    """The exhaustive search by increasing complexity until the budget ends: by the largest set of discrete values, then
    by the number of clauses. The best so far is traced when it changes and at every log interval; metrics tell whether
    the search came to its end."""
    start = logged = time.time()
    best, trace, done = Found(Predicate(), -math.inf), [], 0
    dims = list(lat.domain)
    widest = min(max_values, max((a.size - 1 for a in lat.domain.values() if not a.ranged), default=1))
    for size in range(1, max(1, widest) + 1):
        for k in range(1, min(len(dims), max_clauses or len(dims)) + 1):
            for s in itertools.combinations(dims, k):
                if size > 1 and all(lat.domain[a].ranged for a in s):
                    continue
                if math.prod(lat.domain[a].size + 1.0 for a in s) * len(lat.groups.keys) > MOST_DENSE:
                    raise ValueError(f"the table of {s} is too large for the anytime search")
                table = _Dense(lat.tables([s])[s], lat.domain, lat.groups, size)
                each = math.prod(len(m) - 1 for m in table.masks[1:]) if table.heads() > 1 else math.prod(len(m) - 1 for m in table.masks)
                for h in range(table.heads()):
                    got = table.best(h, c, 1)
                    done += each
                    now = time.time()
                    if got and got[0][0] > best.influence:
                        best = Found(predicate(lat.domain, table.clause_masks(got[0][1])), got[0][0])
                        trace.append((now - start, best.pred.to_sql(), best.influence))
                    elif now - logged >= log_every_s:
                        trace.append((now - start, best.pred.to_sql(), best.influence))
                        logged = now
                    if now - start > budget_s or (max_predicates and done >= max_predicates):
                        return Explained([best], {"scored": done, "complete": False, "seconds": now - start}, trace)
    return Explained([best], {"scored": done, "complete": True, "seconds": time.time() - start}, trace)


# --- bottom-up --------------------------------------------------------------------------------------------------------


def grow_box(units: Units, groups: Groups, domain: dict[str, Attribute], seed: int, c: float) -> tuple[dict[str, np.ndarray], float]:
    """One unit, expanded by the best step while the influence rises. A step adds to one attribute a value (discrete) or
    the next occupied unit on either side (ranged), and with it the slab of units that the box then holds."""
    masks = {a: np.arange(domain[a].size) == units.codes[seed, j] for j, a in enumerate(units.dims)}
    parts = {**units.state, "rows": units.rows}
    now = {p: x[seed].copy() for p, x in parts.items()}
    score = float(groups.score({p: now[p] for p in groups.agg.parts}, now["rows"], c))
    inside = {a: masks[a][units.codes[:, j]] for j, a in enumerate(units.dims)}
    while True:
        best = (score, None, None, None)
        for j, a in enumerate(units.dims):
            others = [inside[b] for b in units.dims if b != a]
            at = np.flatnonzero(np.logical_and.reduce(others) & ~inside[a]) if others else np.flatnonzero(~inside[a])
            if not len(at):
                continue
            values, where = np.unique(units.codes[at, j], return_inverse=True)
            if domain[a].ranged:
                run = np.flatnonzero(masks[a])
                keep = [v for v in (values[values < run[0]][-1:], values[values > run[-1]][:1]) if len(v)]
                pick = np.isin(values[where], np.concatenate(keep)) if keep else np.zeros(len(where), bool)
                at = at[pick]
                if not len(at):
                    continue
                values, where = np.unique(units.codes[at, j], return_inverse=True)
            slab = {p: np.zeros((len(values), x.shape[1])) for p, x in parts.items()}
            for p, x in parts.items():
                np.add.at(slab[p], where.ravel(), x[at])
            s = groups.score({p: now[p] + slab[p] for p in groups.agg.parts}, now["rows"] + slab["rows"], c)
            k = int(np.argmax(s))
            if s[k] > best[0]:
                best = (float(s[k]), a, int(values[k]), {p: slab[p][k] for p in parts})
        if best[1] is None:
            return masks, score
        score, a, value, more = best
        j = units.dims.index(a)
        if domain[a].ranged:
            run = np.flatnonzero(masks[a])
            masks[a][min(run[0], value) : max(run[-1], value) + 1] = True
        else:
            masks[a][value] = True
        inside[a] = masks[a][units.codes[:, j]]
        now = {p: now[p] + more[p] for p in parts}


def bottom_up(lat: Lattice, c: float = 1.0, prune: str = "safe", top: int = 10, max_clauses: int | None = None, quartile: float = 0.75, seeds: int = 200, check: bool = True) -> Explained:
    """Level by level: units of one attribute, their intersections that have all their faces, and so on; the units of a
    level are merged, and the search ends when a level brings nothing better than the one before.

    prune: 'printed' drops units whose influence on the outliers alone is below the best one's, then those without a row
    of more influence than that, and goes on with units inside merged predicates that beat the best; 'safe' drops whole
    subspaces by a bound that no merged predicate can pass (non-negative additive changes only, else nothing is dropped);
    'off' drops none. seeds: units of a level that are expanded, the best ones of its subspaces' top quartiles. check: refuse an aggregate whose own check fails on the rows for the printed pruning."""
    if prune not in {"printed", "safe", "off"}:
        raise ValueError(prune)
    start, groups, domain = time.time(), lat.groups, lat.domain
    additive = lat.agg.name in {"sum", "count"} and bool((groups.v[groups.out] > 0).all())
    holds = lat.agg.check(lat.df) if prune != "off" else False
    if prune == "printed" and check and not holds:
        raise ValueError(f"{lat.agg.name} is not anti-monotone on these rows: use the tree, or check=False")
    subsets = [(a,) for a in domain]
    best, found = -math.inf, []
    made = cut = merged = 0
    live: dict[tuple[str, ...], Units] = {}
    spread, most = False, MOST_HELD if any(a.size > MOST_WIDE for a in domain.values()) else MOST_UNITS
    for depth in range(1, min(len(domain), max_clauses or len(domain)) + 1):
        spread = prune != "printed" and (spread or lat.bound(subsets) > most)
        if spread:
            own = lat.spaces(subsets)
            bounded = depth > 1 and prune == "safe" and additive and holds
            keep = [k for k in range(len(subsets)) if own.rows[k] and not (bounded and groups.bound({p: x[k] for p, x in own.state.items()}, own.top[k], c) < best)]
            starts, units = own.best(c, keep, seeds, quartile)
            made += int(units.sum())
            cut += int(units.sum() - units[keep].sum())
            boxes = own.grown(starts, c)
            merged += len(boxes)
            found = rank([*found, *(f for f in (Found(predicate(domain, m), x) for _, x, m in boxes) if f.pred.clauses)], 4 * top)
            if not any(x > best for _, x, _ in boxes):
                break
            best = max(x for _, x, _ in boxes)
            subsets = _next([subsets[k] for k in keep])
            live = {}
            if not subsets:
                break
            continue
        level: dict[tuple[str, ...], Units] = {}
        for s, units in lat.tables(subsets).items():
            real = (units.codes < [domain[a].size for a in s]).all(1)  # a clause on NULL holds for no row
            for drop in range(len(s)) if depth > 1 else ():  # every face is a unit kept before
                face = live.get(s[:drop] + s[drop + 1 :])
                real &= _among(np.delete(units.codes, drop, 1), face.codes) if face is not None else False
            made += int(real.sum())
            units = units.take(np.flatnonzero(real))
            if depth > 1 and prune == "printed":
                own = groups.score(units.state, units.rows, c, holdouts=False)
                loud = np.where(groups.out, units.top, -np.inf).max(1, initial=-np.inf)
                ok = (own >= best) & (loud >= best)
                cut += int((~ok).sum())
                units = units.take(np.flatnonzero(ok))
            elif depth > 1 and prune == "safe" and additive and holds and len(units.rows):
                if groups.bound({p: x.sum(0) for p, x in units.state.items()}, units.top.max(0), c) < best:
                    cut += len(units.rows)
                    continue
            if len(units.rows):
                level[s] = units
        better: list[tuple[tuple[str, ...], dict[str, np.ndarray], float]] = []
        starts: list[tuple[float, tuple[str, ...], int]] = []
        for s, units in level.items():
            sc = groups.score(units.state, units.rows, c)
            if (sc > -np.inf).any():
                bar = np.quantile(sc[sc > -np.inf], quartile)
                starts += [(float(sc[k]), s, k) for k in np.argsort(-sc, kind="stable")[:seeds].tolist() if sc[k] >= bar]
        done: dict[tuple[str, ...], list[tuple[dict[str, np.ndarray], float]]] = {}
        for x, s, k in sorted(starts, key=lambda y: -y[0])[:seeds]:
            units, own = level[s], done.setdefault(s, [])
            if any(y >= x and all(m[a][units.codes[k, j]] for j, a in enumerate(s)) for m, y in own):
                continue  # a box grown before holds it
            own.append(grow_box(units, groups, domain, k, c))
            merged += 1
        for s, own in done.items():
            for masks, x in own:
                found.append(Found(predicate(domain, masks), x))
                if x > best:
                    better.append((s, masks, x))
        found = rank([f for f in found if f.pred.clauses], 4 * top)
        if not better:
            break
        best = max(x for _, _, x in better)
        if prune == "printed":
            inside = {s: np.zeros(len(u.rows), bool) for s, u in level.items()}
            for s, masks, _ in better:
                inside[s] |= np.logical_and.reduce([masks[a][level[s].codes[:, j]] for j, a in enumerate(s)])
            level = {s: u.take(np.flatnonzero(inside[s])) for s, u in level.items() if inside[s].any()}
        live = level
        subsets = _next(list(live))
        if not subsets:
            break
    return Explained(rank(found, top), {"units": made, "pruned": cut, "merges": merged, "jobs": lat.jobs, "depth": depth, "seconds": time.time() - start})


def _next(subsets: list[tuple[str, ...]]) -> list[tuple[str, ...]]:
    """Subsets of one attribute more, all of whose faces are there."""
    have = {frozenset(s) for s in subsets}
    order = {a: k for k, a in enumerate(dict.fromkeys(a for s in subsets for a in s))}
    out = {frozenset(s) | {a} for s in subsets for a in order if a not in s}
    return sorted((tuple(sorted(s, key=order.__getitem__)) for s in out if all(s - {a} in have for a in s)), key=lambda s: [order[a] for a in s])


def _among(codes: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Which rows are rows of known?"""
    if not len(known) or not len(codes):
        return np.zeros(len(codes), bool)
    both, at = np.unique(np.concatenate([known, codes]), axis=0, return_inverse=True)
    there = np.zeros(len(both), bool)
    there[at.ravel()[: len(known)]] = True
    return there[at.ravel()[len(known) :]]


def dense_subspaces(df: DataFrame, domain: dict[str, Attribute], least: int, max_clauses: int | None = None) -> list[tuple[tuple[str, ...], Predicate, int]]:
    """The classic search for dense subspaces: units with `least` rows or more, those of k attributes made from units of
    k - 1 that differ in one, adjacent ones of a subspace merged. (attributes, predicate, rows of its dense units), largest subspaces first."""
    df = with_units(df, domain)
    subsets, live, out, depth = [(a,) for a in domain], {}, [], 0
    while subsets and depth < (max_clauses or len(domain)):
        depth += 1
        dims = sorted({a for s in subsets for a in s})
        keys = [f"u_{a}" for a in dims]
        got = df.groupingSets([[f"u_{a}" for a in s] for s in subsets], *keys).agg(F.count("*").alias("n"), F.grouping_id().alias("gid")).where(F.col("n") >= least).limit(MOST_UNITS + 1).toPandas()
        if len(got) > MOST_UNITS:
            raise ValueError(f"over {MOST_UNITS} dense units: raise the least count")
        level = {}
        for s in subsets:
            gid = sum(1 << (len(keys) - 1 - k) for k, x in enumerate(keys) if x[2:] not in s)
            rows = got[got["gid"] == gid]
            if rows.empty:
                continue
            codes = np.stack([domain[a].codes(rows[f"u_{a}"].to_list()) for a in s], 1)
            ok = (codes < [domain[a].size for a in s]).all(1)
            for drop in range(len(s)) if depth > 1 else ():
                face = live.get(s[:drop] + s[drop + 1 :])
                ok &= _among(np.delete(codes, drop, 1), face[0]) if face else False
            if ok.any():
                level[s] = (codes[ok], rows["n"].to_numpy()[ok])
        for s, (codes, n) in level.items():
            out += [(s, predicate(domain, m), k) for m, k in _connected(s, codes, n, domain)]
        live, subsets = level, _next(list(level))
    return sorted(out, key=lambda x: (-len(x[0]), -x[2], x[1].to_sql()))


def _connected(s, codes: np.ndarray, n: np.ndarray, domain: dict[str, Attribute]):
    """Bounding boxes of the units that hang together: neighbours differ by one step in one attribute."""
    place = {tuple(c): k for k, c in enumerate(codes.tolist())}
    root = list(range(len(codes)))

    def find(k):
        while root[k] != k:
            root[k] = root[root[k]]
            k = root[k]
        return k

    for c, k in place.items():
        for j, a in enumerate(s):
            if domain[a].ranged and (o := place.get((*c[:j], c[j] + 1, *c[j + 1 :]))) is not None:
                root[find(o)] = find(k)
    for r in {find(k) for k in range(len(codes))}:
        own = [k for k in range(len(codes)) if find(k) == r]
        masks = {}
        for j, a in enumerate(s):
            m = np.zeros(domain[a].size, bool)
            m[codes[own, j].min() : codes[own, j].max() + 1] = True
            masks[a] = m
        yield masks, int(n[own].sum())
