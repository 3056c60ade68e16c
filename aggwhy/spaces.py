"""Units of many subspaces kept in the executors: scored there, and merged there, a subspace at a time.

The rows are coded (places of values) and summed to units of all subspaces before they are exchanged; the driver gets the
best units and the boxes grown from them. The answers are those of the tables that lattice holds on the driver."""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .attrs import Attribute

ROWS = 200_000  # rows that a task sums up at once
UNITS = 300_000  # units and groups of a task that scores them
ALIKE = 500  # values of an attribute beyond which those that change the groups alike are tried once
WIDE = 10_000  # scores of single groups that a step makes anew for all values
FIRST = 64  # values whose penalty is worked out first
STARTS, SHARES = 8, 16  # starts of a task that grows boxes, and tasks of a subspace at most


def placed(rows: DataFrame, domain: dict[str, Attribute], units: dict[str, str]) -> DataFrame:
    """rows with x_<attribute>: the number of the unit in the column units[attribute], -1 without one."""
    spark = rows.sparkSession
    for a, attr in domain.items():
        col = units[a]
        if attr.kind == "continuous":
            rows = rows.withColumn(f"x_{a}", F.coalesce(F.col(f"`{col}`"), F.lit(-1)))
            continue
        kind = rows.schema[col].dataType.simpleString()
        place = spark.createDataFrame(pd.DataFrame({"_v": pd.Series(list(attr.values), dtype=object), "_k": np.arange(attr.size, dtype=np.int32)}), f"_v {kind}, _k int")
        rows = rows.join(F.broadcast(place), rows[col] == F.col("_v"), "left").withColumn(f"x_{a}", F.coalesce("_k", F.lit(-1))).drop("_v", "_k")
    return rows


def sparse_scores(groups, g: np.ndarray, n: np.ndarray, state: dict[str, np.ndarray], first: np.ndarray, c: float) -> np.ndarray:
    """Influence from what is removed, a row for each predicate and group that loses rows; first: where predicates begin."""
    with np.errstate(all="ignore"):
        inf = (groups.before[g] - groups.agg.number({p: groups.full[p][g] - x for p, x in state.items()})) * groups.v[g] / n**c
        out = groups.out[g]
        one = groups.lam * np.add.reduceat(np.where(out, inf, 0.0), first) / groups.out.sum()
        one = one - (1 - groups.lam) * np.maximum.reduceat(np.where(out, 0.0, np.abs(inf)), first)
    return np.where(np.logical_or.reduceat(np.isnan(inf), first), -np.inf, one)


class Packing:
    """Codes of a subset's attributes packed into words of 62 bits, ordered as the codes are."""

    def __init__(self, sizes: Sequence[int]):
        self.words: list[list[int]] = [[]]
        self.sizes, room = list(sizes), 1
        for j, size in enumerate(sizes):
            if self.words[-1] and room * size >= 1 << 62:
                self.words.append([])
                room = 1
            self.words[-1].append(j)
            room *= size

    def pack(self, codes: np.ndarray, count: int) -> list[np.ndarray]:
        out = []
        for w in self.words:
            k = np.zeros(len(codes), np.int64)
            for j in w:
                k = k * self.sizes[j] + codes[:, j]
            out.append(k)
        return out + [np.zeros(len(codes), np.int64)] * (count - len(out))

    def unpack(self, keys: Sequence[np.ndarray]) -> np.ndarray:
        out = np.zeros((len(keys[0]), len(self.sizes)), np.int64)
        for w, k in zip(self.words, keys, strict=False):
            for j in reversed(w):
                k, out[:, j] = np.divmod(k, self.sizes[j])
        return out


def _sorted(keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """An order by keys, the first most important, and where in it a new key begins."""
    order = np.lexsort(keys[::-1])
    new = np.ones(len(order), bool)
    if len(order):
        new[1:] = np.logical_or.reduce([k[order][1:] != k[order][:-1] for k in keys])
    return order, np.flatnonzero(new)


class Spaces:
    """Units of the subsets of a level, a row for each unit and group: sid (place of the subset), k0.. (packed codes), g
    (number of the group), n, states, top (largest influence of a row). Units with NULL are left out."""

    def __init__(self, rows: DataFrame, groups, domain: dict[str, Attribute], subsets: list[tuple[str, ...]], bound: int):
        self.groups, self.domain, self.subsets = groups, domain, subsets
        self.packs = [Packing([domain[a].size for a in s]) for s in subsets]
        self.width = max(len(p.words) for p in self.packs)
        parts, packs, width = groups.agg.parts, self.packs, self.width
        names = list(domain)
        at = [[names.index(a) for a in s] for s in subsets]
        keys = [f"k{w}" for w in range(width)]
        states = [f"c_{p}" for p in parts]
        schema = ", ".join(["sid int", *(f"{k} long" for k in keys), "g int", "n double", *(f"{x} double" for x in states), "top double"])

        def flush(held):
            t = pa.Table.from_batches(held)
            x = np.stack([t[f"x_{a}"].to_numpy() for a in names], 1).astype(np.int64)
            g, inf = t["gi"].to_numpy(), t["inf"].to_numpy().astype(float)
            one = {p: t[f"s_{p}"].to_numpy().astype(float) for p in parts}
            for sid, own in enumerate(at):
                codes = x[:, own]
                ok = np.flatnonzero((codes >= 0).all(1))
                if not len(ok):
                    continue
                k = packs[sid].pack(codes[ok], width)
                order, first = _sorted([*k, g[ok]])
                sums = lambda y: np.add.reduceat(y[ok][order], first)  # noqa: B023, E731
                n = np.diff(np.append(first, len(order))).astype(float)
                cols = [np.full(len(first), sid, np.int32), *(y[order][first] for y in k), g[ok][order][first].astype(np.int32), n, *(sums(one[p]) for p in parts), np.fmax.reduceat(inf[ok][order], first)]
                yield pa.RecordBatch.from_arrays([pa.array(y) for y in cols], names=["sid", *keys, "g", "n", *states, "top"])

        def run(batches):
            held, count = [], 0
            for b in batches:
                held.append(b)
                count += b.num_rows
                if count >= ROWS:
                    yield from flush(held)
                    held, count = [], 0
            if count:
                yield from flush(held)

        tasks = max(rows.sparkSession.sparkContext.defaultParallelism, math.ceil(bound / UNITS))
        some = rows.mapInArrow(run, schema).repartition(tasks, "sid", *keys)
        self.units = some.groupBy("sid", *keys, "g").agg(F.sum("n").alias("n"), *(F.sum(x).alias(x) for x in states), F.max("top").alias("top")).persist()
        whole = self.units.groupBy("sid", "g").agg(*(F.sum(x).alias(x) for x in states), F.max("top").alias("top"), F.count("*").alias("rows")).toPandas()  # a row for each subset and labelled group
        self.state = {p: np.zeros((len(subsets), len(groups.keys))) for p in parts}
        self.top = np.full((len(subsets), len(groups.keys)), -np.inf)
        place = whole["sid"].to_numpy(np.int64), whole["g"].to_numpy(np.int64)
        for p in parts:
            self.state[p][place] = whole[f"c_{p}"].to_numpy(float)
        self.top[place] = whole["top"].to_numpy(float)
        self.rows = np.bincount(place[0], whole["rows"].to_numpy(float), len(subsets))

    def best(self, c: float, live: list[int], top: int, quartile: float) -> tuple[list[tuple[float, int, tuple[int, ...]]], np.ndarray]:
        """The best `top` units of the live subsets, (score, subset, codes), that pass the quantile of their own subset; and
        the units of each subset, live or not. Subsets with few units send all of them, so that their quantile is known; in
        a larger one the best `top` units are above it anyway."""
        groups, parts, width, packs = self.groups, self.groups.agg.parts, self.width, self.packs
        sure = math.ceil((top + 1) / (1 - quartile)) + 2 if quartile < 1 else math.inf
        keys = [f"k{w}" for w in range(width)]
        few = {k for k in live if self.rows[k] <= sure}
        while True:
            whole = np.array(sorted(few), np.int32)

            def run(batches, whole=whole):
                held = list(batches)
                if not sum(b.num_rows for b in held):
                    return
                t = pa.Table.from_batches(held)
                sid, g = t["sid"].to_numpy(), t["g"].to_numpy()
                k = [t[x].to_numpy() for x in keys]
                order, first = _sorted([sid, *k])
                sc = sparse_scores(groups, g[order], t["n"].to_numpy()[order], {p: t[f"c_{p}"].to_numpy()[order] for p in parts}, first, c)
                sid, k = sid[order][first], [x[order][first] for x in k]
                fine = (sc > -np.inf) & np.isin(sid, live)
                ids, count = np.unique(sid, return_counts=True)
                ended = [int(fine[sid == i].sum()) for i in ids]
                send = fine & np.isin(sid, whole)
                rest = np.flatnonzero(fine & ~send)
                rest = rest[np.lexsort((*(x[rest] for x in k[::-1]), sid[rest], -sc[rest]))[:top]]
                send = np.concatenate([np.flatnonzero(send), rest])
                none = np.zeros(len(ids), np.int64)
                cols = [np.concatenate([ids, sid[send]]), np.concatenate([none, sc[send]]).astype(float), np.concatenate([count, np.zeros(len(send), np.int64)]), np.concatenate([ended, np.zeros(len(send))]).astype(np.int64), *(np.concatenate([none, x[send]]) for x in k)]
                yield pa.RecordBatch.from_arrays([pa.array(y) for y in cols], names=["sid", "score", "units", "fine", *keys])

            schema = ", ".join(["sid int", "score double", "units long", "fine long", *(f"{x} long" for x in keys)])
            got = self.units.mapInArrow(run, schema).toPandas()  # at most `top` rows of a task, and those of few
            units, fine = (np.bincount(got["sid"], got[x], len(self.subsets)).astype(np.int64) for x in ("units", "fine"))
            more = {k for k in live if k not in few and fine[k] <= sure}
            if not more:
                break
            few |= more
        got = got[got["units"] == 0].sort_values(["score", "sid", *keys], ascending=[False, True, *[True] * width])
        bars = {k: np.quantile(own["score"], quartile) for k, own in got[got["sid"].isin(list(few))].groupby("sid")}
        got = got[got["score"] >= got["sid"].map(bars).fillna(-np.inf)].groupby("sid").head(top).head(top)
        codes = [tuple(packs[s].unpack([np.array([x]) for x in k])[0].tolist()) for s, *k in got[["sid", *keys]].itertuples(index=False)]
        return [(float(x), int(s), k) for x, s, k in zip(got["score"], got["sid"], codes, strict=True)], units

    def grown(self, starts: list[tuple[float, int, tuple[int, ...]]], c: float) -> list[tuple[int, float, dict[str, np.ndarray]]]:
        """(subset, score, masks) of the boxes grown from the starts, best ones first; a start in a box of its subset that
        is as good is not expanded. A task grows some starts of one subspace; those that only a box of no account kept from
        growing follow in a further job."""
        own: dict[int, list] = {}
        for x, sid, codes in starts:
            own.setdefault(sid, []).append((x, codes))
        holds = lambda box, x, codes: box[0] >= x and all(np.isin(k, m) for m, k in zip(box[1], codes, strict=True))
        made: dict[tuple[int, int], tuple[float, list[np.ndarray]]] = {}
        todo, kept = {sid: [0] for sid in own}, {}  # the best start's box often holds the others
        while todo:
            made |= self._grow(own, todo, c)
            todo, kept = {}, {sid: [] for sid in own}
            for sid, seeds in own.items():
                for k, (x, codes) in enumerate(seeds):
                    if not any(holds(b, x, codes) for b in kept[sid]):
                        if (sid, k) not in made:
                            todo[sid] = [i for i in range(k, len(seeds)) if (sid, i) not in made and not any(holds(b, *seeds[i]) for b in kept[sid])]
                            break
                        kept[sid].append(made[sid, k])
        out = []
        for sid, boxes in kept.items():
            for y, box in boxes:
                masks = {a: np.zeros(self.domain[a].size, bool) for a in self.subsets[sid]}
                for m, at in zip(masks.values(), box, strict=True):
                    m[at] = True
                out.append((sid, y, masks))
        return out

    def _grow(self, own: dict[int, list], todo: dict[int, list[int]], c: float) -> dict[tuple[int, int], tuple[float, list[np.ndarray]]]:
        """Boxes of the starts by (subset, place among its starts), but for those that a box of the same task holds."""
        groups, domain, subsets, packs = self.groups, self.domain, self.subsets, self.packs
        parts, keys = groups.agg.parts, [f"k{w}" for w in range(self.width)]
        shares = {sid: min(SHARES, math.ceil(len(x) / STARTS)) for sid, x in todo.items()}
        tasks = [(sid, k) for sid, n in shares.items() for k in range(n)]

        def run(batches):
            held = [b.to_pandas() for b in batches if b.num_rows]
            if not held:
                return
            for task, rows in pd.concat(held).sort_values(["task", *keys, "g"]).groupby("task"):
                sid, part = tasks[task]
                s = subsets[sid]
                codes = packs[sid].unpack([rows[k].to_numpy() for k in keys])
                space = Space(codes, rows["g"].to_numpy(np.int64), {"rows": rows["n"].to_numpy(), **{p: rows[f"c_{p}"].to_numpy() for p in parts}}, groups, [domain[a].ranged for a in s], [domain[a].size for a in s])
                boxes: list[tuple[int, float, list[np.ndarray]]] = []
                for k in todo[sid][part :: shares[sid]]:
                    x, start = own[sid][k]
                    if not any(y >= x and all(m[i] for m, i in zip(ms, start, strict=True)) for _, y, ms in boxes):
                        ms, y = space.grow(start, c)
                        boxes.append((k, y, ms))
                yield pa.RecordBatch.from_pydict({"sid": pa.array([sid] * len(boxes), pa.int32()), "at": pa.array([b[0] for b in boxes], pa.int32()), "score": [b[1] for b in boxes], "box": pa.array([[np.flatnonzero(m).tolist() for m in b[2]] for b in boxes], pa.list_(pa.list_(pa.int32())))})

        deal = self.units.sparkSession.createDataFrame([(sid, task) for task, (sid, _) in enumerate(tasks)], "sid int, task int")
        some = self.units.join(F.broadcast(deal), "sid").drop("top", "sid").repartition(2 * len(tasks), "task")  # a row for each task
        got = some.mapInArrow(run, "sid int, at int, score double, box array<array<int>>").collect()
        return {(r["sid"], r["at"]): (r["score"], [np.array(x) for x in r["box"]]) for r in got}

    def close(self) -> None:
        self.units.unpersist()


class Space:
    """The units of one subspace, a row for each unit and group, and boxes grown in it. What a box gains by a value (its
    slab) is kept from step to step: a row enters each slab once, and a step changes the scores of the groups that it
    touches."""

    def __init__(self, codes: np.ndarray, g: np.ndarray, parts: dict[str, np.ndarray], groups, ranged: list[bool], sizes: list[int]):
        self.codes, self.g, self.parts, self.groups, self.ranged, self.sizes = codes, g, parts, groups, ranged, sizes
        self.G = len(groups.before)
        self.slots, self.slot, self.order, self.ordered = [], [], [], []
        for j in range(codes.shape[1]):  # a slot of a slab is a value and a group
            slots, at = np.unique(codes[:, j] * self.G + g, return_inverse=True)
            self.slots.append(slots)
            self.slot.append(at.ravel())
            self.order.append(np.argsort(codes[:, j], kind="stable"))
            self.ordered.append(codes[self.order[-1], j])

    def score(self, now: dict[str, np.ndarray], c: float) -> np.ndarray:
        return self.groups.score({p: now[p] for p in self.groups.agg.parts}, now["rows"], c)

    def influence(self, g: np.ndarray, now: dict[str, np.ndarray], c: float) -> np.ndarray:
        """Of single groups, with these states removed; 0 without a row."""
        s = self.groups
        with np.errstate(all="ignore"):
            delta = (s.before[g] - s.agg.number({p: s.full[p][g] - now[p] for p in s.agg.parts})) * s.v[g]
            return np.where(now["rows"] > 0, delta / np.maximum(now["rows"], 1) ** c, 0.0)

    def grow(self, seed: Sequence[int], c: float) -> tuple[list[np.ndarray], float]:
        """As lattice.grow_box: the best step while the influence rises."""
        d = range(self.codes.shape[1])
        masks = [np.arange(self.sizes[j]) == seed[j] for j in d]
        outside = np.stack([self.codes[:, j] != seed[j] for j in d], 1)
        left = outside.sum(1)
        slabs = [{p: np.zeros(len(self.slots[j])) for p in self.parts} for j in d]
        steps: list[_Steps | None] = [None for _ in d]

        def enter(rows):  # rows outside by one attribute alone join its slab
            for j in d:
                own = rows[outside[rows, j]]
                if len(own):
                    for p, x in self.parts.items():
                        np.add.at(slabs[j][p], self.slot[j][own], x[own])
                    steps[j] = None

        enter(np.flatnonzero(left == 1))
        start = np.flatnonzero(left == 0)
        now = {p: np.bincount(self.g[start], x[start], self.G) for p, x in self.parts.items()}
        score = float(self.score(now, c))
        while True:
            old = self.influence(np.arange(self.G), now, c)
            best = (score, None, None, None)
            for j in d:
                if steps[j] is None:
                    steps[j] = _Steps(self, j, slabs[j], c)
                got = steps[j].best(masks[j], now, old)
                if got is not None and got[0] > best[0]:
                    best = (got[0], j, got[1], got[2])
            if best[1] is None:
                return masks, score
            score, j, value, now = best
            run = np.flatnonzero(masks[j])
            new = np.arange(min(run[0], value), max(run[-1], value) + 1) if self.ranged[j] else np.array([value])
            new = new[~masks[j][new]]
            masks[j][new] = True
            a, b = np.searchsorted(self.slots[j], [value * self.G, (value + 1) * self.G])
            touched = self.slots[j][a:b][slabs[j]["rows"][a:b] > 0] % self.G
            for x in slabs[j].values():
                x[a:b] = 0
            steps[j].drop(value)
            for x in steps:
                x.stale[touched] = True
            ends = np.searchsorted(self.ordered[j], new), np.searchsorted(self.ordered[j], new, "right")
            rows = np.concatenate([self.order[j][x:y] for x, y in zip(*ends, strict=True)])
            outside[rows, j] = False
            left[rows] -= 1
            enter(rows[left[rows] == 1])


class _Steps:
    """The values that may be added to one attribute of a box. Where each changes few of the groups, the outliers' gains are
    kept, and made again for the groups that a step has changed; the penalty is worked out only for values that no bound
    keeps from being the best one."""

    def __init__(self, space: Space, j: int, slab: dict[str, np.ndarray], c: float):
        at = np.flatnonzero(slab["rows"])
        self.space, self.c, self.ranged = space, c, space.ranged[j]
        value, g = np.divmod(space.slots[j][at], space.G)
        more = {p: x[at] for p, x in slab.items()}
        first = np.flatnonzero(np.append(True, value[1:] != value[:-1])) if len(at) else at
        self.value, count = value[first], np.append(first[1:], len(at)) - first
        # values that change the groups alike are one kind, tried once: the first of its values that is not yet in the box
        some, self.kind = (_alike(first, count, g, more) if len(first) > ALIKE and not self.ranged else (np.arange(len(first)),) * 2)
        at = np.arange(count[some].sum()) + np.repeat(first[some] - (np.cumsum(count[some]) - count[some]), count[some])
        self.g, self.more = g[at], {p: x[at] for p, x in more.items()}
        self.ends = np.cumsum(count[some])
        self.first = self.ends - count[some]
        self.which = np.repeat(np.arange(len(some)), count[some])
        self.members = np.argsort(self.kind, kind="stable")
        self.past = np.cumsum(np.bincount(self.kind, minlength=len(some)))
        self.at = self.past - np.bincount(self.kind, minlength=len(some))
        self.open = np.ones(len(some), bool)
        self.wide = len(self.first) * space.G <= min(4 * len(at) + 1000, WIDE)
        self.stale = np.ones(space.G, bool)
        if not self.wide:
            out = space.groups.out[self.g]
            self.loud, self.calm = _Slots(np.flatnonzero(out), self, len(self.first)), _Slots(np.flatnonzero(~out), self, len(self.first))
            self.gain, self.total = np.zeros(len(self.loud.at)), np.zeros(len(self.first))
            self.of = {}
            for own in (self.loud, self.calm):
                order = np.argsort(own.g, kind="stable")
                groups, starts = np.unique(own.g[order], return_index=True)
                self.of |= dict(zip(groups.tolist(), np.split(order, starts[1:]), strict=False))

    def drop(self, value: int) -> None:
        k = self.kind[np.searchsorted(self.value, value)]
        self.at[k] += 1
        self.open[k] = self.at[k] < self.past[k]

    def next(self, kinds: np.ndarray) -> np.ndarray:
        """Places of the values that come next, of kinds that are open."""
        return self.members[self.at[kinds]]

    def best(self, mask: np.ndarray, now: dict[str, np.ndarray], old: np.ndarray) -> tuple[float, int, dict[str, np.ndarray]] | None:
        """The best value to add: the score with it, the value, and the state of the box with it."""
        able = self.open
        if self.ranged and able.any():
            run = np.flatnonzero(mask)
            k = np.flatnonzero(able)
            able = np.zeros(len(able), bool)
            able[[*k[self.value[k] < run[0]][-1:], *k[self.value[k] > run[-1]][:1]]] = True
        if not able.any():
            return None
        if self.wide:
            s = np.where(able, self._wide(now), -np.inf)
            tied = np.flatnonzero(s == s.max())
        else:
            tied = self._sparse(able, now, old)
        tied = tied[able[tied]]
        if not len(tied):
            return None
        k = int(tied[np.argmin(self.next(tied))])
        own = slice(self.first[k], self.ends[k])
        then = {p: x.copy() for p, x in now.items()}
        for p, x in then.items():
            x[self.g[own]] += self.more[p][own]
        return float(self.space.score(then, self.c)), int(self.value[self.next(k)]), then

    def _wide(self, now: dict[str, np.ndarray]) -> np.ndarray:
        wide = {p: np.tile(x, (len(self.first), 1)) for p, x in now.items()}
        for p, x in wide.items():
            x[self.which, self.g] += self.more[p]
        return self.space.score(wide, self.c)

    def _sparse(self, able: np.ndarray, now: dict[str, np.ndarray], old: np.ndarray) -> np.ndarray:
        """The best kinds, equal ones all."""
        s = self.space.groups
        changed = [self.of[g] for g in np.flatnonzero(self.stale & s.out).tolist() if g in self.of]
        if changed:
            at = np.concatenate(changed)
            self.gain[at] = self._new(self.loud, at, now) - old[self.loud.g[at]]
            dirty = np.zeros(len(self.first), bool)
            dirty[self.loud.which[at]] = True
            at = np.flatnonzero(dirty[self.loud.which])
            own = np.flatnonzero(dirty)
            self.total[own] = np.add.reduceat(self.gain[at], np.cumsum(self.loud.count[own]) - self.loud.count[own])
        self.stale[:] = False
        held = np.flatnonzero(~s.out)
        held = held[np.argsort(-np.abs(old[held]), kind="stable")]
        rest = np.full(len(self.first), abs(old[held[0]]) if len(held) else 0.0)  # the largest one among hold-outs that stay as they are
        touch = np.arange(0)
        for k, h in enumerate(held.tolist()):
            own = self.calm.which[self.of[h]] if h in self.of else np.arange(0)
            touch = own if not k else touch[np.isin(touch, own, assume_unique=True)]
            if not len(touch):
                break
            rest[touch] = abs(old[held[k + 1]]) if k + 1 < len(held) else 0.0
        reach = s.lam * (old[s.out].sum() + self.total) / s.out.sum()
        most = np.where(able & ~np.isnan(reach), reach - (1 - s.lam) * rest, -np.inf)

        def exact(values):
            at, first = self.calm.slots(values)
            worst = rest[values]
            own = np.flatnonzero(self.calm.count[values])
            if len(own):
                worst[own] = np.maximum(worst[own], np.maximum.reduceat(np.abs(self._new(self.calm, at, now)), first[own]))
            got = reach[values] - (1 - s.lam) * worst
            return np.where(np.isnan(got) | (most[values] == -np.inf), -np.inf, got)

        bar = exact(np.array([np.argmax(most)]))[0]
        some = np.flatnonzero(most >= bar)
        while len(some) > 4 * FIRST:
            bar = exact(some[np.argpartition(-most[some], FIRST)[:FIRST]]).max()
            less = some[most[some] >= bar]
            if len(less) > len(some) // 2:
                some = less
                break
            some = less
        got = exact(some)
        return some[got == got.max()]

    def _new(self, own: _Slots, at: np.ndarray, now: dict[str, np.ndarray]) -> np.ndarray:
        g = own.g[at]
        return self.space.influence(g, {p: now[p][g] + own.more[p][at] for p in self.more}, self.c)


def _alike(first: np.ndarray, count: np.ndarray, g: np.ndarray, more: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The first value of each kind, and the kind of each value: those of a kind have the same slots. Kinds come from hashes
    and are compared number by number; if two differ under one hash, each value is its own kind."""
    mixed = g.astype(np.uint64) + np.uint64(1)
    for x in more.values():
        mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + (x + 0.0).view(np.uint64)
    mixed = (mixed ^ (mixed >> np.uint64(32))) * np.uint64(0x94D049BB133111EB)
    mixed ^= mixed >> np.uint64(29)
    _, some, kind = np.unique(np.add.reduceat(mixed, first), return_index=True, return_inverse=True)
    kind, own = kind.ravel(), np.arange(len(first))
    if len(some) == len(first):
        return own, own
    model = some[kind]
    twin = np.arange(len(g)) + np.repeat(first[model] - first, count)
    if (count != count[model]).any() or (g != g[twin]).any() or any((x != x[twin]).any() for x in more.values()):
        return own, own
    return some, kind


class _Slots:
    """The slots of a slab that belong to some of the groups, by value."""

    def __init__(self, at: np.ndarray, steps: _Steps, values: int):
        self.at, self.g, self.which = at, steps.g[at], steps.which[at]
        self.more = {p: x[at] for p, x in steps.more.items()}
        self.count = np.bincount(self.which, minlength=values)
        self.first = np.cumsum(self.count) - self.count

    def slots(self, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The slots of these values, and where those of each begin."""
        count = self.count[values]
        first = np.cumsum(count) - count
        return np.arange(count.sum()) + np.repeat(self.first[values] - first, count), first
