"""Benchmark decontamination by template canonicalisation.

Words lose outer punctuation and case; numbers, names and units become typed placeholders. A capitalised word at the
start of a sentence may be a name or not, so windows that hold one are made in both forms. Windows of eight template
words are hash-joined with those of the benchmark, and the values that stand in the slots are checked: one value of
the item must stand for one value of the document. A bitmap of fixed size, of the benchmark's window hashes, spares the
join most windows of the documents. So a question with other numbers or names is still caught. Values are
compared within each occurrence (the windows of one item at one offset in one row) and over the whole document; one that
agrees is enough. Windows with few literal words are joined by their plain words, as they stand.

Defined cases: a null or empty text has no windows; an item under eight template words is one window, under four it is
matched by its plain words alone; rows that repeat a doc_id count as one document; an empty benchmark flags nothing; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C
from . import kernel as K

SPAN = 8
LEAST = 4  # literal words that a window needs; with fewer, its plain words are compared
ENOUGH = 3  # windows of an item that flag a document (all of them if the item has fewer)
MAP_BITS = 24  # the bitmap has 2 ** MAP_BITS bits (2 MB), whatever the benchmark's size
# Units of measure.
UNITS = "mm cm m km in ft yd mi mg g kg t oz lb ml l s sec min h hr hour hours day days week weeks year years ms hz khz mhz ghz kb mb gb tb usd eur gbp dollars euros percent".split()
_CORE = np.zeros(256, bool)
_CORE[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_NUMBER, _NAME, _UNIT = (np.uint64(x) for x in (11, 13, 17))
SLOTS = {1: "number", 2: "name", 3: "unit"}
PLAIN = 1  # seed of the hashes of plain words
_SCHEMA = "id long, row long, h long, at long, plain boolean, slots array<string>"
_OUT = pa.schema([("id", pa.int64()), ("row", pa.int64()), ("h", pa.int64()), ("at", pa.int64()), ("plain", pa.bool_()), ("slots", pa.list_(pa.string()))])
_ITEM_SCHEMA = "item_id long, h long, at long, wid long, plain boolean, slots array<string>, size int"
np.seterr(over="ignore")


class Template:
    """The template words of some texts: code, kind (0 literal) and span of each, and first[i] of each text."""

    def __init__(self, t: K.Texts):
        w = K.Words(t)
        core = np.flatnonzero(_CORE[t.data]) if len(t.data) else np.zeros(0, np.int64)
        a = np.searchsorted(core, w.starts)
        b = np.searchsorted(core, w.ends)
        has = np.flatnonzero(b > a)
        s, e = core[a[has]], core[b[has] - 1] + 1
        low = K.LOWER[t.data]
        self.code = K.span_hash(low, s, e)
        first, second = t.data[s], t.data[np.minimum(s + 1, len(t.data) - 1)] if len(t.data) else t.data
        last = t.data[w.ends[has] - 1]
        opens = np.ones(len(s), bool)  # stands at the start of a sentence or a line
        if len(s) > 1:
            opens[1:] = np.isin(last[:-1], np.frombuffer(b".!?:", np.uint8)) | (w.doc[has][1:] != w.doc[has][:-1])
            lines = np.flatnonzero(t.data == 10)
            opens[1:] |= np.searchsorted(lines, s[1:]) != np.searchsorted(lines, s[:-1])
        self.kind = np.zeros(len(s), np.uint8)
        self.kind[(first >= 65) & (first < 91) & (second >= 97) & (second < 123) & (e - s > 1) & ~opens] = 2
        number = (first >= 48) & (first < 58)
        after_number = np.concatenate([[False], number[:-1]])[: len(number)]
        self.kind[np.isin(self.code, _unit_codes()) & after_number] = 3
        self.kind[number] = 1
        self.plain = self.code
        self.named = (first >= 65) & (first < 91) & (second >= 97) & (second < 123) & (e - s > 1) & (self.kind == 0)
        self.code = np.where(self.kind == 1, _NUMBER, np.where(self.kind == 2, _NAME, np.where(self.kind == 3, _UNIT, self.code)))
        self.code_named = np.where(self.named, _NAME, self.code)
        self.kind_named = np.where(self.named, np.uint8(2), self.kind)
        self.first = np.searchsorted(has, w.first)
        self.s, self.e, self.data = s, e, low

    def windows(self, span: int = SPAN):
        """(starts, owner, length) of the windows; a text with fewer words is one window."""
        size = np.diff(self.first)
        n = np.where(size >= span, size - span + 1, 0)
        owner = np.repeat(np.arange(len(size)), n)
        starts = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n) + self.first[:-1][owner]
        return starts, owner

    def values(self, at: int, span: int, named: bool = False) -> list[str]:
        kind = self.kind_named if named else self.kind
        return [f"{SLOTS[k]}:{self.data[s:e].tobytes().decode('utf-8', 'replace')}" for k, s, e in zip(kind[at : at + span].tolist(), self.s[at : at + span].tolist(), self.e[at : at + span].tolist(), strict=True) if k]


_codes: list[np.ndarray] = []


def _unit_codes() -> np.ndarray:
    if not _codes:
        t = K.Texts.of(UNITS)
        _codes.append(K.span_hash(t.data, t.offs[:-1], t.offs[1:]))
    return _codes[0]


def _map_place(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - MAP_BITS)).astype(np.int64)


def bitmap(bench: DataFrame) -> np.ndarray:
    """One bit for each value of the first MAP_BITS bits of the windows' hashes. It comes as at most 2 ** MAP_BITS / 32
    words, so its size does not depend on the benchmark's."""
    place = F.shiftrightunsigned("h", 64 - MAP_BITS)
    words = bench.select(F.shiftright(place, 5).cast("int").alias("w"), F.expr(f"shiftleft(1L, CAST(shiftrightunsigned(h, {64 - MAP_BITS}) & 31 AS INT))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b")).toPandas()
    out = np.zeros(1 << (MAP_BITS - 5), np.uint32)
    out[words["w"].to_numpy(np.int64)] = words["b"].to_numpy(np.uint64).astype(np.uint32)
    return out


def _windows(known: np.ndarray, lengths: list[tuple[int, bool]]):
    """Rows of the windows of each text (id, text, row) whose hashes are in the bitmap. lengths: the window lengths that
    occur (the span, and those of shorter items), each with whether plain words are meant."""

    def forms(tpl: Template, span: int, plain: bool, starts: np.ndarray):
        if plain:
            yield False, K.gram_hash(tpl.plain, span, span + (PLAIN << 10))[starts], np.arange(len(starts))
            return
        literal = np.concatenate([[0], np.cumsum(tpl.kind == 0)])
        yield False, K.gram_hash(tpl.code, span, span)[starts], np.flatnonzero(literal[starts + span] - literal[starts] >= LEAST)
        if tpl.named.any():
            literal, named = np.concatenate([[0], np.cumsum(tpl.kind_named == 0)]), np.concatenate([[0], np.cumsum(tpl.named)])
            yield True, K.gram_hash(tpl.code_named, span, span)[starts], np.flatnonzero((literal[starts + span] - literal[starts] >= LEAST) & (named[starts + span] > named[starts]))

    def run(batches):
        for b in batches:
            ids, own_row = b.column(0), b.column(2)
            for rows, t in K.blocks(b.column(1)):
                tpl = Template(t)
                for span, plain in lengths:
                    every, owners = tpl.windows(span)
                    if not len(every):
                        continue
                    for named, h, ok in forms(tpl, span, plain, every):
                        at = _map_place(h[ok])
                        hit = ok[known[at >> 5] >> (at & 31).astype(np.uint32) & np.uint32(1) == 1]
                        starts, owner = every[hit], owners[hit]
                        pick = pa.array(owner + rows.start)
                        values = [[] if plain else tpl.values(s, span, named) for s in starts.tolist()]
                        place = starts - tpl.first[:-1][owner]
                        yield pa.RecordBatch.from_arrays([ids.take(pick), own_row.take(pick), pa.array(h[hit].view(np.int64)), pa.array(place), pa.array(np.full(len(hit), plain)), pa.array(values, pa.list_(pa.string()))], schema=_OUT)

    return run


def _item_windows(tpl: Template, i: int, span: int) -> list[tuple]:
    """(h, at, wid, plain, slots, size) of item i, in both forms. wid: the first place of an equal window."""
    a, b = int(tpl.first[i]), int(tpl.first[i + 1])
    n = min(span, b - a)
    if not n:
        return []
    exact = K.gram_hash(tpl.plain[a:b], n, n + (PLAIN << 10))
    forms = []
    for code, kind in ((tpl.code, tpl.kind), (tpl.code_named, tpl.kind_named)):
        literal = np.concatenate([[0], np.cumsum(kind[a:b] == 0)])
        forms.append((K.gram_hash(code[a:b], n, n), literal[n:] - literal[:-n] < LEAST))
    (h, few), (h2, few2) = forms
    named = np.concatenate([[0], np.cumsum(tpl.named[a:b])])
    # equal templates that are told apart by their plain words alone are windows of their own
    wid = np.unique(np.where(few, exact, h), return_index=True, return_inverse=True)
    wid = wid[1][wid[2]]
    out = []
    for at in range(len(h)):
        if few[at]:
            out.append((exact[at], at, wid[at], True, [], n))
        else:
            out.append((h[at], at, wid[at], False, tpl.values(a + at, n), n))
        if named[at + n] > named[at]:
            if not few2[at]:
                out.append((h2[at], at, wid[at], False, tpl.values(a + at, n, True), n))
            elif not few[at]:
                out.append((exact[at], at, wid[at], True, [], n))
    return [(int(np.uint64(x).view(np.int64)), at, int(w), plain, slots, size) for x, at, w, plain, slots, size in out]


def templates(items: DataFrame, span: int = SPAN) -> DataFrame:
    """(item_id, h, at, wid, plain, slots, size) of the benchmark's windows; items that are shorter than a window are one
    of their own length."""

    def run(batches):
        for b in batches:
            for rows, t in K.blocks(b.column(1)):
                tpl = Template(t)
                ids = b.column(0).slice(rows.start, rows.stop - rows.start).to_pylist()
                got = [(ids[i], *w) for i in range(t.n) for w in _item_windows(tpl, i, span)]
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.list_(pa.string()), pa.int32()]
                cols = list(zip(*got, strict=True)) if got else [()] * len(kinds)
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["item_id", "h", "at", "wid", "plain", "slots", "size"])

    src = items.select(items["item_id"].cast("long").alias("id"), items["text"].cast("string").alias("text"))
    return src.mapInArrow(run, _ITEM_SCHEMA).dropDuplicates(["item_id", "h", "at"])


def _agreeing(pairs: DataFrame, total: DataFrame, keys: list[str], enough: int) -> DataFrame:
    """(doc_id, item_id, exact) of the groups of pairs by keys that hold enough windows of an item and whose slots agree."""
    values = pairs.select(*keys, F.explode("z").alias("z")).groupBy(*keys, "z.slots").agg(F.min("z.own").alias("a"), F.max("z.own").alias("b"))
    slots = values.groupBy(*keys).agg(F.avg((F.col("a") == F.col("b")).cast("int")).alias("same"), F.min((F.col("a") == F.col("slots")) & (F.col("a") == F.col("b"))).alias("exact"))
    hits = pairs.groupBy(*keys).agg(F.countDistinct("wid").alias("n"), F.countDistinct(F.expr("IF(plain, NULL, wid)")).alias("t")).join(total, "item_id")
    hits = hits.where(f"n >= least({enough}, item_windows) OR (item_templates > 0 AND t >= least({enough}, item_templates))")
    slots = slots.withColumnsRenamed({k: f"_{k}" for k in keys})
    on = [hits[k].eqNullSafe(slots[f"_{k}"]) for k in keys]
    return hits.join(slots, on, "left").where("coalesce(same, 1.0) >= 0.5").select("doc_id", "item_id", F.coalesce("exact", F.lit(True)).alias("exact"))


def matches(docs: DataFrame, items: DataFrame, span: int = SPAN, enough: int = ENOUGH) -> DataFrame:
    """(doc_id, item_id, n_windows, item_windows, exact) of the documents that hold an item, its slots consistent in one
    occurrence or over the document; exact: every slot there has the item's own value."""
    bench = C.written(templates(items, span))
    lengths = sorted((r[0], r[1]) for r in bench.select("size", "plain").distinct().limit(2 * span).collect())  # at most 2 * `span` values
    texts = C.texts_of(docs).withColumn("row", F.xxhash64("text"))
    found = texts.mapInArrow(_windows(bitmap(bench), lengths), _SCHEMA).select(F.col("id").alias("doc_id"), "row", "h", F.col("at").alias("place"), F.col("slots").alias("own"))
    pairs = C.written(found.join(bench, "h").select("doc_id", "row", "item_id", (F.col("place") - F.col("at")).alias("offset"), "wid", "plain", F.arrays_zip("slots", "own").alias("z")))
    total = bench.groupBy("item_id").agg(F.countDistinct("wid").alias("item_windows"), F.countDistinct(F.expr("IF(plain, NULL, wid)")).alias("item_templates"))
    both = _agreeing(pairs, total, ["doc_id", "item_id"], enough).unionByName(_agreeing(pairs, total, ["doc_id", "item_id", "row", "offset"], enough))
    both = both.groupBy("doc_id", "item_id").agg(F.max("exact").alias("exact")).withColumnsRenamed({"doc_id": "d", "item_id": "i"})
    hits = pairs.groupBy("doc_id", "item_id").agg(F.countDistinct("wid").alias("n_windows")).join(total, "item_id")
    out = hits.join(both, hits["doc_id"].eqNullSafe(both["d"]) & (hits["item_id"] == both["i"]))
    return out.select("doc_id", "item_id", "n_windows", "item_windows", "exact")


def clean(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The documents without those that hold a benchmark item. Rows that share an id, or have none, are judged by their
    own texts."""
    (h,) = C.fresh(docs, "_h")
    rows = docs.withColumn(h, F.xxhash64(docs["text"].cast("string")))
    texts = docs.select(F.xxhash64(docs["text"].cast("string")).alias("doc_id"), docs["text"].alias("text"))
    bad = matches(texts, items).select(F.col("doc_id").alias(h)).distinct()
    return rows.join(bad, h, "left_anti").select(*docs.columns)


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matches(C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "benchmark"))
