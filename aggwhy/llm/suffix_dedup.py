"""Substring removal by suffix arrays (two-stage sorting).

Every 50-byte string of a document is assigned to its smallest 16-byte gram (winnowing), so that equal strings meet
under one fingerprint. Fingerprints met in one document only are set aside by an exact count of all of them. For the
rest, the slices around the grams go to the bucket of the fingerprint, where a suffix array is built: suffixes smaller
than their successors are sorted directly, the others are induced by a scan of the buckets of first bytes, and the
common prefixes of neighbours tell which 50-byte strings are equal. Slices that are the same byte for byte are sorted once. No text is grouped by content, and a fingerprint
that very many parts hold is split by the strings themselves.

Defined cases: a null text is empty; a text under 50 bytes is kept whole; rows that repeat an id belong to one
document, so a string shared by them alone stays; a null id counts as the largest id; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C
from . import kernel as K

SPAN = 50
GRAM = 16
HOT_PARTS = 1024  # a fingerprint held by more parts than this is dealt out string by string
SHORT = np.uint64(2**48 - 1)  # fingerprints travel as six bytes; two that clash only make a larger bucket group
LAST = np.iinfo(np.int64).max
OUT = "doc_id long, n_bytes long, spans array<struct<start:long,end:long>>, kept binary"
_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
_OUT = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("spans", _SPANS), ("kept", pa.binary())])
np.seterr(over="ignore")


def two_stage(text: np.ndarray, wanted: np.ndarray, depth: int) -> np.ndarray:
    """The wanted suffixes of text (a byte array) in the order of their first `depth` bytes (ties in any order).

    A suffix smaller than its successor (type B) is sorted directly; one larger (type A) starts with a byte that is
    not smaller than the next one, so the place of its successor gives its own: a scan of the first-byte buckets in
    order appends each suffix's predecessor to the predecessor's bucket. Only wanted suffixes and the successors
    that induce them take part."""
    n = len(text)
    t = text.astype(np.int16)
    nxt = np.append(t[1:], -1)
    differ = np.flatnonzero(t != nxt)  # equal neighbours share the type of the next unequal one
    at = differ[np.searchsorted(differ, np.arange(n))]
    larger = t[at] > nxt[at]
    need = np.zeros(n + 1, bool)
    fresh = need[:n]
    fresh[wanted] = True
    grow = np.asarray(wanted)
    while len(grow):
        grow = grow[larger[grow]] + 1
        grow = grow[grow < n]
        grow = grow[~need[grow]]
        need[grow] = True
    need = need[:n]
    direct = np.flatnonzero(need & ~larger)
    words = packed_words(text, depth)
    direct = direct[np.lexsort([words[direct + o] for o in reversed(range(0, depth, 8))])]
    b_of = t[direct]
    b_cut = np.searchsorted(b_of, np.arange(257))
    induced: list[list[np.ndarray]] = [[] for _ in range(256)]
    end = n - 1
    if n and need[end] and larger[end]:
        induced[t[end]].append(np.array([end]))
    order = []
    takes = need & larger
    for c in range(256):
        a = np.concatenate(induced[c]) if induced[c] else np.zeros(0, np.int64)
        wave = a
        while len(wave):  # runs of one byte: predecessors in the same bucket follow in order
            wave = wave[wave > 0] - 1
            wave = wave[takes[wave] & (t[wave] == c)]
            a = np.concatenate([a, wave])
        bucket = np.concatenate([a, direct[b_cut[c] : b_cut[c + 1]]])
        induced[c] = []
        if not len(bucket):
            continue
        order.append(bucket)
        before = bucket[bucket > 0] - 1
        before = before[takes[before] & (t[before] > c)]
        if len(before):
            heads = t[before]
            by = np.argsort(heads, kind="stable")
            before, heads = before[by], heads[by]
            cut = np.flatnonzero(np.concatenate([[True], heads[1:] != heads[:-1]]))
            for s, e in zip(cut, np.append(cut[1:], len(heads)), strict=True):
                induced[heads[s]].append(before[s:e])
    order = np.concatenate(order) if order else np.zeros(0, np.int64)
    keep = np.zeros(n, bool)
    keep[wanted] = True
    return order[keep[order]]


def packed_words(text: np.ndarray, depth: int) -> np.ndarray:
    """The eight bytes from each position on, as one big-endian number (zeros after the end)."""
    padded = np.concatenate([text, np.zeros(depth + 16, np.uint8)])
    out = np.zeros(len(padded) - 8, np.uint64)
    for k in range(8):
        out = (out << np.uint64(8)) | padded[k : k + len(out)].astype(np.uint64)
    return out


def same_prefix(text: np.ndarray, order: np.ndarray, span: int) -> np.ndarray:
    """For neighbours in the suffix array: is their common prefix `span` bytes or longer?"""
    words = packed_words(text, span)
    same = np.ones(max(0, len(order) - 1), bool)
    for o in [*range(0, span - 7, 8), *([span - 8] if span % 8 and span > 8 else [])]:
        w = words[order + o]
        same &= w[1:] == w[:-1]
    if span < 8:
        w = words[order] >> np.uint64(64 - 8 * span)
        same = w[1:] == w[:-1]
    return same


def least_ids(text: np.ndarray, lens: np.ndarray, ids: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray]:
    """Slices of text one after another (lens), with the smallest id that each is found in: for each of their windows
    of `span` bytes, the smallest id over all slices. Returns it with the number of windows of each slice."""
    wins = lens - span + 1
    starts = np.cumsum(lens) - lens
    owner = np.repeat(np.arange(len(lens)), wins)
    wanted = np.arange(len(owner)) - np.repeat(np.cumsum(wins) - wins, wins) + starts[owner]
    order = two_stage(text, wanted, 56 if span == SPAN else -(-span // 8) * 8)
    slot = np.empty(len(text), np.int64)
    slot[wanted] = np.arange(len(wanted))
    pos = slot[order]
    same = same_prefix(text, order, span)
    head = np.flatnonzero(np.concatenate([[True], ~same]))[: len(order)]
    out = np.empty(len(wanted), np.int64)
    if len(order):
        low = np.minimum.reduceat(ids[owner[pos]], head)
        out[pos] = np.repeat(low, np.diff(np.append(head, len(order))))
    return out, wins


def same_bytes(data: np.ndarray, a: np.ndarray, b: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """Are the spans of lens (8 or more) bytes at a and at b the same?"""
    eight = np.ndarray((max(0, len(data) - 7),), "<u8", np.ascontiguousarray(data), strides=(1,))
    live = np.arange(len(a))
    for o in range(0, int(lens.max(initial=0)), 8):
        at = np.minimum(o, lens[live] - 8)
        live = live[eight[a[live] + at] == eight[b[live] + at]]
    out = np.zeros(len(a), bool)
    out[live] = True
    return out


def new_kinds(data: np.ndarray, by: np.ndarray, key: np.ndarray, digest: np.ndarray, starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """Of slices in the order `by` (by key and digest): is one another text than the one before? Slices of one digest
    are compared by their bytes."""
    new = np.ones(len(by), bool)
    p, q = by[:-1], by[1:]
    alike = np.flatnonzero((key[p] == key[q]) & (digest[p] == digest[q]) & (lens[p] == lens[q]))
    new[alike + 1] = ~same_bytes(data, starts[p[alike]], starts[q[alike]], lens[p[alike]])
    return new


class _Part:
    """The rows of one part: text blocks with their anchors."""

    def __init__(self, table: pa.Table, span: int, gram: int):
        ids = table["doc_id"].combine_chunks()
        self.whole = K._buffer(table["text"].combine_chunks()).data
        self.doc_ids = ids
        ids = ids.fill_null(LAST).to_numpy(zero_copy_only=False)
        self.blocks = []
        for rows, t in K.blocks(table["text"]):
            self.blocks.append((ids[rows], t, rows))
        self.span, self.gram = span, gram

    def anchors(self):
        for ids, t, rows in self.blocks:
            a = K.Anchors(K.BYTE_CODE[t.data], t.offs, self.span, self.gram)
            a.fp &= SHORT
            yield ids, t, a, rows


def _six(fp: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(fp.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).view("V6").ravel()


def _whole(blobs: list[bytes | None]) -> list[np.ndarray]:
    out = []
    for x in blobs:
        raw = np.frombuffer(x or b"", np.uint8).reshape(-1, 6)
        wide = np.zeros((len(raw), 8), np.uint8)
        wide[:, :6] = raw
        out.append(wide.view("<u8").ravel())
    return out


def _bucket(fp: np.ndarray, buckets: int) -> np.ndarray:
    return (K.mix(fp) % np.uint64(buckets)).astype(np.int64)


def dedup(docs: DataFrame, span: int = SPAN, gram: int = GRAM, hot_parts: int = HOT_PARTS, parts: int | None = None) -> DataFrame:
    """One row per row of docs: doc_id, n_bytes, spans (the removed runs, in bytes), kept (the remaining bytes).
    A byte goes if a `span`-byte string that covers it also starts in a document with a smaller id."""
    src = C.texts_of(docs)
    parts = parts or C.parts_for(src)
    src = src.select(C.part_column(parts), "doc_id", "text")

    def fingerprints(table: pa.Table) -> pa.Table:
        part = table["part"][0].as_py()
        fps, ids = [], []
        for doc_ids, _, a, _ in _Part(table, span, gram).anchors():
            own = doc_ids[a.doc]
            by = np.lexsort((own, a.fp))
            f, d = a.fp[by], own[by]
            new = np.concatenate([[True], (f[1:] != f[:-1]) | (d[1:] != d[:-1])])[: len(f)]
            fps.append(f[new])
            ids.append(d[new])
        f, d = C.joined(fps, "uint64"), C.joined(ids, "int64")
        by = np.lexsort((d, f))
        f, d = f[by], d[by]
        head = np.flatnonzero(np.concatenate([[True], f[1:] != f[:-1]]))[: len(f)]
        tail = np.append(head[1:], len(f))[: len(head)] - 1
        one = f[head]
        several = (d[head] != d[tail]).astype(np.uint8)  # documents of the part hold it
        b = _bucket(one, parts)
        return C.packed(C.scatter(part, b, np.argsort(b, kind="stable"), _six(one), several))

    def shared(table: pa.Table) -> pa.Table:
        fps = _whole(table["a"].to_pylist())
        f, several = C.joined(fps, "uint64"), C.joined(C.rows_of(table["b"], "uint8"), "uint8")
        by = np.argsort(f, kind="stable")
        g = f[by]
        head = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]]))[: len(g)]
        count = np.diff(np.append(head, len(g)))
        many = (count > 1) | (np.maximum.reduceat(several[by], head) > 0)
        state = np.zeros(len(f), np.uint8)
        state[by] = np.repeat(np.where(many, np.where(count > hot_parts, 2, 1), 0), count)
        rows, at, bucket = [], 0, table["bucket"][0].as_py()
        for part, own in zip(table["part"].to_pylist(), fps, strict=True):
            s = state[at : at + len(own)]
            at += len(own)
            if s.any():
                rows.append((bucket, part, _six(own[s > 0]).tobytes(), _six(own[s > 1]).tobytes() or None))
        return C.packed(rows)

    def picked(part: _Part, replies: pa.Table):
        """Slices of the shared anchors, equal ones once: for each block its anchors and the slice of each window."""
        known = np.unique(C.joined(_whole(replies["a"].to_pylist()), "uint64"))
        hot = np.unique(C.joined(_whole(replies["b"].to_pylist()), "uint64"))
        for ids, t, a, rows in part.anchors():
            is_in = np.searchsorted(known, a.fp)
            take = np.flatnonzero(known[np.minimum(is_in, len(known) - 1)] == a.fp) if len(known) else np.zeros(0, np.int64)
            lo, hi, fp, doc = a.lo[take], a.hi[take], a.fp[take], a.doc[take]
            key = fp
            if len(hot):
                h = np.isin(fp, hot)
                n = np.where(h, hi - lo + 1, 1)
                who = np.repeat(np.arange(len(fp)), n)
                lo = np.repeat(lo, n) + np.where(h[who], np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n), 0)
                hi = np.where(h[who], lo, hi[who])
                fp, doc = fp[who], doc[who]
                key = np.where(h[who], K.span_hash(t.data, lo, np.minimum(lo + span, len(t.data))), fp)
            yield ids, t, rows, lo, hi, key, doc

    def slices(part_no: int, table: pa.Table, replies: pa.Table):
        """Distinct slices of a part, sorted by bucket, with the anchors that have them."""
        part = _Part(table, span, gram)
        keys, digests, ids, homes, spots = [], [], [], [], []
        for k, (doc_ids, t, _, lo, hi, key, doc) in enumerate(picked(part, replies)):
            keys.append(key)
            digests.append(K.span_hash(t.data, lo, hi + span) if len(lo) else key)
            ids.append(doc_ids[doc])
            homes.append(np.full(len(lo), k))
            spots.append(np.stack([lo, hi - lo + 1, doc], 1) if len(lo) else np.zeros((0, 3), np.int64))
        key, dig, own = C.joined(keys, "uint64"), C.joined(digests, "uint64"), C.joined(ids, "int64")
        home = C.joined(homes, "int64")
        spot = np.concatenate(spots) if spots else np.zeros((0, 3), np.int64)
        bucket = _bucket(key, parts)
        by = np.lexsort((own, dig, key, bucket))
        base = np.concatenate([[0], np.cumsum([len(t.data) for _, t, _ in part.blocks])])
        new = new_kinds(part.whole, by, key, dig, base[home] + spot[:, 0], spot[:, 1] + span - 1)
        kind = np.empty(len(by), np.int64)
        kind[by] = np.cumsum(new) - 1
        first = by[new]  # the one with the smallest id of each kind
        return part, spot, home, own, kind, first, bucket, key

    def send(group: tuple, table: pa.Table, replies: pa.Table) -> pa.Table:
        if not table.num_rows or not replies.num_rows:
            return C.packed([])
        no = group[0].as_py()
        part, spot, home, own, _, first, bucket, key = slices(no, table, replies)
        b = bucket[first]
        cut = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]]))[: len(b)]
        base = np.concatenate([[0], np.cumsum([len(t.data) for _, t, _ in part.blocks])])
        size = spot[first, 1] + span - 1
        ends = np.cumsum(size)
        at = np.repeat((base[home[first]] + spot[first, 0] - (ends - size)).astype(np.int32), size) + np.arange(size.sum(), dtype=np.int32)
        data = part.whole[at].tobytes()
        rows = []
        for s, e in zip(cut, np.append(cut[1:], len(b)), strict=False):
            one = first[s:e]
            head = key[one].tobytes() + own[one].tobytes() + spot[one, 1].astype(np.uint16).tobytes()
            rows.append((int(b[s]), no, head, data[ends[s] - size[s] : ends[e - 1]]))
        return C.packed(rows)

    def resolve(table: pa.Table) -> pa.Table:
        """For each slice of the bucket: the smallest id of each window, one number if it is the same for all."""
        heads = []
        for x in table["a"].to_pylist():
            n = len(x) // 18
            heads.append(np.stack([np.frombuffer(x, np.int64, n), np.frombuffer(x, np.int64, n, 8 * n), np.frombuffer(x, np.uint16, n, 16 * n).astype(np.int64)], 1))
        head = np.concatenate(heads)
        body = np.frombuffer(b"".join(table["b"].to_pylist()), np.uint8)
        lens = head[:, 2] + span - 1
        starts = np.cumsum(lens) - lens
        dig = K.span_hash(body, starts, starts + lens)
        by = np.lexsort((head[:, 1], dig, head[:, 0]))
        new = new_kinds(body, by, head[:, 0], dig, starts, lens)
        kind = np.empty(len(by), np.int64)
        kind[by] = np.cumsum(new) - 1
        rep = by[new]  # of equal slices the one with the smallest id
        # a fingerprint with one slice has its answer: the neighbours of its windows in the array are copies
        fp = head[rep, 0]
        alone = np.ones(len(rep), bool)
        alone[1:] &= fp[1:] != fp[:-1]
        alone[:-1] &= fp[1:] != fp[:-1]
        low = head[rep, 1].copy()  # per kind
        mixed = np.flatnonzero(~alone)
        # windows of kinds whose smallest ids differ, one kind after another
        far, size, store, total = np.zeros(len(rep), np.int64), np.zeros(len(rep), np.int64), [], 0
        for s in _batches(lens[rep[mixed]], fp[mixed]):
            own = mixed[s]
            at = rep[own]
            parts_of = np.repeat(starts[at] - (np.cumsum(lens[at]) - lens[at]), lens[at]) + np.arange(lens[at].sum())
            ids, wins = least_ids(body[parts_of], lens[at], head[at, 1], span)
            ends = np.cumsum(wins)
            lo_ = np.minimum.reduceat(ids, ends - wins)
            same = lo_ == np.maximum.reduceat(ids, ends - wins)
            low[own[same]] = lo_[same]
            rest = own[~same]
            size[rest] = wins[~same]
            far[rest] = total + np.cumsum(size[rest]) - size[rest]
            total += int(size[rest].sum())
            store.append(ids[np.repeat(~same, wins)])
        store = C.joined(store, "int64")
        rows, n, bucket = [], 0, table["bucket"][0].as_py()
        for part, own in zip(table["part"].to_pylist(), heads, strict=True):
            k = kind[n : n + len(own)]
            n += len(own)
            rich = size[k] > 0
            w = size[k[rich]]
            at = np.repeat(far[k[rich]] - (np.cumsum(w) - w), w) + np.arange(w.sum())
            rows.append((bucket, part, low[k].tobytes(), rich.astype(np.uint8).tobytes(), store[at].tobytes() if len(at) else None))
        return C.packed(rows)

    def apply(group: tuple, table: pa.Table, replies: pa.Table, answers: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _OUT.empty_table()
        gone = None
        if answers.num_rows:
            part, spot, home, own, kind, first, _, _ = slices(0, table, replies)
            order = np.argsort(answers["bucket"].to_numpy())
            a, f, m = (C.rows_of(answers[c], t) for c, t in (("a", "int64"), ("b", "uint8"), ("c", "int64")))
            low, flag, more = (C.joined([x[i] for i in order], t) for x, t in ((a, "int64"), (f, "uint8"), (m, "int64")))
            wins = spot[first, 1]
            size = np.where(flag, wins, 0)
            at = np.cumsum(size) - size
            gone = []
            for k in range(len(part.blocks)):
                mine = np.flatnonzero(home == k)
                q = kind[mine]
                plain = mine[(flag[q] == 0) & (low[q] < own[mine])]
                s, e = [spot[plain, 0]], [spot[plain, 0] + spot[plain, 1] + span - 1]
                rich = mine[flag[q] == 1]
                if len(rich):
                    w = spot[rich, 1]
                    who = np.repeat(np.arange(len(rich)), w)
                    j = np.arange(len(who)) - np.repeat(np.cumsum(w) - w, w)
                    hit = more[at[kind[rich]][who] + j] < own[rich][who]
                    p = spot[rich, 0][who[hit]] + j[hit]
                    s.append(p)
                    e.append(p + span)
                gone.append((np.concatenate(s), np.concatenate(e)))
        else:
            part = _Part(table, span, gram)
        sizes, spans, kept = [], [], []
        for k, (_, t, _) in enumerate(part.blocks):
            mask = K.cover(len(t.data), *gone[k]) if gone else np.zeros(len(t.data), bool)
            left = t.data[~mask]
            cut = np.concatenate([[0], np.cumsum(~mask)])[t.offs]
            edge = np.zeros(len(mask) + 1, bool)
            edge[t.offs] = True  # a run ends with its text
            on = mask & (~np.concatenate([[False], mask[:-1]]) | edge[:-1])
            off = mask & (~np.append(mask[1:], False) | edge[1:])
            rs, re = np.flatnonzero(on), np.flatnonzero(off) + 1
            first_run = np.searchsorted(rs, t.offs)
            for i in range(t.n):
                o = int(t.offs[i])
                sizes.append(int(t.offs[i + 1]) - o)
                spans.append([{"start": int(x) - o, "end": int(y) - o} for x, y in zip(rs[first_run[i] : first_run[i + 1]], re[first_run[i] : first_run[i + 1]], strict=True)])
                kept.append(left[cut[i] : cut[i + 1]].tobytes())
        return pa.table([part.doc_ids, pa.array(sizes, pa.int64()), pa.array(spans, _SPANS), pa.array(kept, pa.binary())], schema=_OUT)

    def both(group: tuple, table: pa.Table, right: pa.Table) -> pa.Table:
        which = right["stage"].to_numpy() if right.num_rows else np.zeros(0, np.int32)
        return apply(group, table, right.filter(pa.array(which == 0)), right.filter(pa.array(which == 1)))

    marks = src.groupBy("part").applyInArrow(fingerprints, C.PACKED)
    replies = marks.groupBy("bucket").applyInArrow(shared, C.PACKED)
    found = src.groupBy("part").cogroup(replies.groupBy("part")).applyInArrow(send, C.PACKED)
    answers = found.groupBy("bucket").applyInArrow(resolve, C.PACKED)
    back = replies.withColumn("stage", F.lit(0)).unionByName(answers.withColumn("stage", F.lit(1)))
    return src.groupBy("part").cogroup(back.groupBy("part")).applyInArrow(both, OUT)


def _batches(lens: np.ndarray, fp: np.ndarray, most: int = 1 << 20):
    """Consecutive slices whose fingerprints stay together, about `most` bytes at a time."""
    if not len(lens):
        return
    ends = np.append(np.flatnonzero(fp[1:] != fp[:-1]) + 1, len(fp))
    total = np.cumsum(lens)[ends - 1]
    at = done = 0
    while at < len(ends):
        to = max(at + 1, int(np.searchsorted(total, done + most, "right")))
        start = 0 if at == 0 else ends[at - 1]
        yield np.arange(start, ends[to - 1])
        done = total[to - 1]
        at = to


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup(C.table(spark, sf_dir, "documents"))
    return out.select(
        "doc_id",
        "n_bytes",
        F.expr("n_bytes - octet_length(kept)").cast("long").alias("n_removed"),
        F.size("spans").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )


ORACLE_OP7 = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
w AS (SELECT doc_id, p, substr(x, 2 * p + 1, 100) AS s FROM d, LATERAL (SELECT unnest(range(0, n - 49)) AS p) q WHERE n >= 50),
low AS (SELECT s, min(doc_id) AS m FROM w GROUP BY s),
hit AS (SELECT doc_id, p, lag(p) OVER (PARTITION BY doc_id ORDER BY p) AS q FROM w JOIN low USING (s) WHERE m < doc_id),
island AS (SELECT doc_id, p, sum(CASE WHEN q IS NULL OR p > q + 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY p) AS g FROM hit),
span AS (SELECT doc_id, g, min(p) AS s, max(p) + 50 AS e FROM island GROUP BY doc_id, g),
gap AS (SELECT doc_id, e AS s, lead(s) OVER (PARTITION BY doc_id ORDER BY s) AS e, s AS k FROM span
        UNION ALL SELECT doc_id, 0, min(s), -1 FROM span GROUP BY doc_id),
kept AS (SELECT g.doc_id, string_agg(substr(d.x, 2 * g.s + 1, 2 * (coalesce(g.e, d.n) - g.s)), '' ORDER BY g.s) AS x
         FROM gap g JOIN d USING (doc_id) GROUP BY g.doc_id),
agg AS (SELECT doc_id, sum(e - s) AS r, count(*) AS c FROM span GROUP BY doc_id)
SELECT d.doc_id, CAST(d.n AS BIGINT) AS n_bytes, CAST(coalesce(a.r, 0) AS BIGINT) AS n_removed, CAST(coalesce(a.c, 0) AS BIGINT) AS n_spans,
       sha256(unhex(coalesce(k.x, d.x))) AS kept_sha256
FROM d LEFT JOIN agg a USING (doc_id) LEFT JOIN kept k USING (doc_id)
"""
