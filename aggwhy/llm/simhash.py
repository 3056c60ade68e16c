"""SimHash near-duplicates with pivot distance tables.

Fingerprints that differ in at most 3 bits agree in two of five fixed bit ranges, so candidates meet in buckets of two
ranges. A bucket over TILE fingerprints is cut by the Hamming distance to a pivot and dealt out in tiles; inside a
bucket, the table of distances to sixteen pivots discards every pair with a coordinate difference over 3 (the triangle
inequality) and the survivors are verified. A bucket returns a spanning forest of its links, never all pairs, and
components come from star contraction over tables.

Defined cases: a text without words (or null) has fingerprint zero and links like any other; equal fingerprints are one
node; rows that repeat an id are rows of their own; a component of null ids alone has a null id.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

BITS = 3
WORDS = 3
SEED = 42
TILE = 8192
RANGES = ((0, 13), (13, 13), (26, 13), (39, 13), (52, 12))
PIVOTS = [xxhash.xxh64_intdigest(f"pivot {i}") for i in range(16)]
np.seterr(over="ignore")


def fingerprint(raw: bytes, words: int = WORDS, seed: int = SEED) -> int:
    """Bits set in over half of the XXH64 values of the word shingles, repeats included."""
    parts = raw.lower().split()
    if not parts:
        return 0
    text = b" ".join(parts)
    digest = xxhash.xxh64_intdigest
    if len(parts) <= words:
        return digest(text, seed)
    lens = np.fromiter(map(len, parts), np.int64, len(parts))
    ends = np.cumsum(lens + 1) - 1
    starts = (ends - lens)[: len(parts) - words + 1].tolist()
    return majority(np.fromiter((digest(text[s:e], seed) for s, e in zip(starts, ends[words - 1 :].tolist(), strict=True)), np.uint64, len(starts)))


def majority(h: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 16):
        ones += np.unpackbits(h[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, words: int = WORDS, seed: int = SEED) -> DataFrame:
    """(doc_id, key, fp): key is a hash of the text, fp the fingerprint as a signed 64-bit number."""

    def run(batches):
        for b in batches:
            fps = np.array([fingerprint((x.as_py() or "").encode(), words, seed) for x in b.column("text")], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("key"), pa.array(fps.view(np.int64))], ["doc_id", "key", "fp"])

    keyed = C.texts_of(docs).withColumn("key", F.xxhash64(F.coalesce("text", F.lit(""))))
    return keyed.mapInArrow(run, "doc_id long, key long, fp long")


def survivors(fp: np.ndarray, group: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of positions in one group (sorted by group) whose fingerprints differ in at most `bits` bits."""
    table = np.stack([np.bitwise_count(fp ^ np.uint64(p)) for p in PIVOTS], 1).astype(np.int8)
    live = np.arange(len(fp) - 1)
    left, right = [], []
    shift = 1
    while len(live):
        live = live[live + shift < len(fp)]
        live = live[group[live] == group[live + shift]]
        near = live
        for k in range(table.shape[1]):
            near = near[np.abs(table[near, k] - table[near + shift, k]) <= bits]
        near = near[np.bitwise_count(fp[near] ^ fp[near + shift]) <= bits]
        left.append(near)
        right.append(near + shift)
        shift += 1
    return C.joined(left, "int64"), C.joined(right, "int64")


def forest(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """For each node the smallest node of its component."""
    lab = np.arange(n)
    while True:
        a, b = lab[i], lab[j]
        low = np.minimum(a, b)
        if np.array_equal(a, b):
            return lab
        np.minimum.at(lab, np.maximum(a, b), low)
        while not np.array_equal(lab, lab[lab]):
            lab = lab[lab]


def _links(bits: int):
    def solve(g: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        i, j = survivors(fp, g, bits)
        used, at = np.unique(np.concatenate([i, j]), return_inverse=True)
        lab = used[forest(len(used), at[: len(i)], at[len(i) :])]
        tell = lab != used
        a, b = fp[used[tell]].view(np.int64), fp[lab[tell]].view(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["u", "v"])

    def run(batches):
        g, fp = np.zeros(0, np.int64), np.zeros(0, np.uint64)
        for b in batches:
            g = np.concatenate([g, b.column("g").to_numpy()])
            fp = np.concatenate([fp, b.column("fp").to_numpy().view(np.uint64)])
            cut = int(np.searchsorted(g, g[-1])) if len(g) else 0  # the last group may go on
            if cut:
                yield solve(g[:cut], fp[:cut])
                g, fp = g[cut:], fp[cut:]
        if len(g):
            yield solve(g, fp)

    return run


def links(nodes: DataFrame, bits: int = BITS, tile: int = TILE) -> DataFrame:
    """Spanning links (u, v) between the distinct fingerprints (fp) that differ in at most `bits` <= 3 bits."""
    if bits > 3:
        raise ValueError("two of five ranges stay equal for 3 bits at most")
    keys = []
    for k, pair in enumerate(combinations(RANGES, 2)):
        mask = sum((2**w - 1) << s for s, w in pair)
        keys.append(F.struct(F.lit(k).alias("c"), F.col("fp").bitwiseAND(F.lit(mask - 2**64 if mask >= 2**63 else mask)).alias("v")))
    pivot = PIVOTS[0] - 2**64 if PIVOTS[0] >= 2**63 else PIVOTS[0]
    rows = nodes.select("fp", F.floor(F.bit_count(F.col("fp").bitwiseXOR(F.lit(pivot))) / (bits + 1)).cast("int").alias("cell"), F.explode(F.array(*keys)).alias("k")).select("fp", "cell", "k.c", "k.v")
    sizes = rows.groupBy("c", "v", "cell").agg(F.count("*").alias("n")).groupBy("c", "v").agg(F.sum("n").alias("total"), F.map_from_entries(F.collect_list(F.struct("cell", "n"))).alias("by_cell")).where("total > 1")
    rows = rows.join(sizes, ["c", "v"])
    rows = rows.withColumn("own", F.expr(f"CAST(pmod(xxhash64(fp), CAST(ceil(by_cell[cell] / {tile}) AS INT)) AS INT)"))
    near = F.expr(
        f"""CASE WHEN total <= {tile} THEN array(xxhash64(c, v)) ELSE flatten(transform(filter(array(cell - 1, cell, cell + 1), k -> coalesce(by_cell[k], 0L) > 0), k ->
        transform(sequence(0, CAST(ceil(by_cell[k] / {tile}) AS INT) - 1), s ->
          xxhash64(c, v, least(k * 1000000L + s, cell * 1000000L + own), greatest(k * 1000000L + s, cell * 1000000L + own))))) END"""
    )
    dealt = rows.select("fp", F.explode(near).alias("g")).repartition("g").sortWithinPartitions("g")
    return dealt.mapInArrow(_links(bits), "u long, v long").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of edges (u, v), root the smallest node reachable. Star contraction: each round is
    two small joins, written to the shared folder; the loop ends when a round changes nothing."""
    edges = C.written(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v").distinct())
    seen = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("w")).select("u", F.least("u", "w").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u > v").distinct()
        edges = C.written(small)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == seen:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        seen = now


def near_duplicates(docs: DataFrame, bits: int = BITS, words: int = WORDS, seed: int = SEED, tile: int = TILE) -> DataFrame:
    """(doc_id, key, fp, root, component_id), one row per row of docs."""
    fps = C.written(fingerprints(docs, words, seed))
    nodes = fps.groupBy("fp").agg(F.min("doc_id").alias("id"))
    roots = components(links(nodes.select("fp"), bits, tile))
    nodes = nodes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = nodes.groupBy("root").agg(F.min("id").alias("component_id"))
    of = nodes.join(least, "root").select("fp", "root", "component_id")
    return fps.join(of, "fp").select("doc_id", "key", "fp", "root", "component_id")


def representatives(docs: DataFrame, similar: bool = True) -> DataFrame:
    """One row of each component, the one with the smallest id; all columns stay. similar: texts are linked by their
    5-word shingles at a Jaccard similarity of 0.8 or more (see shingle_dedup); else by the fingerprints of op2."""
    if similar:
        from . import shingle_dedup

        of = shingle_dedup.near_duplicates(docs)
    else:
        of = near_duplicates(docs)
    best = of.groupBy("root").agg(F.min(F.struct("doc_id", "key")).alias("w")).select(F.col("w.doc_id").alias("_id"), F.col("w.key").alias("_key"))
    return rows_of(docs, best)


def rows_of(docs: DataFrame, best: DataFrame) -> DataFrame:
    """The rows of docs with an id and a text hash of best (_id, _key), each once."""
    h, i, k = C.fresh(docs, "_h", "_id", "_key")
    best = best.select(F.col("_id").alias(i), F.col("_key").alias(k))
    rows = docs.withColumn(h, F.xxhash64(F.coalesce(docs["text"].cast("string"), F.lit(""))))
    kept = rows.join(best, rows["doc_id"].eqNullSafe(best[i]) & (rows[h] == best[k]), "left_semi")
    return kept.dropDuplicates(["doc_id", h]).select(*docs.columns)


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(C.table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
