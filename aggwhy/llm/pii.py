"""Personal data by patterns and bootstrapped contextual extraction, in DataFrame functions alone.

Base patterns find e-mail addresses, IP addresses, card and phone numbers. Seeds (the base entities and strings in the
form of a key) induce lexical patterns: the tokens before an entity, those after it, and those on both sides. Patterns
and candidate instances form a bipartite graph that is scored in rounds until nothing changes: a pattern by the share of
its distinct instances that are believed, an instance as believed if it is a seed or stands in a trusted pattern. What
trusted patterns surround is extracted, of whatever form; a seed that no trusted pattern ever surrounds is not.

Defined cases: a null text is empty; rows that repeat id and text get equal spans; a null id is kept; an empty table
gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

# Base patterns. They match what the plain forms match: possessive runs only drop useless retries, and a match can
# start inside a run of its own characters only where the last one ended.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
KEY = r"(?<![A-Za-z0-9_-])(?=[a-z_-]*+[0-9])[0-9a-f]{32,}+(?![A-Za-z0-9_-])"  # seeds of the kind id
CANDIDATE = r"(?<![A-Za-z0-9_-])[A-Za-z_-]*+[0-9][A-Za-z0-9_-]{5,}+"
KINDS = ("email", "ip", "card", "phone")
SUPPORT = 3  # believed instances that a pattern needs
TRUST = 0.8  # score from which a pattern extracts
CONTEXT = 64  # characters before and after a span that are read for its patterns
TOKEN = r"[\p{L}\p{N}_]+|[^\p{L}\p{N}_\s]"  # a token of a pattern: a word or one other character


def spans(text: str, pattern: str, needs: str | None = None) -> Column:
    """array<struct<start, end, hit>> of the leftmost non-overlapping matches, in code points. The pieces between
    matches and the matches themselves give the places. needs: a string without which there is no match."""
    p = "r'" + pattern.replace("'", "\\'") + "'"
    found = f"""aggregate(zip_with(slice(split({text}, {p}, -1), 1, size(regexp_extract_all({text}, {p}, 0))), regexp_extract_all({text}, {p}, 0), (g, h) -> struct(g, h)),
      struct(0L AS at, CAST(array() AS ARRAY<STRUCT<start: BIGINT, end: BIGINT, hit: STRING>>) AS out),
      (s, x) -> struct(s.at + length(x.g) + length(x.h) AS at, array_append(s.out, named_struct('start', s.at + length(x.g), 'end', s.at + length(x.g) + length(x.h), 'hit', x.h)) AS out),
      s -> s.out)"""
    none = "CAST(array() AS ARRAY<STRUCT<start: BIGINT, end: BIGINT, hit: STRING>>)"
    return F.expr(f"IF(instr({text}, '{needs}') > 0, {found}, {none})" if needs else found)


_DIGITS = "regexp_replace(x.hit, '[^0-9]', '')"
_LUHN = f"""aggregate(transform(sequence(1, length({_DIGITS})), i -> CAST(substr({_DIGITS}, length({_DIGITS}) - i + 1, 1) AS INT) * IF(i % 2 = 0, 2, 1)),
  0, (a, d) -> a + IF(d > 9, d - 9, d)) % 10 = 0"""
_VALID = {
    "email": "true",
    "ip": "forall(split(x.hit, '[.]', -1), q -> length(ltrim('0', q)) <= 3 AND CAST(concat('0', right(ltrim('0', q), 3)) AS INT) <= 255)",
    "card": f"length({_DIGITS}) BETWEEN 13 AND 19 AND {_LUHN}",
    "phone": f"length({_DIGITS}) BETWEEN 9 AND 15",
}
_FORM = {"email": (EMAIL, "@"), "ip": (IP, "."), "card": (CARD, None), "phone": (PHONE, "+")}


def base_entities(docs: DataFrame) -> DataFrame:
    """doc_id, key (a hash of the text), the base spans of each kind, and nodes: seeds and candidates with their patterns."""
    df = C.texts_of(docs).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    df = df.select("doc_id", "text", *(spans("text", *_FORM[k]).alias(k) for k in KINDS), spans("text", CANDIDATE).alias("tokens"))
    df = df.select("doc_id", "text", *(F.expr(f"transform(filter({k}, x -> {_VALID[k]}), x -> struct('{k}' AS kind, x.start, x.end, x.hit))").alias(k) for k in KINDS), "tokens")
    hits = f"concat({', '.join(KINDS)})"
    free = f"filter(tokens, t -> NOT exists({hits}, x -> x.start < t.end AND t.start < x.end))"
    every = f"concat({hits}, transform({free}, t -> struct(IF(t.hit rlike r'^{KEY}$', 'id', '') AS kind, t.start, t.end, t.hit)))"
    before = f"regexp_extract_all(lower(substr(text, CAST(greatest(0, t.start - {CONTEXT}) AS INT) + 1, CAST(least({CONTEXT}, t.start) AS INT))), r'{TOKEN}', 0)"
    after = f"regexp_extract_all(lower(substr(text, CAST(t.end AS INT) + 1, {CONTEXT})), r'{TOKEN}', 0)"
    sides = f"transform({every}, t -> struct(t.kind, t.start, t.end, t.hit, {before} AS l, {after} AS r))"
    last = "array_join(slice(n.l, -least({k}, size(n.l)), {k}), ' ')"
    patterns = f"""filter(array(IF(size(n.l) > 1, concat('before ', {last.format(k=3)}), ''), IF(size(n.l) > 0 AND size(n.r) > 0, concat('around ', {last.format(k=2)}, ' _ ', n.r[0]), ''),
      IF(size(n.r) > 1, concat('after ', array_join(slice(n.r, 1, 2), ' ')), '')), p -> p <> '')"""
    df = df.select("doc_id", F.xxhash64("text").alias("key"), *KINDS, F.expr(sides).alias("sides"))
    return df.select("doc_id", "key", *KINDS, F.expr(f"transform(sides, n -> struct(n.kind, n.start, n.end, n.hit, {patterns} AS patterns))").alias("nodes"))


def trusted_patterns(edges: DataFrame, support: int = SUPPORT, trust: float = TRUST) -> DataFrame:
    """(pattern, score) from edges (pattern, hit, seed). An instance counts once for a pattern however often it occurs.
    Trusted patterns and believed instances only ever become more, so the rounds end when a round adds no pattern."""
    graph = edges.groupBy("pattern", "hit").agg(F.max("seed").alias("seed"))
    enough = graph.groupBy("pattern").agg(F.count("*").alias("n")).where(F.col("n") >= support)
    graph = C.written(graph.join(enough.select("pattern"), "pattern", "left_semi"))
    seeds = graph.where("seed = 1").select("hit")
    believed, count = seeds.distinct(), -1
    while True:
        of = graph.join(believed.withColumn("b", F.lit(1)), "hit", "left").groupBy("pattern").agg(F.count("b").alias("s"), F.count("*").alias("n"))
        good = C.written(of.where(F.col("s") >= support).select("pattern", (F.col("s") / F.col("n")).alias("score")).where(F.col("score") >= trust))
        found = good.count()
        if found == count:
            return good
        count = found
        believed = C.written(graph.join(good, "pattern", "left_semi").select("hit").unionByName(seeds).distinct())


def personal_data(docs: DataFrame, support: int = SUPPORT, trust: float = TRUST) -> DataFrame:
    """doc_id, key, the base spans of each kind, and found: the spans that trusted patterns add, and further places of
    the seeds that they confirm."""
    base = C.written(base_entities(docs))
    nodes = base.select("doc_id", "key", F.explode("nodes").alias("n")).select("doc_id", "key", "n.*")
    edges = nodes.select(F.explode("patterns").alias("pattern"), "hit", (F.col("kind") != "").cast("int").alias("seed"))
    good = trusted_patterns(edges, support, trust)
    free = nodes.where("kind IN ('', 'id')")
    by_pattern = C.written(free.withColumn("pattern", F.explode("patterns")).join(good.select("pattern"), "pattern", "left_semi").select("doc_id", "key", "start", "end", "hit", "kind"))
    again = free.where("kind = 'id'").join(by_pattern.where("kind = 'id'").select("hit").distinct(), "hit", "left_semi")
    found = by_pattern.select("doc_id", "key", "start", "end").unionByName(again.select("doc_id", "key", "start", "end")).distinct()
    found = found.groupBy("doc_id", "key").agg(F.sort_array(F.collect_list(F.struct(F.lit("id").alias("kind"), "start", "end"))).alias("found"))
    found = found.withColumnsRenamed({"doc_id": "d", "key": "k"})
    out = base.join(found, base["doc_id"].eqNullSafe(found["d"]) & (base["key"] == found["k"]), "left")
    return out.select("doc_id", "key", *KINDS, F.coalesce("found", F.expr("CAST(array() AS ARRAY<STRUCT<kind: STRING, start: BIGINT, end: BIGINT>>)")).alias("found"))


def redact(docs: DataFrame) -> DataFrame:
    """The documents with every span replaced by its kind in brackets; all columns stay."""
    i, k, s, h = C.fresh(docs, "_id", "_key", "_spans", "_h")
    places = f"sort_array(transform(concat({', '.join(f'transform({x}, y -> struct(y.kind, y.start, y.end))' for x in KINDS)}, found), x -> struct(x.start, x.end, x.kind)))"
    found = personal_data(docs).select(F.col("doc_id").alias(i), F.col("key").alias(k), F.expr(places).alias(s)).where(F.size(s) > 0).dropDuplicates([i, k])
    rows = docs.withColumn(h, F.xxhash64(F.coalesce(docs["text"].cast("string"), F.lit(""))))
    rows = rows.join(found, rows["doc_id"].cast("long").eqNullSafe(found[i]) & (rows[h] == found[k]), "left")
    built = f"""aggregate(`{s}`, struct(0L AS at, CAST(array() AS ARRAY<STRING>) AS out), (s, x) -> IF(x.start < s.at, s,
      struct(x.end AS at, array_append(s.out, concat(substr(text, CAST(s.at AS INT) + 1, CAST(x.start - s.at AS INT)), '<', x.kind, '>')) AS out)),
      s -> concat(array_join(s.out, ''), substr(text, CAST(s.at AS INT) + 1)))"""
    return rows.withColumn("text", F.expr(f"IF(`{s}` IS NULL, text, {built})")).select(*docs.columns)


def _listed(spans_: str) -> str:
    return f"transform({spans_}, x -> concat(x.kind, ':', x.start, ':', x.end))"


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = personal_data(C.table(spark, sf_dir, "documents"))
    base = f"concat({', '.join(_listed(k) for k in KINDS)})"
    return out.selectExpr("doc_id", *(f"CAST(size({k}) AS BIGINT) AS n_{k}" for k in KINDS), f"sha2(array_join({base}, ','), 256) AS base_sha256", f"array_join(concat({base}, {_listed('found')}), ',') AS spans")
