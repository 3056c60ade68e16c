"""Decontamination: slots within each occurrence, and windows that have few literal words."""

from __future__ import annotations

import pytest
from pyspark.sql import SparkSession

from aggwhy.llm import decontam

ITEM = "Anna walks 12 km every day with her dog and then she runs 5 km more near the river"
OTHER = "Once Maria walks 40 km every day with her dog and then she runs 7 km more near the river"


@pytest.fixture(scope="module")
def spark(tmp_path_factory):
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("ck"))).getOrCreate()


def found(spark, docs, items):
    docs = spark.createDataFrame(docs, "doc_id long, text string")
    items = spark.createDataFrame(items, "item_id long, text string")
    return {(r.doc_id, r.item_id): r.exact for r in decontam.matches(docs, items).collect()}


def test_each_occurrence_is_judged(spark):
    sheet = f"{ITEM}. Then {OTHER}. At last {OTHER.replace('Maria', 'Olga').replace('40', '41').replace('7', '8')}"
    docs = [(1, sheet), (2, ITEM), (2, OTHER), (3, f"so {OTHER}. And {OTHER.replace('Maria', 'Olga').replace('40', '41').replace('7', '8')}"), (None, sheet)]
    assert found(spark, docs, [(7, ITEM)]) == {(1, 7): True, (2, 7): True, (3, 7): False, (None, 7): True}


def test_few_literal_words(spark):
    sums = "What is 12 + 45 - 3 * 7 / 2 + 11 * 4 - 6"
    docs = [(1, f"so (a) {sums} and on"), (2, sums.replace("45", "46")), (3, "see the Grand Canyon now"), (4, "it is grand")]
    assert found(spark, docs, [(1, sums), (2, "Grand Canyon")]) == {(1, 1): True, (3, 2): True}


def test_first_word_in_both_forms(spark):
    item = "Name the largest moon of the planet Saturn"
    docs = [(1, f"(q) {item}"), (2, item), (3, f"It ends. {item.replace('Saturn', 'Neptune')}")]
    assert found(spark, docs, [(1, item)]) == {(1, 1): True, (2, 1): True, (3, 1): False}


def test_names_at_the_start_of_a_sentence(spark):
    item = "The train is late. Maria waits for 20 minutes at the old station and then she walks home alone"
    docs = [(1, item.replace("Maria", "Anna").replace("20", "35")), (2, item), (3, "so it is. Rivers run for 20 minutes past the old mill and then they fall into the sea below")]
    assert found(spark, docs, [(1, item)]) == {(1, 1): False, (2, 1): True}
    short = "Peter buys apples and pears at the big market"
    assert found(spark, [(1, f"It rains. {short.replace('Peter', 'Laura')}")], [(1, short)]) == {(1, 1): False}


def test_clean_judges_rows_by_their_texts(spark):
    rows = [(None, ITEM, "a"), (1, ITEM, "b"), (1, "an innocent text that shares an id with another row here", "c"), (None, None, "d"), (2, "", "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _h string")
    items = spark.createDataFrame([(7, ITEM)], "item_id long, text string")
    out = decontam.clean(docs, items)
    assert out.columns == docs.columns and sorted(r._h for r in out.collect()) == ["c", "d", "e"]
    assert decontam.clean(docs.limit(0), items).count() == 0 and decontam.clean(docs, items.limit(0)).count() == 5


def plain_matches(docs: list[tuple], items: list[tuple]) -> set:
    """(doc_id, item_id) by loops over all words of all rows: the rules of the docstring, without hashes or joins."""
    import re

    units = set(decontam.UNITS)

    def words(text):
        out, at = [], 0
        for m in re.finditer(r"[^\x20\x09-\x0D]+", text or ""):
            core = re.search(r"[0-9A-Za-z\x80-\U0010ffff](?:.*[0-9A-Za-z\x80-\U0010ffff])?", m[0], re.S)
            if core:
                out.append((core[0], m[0], (text[at : m.start() + core.start()])))
                at = m.start() + core.start()
        return out

    def forms(text):
        ws, first, second = words(text), [], []
        low = lambda x: "".join(c.lower() if c.isascii() else c for c in x)
        for k, (w, _, gap) in enumerate(ws):
            capital = len(w.encode()) > 1 and "A" <= w[0] <= "Z" and "a" <= w[1] <= "z"
            opens = k == 0 or ws[k - 1][1][-1] in ".!?:" or "\n" in gap
            if w[0].isascii() and w[0].isdigit():
                code = second_code = "<number>"
            elif low(w) in units and k and ws[k - 1][0][0].isascii() and ws[k - 1][0][0].isdigit():
                code = second_code = "<unit>"
            elif capital and not opens:
                code = second_code = "<name>"
            else:
                code = low(w)
                second_code = "<name>" if capital else code
            first.append((code, low(w)))
            second.append((second_code, low(w)))
        return first, second

    def windows(seq, n, forms_):
        for at in range(len(seq) - n + 1):
            own = seq[at : at + n]
            yield at, tuple(c for c, _ in own), [w for c, w in own if c.startswith("<")], sum(not c.startswith("<") for c, _ in own)

    hits = set()
    for item_id, text in items:
        a, b = forms(text)
        n = min(8, len(a))
        if not n:
            continue
        wid, of = {}, {}
        for at, code, slots, literal in windows(a, n, None):
            plain = tuple(w for _, w in a[at : at + n])
            key = ("plain", plain) if literal < 4 else ("form", code)
            wid.setdefault(key, at)
            of.setdefault(key, []).append((at, wid[key], [] if literal < 4 else slots))
        for at, code, slots, literal in windows(b, n, None):
            if b[at : at + n] != a[at : at + n]:
                plain = tuple(w for _, w in a[at : at + n])
                own = ("plain", plain) if sum(not c.startswith("<") for c, _ in a[at : at + n]) < 4 else ("form", tuple(c for c, _ in a[at : at + n]))
                key = ("plain", plain) if literal < 4 else ("form", code)
                entry = (at, wid[own], [] if literal < 4 else slots)
                if entry not in of.setdefault(key, []):
                    of[key].append(entry)
        total, templates_ = len(set(wid.values())), len({w for k, w in wid.items() if k[0] == "form"} | {e[1] for k, es in of.items() if k[0] == "form" for e in es})
        for doc_id, body in docs:
            c, d = forms(body)
            got = []
            for seq, second in ((c, False), (d, True)):
                for at, code, slots, literal in windows(seq, n, None):
                    if second and seq[at : at + n] == c[at : at + n]:
                        continue
                    if literal >= 4:
                        got += [(at - e[0], e[1], True, list(zip(e[2], slots, strict=True))) for e in of.get(("form", code), [])]
                    if not second:
                        got += [(at - e[0], e[1], False, []) for e in of.get(("plain", tuple(w for _, w in seq[at : at + n])), [])]

            def agree(rows):
                if len({w for _, w, _, _ in rows}) < min(3, total) and not (templates_ and len({w for _, w, t, _ in rows if t}) >= min(3, templates_)):
                    return False
                values = {}
                for _, _, _, z in rows:
                    for k, v in z:
                        values.setdefault(k, set()).add(v)
                return not values or sum(len(v) == 1 for v in values.values()) / len(values) >= 0.5

            if got and (agree(got) or any(agree([g for g in got if g[0] == o]) for o in {g[0] for g in got})):
                hits.add((doc_id, item_id))
    return hits


def test_query_equals_the_plain_version(spark):
    """On tables: every benchmark item against every document, with re-parameterised copies of the items added."""
    import re

    from aggwhy.llm import common as C

    sf = "/root/testdata/sf0.001"
    docs = [(r.doc_id, r.text) for r in C.table(spark, sf, "documents").select("doc_id", "text").collect()]
    items = [(r.item_id, r.text) for r in C.table(spark, sf, "benchmark").collect()]
    changed = [(10_000 + i, "Before it. " + re.sub(r"[0-9]+", lambda m: str(int(m[0][:6]) + 3), t) + " and after") for i, t in items]
    want = plain_matches(docs + changed, items)
    got = {(r.doc_id, r.item_id) for r in decontam.matches(spark.createDataFrame(docs + changed, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert got == want
    caught = {d - 10_000 for d, i in got if d >= 10_000 and d - 10_000 == i}
    assert len(caught) >= 0.95 * len(items)
