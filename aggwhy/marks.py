"""Sets of values that are too long for a list in SQL: each is one bit of a column that rows get by a join on the value."""

from __future__ import annotations

from collections.abc import Hashable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .model import Predicate, Values

LISTED = 200  # values of a set that SQL lists
WORD = 63  # bits of a column that are used
MOST_BROADCAST = 500_000  # rows of a table of values up to which it is broadcast; beyond, it is shuffled


def lookup(rows: DataFrame, column: str, values: pa.Array, more: dict[str, pa.Array]) -> DataFrame:
    """rows with the columns `more`, by the value of a column; NULL where it is none of the values."""
    table = rows.sparkSession.createDataFrame(pa.table({"_v": values, **more}))
    table = F.broadcast(table) if len(values) <= MOST_BROADCAST else table
    return rows.join(table, rows[column] == table["_v"], "left").drop("_v")


class Marks:
    """Sets over the values of one column."""

    def __init__(self, column: str, values: pa.Array):
        self.column, self.values = column, values
        self.words: list[np.ndarray] = []
        self.tests: dict[Hashable, str] = {}

    def test(self, key: Hashable, member) -> str:
        """SQL that holds for the members of a set, NULL where the value is none of the known ones. member(): a mask over
        the values, asked for once for each key."""
        if key not in self.tests:
            word, bit = divmod(len(self.tests), WORD)
            if not bit:
                self.words.append(np.zeros(len(self.values), np.int64))
            self.words[word] |= member().astype(np.int64) << bit
            self.tests[key] = f"((m_{self.column}_{word} & {1 << bit}L) != 0)"
        return self.tests[key]

    def onto(self, rows: DataFrame) -> DataFrame:
        if not self.words:
            return rows
        return lookup(rows, self.column, self.values, {f"m_{self.column}_{k}": pa.array(w) for k, w in enumerate(self.words)})


def marked(df: DataFrame, preds: list[Predicate]) -> tuple[DataFrame, list[str]]:
    """df with the marks that the predicates need, and the SQL of each predicate over it."""
    sets: dict[str, dict[Values, None]] = {}
    for p in preds:
        for a, q in p.clauses:
            if isinstance(q, Values) and len(q.items) > LISTED:
                sets.setdefault(a, {})[q] = None
    marks, place = {}, {}
    for a, own in sets.items():
        values = list(set().union(*(q.items for q in own)))
        place[a] = {x: k for k, x in enumerate(values)}
        marks[a] = Marks(a, pa.array(values, to_arrow_type(df.schema[a].dataType)))

    def clause(a: str, q) -> str:
        if q not in sets.get(a, ()):
            return q.sql(a)

        def member() -> np.ndarray:
            out = np.zeros(len(place[a]), bool)
            out[[place[a][x] for x in q.items]] = True
            return out

        return marks[a].test(q, member)

    texts = [" AND ".join(clause(a, q) for a, q in p.clauses) or "TRUE" for p in preds]
    for m in marks.values():
        df = m.onto(df)
    return df, texts
