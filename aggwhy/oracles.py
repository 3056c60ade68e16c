"""SQL for the checking engine that states the best conjunction of any small search: cells, then the sums over every clause
of one attribute after the other, then the influence. It shares no code with the searches."""

from __future__ import annotations

LAST = {
    "sum": ("s", "coalesce(f.zs, 0) - (f.zs - p.zs)", "TRUE"),
    "count": ("n", "f.zn - (f.zn - p.zn)", "TRUE"),
    "avg": ("s", "f.zs / f.zn - (f.zs - p.zs) / nullif(f.zn - p.zn, 0)", "f.zn > p.zn"),
    "stddev": ("q", "sqrt(greatest(0, f.zq - f.zs * f.zs / f.zn) / nullif(f.zn - 1, 0)) - sqrt(greatest(0, f.zq - p.zq - (f.zs - p.zs) * (f.zs - p.zs) / nullif(f.zn - p.zn, 0)) / nullif(f.zn - p.zn - 1, 0))", "f.zn - p.zn > 1"),
}


def binned(rows: str, a: str, bins: int = 15) -> str:
    """The rows with b_<a>: the bin of a continuous column, between the smallest and the largest value of the rows."""
    inner = " + ".join(f"CAST(x >= lo + (hi - lo) * {k} / {bins} AS INT)" for k in range(1, bins))
    return f"SELECT * EXCLUDE (x, lo, hi), CASE WHEN x IS NOT NULL THEN {inner} END AS b_{a} FROM (SELECT *, CAST({a} AS DOUBLE) AS x, min(CAST({a} AS DOUBLE)) OVER () AS lo, max(CAST({a} AS DOUBLE)) OVER () AS hi FROM ({rows}) r) z"


def best_sql(rows: str, labels: str, agg: str, dims: dict[str, str], c: float, lam: float = 0.5, select: str | None = None, digits: int = 4, top: int = 1, most: int | None = None) -> str:
    """rows: SQL with g, val and the attributes; labels: SQL with g, out (TRUE for outliers) and v. dims: attribute →
    'run' (ranges of its distinct values) or 'value' (one value). The output has lo_<a>, hi_<a> or is_<a> for each
    attribute (NULL: no clause) and the influence. most: clauses at most."""
    base = f"rows_ AS (SELECT r.*, l.out, l.v FROM ({rows}) r JOIN ({labels}) l USING (g)), lab AS (SELECT DISTINCT g, out, v FROM rows_)"
    if agg == "stddev":
        base += ", mean_ AS (SELECT g, avg(val) AS m FROM rows_ GROUP BY g), data AS (SELECT rows_.* REPLACE (val - m AS val) FROM rows_ JOIN mean_ USING (g))"
    else:
        base += ", data AS (SELECT * FROM rows_)"
    sums = "count(*) AS zn, sum(val) AS zs, sum(CAST(val AS DOUBLE) * val) AS zq"
    steps = [base, f"f AS (SELECT g, {sums} FROM data GROUP BY g)", f"s0 AS (SELECT g, {', '.join(dims)}, {sums} FROM data GROUP BY g, {', '.join(dims)})"]
    keys: list[str] = []
    names = list(dims)
    for k, (a, how) in enumerate(dims.items(), 1):
        rest = "".join(f", {x}" for x in names[k:])
        old = "".join(f", {x}" for x in keys)
        if how == "run":
            steps.append(f"r{k} AS (SELECT x.{a} AS lo, y.{a} AS hi FROM (SELECT DISTINCT {a} FROM data) x JOIN (SELECT DISTINCT {a} FROM data) y ON x.{a} <= y.{a} WHERE x.{a} > (SELECT min({a}) FROM data) OR y.{a} < (SELECT max({a}) FROM data) UNION ALL SELECT NULL, NULL)")
            on, out = f"r.lo IS NULL OR {a} BETWEEN r.lo AND r.hi", f"r.lo AS lo_{a}, r.hi AS hi_{a}"
            new, by = [f"lo_{a}", f"hi_{a}"], "r.lo, r.hi"
        else:
            steps.append(f"r{k} AS (SELECT DISTINCT {a} AS x FROM data WHERE {a} IS NOT NULL UNION ALL SELECT NULL)")
            on, out = f"r.x IS NULL OR {a} = r.x", f"r.x AS is_{a}"
            new, by = [f"is_{a}"], "r.x"
        steps.append(f"s{k} AS (SELECT g{old}, {out}{rest}, sum(zn) AS zn, sum(zs) AS zs, sum(zq) AS zq FROM s{k - 1} JOIN r{k} r ON {on} GROUP BY g{old}, {by}{rest})")
        keys += new
    ks = ", ".join(keys)
    one = [f"({'lo' if how == 'run' else 'is'}_{a} IS NOT NULL)" for a, how in dims.items()]
    clauses = " + ".join(f"CAST({x} AS INT)" for x in one)
    _, change, defined = LAST[agg]
    within = f" AND {clauses} <= {most}" if most else ""
    return f"""WITH {', '.join(steps)}, d AS (SELECT {', '.join('p.' + k for k in keys)}, lab.out, lab.v, p.zn AS n, ({change}) AS d, {defined} AS fine FROM s{len(dims)} p JOIN f USING (g) JOIN lab USING (g) WHERE {clauses} > 0{within}),
      i AS (SELECT {ks}, {lam} * sum(CASE WHEN out THEN v * d / pow(n, {c}) ELSE 0 END) / (SELECT count(*) FILTER (out) FROM lab) - {1 - lam} * max(CASE WHEN NOT out THEN abs(d / pow(n, {c})) ELSE 0 END) AS influence FROM d GROUP BY ALL HAVING bool_and(fine))
      SELECT {select or ks}, round(influence, {digits}) AS influence FROM i ORDER BY influence DESC, {ks} LIMIT {top}"""
