"""SQL that states the same results without our methods: plain products, and chains within an independent bound."""

from __future__ import annotations

from closegroups.sources.views import sql_of


def dist(a: str, b: str, d: int, metric: str = "l2") -> str:
    if metric == "l2":
        return "(" + " + ".join(f"({a}.c{i} - {b}.c{i}) * ({a}.c{i} - {b}.c{i})" for i in range(d)) + ")"
    gaps = [f"abs({a}.c{i} - {b}.c{i})" for i in range(d)]
    return "(" + " + ".join(gaps) + ")" if metric == "l1" else f"greatest({', '.join(gaps)})" if d > 1 else gaps[0]


def product(view: str, terms: list[int], d: int = 2, metric: str = "l2", k: int = 1) -> str:
    """Every combination, ordered by diameter and ids."""
    m, names = len(terms), [f"t{i}" for i in range(len(terms))]
    pairs = [dist(a, b, d, metric) for i, a in enumerate(names) for b in names[i + 1 :]]
    diameter = "0" if not pairs else pairs[0] if len(pairs) == 1 else f"greatest({', '.join(pairs)})"
    ids = ", ".join(f"t{i}.obj_id AS id{i + 1}" for i in range(m))
    lists = ", ".join(f"(SELECT * FROM v WHERE term = {t}) t{i}" for i, t in enumerate(terms))
    return f"WITH v AS MATERIALIZED ({sql_of(view, 'duck')}) SELECT cast({diameter} AS bigint) AS d, {ids} FROM {lists} ORDER BY d, {', '.join(f'id{i + 1}' for i in range(m))} LIMIT {k}"


def chain(view: str, terms: list[int], d: int = 2, metric: str = "l2", k: int = 1) -> str:
    """Joins term by term, with all pairs within a bound: twice the smallest radius around a tuple of the first term."""
    m = len(terms)
    ctes = [f"v AS MATERIALIZED ({sql_of(view, 'duck')})"] + [f"t{i} AS MATERIALIZED (SELECT * FROM v WHERE term = {t})" for i, t in enumerate(terms)]
    for i in range(1, m):
        ctes.append(f"n{i} AS MATERIALIZED (SELECT t0.obj_id, min({dist('t0', f't{i}', d, metric)}) AS r FROM t0, t{i} GROUP BY 1)")
    if m > 1:
        radius = "greatest(" + ", ".join(f"n{i}.r" for i in range(1, m)) + ")" if m > 2 else "n1.r"
        joins = "n1" + "".join(f" JOIN n{i} USING (obj_id)" for i in range(2, m))
        ctes.append(f"b AS MATERIALIZED (SELECT {4 if metric == 'l2' else 2} * min({radius}) AS bound FROM {joins})")
    cols = lambda i: ", ".join(f"t{i}.c{a} AS p{i}c{a}" for a in range(d))
    ctes.append(f"g0 AS MATERIALIZED (SELECT t0.obj_id AS id1, {cols(0)}, cast(0 AS bigint) AS d FROM t0)")
    for i in range(1, m):
        gap = []
        for j in range(i):
            one = dist("g", "t", d, metric)
            for a in range(d):
                one = one.replace(f"g.c{a}", f"g.p{j}c{a}").replace(f"t.c{a}", f"t{i}.c{a}")
            gap.append(one)
        own = f"greatest(g.d, {', '.join(gap)})"
        ctes.append(f"g{i} AS MATERIALIZED (SELECT g.* EXCLUDE (d), t{i}.obj_id AS id{i + 1}, {cols(i)}, cast({own} AS bigint) AS d FROM g{i - 1} g, t{i}, b WHERE {' AND '.join(f'{x} <= b.bound' for x in gap)})")
    ids = ", ".join(f"id{i + 1}" for i in range(m))
    return f"WITH {', '.join(ctes)} SELECT d, {ids} FROM g{m - 1} ORDER BY d, {ids} LIMIT {k}"
