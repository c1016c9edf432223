"""DuckDB SQL that answers the same questions by exhaustive means, without any mining code.

Frequent itemsets come from all subsets of condensed rows (short rows) or from a recursive
extension item by item (sets); generators and closed patterns then fall out of one-item drops.
"""

from __future__ import annotations

from .workloads import Workload

_SUBSET = "list_filter(items, lambda x, i: (m >> (i - 1)) & 1 = 1)"


def transactions(w: Workload) -> str:
    """WITH members up to ``tx`` (y, items) and ``tot`` (n, np, nn)."""
    items = "items" if w.attrs is None else f"list_sort(list_distinct(list_filter([{', '.join(f'a{i}' for i in range(1, w.attrs + 1))}], lambda x: x IS NOT NULL)))"
    return (
        f"{w.before}base AS ({w.sql}), tx AS (SELECT tid, CAST(y AS BOOLEAN) AS y, {items} AS items FROM base WHERE y IS NOT NULL), "
        "tot AS (SELECT count(*) AS n, count(*) FILTER (WHERE y) AS np, count(*) FILTER (WHERE NOT y) AS nn FROM tx), "
        "cond AS (SELECT items, count(*) FILTER (WHERE y) AS wp, count(*) FILTER (WHERE NOT y) AS wn FROM tx GROUP BY items)"
    )


def threshold(ms: float) -> str:
    return f"CAST(ceil({ms} * n - 1e-9) AS BIGINT)" if 0 < ms < 1 else str(int(ms))


def frequent(w: Workload, ms: float, longest: int | None = None) -> str:
    """WITH members up to ``freq`` (p, sp, sn)."""
    if w.attrs is not None and w.attrs <= 8:
        return f"WITH {transactions(w)}, sub AS (SELECT {_SUBSET} AS p, wp, wn FROM cond, LATERAL (SELECT unnest(range(0, CAST(1 << len(items) AS BIGINT))) AS m)), freq AS (SELECT p, CAST(sum(wp) AS BIGINT) AS sp, CAST(sum(wn) AS BIGINT) AS sn FROM sub GROUP BY p HAVING sum(wp) + sum(wn) >= (SELECT {threshold(ms)} FROM tot))"
    return f"""WITH RECURSIVE {transactions(w)}, lim AS (SELECT {threshold(ms)} AS ms FROM tot), freq(p, sp, sn) AS (
 SELECT CAST([] AS VARCHAR[]), np, nn FROM tot WHERE n >= (SELECT ms FROM lim) UNION ALL
 SELECT list_append(f.p, i.item), CAST(sum(t.wp) AS BIGINT), CAST(sum(t.wn) AS BIGINT) FROM freq f JOIN cond t ON list_has_all(t.items, f.p), unnest(t.items) i(item)
 WHERE (len(f.p) = 0 OR i.item > f.p[-1]) GROUP BY f.p, i.item HAVING sum(t.wp) + sum(t.wn) >= (SELECT ms FROM lim))"""


def classes(w: Workload, ms: float) -> str:
    """WITH members up to ``gens`` and ``closed`` (p, sp, sn) and ``cls`` (closed, gens, k, sp, sn)."""
    return (
        frequent(w, ms)
        + """, drops AS (SELECT p, sp, sn, list_filter(p, lambda x: x <> d) AS sub FROM freq, unnest(p) u(d)),
 same AS (SELECT d.p AS big, f.p AS small FROM drops d JOIN freq f ON f.p = d.sub WHERE f.sp + f.sn = d.sp + d.sn),
 gens AS (SELECT * FROM freq f WHERE NOT EXISTS (SELECT 1 FROM same WHERE big = f.p)), closed AS (SELECT * FROM freq f WHERE NOT EXISTS (SELECT 1 FROM same WHERE small = f.p)),
 cls AS (SELECT c.p AS closed, list(g.p) AS gl, list_sort(list(array_to_string(g.p, '|'))) AS gens, count(*) AS k, c.sp, c.sn FROM closed c JOIN gens g ON g.sp = c.sp AND g.sn = c.sn AND list_has_all(c.p, g.p) GROUP BY c.p, c.sp, c.sn)"""
    )


_RATED = """, cells AS (SELECT *, CAST(sp AS DOUBLE) AS ed, CAST(sn AS DOUBLE) AS en, CAST(np - sp AS DOUBLE) AS ud, CAST(nn - sn AS DOUBLE) AS un FROM {source}, tot),
 rated AS (SELECT *, CASE WHEN en * ud <> 0 THEN ed * un / (en * ud) WHEN ed * un > 0 THEN 'inf'::DOUBLE END AS oratio,
 CASE WHEN ed + en <> 0 AND ud + un <> 0 THEN CASE WHEN ud * (ed + en) <> 0 THEN ed * (ud + un) / (ud * (ed + en)) WHEN ed * (ud + un) > 0 THEN 'inf'::DOUBLE END END AS rrisk,
 CASE WHEN (ed+en)*(ud+un)*(ed+ud)*(en+un) <> 0 THEN power(ed*un - en*ud, 2) * (ed+en+ud+un) / ((ed+en)*(ud+un)*(ed+ud)*(en+un)) END AS chi,
 CASE WHEN ed*un + en*ud <> 0 THEN (ed*un - en*ud) / (ed*un + en*ud) END AS q,
 CASE WHEN sqrt(ed*un) + sqrt(en*ud) <> 0 THEN (sqrt(ed*un) - sqrt(en*ud)) / (sqrt(ed*un) + sqrt(en*ud)) END AS yy,
 CASE WHEN ed+ud <> 0 AND en+un <> 0 THEN CASE WHEN en*(ed+ud) <> 0 THEN ed*(en+un)/(en*(ed+ud)) WHEN ed*(en+un) > 0 THEN 'inf'::DOUBLE END END AS gr FROM cells)"""


def rated(source: str) -> str:
    """WITH members up to ``rated``: measures of the rows of ``source``."""
    return _RATED.format(source=source)


def finite(c: str, name: str) -> str:
    """A measure rounded, null where infinite, and a flag for that."""
    return f"CASE WHEN NOT isinf({c}) THEN round({c}, 6) END AS {name}, coalesce(isinf({c}), false) AS {name}_infinite"


#: Cost counters of the matching step; the rarest item of a generator is that of least support, ties by token.
MATCHING_COST = """, single AS (SELECT p[1] AS token, sp + sn AS s FROM freq WHERE len(p) = 1),
 keyed AS (SELECT g.p, g.sp, g.sn, (SELECT arg_min(token, (s, token)) FROM single WHERE list_contains(g.p, token)) AS k FROM gens g)
 SELECT 'generators' AS counter, CAST(count(*) AS BIGINT) AS value FROM gens UNION ALL SELECT 'closed', count(*) FROM closed UNION ALL SELECT 'levels', CAST(max(len(p)) AS BIGINT) FROM gens
 UNION ALL SELECT 'pairs_by_support', count(*) FROM gens g JOIN closed c ON g.sp = c.sp AND g.sn = c.sn
 UNION ALL SELECT 'pairs_by_support_and_item', count(*) FROM keyed g JOIN closed c ON g.sp = c.sp AND g.sn = c.sn AND (len(g.p) = 0 OR list_contains(c.p, g.k))"""

CLASS_COLUMNS = "array_to_string(closed, '|') AS closed, array_to_string(gens, ' ; ') AS generators, sp AS s_pos, sn AS s_neg"
MEASURE_COLUMNS = f"{finite('oratio', 'odds_ratio')}, {finite('rrisk', 'relative_risk')}, round(chi, 6) AS chi2, round(q, 6) AS yule_q, round(yy, 6) AS yule_y, {finite('gr', 'growth_rate')}"


def passing(or_min: float | None = None, rr_min: float | None = None, chi2_min: float | None = None) -> str:
    tests = []
    if or_min is not None:
        tests.append(f"(ed*un <> 0 OR en*ud <> 0) AND ed*un >= {or_min}*(en*ud)")
    if rr_min is not None:
        tests.append(f"ed+en <> 0 AND ud+un <> 0 AND (ed*(ud+un) <> 0 OR ud*(ed+en) <> 0) AND ed*(ud+un) >= {rr_min}*(ud*(ed+en))")
    if chi2_min is not None:
        tests.append(f"chi >= {chi2_min}")
    return " AND ".join(tests) or "true"


def borders(w: Workload, ms: float, at_least: str = "1", **limits) -> str:
    """The merged border of each slice: antichains of class bounds, as texts."""
    return (
        classes(w, ms)
        + rated("cls")
        + f""", live AS (SELECT sp AS n, closed, gl FROM rated WHERE sp >= {at_least} AND {passing(**limits)}),
 lefts AS (SELECT DISTINCT n, p FROM (SELECT n, unnest(gl) AS p FROM live)), rights AS (SELECT DISTINCT n, closed AS p FROM live),
 lo AS (SELECT n, p FROM lefts a WHERE NOT EXISTS (SELECT 1 FROM lefts b WHERE b.n = a.n AND len(b.p) < len(a.p) AND list_has_all(a.p, b.p))),
 hi AS (SELECT n, p FROM rights a WHERE NOT EXISTS (SELECT 1 FROM rights b WHERE b.n = a.n AND len(b.p) > len(a.p) AND list_has_all(b.p, a.p)))
 SELECT l.n AS n, l.t AS lefts, r.t AS rights FROM (SELECT n, array_to_string(list_sort(list(array_to_string(p, '|'))), ' ; ') AS t FROM lo GROUP BY n) l JOIN (SELECT n, array_to_string(list_sort(list(array_to_string(p, '|'))), ' ; ') AS t FROM hi GROUP BY n) r ON l.n = r.n"""
    )
