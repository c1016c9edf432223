"""Queries of the text operators, and the SQL of those that SQL can express."""

from __future__ import annotations

from .ann import op3_nearest_neighbours
from .jaccard_join import op10_jaccard_join
from .language_id import op2_language_id
from .mixing import op8_mixing
from .packing import op7_packing
from .pii import op6_pii
from .quality_classifier import op9_quality_classifier
from .quality_rules import op4_quality_rules
from .sharding import op1_sharding
from .suffix_dedup import op5_suffix_dedup

_QUERIES = (op1_sharding, op2_language_id, op3_nearest_neighbours, op4_quality_rules, op5_suffix_dedup, op6_pii, op7_packing, op8_mixing, op9_quality_classifier, op10_jaccard_join)


def queries() -> dict:
    return {q.__name__: q for q in _QUERIES}


_COMPONENTS = """
WITH RECURSIVE w AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')] ELSE list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) END AS g FROM w),
flat AS (SELECT doc_id, len(g) AS n, unnest(g) AS gram FROM s),
link AS (SELECT a.doc_id AS x, b.doc_id AS y FROM flat a JOIN flat b ON a.gram = b.gram AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
both_ AS (SELECT x, y FROM link UNION SELECT y, x FROM link),
reach(x, y) AS (SELECT x, y FROM both_ UNION SELECT r.x, b.y FROM reach r JOIN both_ b ON r.y = b.x)
SELECT s.doc_id, CAST(len(g) AS BIGINT) AS n_shingles, least(s.doc_id, coalesce(min(r.y), s.doc_id)) AS component_id FROM s LEFT JOIN reach r ON r.x = s.doc_id GROUP BY s.doc_id, len(g)"""


def oracle_sql() -> dict[str, str]:
    """op10; op5 in SQL takes minutes, and the others learn models, cut sequences or walk curves: tests hold those."""
    return {"op10_jaccard_join": _COMPONENTS}
