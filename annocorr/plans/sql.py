"""SQL of the derived relations and of mining by plain self-joins (left sides of at most two members)."""
from __future__ import annotations

from ..functions.measures import INTERESTING_SQL, MEASURES_SQL
from ..sources.fixtures import BASE_SQL, CLASSES, ITEMS_SQL

KEYWORD_SQL = "CASE " + " ".join("WHEN " + " OR ".join(f"contains(lower(text), '{w}')" for w in ws) + f" THEN '{c}'" for c, (_, _, ws) in CLASSES.items()) + " ELSE 'Others' END"
LABELS_SQL = f"labels_of AS (SELECT DISTINCT 'com:' || text AS ann, {KEYWORD_SQL} AS class FROM com)"
GATT_SQL = f"{LABELS_SQL}, gatt AS (SELECT tid, ann FROM att UNION SELECT tid, 'class:' || class FROM att JOIN labels_of USING (ann) WHERE class <> 'Others')"


def patterns_sql(att: str = "att", p: str = "", tuples: str = "o9", items: str = "di", an: int = 2, ad: int = 1000) -> str:
    """CTEs {p}fa, {p}pairs (ann, lhs, n), {p}lefts (lhs, n), {p}sets1..3 of frequent patterns."""
    n = f"(SELECT count(*) FROM {tuples})"
    ok = f"count(*) * {ad} >= {an} * {n}"
    return f"""{p}fa AS (SELECT ann, count(*) AS n FROM {att} GROUP BY ann HAVING {ok}),
{p}held AS (SELECT a.tid, a.ann FROM {att} a JOIN {p}fa USING (ann)),
{p}pairs AS (
  SELECT ann, item AS lhs, count(*) AS n FROM {p}held JOIN {items} USING (tid) GROUP BY 1, 2 HAVING {ok}
  UNION ALL SELECT ann, x.item || '&' || y.item, count(*) FROM {p}held h JOIN {items} x ON x.tid = h.tid JOIN {items} y ON y.tid = h.tid AND x.item < y.item GROUP BY 1, 2 HAVING {ok}),
{p}lefts AS (
  SELECT item AS lhs, count(*) AS n FROM {items} GROUP BY 1
  UNION ALL SELECT x.item || '&' || y.item, count(*) FROM {items} x JOIN {items} y ON y.tid = x.tid AND x.item < y.item GROUP BY 1),
{p}sets1 AS (SELECT ann AS a, n FROM {p}fa),
{p}sets2 AS (SELECT x.ann AS a, y.ann AS b, count(*) AS n FROM {p}held x JOIN {p}held y ON x.tid = y.tid AND x.ann < y.ann GROUP BY 1, 2 HAVING {ok}),
{p}sets3 AS (SELECT x.ann AS a, y.ann AS b, z.ann AS c, count(*) AS n FROM {p}held x JOIN {p}held y ON x.tid = y.tid AND x.ann < y.ann JOIN {p}held z ON z.tid = x.tid AND y.ann < z.ann GROUP BY 1, 2, 3 HAVING {ok})"""


def rules_sql(att: str = "att", p: str = "", tuples: str = "o9", items: str = "di", an: int = 2, ad: int = 1000, gn: int = 95, gd: int = 100, related: str | None = None) -> str:
    """CTEs up to {p}rules (kind, lhs, rhs, four counts)."""
    n = f"(SELECT count(*) FROM {tuples})"
    apart = lambda *v: "" if not related else " AND " + " AND ".join(f"NOT EXISTS (SELECT 1 FROM {related} q WHERE q.x = {a} AND q.y = {b})" for i, a in enumerate(v) for b in v[i + 1 :])
    return f"""{patterns_sql(att, p, tuples, items, an, ad)},
{p}raw AS (
  SELECT 'd2a' AS kind, lhs, p.ann AS rhs, p.n AS n_both, l.n AS n_lhs, f.n AS n_rhs FROM {p}pairs p JOIN {p}lefts l USING (lhs) JOIN {p}fa f ON f.ann = p.ann
  UNION ALL SELECT 'a2a', u.l, u.r, s.n, x.n, y.n FROM {p}sets2 s, LATERAL (VALUES (s.a, s.b), (s.b, s.a)) u(l, r) JOIN {p}sets1 x ON x.a = u.l JOIN {p}sets1 y ON y.a = u.r WHERE true{apart('u.l', 'u.r')}
  UNION ALL SELECT 'a2a', u.l || '&' || u.m, u.r, s.n, x.n, y.n FROM {p}sets3 s, LATERAL (VALUES (s.a, s.b, s.c), (s.a, s.c, s.b), (s.b, s.c, s.a)) u(l, m, r)
    JOIN {p}sets2 x ON x.a = u.l AND x.b = u.m JOIN {p}sets1 y ON y.a = u.r WHERE true{apart('s.a', 's.b', 's.c')}),
{p}rules AS (SELECT *, {n} AS n_total FROM {p}raw WHERE n_both * {gd} >= {gn} * n_lhs)"""


def with_base(body: str, extra: str = "") -> str:
    return f"WITH {BASE_SQL}, {ITEMS_SQL}{', ' + extra if extra else ''}{body}"


def rules_query(where: str = "true", select: str = MEASURES_SQL, table: str = "rules", extra: str = "", **kw) -> str:
    return with_base(f", {rules_sql(**kw)} SELECT {select} FROM {table} WHERE {where}", extra)


RULES_INTERESTING = INTERESTING_SQL
