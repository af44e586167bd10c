"""DuckDB texts that compute the same results from the tables by other means: recursion over each graph's edges."""

from __future__ import annotations


def cleaned(view: str, where: str = "TRUE") -> str:
    """CTE ``e(batch_id, tx_id, src, dst, edge)``: set semantics, ends in order, loops and nulls gone."""
    return f"""raw AS ({view}),
e AS (SELECT DISTINCT batch_id, tx_id, least(src, dst) AS src, greatest(src, dst) AS dst, least(src, dst) || ' - ' || greatest(src, dst) AS edge
FROM raw WHERE src IS NOT NULL AND dst IS NOT NULL AND src != dst AND {where})"""


def frequent(minsup: int) -> str:
    return f"""f AS (SELECT tx_id, src, dst, edge FROM e WHERE edge IN (SELECT edge FROM e GROUP BY edge HAVING count(*) >= {minsup}))"""


def all_sets(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    """CTE ``s(es, support)``: all frequent sets up to ``cap`` edges, as sorted lists of names."""
    return f"""WITH RECURSIVE {cleaned(view, where)}, {frequent(minsup)},
p AS (SELECT tx_id, [edge] AS es FROM f UNION ALL SELECT p.tx_id, list_append(p.es, f.edge) FROM p JOIN f ON f.tx_id = p.tx_id AND f.edge > p.es[len(p.es)] WHERE len(p.es) < {cap}),
s AS (SELECT es, count(*) AS support FROM p GROUP BY es HAVING count(*) >= {minsup})"""


def connected_sets(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    """CTE ``s(es, support)`` of connected sets, each graph's sets grown by edges that touch them."""
    return f"""WITH RECURSIVE {cleaned(view, where)}, {frequent(minsup)},
p AS (SELECT tx_id, [edge] AS es, list_sort([src, dst]) AS vs FROM f UNION
SELECT p.tx_id, list_sort(list_append(p.es, f.edge)), list_sort(list_distinct(list_concat(p.vs, [f.src, f.dst]))) FROM p JOIN f ON f.tx_id = p.tx_id
WHERE len(p.es) < {cap} AND NOT list_contains(p.es, f.edge) AND (list_contains(p.vs, f.src) OR list_contains(p.vs, f.dst))),
s AS (SELECT es, count(*) AS support FROM p GROUP BY es HAVING count(*) >= {minsup})"""


SHOW = "SELECT array_to_string(es, ' + ') AS pattern, CAST(len(es) AS BIGINT) AS size, CAST(support AS BIGINT) AS support FROM s"


def isolated(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    """The weaker rule on top of all frequent sets."""
    return (
        all_sets(view, minsup, cap, where)
        + """, x AS (SELECT DISTINCT es, unnest(es) AS edge FROM s WHERE len(es) > 1), ends AS (SELECT DISTINCT edge, src, dst FROM e),
v AS (SELECT es, x.edge, src, dst FROM x JOIN ends ON x.edge = ends.edge),
n AS (SELECT es, u, count(*) AS c FROM (SELECT es, src AS u FROM v UNION ALL SELECT es, dst FROM v) GROUP BY es, u),
bad AS (SELECT DISTINCT v.es FROM v JOIN n a ON a.es = v.es AND a.u = v.src JOIN n b ON b.es = v.es AND b.u = v.dst WHERE a.c < 2 AND b.c < 2)
"""
        + SHOW
        + " WHERE es NOT IN (SELECT es FROM bad)"
    )


def _strict(view: str, minsup: int, cap: int, where: str, keep: bool) -> str:
    return (
        all_sets(view, minsup, cap, where)
        + """, ends AS (SELECT DISTINCT edge, src, dst FROM e),
x AS (SELECT es, unnest(es) AS edge FROM s),
r AS (SELECT es, list_sort([src, dst]) AS vs FROM s JOIN ends ON ends.edge = es[1] UNION
SELECT r.es, list_sort(list_distinct(list_concat(r.vs, [ends.src, ends.dst]))) FROM r JOIN x ON x.es = r.es JOIN ends ON ends.edge = x.edge
WHERE list_contains(r.vs, ends.src) OR list_contains(r.vs, ends.dst)),
reach AS (SELECT es, max(len(vs)) AS n FROM r GROUP BY es),
whole AS (SELECT es, count(DISTINCT u) AS n FROM (SELECT x.es, unnest([src, dst]) AS u FROM x JOIN ends ON ends.edge = x.edge) GROUP BY es),
ok AS (SELECT reach.es FROM reach JOIN whole ON reach.es = whole.es AND reach.n = whole.n)
"""
        + SHOW
        + f" WHERE es {'' if keep else 'NOT '}IN (SELECT es FROM ok)"
    )


def everything(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    return all_sets(view, minsup, cap, where) + "\n" + SHOW


def strict(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    return connected_sets(view, minsup, cap, where) + "\n" + SHOW


def disjoint(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    return _strict(view, minsup, cap, where, keep=False)


def gap(view: str, minsup: int, cap: int, where: str = "TRUE") -> str:
    """Sets that the weaker rule keeps though they fall apart."""
    return f"SELECT * FROM ({isolated(view, minsup, cap, where)}) EXCEPT SELECT * FROM ({strict(view, minsup, cap, where)})"
