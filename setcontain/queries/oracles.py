"""SQL by element counts: never a containment test over a cross join."""

from __future__ import annotations

from ..workloads import ELEMENTS


def contained(a: str, b: str, strict: bool = False, other: bool = False) -> str:
    """id1, id2: sets of ``a`` (id, elem rows) contained in sets of ``b``."""
    conds = "c = n1" + (" AND n1 < n2" if strict else "") + (" AND id1 <> id2" if other else "")
    return f"""WITH a AS ({a}), b AS ({b}), na AS (SELECT id, count(*) AS n1 FROM a GROUP BY id), nb AS (SELECT id, count(*) AS n2 FROM b GROUP BY id),
m AS (SELECT a.id AS id1, b.id AS id2, count(*) AS c FROM a JOIN b ON a.elem = b.elem GROUP BY a.id, b.id)
SELECT id1, id2 FROM m JOIN na ON na.id = id1 JOIN nb ON nb.id = id2 WHERE {conds}"""


def named(a: str, b: str, **kw) -> str:
    return contained(ELEMENTS[a], ELEMENTS[b], **kw)


def equal_pairs(name: str, rows: str | None = None) -> str:
    """id1 < id2 with equal sets."""
    rows = rows or ELEMENTS[name]
    return f"""WITH s AS (SELECT id, list_sort(list(elem)) AS k FROM ({rows}) GROUP BY id)
SELECT x.id AS id1, y.id AS id2 FROM s x JOIN s y ON x.k = y.k AND x.id < y.id"""


def overlap(a: str, b: str, least: int, below: bool = False) -> str:
    cond = " WHERE a.id < b.id" if below else ""
    return f"""WITH a AS ({a}), b AS ({b})
SELECT a.id AS id1, b.id AS id2, count(*) AS common FROM a JOIN b ON a.elem = b.elem{cond} GROUP BY a.id, b.id HAVING count(*) >= {least}"""


def sets(rows: str) -> str:
    """id, card, members (joined sorted text)."""
    return f"SELECT id, count(*) AS card, string_agg(CAST(elem AS VARCHAR), ',' ORDER BY elem) AS members FROM ({rows}) GROUP BY id"
