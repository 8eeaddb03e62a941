"""DuckDB SQL that recounts every itemset of a family, for holding the engine's answers against."""

from __future__ import annotations

from .conditions import Condition, to_sql
from .sources.families import ROWS_SQL

#: Longest itemset that the recount lists; beyond the longest answer at the thresholds asked.
LENGTHS = {"basket_year": 5, "event_week": 5, "name_region": 20, "toy": 5, "doc_lang": 2}
LETTERS = {"basket_year": "abcd", "event_week": "abcd", "name_region": "abcde", "toy": ["a1", "a2"], "doc_lang": ["de", "en", "es", "fr"]}


def counts(family: str, longest: int | None = None) -> str:
    """WITH clause: b (ds, tid, item), n (ds, n), k (ds, itemset, len, c), w (itemset, cnt_*, n_*)."""
    names = LETTERS[family]
    wide = ", ".join(f"coalesce(max(CASE WHEN ds = '{d}' THEN c END), 0) AS cnt_{d}" for d in names)
    sizes = ", ".join(f"(SELECT n FROM n WHERE ds = '{d}') AS n_{d}" for d in names)
    return f"""WITH RECURSIVE b AS ({ROWS_SQL[family]}
), n AS (SELECT ds, count(DISTINCT tid) AS n FROM b GROUP BY ds
), p AS (
  SELECT ds, tid, item AS last, item AS itemset, 1 AS len FROM b
  UNION ALL SELECT p.ds, p.tid, b.item, p.itemset || '|' || b.item, p.len + 1 FROM p JOIN b ON p.ds = b.ds AND p.tid = b.tid AND b.item > p.last WHERE p.len < {longest or LENGTHS[family]}
), k AS (SELECT ds, itemset, max(len) AS len, count(*) AS c FROM p GROUP BY ds, itemset
), w AS (SELECT itemset, max(len) AS len, {wide}, {sizes} FROM k GROUP BY itemset)
"""


def supports(names) -> str:
    return ", ".join(f"cast(cnt_{d} AS DOUBLE) / n_{d} AS supp_{d}" for d in names)


def answer(family: str, condition: Condition, names, longest: int | None = None) -> str:
    return f"{counts(family, longest)} SELECT itemset, {supports(names)} FROM w WHERE {to_sql(condition, {d: f'n_{d}' for d in LETTERS[family]})}"


def mined(family: str, dataset: str, p: int, q: int, longest: int | None = None) -> str:
    return f"{counts(family, longest)} SELECT itemset, c AS cnt FROM k JOIN n USING (ds) WHERE ds = '{dataset}' AND c * {q} >= {p} * n"


def values(columns: str, rows: list[tuple]) -> str:
    def show(v) -> str:
        return f"'{v}'" if isinstance(v, str) else f"cast({v!r} AS DOUBLE)" if isinstance(v, float) else f"cast({v} AS BIGINT)"

    return "SELECT * FROM (VALUES " + ", ".join("(" + ", ".join(map(show, r)) + ")" for r in rows) + f") AS t({columns})"
