"""DuckDB SQL of the operators that SQL can express."""

from __future__ import annotations

from planreuse.llm.preferences import PREFERENCES_SQL

_SPACE = r"[^\x20\x09-\x0D]+"
_ITEM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_LOWERED = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def _words(name: str, id_: str, table: str, text: str, pattern: str) -> str:
    return f"{name} AS MATERIALIZED (SELECT {id_}, unnest(ws) AS word, generate_subscripts(ws, 1) AS pos FROM (SELECT {id_}, regexp_extract_all({text}, '{pattern}') AS ws FROM {table}))"


def _windows(n: int, id_: str) -> str:
    over = f"(PARTITION BY {id_} ORDER BY pos ROWS BETWEEN CURRENT ROW AND {n - 1} FOLLOWING)"
    return f"string_agg(word, ' ') OVER {over} AS q, count(*) OVER {over} AS size"


SUBSTRING_SQL = f"""WITH {_words("w", "doc_id", "documents", "coalesce(text, '')", _SPACE)},
win AS (SELECT doc_id, pos, word, {_windows(50, "doc_id")} FROM w),
least AS (SELECT q, min(doc_id) AS lo FROM win WHERE size = 50 GROUP BY q HAVING min(doc_id) < max(doc_id)),
hit AS (SELECT win.doc_id, pos, word, CASE WHEN lo < win.doc_id AND size = 50 THEN pos END AS h FROM win LEFT JOIN least USING (q)),
gone AS (SELECT doc_id, pos, word, max(h) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) IS NOT NULL AS gone FROM hit),
per AS (SELECT doc_id, count(*) AS n_words, count(*) FILTER (gone) AS n_removed, string_agg(word, ' ' ORDER BY pos) FILTER (NOT gone) AS kept FROM gone GROUP BY 1)
SELECT d.doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM documents d LEFT JOIN per USING (doc_id)"""

JACCARD_SQL = f"""WITH RECURSIVE {_words("w", "doc_id", "documents", _LOWERED, _SPACE)},
win AS (SELECT doc_id, pos, {_windows(4, "doc_id")} FROM w),
s AS MATERIALIZED (SELECT DISTINCT doc_id, q FROM win WHERE size = 4 OR (pos = 1 AND size < 4)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
both_ AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s a JOIN s b ON a.q = b.q AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (SELECT a, b FROM both_ JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 85 * (x.n + y.n - i)),
edges AS MATERIALIZED (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (SELECT DISTINCT a AS doc_id, a AS other FROM edges UNION SELECT doc_id, b FROM reach JOIN edges ON a = other)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(c.component_id, d.doc_id) AS component_id FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT doc_id, min(other) AS component_id FROM reach GROUP BY 1) c USING (doc_id)"""

_SIZED = "\nUNION ALL ".join(f"SELECT doc_id, pos, {z} AS z, string_agg(word, ' ') OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {z - 1} FOLLOWING) AS q, count(*) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {z - 1} FOLLOWING) AS size FROM w WHERE {z} IN (SELECT z FROM items)" for z in range(1, 14))
DECONTAMINATION_SQL = f"""WITH {_words("w", "doc_id", "documents", _LOWERED, _ITEM)},
{_words("b", "item_id", "benchmark", _LOWERED, _ITEM)},
iw AS (SELECT item_id, pos, count(*) OVER (PARTITION BY item_id) AS n, {_windows(13, "item_id")} FROM b),
items AS MATERIALIZED (SELECT DISTINCT CAST(item_id AS VARCHAR) AS item, q, size AS z FROM iw WHERE size = 13 OR (n < 13 AND pos = 1)),
dw AS (SELECT * FROM ({_SIZED}) WHERE size = z),
hits AS MATERIALIZED (SELECT doc_id, pos, z, item FROM dw JOIN items USING (q, z)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(pos, pos + z)) AS p FROM hits) GROUP BY 1),
own AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS names FROM (SELECT DISTINCT doc_id, item FROM hits) GROUP BY 1),
nw AS (SELECT doc_id, count(*) AS n FROM w GROUP BY 1)
SELECT d.doc_id, coalesce(n, 0) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit > 0 AND 20 * n_hit >= n, false) AS contaminated
FROM documents d LEFT JOIN nw USING (doc_id) LEFT JOIN covered USING (doc_id) LEFT JOIN own USING (doc_id)"""

ORACLES: dict[str, str] = {
    "op1_substring_dedup": SUBSTRING_SQL, "op6_preference_formatting": PREFERENCES_SQL, "op8_jaccard_join": JACCARD_SQL, "op9_decontamination": DECONTAMINATION_SQL,
}
