"""Common tables of the DuckDB twins: raw and distinct triples, ids, encoded triples, statistics."""

from ..sources.mapping import SQL_S, SQL_U, SQL_Y

R = 8


def ids_of(reducers: int = R) -> str:
    return f""",
occ AS (SELECT s AS label FROM raw UNION ALL SELECT p FROM raw UNION ALL SELECT o FROM raw),
cnt AS (SELECT label, count(*) AS n FROM occ GROUP BY label),
red AS (SELECT label, n, CAST(CAST('0x' || substr(md5(label), 1, 8) AS BIGINT) % {reducers} AS INTEGER) AS red FROM cnt),
loc AS (SELECT *, row_number() OVER (PARTITION BY red ORDER BY n DESC, label) - 1 AS loc FROM red),
keys AS (SELECT CAST(r.range AS INTEGER) AS red, count(l.label) AS num_keys FROM range({reducers}) r LEFT JOIN red l ON l.red = r.range GROUP BY 1),
offs AS (SELECT red, num_keys, least, CAST(least * {reducers} + coalesce(sum(num_keys - least) OVER (ORDER BY red ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS first
  FROM keys, (SELECT min(num_keys) AS least FROM keys)),
ids AS (SELECT label, n, CAST(CASE WHEN loc < least THEN loc * {reducers} + red ELSE first + loc - least END AS BIGINT) AS id FROM loc JOIN offs USING (red))"""


ENCODED = """,
enc AS (SELECT a.id AS s, b.id AS p, c.id AS o FROM t JOIN ids a ON a.label = t.s JOIN ids b ON b.label = t.p JOIN ids c ON c.label = t.o)"""

RAW = {"u": "WITH " + SQL_U, "y": "WITH " + SQL_Y, "s": "WITH " + SQL_S}
IDS = {k: v + ids_of() for k, v in RAW.items()}
ENC = {k: v + ENCODED for k, v in IDS.items()}
