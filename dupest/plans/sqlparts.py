"""Parts of the oracle's SQL (DuckDB): block tables and measures as common table expressions."""

from __future__ import annotations

from dupest.functions.blocks import BASE, CUT, MODULUS, WINDOW
from dupest.plans.workloads import PHASE


def fp(content: str) -> str:
    return f"('0x' || substr(md5({content}), 1, 15))::BIGINT"


def fixed(source: str, size: int, file_id: str = "doc_id", text: str = "text", extra: str = "") -> str:
    """SELECT of fixed blocks in characters."""
    more = f", {extra}" if extra else ""
    return f"""SELECT file_id, block_no, strlen(content)::BIGINT AS size, {fp('content')} AS fp{more} FROM (
  SELECT {file_id} AS file_id, k AS block_no, substr({text}, k * {size} + 1, {size}) AS content{more}
  FROM (SELECT *, unnest(range(0, (length({text}) + {size - 1}) // {size})) AS k FROM {source}))"""


def lines(source: str, separator: str = "chr(10)", extra: str = "", file_id: str = "doc_id", text: str = "text") -> str:
    more = f", {extra}" if extra else ""
    return f"""SELECT file_id, strlen(content)::BIGINT AS size, {fp('content')} AS fp{more} FROM (
  SELECT {file_id} AS file_id, unnest(string_split({text}, {separator})) AS content{more} FROM {source}) WHERE content <> ''"""


def row(*columns: str) -> str:
    """Canonical text of a row."""
    parts = [f"coalesce(replace(replace({c}::VARCHAR, '\\', '\\\\'), chr(1), '\\1'), '\\N')" for c in columns]
    return " || chr(1) || ".join(parts)


ROWS = {
    "lineitem": ("lineitem", row("l_orderkey", "l_linenumber")),
    "orders": ("orders", row("o_custkey", "o_orderstatus", "o_orderpriority")),
    "events": ("events", row("user_id", "event_type", "props")),
    "part": ("part", row("p_name", "p_brand", "round(p_retailprice * 100)::BIGINT")),
}


def rows(table: str) -> str:
    name, content = ROWS[table]
    return f"SELECT 1::BIGINT AS size, {fp(content)} AS fp FROM {name}"


def exact(blocks: str, by: str = "") -> str:
    """The exact measures of a table expression of blocks."""
    key = f"{by}, " if by else ""
    group = f"GROUP BY {by}" if by else ""
    return f"""SELECT {key}n_blocks, n_distinct, distinct_bytes, total_bytes, round(distinct_bytes::DOUBLE / total_bytes, 6) AS ratio, round(1 - distinct_bytes::DOUBLE / total_bytes, 6) AS savings
FROM (SELECT {key}sum(c)::BIGINT AS n_blocks, count(*) AS n_distinct, sum(size)::BIGINT AS distinct_bytes, sum(size * c)::BIGINT AS total_bytes
  FROM (SELECT {key}fp, min(size) AS size, count(*) AS c FROM ({blocks}) GROUP BY {key}fp) {group})"""


def estimate(blocks: str, m: int, x: int, z: float, unit: str = "size") -> str:
    return f"""SELECT divisor, remainder, n_distinct, sample_bytes, est_distinct_bytes, total_bytes, round(r, 6) AS ratio, round(1 - r, 6) AS savings, round(sb, 6) AS sbar, round(sd, 6) AS std_error,
  round(est_distinct_bytes / (1 + {z!r} * sd), 3) AS ci_low, CASE WHEN {z!r} * sd < 1 THEN round(est_distinct_bytes / (1 - {z!r} * sd), 3) END AS ci_high, round({z!r} * sqrt(sb / sample_bytes), 6) AS achieved_alpha
FROM (SELECT *, est_distinct_bytes::DOUBLE / total_bytes AS r, sqrt({m - 1} * sb / est_distinct_bytes) AS sd FROM (
  SELECT {m}::BIGINT AS divisor, {x}::BIGINT AS remainder, count(*) AS n_distinct, sum(s)::BIGINT AS sample_bytes, ({m} * sum(s))::BIGINT AS est_distinct_bytes,
    (SELECT sum({unit}) FROM ({blocks}))::BIGINT AS total_bytes, sum(s * s)::DOUBLE / sum(s) AS sb
  FROM (SELECT fp, min({unit}) AS s FROM ({blocks}) WHERE fp % {m} = {x} GROUP BY fp)))"""


#: The change-log volume, its log and the volume afterwards, as common table expressions.
def log_ctes(size: int) -> str:
    return f"""docs AS (SELECT doc_id, text, (SELECT n.text FROM documents n WHERE n.doc_id = d.doc_id + 1 AND n.text IS NOT NULL) AS nxt FROM documents d WHERE text IS NOT NULL),
gen0 AS ({fixed('docs', size)}),
w1 AS ({fixed('(SELECT doc_id, nxt FROM docs WHERE doc_id % 10 = 3 AND nxt IS NOT NULL)', size, text='nxt')}),
w2 AS (SELECT * FROM ({fixed('(SELECT doc_id, substr(text, 1, length(text) // 2) AS half FROM docs WHERE doc_id % 10 = 7)', size, text='half')}) QUALIFY row_number() OVER (PARTITION BY file_id ORDER BY block_no DESC) = 1),
w3 AS ({fixed('(SELECT -1 - doc_id AS doc_id, text FROM docs WHERE doc_id % 5 = 0)', size)}),
writes AS (SELECT *, {PHASE} + file_id AS seq FROM w1 UNION ALL SELECT *, {2 * PHASE} + file_id FROM w2 UNION ALL SELECT *, {4 * PHASE} - 1 - file_id FROM w3),
dead AS (SELECT doc_id AS file_id FROM docs WHERE doc_id % 17 = 0),
after AS (SELECT doc_id, CASE WHEN doc_id % 10 = 3 AND nxt IS NOT NULL THEN nxt WHEN doc_id % 10 = 7 THEN substr(text, 1, length(text) // 2) ELSE text END AS text FROM docs WHERE doc_id % 17 <> 0
  UNION ALL SELECT -1 - doc_id, text FROM docs WHERE doc_id % 5 = 0),
live AS ({fixed('after', size)})"""


def bytes_of_phases() -> str:
    """phase, bytes: the volume before the changes and after each phase (beside ``log_ctes``)."""
    old, new = "strlen(text)", "CASE WHEN doc_id % 10 = 3 AND nxt IS NOT NULL THEN strlen(nxt) ELSE strlen(text) END"
    short = f"CASE WHEN doc_id % 10 = 7 THEN strlen(substr(text, 1, length(text) // 2)) ELSE {new} END"
    left = f"CASE WHEN doc_id % 17 <> 0 THEN {short} ELSE 0 END"
    every = (old, new, short, left, f"{left} + CASE WHEN doc_id % 5 = 0 THEN strlen(text) ELSE 0 END")
    return " UNION ALL ".join(f"SELECT {i} AS phase, coalesce(sum({x}), 0)::BIGINT AS bytes FROM docs" for i, x in enumerate(every))


def variable(source: str, least: int, average: int, most: int, file_id: str = "doc_id", text: str = "text") -> str:
    """SELECT of content-defined blocks: candidates by the window's hash, then one cut after the other in all files at once."""
    powers = [pow(BASE, j, MODULUS) for j in range(WINDOW)]
    h = " + ".join(f"b[p - {j}] * {x}" for j, x in enumerate(powers))
    return f"""SELECT file_id, row_number() OVER (PARTITION BY file_id ORDER BY e) - 1 AS block_no, e - s AS size, {fp('unhex(substr(h, 2 * s + 1, 2 * (e - s)))')} AS fp FROM (
  WITH RECURSIVE files AS (SELECT {file_id} AS file_id, hex(encode({text})) AS h, strlen({text})::BIGINT AS n FROM {source} WHERE strlen({text}) > 0),
  codes AS (SELECT file_id, n, list_transform(regexp_extract_all(h, '..'), lambda x: ('0x' || x)::INTEGER) AS b FROM files),
  found AS (SELECT file_id, p AS c FROM (SELECT file_id, b, unnest(range({WINDOW}, n)) AS p FROM codes) WHERE ({h}) % {MODULUS} % {average} = {CUT}),
  walk(file_id, n, s, e) AS (SELECT file_id, n, 0::BIGINT, 0::BIGINT FROM files UNION ALL
    SELECT w.file_id, w.n, w.e, coalesce(min(f.c), least(w.e + {most}, w.n)) FROM walk w LEFT JOIN found f ON f.file_id = w.file_id AND f.c >= w.e + {least} AND f.c <= w.e + {most} WHERE w.e < w.n GROUP BY w.file_id, w.n, w.e)
  SELECT file_id, h, s, e FROM walk JOIN files USING (file_id) WHERE e > 0)"""
