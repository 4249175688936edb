"""SQL for DuckDB of the queries that SQL can express, built from the operators' own constants."""

from __future__ import annotations

from dupest.llm import decontam, line_dedup, quality, url_filter, warc

_SPACE = r"[\x20\x09-\x0D]"
_ANY_WORD = r"[^\x20\x09-\x0D]"


def op1() -> str:
    def symbols(text: str) -> str:
        return f"(length({text}) - length(regexp_replace({text}, '[{quality.SYMBOLS}]', '', 'g')))"

    def n_words(text: str) -> str:
        return f"len(list_filter(string_split_regex({text}, '{_SPACE}+'), lambda x: x <> ''))"

    starts = "|".join(quality.BOILERPLATE)
    return rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, list_filter(string_split_regex(text, '{_SPACE}+'), lambda x: x <> '') AS w FROM d),
windows AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, w[i], w[i + 1], w[i + 2]) AS n
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM w)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM windows WHERE n > 1) GROUP BY doc_id),
l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d),
judged AS (SELECT doc_id, line, CASE
    WHEN regexp_matches(line, '(?:[|»›·•][^|»›·•]*){{3}}') THEN 1
    WHEN 3 * {symbols('line')} > {n_words('line')} THEN 2
    WHEN {n_words('line')} >= 5 AND 2 * length(regexp_replace(line, '[^\p{{Lu}}]', '', 'g')) > length(regexp_replace(line, '[^\p{{L}}]', '', 'g')) THEN 3
    WHEN regexp_matches(line, '(?i)^{_SPACE}*(?:©|{starts})') THEN 4
    WHEN {n_words('line')} < 20 AND NOT regexp_matches(line, '[.!?:;,…。！？)"''”’»]') THEN 5 ELSE 0 END AS rule
  FROM l WHERE regexp_matches(line, '{_ANY_WORD}')),
lines AS (SELECT doc_id, count(*) - count(DISTINCT line) AS dup, count(*) FILTER (rule > 0) AS failed,
    coalesce(sum(length(regexp_replace(line, '{_SPACE}', '', 'g'))) FILTER (rule > 0), 0) AS gone FROM judged GROUP BY doc_id),
base AS (SELECT d.doc_id, len(w.w)::BIGINT AS n_words, length(regexp_replace(text, '{_SPACE}', '', 'g'))::BIGINT AS word_chars,
    {symbols('text')}::BIGINT AS n_symbols, coalesce(dup, 0)::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words,
    coalesce(failed, 0)::BIGINT AS n_failed_lines, coalesce(gone, 0)::BIGINT AS gone
  FROM d JOIN w USING (doc_id) LEFT JOIN covered c USING (doc_id) LEFT JOIN lines USING (doc_id)),
told AS (SELECT * EXCLUDE (gone), CASE WHEN word_chars = 0 THEN 0.0::DOUBLE ELSE round(gone::DOUBLE / word_chars, 6) END AS lost,
    n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM base)
SELECT *, NOT base_failed AND lost <= {quality.MOST_LOST} AS kept FROM told
"""


def op4() -> str:
    """Without masks: agreeing tokens by diagonal of document and item, then every window around an agreeing token."""
    tokens = r"list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '')"

    def side(table: str, key: str) -> str:
        return f"SELECT {key}, len(t) AS n, unnest(t) AS w, unnest(range(0, len(t))) AS i FROM (SELECT {key}, {tokens} AS t FROM {table})"

    return f"""
WITH d AS ({side('documents', 'doc_id')}), b AS ({side('benchmark', 'item_id')}),
same AS (SELECT doc_id, item_id, d.i - b.i AS diagonal, b.i AS j, d.n AS n_doc, b.n AS n_item, least(b.n, {decontam.WINDOW}) AS of FROM d JOIN b USING (w)),
enough AS (SELECT *, count(*) OVER (PARTITION BY doc_id, item_id, diagonal) AS c FROM same QUALIFY c >= {decontam.LEAST_SHARE} * of),
windows AS (SELECT doc_id, item_id, diagonal, of, n_doc, n_item, unnest(range(j - of + 1, j + 1)) AS a FROM enough),
counted AS (SELECT doc_id, item_id, of, count(*) AS n FROM windows WHERE a >= 0 AND a + of <= n_item AND a + diagonal >= 0 AND a + diagonal + of <= n_doc GROUP BY doc_id, item_id, of, diagonal, a)
SELECT doc_id, item_id, max(n)::BIGINT AS n_agree, max(of)::BIGINT AS of FROM counted WHERE n >= {decontam.LEAST_SHARE} * of GROUP BY doc_id, item_id
"""


def op6() -> str:
    trimmed = "regexp_replace({0}, '^" + _SPACE + "+|" + _SPACE + "+$', '', 'g')"
    return f"""
WITH pages AS (SELECT doc_id, source, text, coalesce(source, chr(0)) AS host, string_split(text, chr(10)) AS lines FROM documents),
once AS (SELECT DISTINCT host, text FROM pages WHERE text IS NOT NULL),
each AS (SELECT DISTINCT host, text, {trimmed.format('line')} AS line FROM (SELECT host, text, unnest(string_split(text, chr(10))) AS line FROM once)),
bad AS (SELECT host, line FROM each JOIN (SELECT host, count(*) AS total FROM once GROUP BY host) USING (host) WHERE line <> ''
  GROUP BY host, line, total HAVING count(*) >= {line_dedup.LEAST_PAGES} AND count(*) > {line_dedup.RATIO}::DOUBLE * total),
cut AS (SELECT p.*, list_filter(p.lines, lambda x: NOT list_contains(coalesce(b.bad, []), {trimmed.format('x')})) AS kept
  FROM pages p LEFT JOIN (SELECT host, list(line) AS bad FROM bad GROUP BY host) b USING (host))
SELECT doc_id, source, coalesce(len(lines), 0)::BIGINT AS n_lines, coalesce(len(lines) - len(kept), 0)::BIGINT AS n_dropped,
  md5(array_to_string(kept, chr(10))) AS text_md5 FROM cut
"""


def op8() -> str:
    """Host rules by SQL; the pattern rules as one list of regular expressions."""
    rules = ", ".join(f"('{h}', '{p}', '{v}')" for h, p, v in url_filter.HOST_RULES)
    low = "translate(url, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    parts = []
    for pattern in url_filter.PATTERN_RULES:
        regex, anchored = url_filter.to_regex(pattern)
        text = f"substr({low}, strpos({low}, '://') + 3)" if anchored else low
        parts.append(f"{'mark > 0 AND ' * anchored}regexp_matches({text}, '{regex}', 's')")
    blocked = " OR ".join(f"({p})" for p in parts)
    return f"""
WITH rules(rule_host, rule_path, rule_verdict) AS (VALUES {rules}),
cut AS (SELECT page_id, url, strpos(coalesce(url, ''), '://') AS mark, substr(url, strpos(url, '://') + 3) AS rest FROM pages),
parts AS (SELECT page_id, url, mark, CASE WHEN mark > 0 THEN translate(regexp_extract(rest, '^[^/?#]*', 0, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
    CASE WHEN mark > 0 THEN regexp_extract(rest, '^[^/?#]*([^?#]*)', 1, 's') ELSE '' END AS path FROM cut),
best AS (SELECT page_id, arg_max(rule_host || rule_path, length(rule_host || rule_path)) AS rule, arg_max(rule_verdict, length(rule_host || rule_path)) AS verdict
  FROM parts JOIN rules ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path) GROUP BY page_id)
SELECT p.page_id, host, path, rule, coalesce(verdict, CASE WHEN url IS NOT NULL AND ({blocked}) THEN 'block' ELSE 'allow' END) AS verdict
FROM parts p LEFT JOIN best USING (page_id)
"""


def op9() -> str:
    """A record is its headers (two characters end a line, the id has 36), the body, and four characters more."""
    fixed = ["WARC/1.0", "WARC-Type: resource", f"WARC-Record-ID: <urn:uuid:{'x' * 36}>", f"WARC-Date: {warc.DATE}", "WARC-Target-URI: ", f"WARC-Block-Digest: sha256:{'x' * 64}", "Content-Type: text/html", "Content-Length: ", "", "", ""]
    return f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS body, replace(replace(coalesce(url, ''), chr(13), '%0D'), chr(10), '%0A') AS target FROM pages)
SELECT page_id, ({sum(len(x) + 2 for x in fixed)} + strlen(target) + length(strlen(body)::VARCHAR) + strlen(body))::BIGINT AS record_length, sha256(body) AS sha256, page_id % 211 <> 7 AS intact FROM p
"""
