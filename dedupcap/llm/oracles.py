"""DuckDB twins of the queries that SQL can express."""

from __future__ import annotations

from collections.abc import Sequence

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def jaccard(width: int, percent: int) -> str:
    """Components of the exact join, for small tables."""
    return f"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(text, '{_UPPER}', '{_LOWER}'), '[^\\x20\\x09-\\x0D]+') AS words FROM documents),
s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(words) < {width} THEN words ELSE words[k:k + {width - 1}] END AS sh
  FROM w, unnest(range(1, greatest(len(words) - {width - 1}, least(len(words), 1)) + 1)) AS t(k)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (
  SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= {percent} * (a.n + b.n - c)),
both_ways AS (SELECT x, y FROM e UNION ALL SELECT y, x FROM e),
reach AS (SELECT x, y FROM both_ways UNION SELECT r.x, b.y FROM reach r JOIN both_ways b ON r.y = b.x)
SELECT d.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, least(d.doc_id, min(reach.y))::BIGINT AS component_id
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN reach ON reach.x = d.doc_id GROUP BY d.doc_id"""


def url_filter(rules: Sequence[tuple[str, str, str]]) -> str:
    """The longest rule; other pages by all urls that links reach from theirs, one url after another."""
    small = lambda x: f"translate({x}, '{_UPPER}', '{_LOWER}')"
    cut = lambda x, k: f"regexp_extract({x}, '(?s)^(.*?)://([^/?#]*)([^?#]*)(\\??[^#]*)', {k})"
    same = lambda x: f"CASE WHEN contains({x}, '://') THEN {small(cut(x, 1))} || '://' || {small(cut(x, 2))} || {cut(x, 3)} || {cut(x, 4)} END"
    table = ", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in rules)
    # The folder of a page and its target's path, segments followed one by one; a last . or .. stands for a folder.
    walked = (
        "'/' || array_to_string(list_reduce(list_transform(string_split(substr(regexp_replace({0}, '/(\\.\\.?)$', '/\\1/'), 2), '/'), lambda s: [s]),"
        " lambda got, x: CASE x[1] WHEN '.' THEN got WHEN '..' THEN got[1:greatest(len(got) - 1, 0)] ELSE got || x END, CAST([] AS VARCHAR[])), '/')"
    )
    quote = "[\"'']?"
    return f"""
WITH RECURSIVE rules(verdict, rule_host, rule_path) AS (VALUES {table}),
u AS (SELECT page_id, url, html, coalesce({small(cut("url", 2))}, '') AS host, coalesce({cut("url", 3)}, '') AS path, {same("url")} AS node FROM pages),
tag AS (
  SELECT url, regexp_extract(unnest(regexp_extract_all(html, '(?is)<link\\b[^>]*\\srel\\s*=\\s*{quote}\\s*canonical[^>]*>')), '(?is)\\shref\\s*=\\s*{quote}\\s*([^"''\\s>]+)', 1) AS goal FROM u WHERE node IS NOT NULL
  UNION ALL
  SELECT url, regexp_extract(unnest(regexp_extract_all(html, '(?is)<meta\\b[^>]*\\shttp-equiv\\s*=\\s*{quote}\\s*refresh[^>]*>')), '(?is)\\burl\\s*=\\s*{quote}([^"''\\s>]+)', 1) FROM u WHERE node IS NOT NULL),
t AS (
  SELECT url, regexp_replace(goal, '(?i)&(amp|#38|#x26);', '&', 'g') AS goal, regexp_extract(url, '(?s)^.*?://[^/?#]*') AS root FROM tag WHERE goal <> ''),
p AS (
  SELECT url, goal, root, regexp_extract(goal, '(?s)^[^?#]*') AS own, substr(goal, length(regexp_extract(goal, '(?s)^[^?#]*')) + 1) AS rest, {cut("url", 3)} AS here FROM t),
g AS (
  SELECT url, CASE
    WHEN regexp_matches(goal, '^[A-Za-z][A-Za-z0-9+.\\-]*://') THEN goal
    WHEN regexp_matches(goal, '^[A-Za-z][A-Za-z0-9+.\\-]*:') OR goal LIKE '#%' THEN NULL
    WHEN goal LIKE '//%' THEN split_part(url, '//', 1) || goal
    WHEN goal LIKE '/%' THEN root || {walked.format("own")} || rest
    WHEN goal LIKE '?%' THEN root || here || rest
    ELSE root || {walked.format("('/' || regexp_extract(here, '(?s)^/(.*/)', 1) || own)")} || rest END AS goal FROM p),
e AS (SELECT {same("url")} AS a, {same("goal")} AS b FROM g WHERE goal IS NOT NULL),
w AS (SELECT a, b FROM e UNION SELECT b, a FROM e),
reach AS (SELECT a, b FROM w UNION SELECT reach.a, w.b FROM reach JOIN w ON reach.b = w.a),
asked AS (SELECT DISTINCT node AS name, host, path FROM u UNION SELECT DISTINCT b, coalesce({small(cut("b", 2))}, ''), coalesce({cut("b", 3)}, '') FROM reach),
fits AS (
  SELECT DISTINCT host, path, first_value(verdict) OVER best AS verdict, first_value(rule_host || rule_path) OVER best AS rule
  FROM (SELECT DISTINCT host, path FROM asked) x JOIN rules ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path)
  WINDOW best AS (PARTITION BY host, path ORDER BY length(rule_host || rule_path) DESC, rule_host DESC, rule_path DESC)),
said AS (
  SELECT reach.a, bool_or(fits.verdict = 'allow') AS allowed, bool_or(fits.verdict = 'block') AS blocked
  FROM reach JOIN asked ON asked.name = reach.b JOIN fits USING (host, path) GROUP BY 1)
SELECT u.page_id, u.host, u.path, fits.rule, coalesce(fits.verdict, CASE WHEN said.blocked AND NOT said.allowed THEN 'block' ELSE 'allow' END) AS verdict
FROM u LEFT JOIN fits ON fits.host = u.host AND fits.path = u.path LEFT JOIN said ON said.a = u.node"""
