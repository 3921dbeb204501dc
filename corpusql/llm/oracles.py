"""DuckDB twins of the operators that SQL can express, over the same tables."""

from __future__ import annotations

WORDS = r"list_filter(string_split_regex({text}, '[\x20\x09-\x0D]+'), lambda x: x <> '')"

OP7 = rf"""
WITH RECURSIVE t AS (SELECT doc_id, {WORDS.format(text="translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS ws FROM documents),
cut AS (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 1) + 1)) AS i FROM t WHERE len(ws) > 0),
sh AS (SELECT DISTINCT doc_id, array_to_string(CASE WHEN len(ws) >= 4 THEN ws[i:i + 3] ELSE ws END, ' ') AS s FROM cut),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
met AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS m FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT x, y FROM met JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * m >= 80 * (nx.n + ny.n - m)),
arcs AS (SELECT x, y FROM links UNION SELECT y, x FROM links),
walk AS (SELECT x AS doc_id, x AS seen FROM arcs UNION SELECT w.doc_id, arcs.y FROM walk w JOIN arcs ON w.seen = arcs.x),
comp AS (SELECT doc_id, min(seen) AS c FROM walk GROUP BY doc_id)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_shingles, coalesce(c, doc_id)::BIGINT AS component_id, coalesce(c, doc_id) = doc_id AS kept
FROM documents LEFT JOIN n USING (doc_id) LEFT JOIN comp USING (doc_id)
"""

OP4 = rf"""
WITH t AS (SELECT doc_id, source, coalesce(text, '') AS text, {WORDS.format(text="coalesce(text, '')")} AS ws FROM documents),
tri AS (SELECT doc_id, i, array_to_string(ws[i:i + 2], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM t WHERE len(ws) >= 3)),
twice AS (SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, g) AS k FROM tri) WHERE k > 1),
rep AS (SELECT doc_id, count(DISTINCT i + o) AS n FROM twice, (VALUES (0), (1), (2)) v(o) GROUP BY doc_id),
ln AS (SELECT doc_id, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM t),
m AS (SELECT t.doc_id, source, len(ws)::BIGINT AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
        len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words, len(ls) AS n_lines
      FROM t JOIN ln USING (doc_id) LEFT JOIN rep USING (doc_id)),
f AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, 100 * n_symbols > 10 * word_chars AS sf, 100 * n_dup_lines > 30 * n_lines AS lf FROM m),
h AS (SELECT source, count(*)::DOUBLE AS n, sum(sf::INT)::DOUBLE AS sn, sum(lf::INT)::DOUBLE AS dn FROM f GROUP BY source),
p AS (SELECT least(greatest(avg(sn / n), 1e-6), 1 - 1e-6) AS sm, coalesce(var_samp(sn / n), 0) AS sv, least(greatest(avg(dn / n), 1e-6), 1 - 1e-6) AS dm, coalesce(var_samp(dn / n), 0) AS dv, avg(1 / n) AS inv FROM h),
k AS (SELECT *, greatest(sm * (1 - sm) / greatest(sv - sm * (1 - sm) * inv, sm * (1 - sm) / 1e4) - 1, 1) AS sw, greatest(dm * (1 - dm) / greatest(dv - dm * (1 - dm) * inv, dm * (1 - dm) / 1e4) - 1, 1) AS dw FROM p),
v AS (SELECT source, (sn + sw * sm) / (n + sw) >= 0.5 AS ss, (dn + dw * dm) / (n + dw) >= 0.5 AS ds FROM h, k)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (sf AND ss) OR (lf AND ds) AS host_failed, NOT base_failed AND NOT ((sf AND ss) OR (lf AND ds)) AS kept
FROM f JOIN v ON f.source IS NOT DISTINCT FROM v.source
"""


def tree_sql(name: str, source: str, depth: int = 4) -> str:
    """CTEs that end in {name}(host, path, n, b, a, ..., template), from source(host, path, n, b, a, ...)."""
    parts = [f"{name}0 AS (SELECT *, list_filter(string_split(path, '/'), lambda x: x <> '') AS segs, '' AS prefix FROM {source})"]
    for k in range(depth):
        now = f"{name}{k}"
        parts.append(f"""{now}k AS (SELECT host, prefix, segs[{k + 1}] AS seg, sum(n) AS kn, sum(b) AS kb, sum(a) AS ka FROM {now} WHERE len(segs) > {k} GROUP BY ALL),
{now}s AS (SELECT *, sum(kn) OVER w AS nn, sum(kb) OVER w AS nb, sum(ka) OVER w AS na, kb + ka AS mine, sum(kb + ka) OVER w - kb - ka AS others FROM {now}k WINDOW w AS (PARTITION BY host, prefix)),
{now}r AS (SELECT *, mine > 0 AND others > 0 AND abs(kb / nullif(mine, 0) - (nb - kb) / nullif(others, 0))
    <= 1.96::DOUBLE * sqrt(nb / nullif(nb + na, 0) * (1 - nb / nullif(nb + na, 0)) * (1 / nullif(mine, 0) + 1 / nullif(others, 0))) AS alike FROM {now}s),
{now}l AS (SELECT host, prefix, seg FROM {now}r WHERE kn >= 5 AND kn >= 0.02::DOUBLE * nn AND NOT coalesce(alike, false)),
{name}{k + 1} AS (SELECT t.* REPLACE (CASE WHEN len(segs) <= {k} THEN t.prefix ELSE t.prefix || '/' || coalesce(l.seg, '*') END AS prefix)
    FROM {now} t LEFT JOIN {now}l l ON l.host = t.host AND l.prefix = t.prefix AND l.seg = t.segs[{k + 1}])""")
    parts.append(f"{name} AS (SELECT * EXCLUDE (segs, prefix), prefix || CASE WHEN len(segs) > {depth} THEN '/**' ELSE '' END AS template FROM {name}{depth})")
    return ",\n".join(parts)


def domain_sql(domains: int = 3) -> str:
    """CTEs d1, d2, ...: the odds of d0(host, path, n, b, a, rate, known) moved by each parent domain."""
    parts = []
    for k in range(1, domains + 1):
        parts.append(f"""e{k} AS (SELECT *, array_to_string(string_split(host, '.')[greatest(len(string_split(host, '.')) - {k - 1}, 1):], '.') AS dom FROM d{k - 1}),
f{k} AS (SELECT dom, (sum(b) + 4) / (sum((b + a) * rate) + 4) * (sum((b + a) * (1 - rate)) + 4) / (sum(a) + 4) AS factor FROM e{k} GROUP BY dom),
d{k} AS (SELECT * EXCLUDE (dom, factor) REPLACE (rate / (1 - rate) * factor / (1 + rate / (1 - rate) * factor) AS rate) FROM e{k} JOIN f{k} USING (dom))""")
    return ",\n".join(parts)


OP9 = f"""
WITH u AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
rules(said, rh, rp) AS (VALUES ('block', 'net', '/'), ('allow', 'example.net', '/en/'), ('block', 'example.com', '/de/'), ('allow', 'org', '/fr/')),
fit AS (SELECT host, path, arg_max(rh || rp, length(rh || rp)) AS rule, arg_max(said, length(rh || rp)) AS said
    FROM (SELECT DISTINCT host, path FROM p) JOIN rules ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY host, path),
c AS (SELECT host, path, count(*)::DOUBLE AS n, (count(*) FILTER (said = 'block'))::DOUBLE AS b, (count(*) FILTER (said = 'allow'))::DOUBLE AS a
    FROM p LEFT JOIN fit USING (host, path) GROUP BY host, path),
every AS (SELECT '' AS host, path, sum(n) AS n, sum(b) AS b, sum(a) AS a FROM c GROUP BY path),
{tree_sql("g", "every")},
base AS (SELECT (sum(b) + 1) / (sum(b) + sum(a) + 2) AS base FROM g),
gl AS (SELECT template, (sum(b) + 4 * any_value(base)) / (sum(b) + sum(a) + 4) AS rate, sum(b) + sum(a) AS known FROM g, base GROUP BY template),
d0 AS (SELECT c.*, rate, known FROM c JOIN g USING (path) JOIN gl USING (template)),
{domain_sql()},
{tree_sql("h", "d3")},
leaf AS (SELECT host, template, sum(b) AS lb, sum(a) AS la FROM h GROUP BY ALL),
bad AS (SELECT host, path, 'block' AS own FROM h JOIN leaf USING (host, template)
    WHERE greatest(known, lb + la) >= 5 AND (lb + 4 * CASE WHEN known >= 5 THEN rate ELSE 0.5::DOUBLE END) / (lb + la + 4) >= 0.8::DOUBLE AND host <> '' AND b + a < n)
SELECT page_id, host, path, rule, coalesce(said, own, 'allow') AS verdict FROM p LEFT JOIN fit USING (host, path) LEFT JOIN bad USING (host, path)
"""

SQL = {"op4_host_rules": OP4, "op7_minhash_dedup": OP7, "op9_url_templates": OP9}
