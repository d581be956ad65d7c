"""DuckDB SQL for the queries that SQL can express, from the tables alone."""

from __future__ import annotations

import string

from mvgraph.llm import line_dedup
from mvgraph.llm.url_reputation import TWO_LABEL_SUFFIXES

WORDS = r"[^\x20\x09-\x0D]+"

REPEATED_WORDS = rf"""
WITH split AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{WORDS}') AS ws FROM documents),
windows AS (SELECT doc_id, i, md5(array_to_string(ws[i:i + 19], ' ')) AS h FROM split, unnest(range(1, len(ws) - 18)) t(i)),
gone AS (SELECT doc_id, i FROM windows QUALIFY row_number() OVER (PARTITION BY h ORDER BY doc_id, i) > 1),
lost AS (SELECT DISTINCT doc_id, unnest(range(i, i + 20)) AS j FROM gone),
placed AS (SELECT doc_id, j, ws[j] AS word FROM split, unnest(range(1, len(ws) + 1)) t(j)),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY j) AS text FROM placed ANTI JOIN lost USING (doc_id, j) GROUP BY doc_id),
removed AS (SELECT doc_id, count(*) AS n FROM lost GROUP BY doc_id)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n, 0)::BIGINT AS n_removed, sha256(coalesce(kept.text, '')) AS kept_sha256
FROM split LEFT JOIN kept USING (doc_id) LEFT JOIN removed USING (doc_id)
"""

def _doubled(steps: int) -> str:
    """Tables that add digests a1, a2, .. of 2, 4, .. bytes from each place on, one out of two of those before."""
    return ",\n".join(f"h{k + 1} AS (SELECT *, hash(a{k}, lead(a{k}, {2**k}) OVER w) AS a{k + 1} FROM h{k} WINDOW w AS (PARTITION BY doc_id ORDER BY i))" for k in range(steps))


#: Bytes are pairs of hex digits here; 400 = 256 + 128 + 16.
REPEATED_BYTES = f"""
WITH text AS (SELECT doc_id, regexp_extract_all(hex(encode(coalesce(text, ''))), '..') AS x FROM documents),
h0 AS (SELECT doc_id, i, b, hash(b) AS a0 FROM (SELECT doc_id, unnest(x) AS b, generate_subscripts(x, 1) AS i FROM text)),
{_doubled(8)},
windows AS (SELECT doc_id, i, b, CASE WHEN lead(i, 399) OVER w IS NOT NULL THEN hash(a8, lead(a7, 256) OVER w, lead(a4, 384) OVER w) END AS h FROM h8 WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
found AS (SELECT doc_id, i, b, h IS NOT NULL AND count(*) OVER (PARTITION BY h) > 1 AS again FROM windows),
marked AS (SELECT doc_id, i, b, coalesce(max(CASE WHEN again THEN i END) OVER (PARTITION BY doc_id ORDER BY i) > i - 400, false) AS lost FROM found),
edges AS (SELECT *, lost AND NOT lag(lost, 1, false) OVER (PARTITION BY doc_id ORDER BY i) AS starts FROM marked),
parts AS (SELECT doc_id, count(*) FILTER (WHERE lost) AS n, count(*) FILTER (WHERE starts) AS spans, coalesce(string_agg(b, '' ORDER BY i) FILTER (WHERE NOT lost), '') AS kept FROM edges GROUP BY doc_id)
SELECT doc_id, len(x)::BIGINT AS n_bytes, coalesce(n, 0)::BIGINT AS n_removed, coalesce(spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept, ''))) AS kept_sha256
FROM text LEFT JOIN parts USING (doc_id)
"""

NEAR_DUPLICATES = rf"""
WITH RECURSIVE split AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}'), '{WORDS}') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(ws) = 1 THEN ws[1] ELSE ws[i] || ' ' || ws[i + 1] END AS g FROM split, unnest(range(1, greatest(len(ws), 2))) t(i) WHERE len(ws) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
z AS (SELECT doc_id, n, g FROM s JOIN n USING (doc_id)),
met AS (SELECT a.doc_id AS x, b.doc_id AS y, any_value(a.n) AS nx, any_value(b.n) AS ny, count(*) AS c FROM z a JOIN z b ON a.g = b.g AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n) GROUP BY ALL),
links AS (SELECT x, y FROM met WHERE 100 * c >= 80 * (nx + ny - c)),
sym AS (SELECT x AS a, y AS b FROM links UNION ALL SELECT y, x FROM links),
f(it, id, c) AS (SELECT 0, doc_id, doc_id FROM documents UNION ALL SELECT it + 1, id, min(c) FROM (
  SELECT f.it, sym.b AS id, f.c FROM f JOIN sym ON f.id = sym.a UNION ALL SELECT it, id, c FROM f) q WHERE it < 40 GROUP BY it, id)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_shingles, c AS component_id, c = doc_id AS kept FROM documents LEFT JOIN n USING (doc_id) JOIN f ON f.id = doc_id AND it = 40
"""


def _strength(rows: str) -> str:
    """The weight of a level's prior by moments, over rows (labelled, bad, prior)."""
    return f"""(SELECT CASE WHEN n IS NULL OR n * n <= n2 THEN 200.0 WHEN between_ > 0 THEN least(greatest(noise / between_ - 1, 1.0), 200.0) ELSE 200.0 END FROM (
  SELECT n, n2, noise, (ss - m * noise) / nullif(n - n2 / n, 0) AS between_ FROM (
  SELECT sum(labelled)::DOUBLE AS n, sum(labelled * labelled)::DOUBLE AS n2, count(*) AS m, sum(labelled * pow(bad::DOUBLE / labelled - prior, 2)) AS ss,
    sum(bad)::DOUBLE / sum(labelled) * (1 - sum(bad)::DOUBLE / sum(labelled)) AS noise FROM {rows} WHERE labelled > 0)))"""


def url_verdicts(rules: list[tuple[str, str]]) -> str:
    two = ", ".join(f"'{s}'" for s in TWO_LABEL_SUFFIXES)
    values = ", ".join(f"('{v}', '{r}', '{r.partition('/')[0]}', '/{r.partition('/')[2]}')" for v, r in rules)
    return f"""
WITH base AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1), '{string.ascii_uppercase}', '{string.ascii_lowercase}') AS host,
  regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path FROM pages),
seen AS (SELECT host, count(quality) AS labelled, coalesce(sum(CASE WHEN quality = 0 OR toxic = 1 THEN 1 ELSE 0 END) FILTER (WHERE quality IS NOT NULL), 0) AS bad FROM base LEFT JOIN labels ON doc_id = page_id GROUP BY host),
parts AS (SELECT *, string_split(host, '.') AS l FROM seen),
sfx AS (SELECT *, array_to_string(l[-2:], '.') IN ({two}) AS two FROM parts),
named AS (SELECT host, labelled, bad, CASE WHEN two THEN array_to_string(l[-2:], '.') ELSE l[-1] END AS suffix, CASE WHEN two THEN array_to_string(l[-3:], '.') ELSE array_to_string(l[-2:], '.') END AS domain FROM sfx),
overall AS (SELECT (sum(bad) + 0.1) / (sum(labelled) + 1) AS rate FROM named),
s0 AS (SELECT suffix, sum(labelled) AS labelled, sum(bad) AS bad, any_value(rate) AS prior FROM named, overall GROUP BY suffix),
s1 AS (SELECT suffix, (bad + k * prior) / (labelled + k) AS mean FROM s0, (SELECT {_strength('s0')} AS k)),
d0 AS (SELECT suffix, domain, sum(labelled) AS labelled, sum(bad) AS bad, any_value(mean) AS prior FROM named JOIN s1 USING (suffix) GROUP BY suffix, domain),
d1 AS (SELECT suffix, domain, (bad + k * prior) / (labelled + k) AS mean FROM d0, (SELECT {_strength('d0')} AS k)),
h0 AS (SELECT host, labelled, bad, mean AS prior FROM named JOIN d1 USING (suffix, domain)),
h1 AS (SELECT host, bad + k * prior AS a, labelled - bad + k * (1 - prior) AS b FROM h0, (SELECT {_strength('h0')} AS k)),
bound AS (SELECT host, a / (a + b) - 1.645 * sqrt(a * b / (pow(a + b, 2) * (a + b + 1))) > least(1.5 * rate, (1 + rate) / 2) AS worse FROM h1, overall),
rules(verdict, rule, own, start) AS (VALUES {values}),
fits AS (SELECT page_id, arg_max(rule, len(rule)) AS rule, arg_max(verdict, len(rule)) AS verdict FROM base JOIN rules ON (host = own OR ends_with(host, '.' || own)) AND starts_with(path, start) GROUP BY page_id)
SELECT page_id, host, path, rule, coalesce(fits.verdict, CASE WHEN worse THEN 'block' ELSE 'allow' END) AS verdict
FROM base JOIN bound USING (host) LEFT JOIN fits USING (page_id)
"""


def oracle_sql(rules: list[tuple[str, str]]) -> dict[str, str]:
    return {"op1_recompression": REPEATED_WORDS, "op3_suffix_radix": REPEATED_BYTES, "op5_bbit_minhash": NEAR_DUPLICATES, "op8_line_dedup": line_dedup.ORACLE, "op10_url_reputation": url_verdicts(rules)}
