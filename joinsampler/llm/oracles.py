"""DuckDB twins of the operator queries that SQL can express."""

from __future__ import annotations

from .decontamination import WINDOW
from .mixing import WEIGHTS
from .queries import URL_RULES
from .window_dedup import WINDOW as WORDS

TOPK = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS v
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND c.vec_id <> q.vec_id
), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS k FROM s)
SELECT query_id, CAST(k AS INTEGER) AS rank, vec_id, score FROM r WHERE k <= 10
"""


def _url_filter() -> str:
    rules = ", ".join(f"('{r.host}', '{r.path}', '{r.verdict}')" for r in URL_RULES)
    lower = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH u AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages
), p AS (
  SELECT page_id, {lower.format("regexp_extract(rest, '^[^/?#]*', 0)")} AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u
), r(rh, rp, rv) AS (VALUES {rules}), m AS (
  SELECT page_id, rh || rp AS rule, rv, row_number() OVER (PARTITION BY page_id ORDER BY length(rh || rp) DESC, length(rh) DESC) AS k
  FROM p JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)
)
SELECT p.page_id, host, path, rule, coalesce(rv, 'allow') AS verdict FROM p LEFT JOIN m ON p.page_id = m.page_id AND k = 1
"""


def _decontamination() -> str:
    words = "list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '')"
    return f"""
WITH i AS (SELECT CAST(item_id AS VARCHAR) AS item, {words} AS ws FROM benchmark),
iw AS (SELECT item, least(len(ws), {WINDOW}) AS n, ws FROM i WHERE len(ws) > 0),
win AS (SELECT DISTINCT item, n, array_to_string(ws[k:k + n - 1], ' ') AS w FROM (SELECT *, unnest(range(1, len(ws) - n + 2)) AS k FROM iw)),
d AS (SELECT doc_id, {words} AS ws FROM documents),
pos AS (SELECT doc_id, n, k, array_to_string(ws[k:k + n - 1], ' ') AS w FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS k FROM d, (SELECT DISTINCT n FROM win))),
hit AS (SELECT doc_id, k, pos.n, item FROM pos JOIN win USING (n, w)),
cov AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + n)) AS p FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hit) GROUP BY doc_id)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN cov USING (doc_id) LEFT JOIN its USING (doc_id)
"""


SUBSTRING = f"""
WITH d AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents),
w AS (SELECT doc_id, k, md5(array_to_string(ws[k:k + {WORDS - 1}], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {WORDS - 2})) AS k FROM d)),
later AS (SELECT doc_id, k FROM (SELECT *, row_number() OVER (PARTITION BY h ORDER BY doc_id, k) AS r FROM w) WHERE r > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(k, k + {WORDS})) AS p FROM later),
x AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS p FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS body, count(*) AS n FROM x ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(len(ws) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(body, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""


def _mixing(percent: int = 50, epochs: int = 2, seed: int = 7) -> str:
    def weight(level: str) -> str:
        return "CASE " + " ".join(f"WHEN {level} = '{k}' THEN {w}" for k, w in WEIGHTS[level].items()) + " ELSE 1 END" if WEIGHTS[level] else "1"

    steps, parent = [], []
    for level in ("domain", "lang", "source"):
        name, up = f"q_{level}", f"q_{parent[-1]}" if parent else "root"
        keys = ", ".join([*parent, level])
        using = f"JOIN {up} USING ({', '.join(parent)})" if parent else f", {up}"
        part = f"PARTITION BY {', '.join(parent)}" if parent else ""
        steps.append(f"""
c_{level} AS (SELECT {keys}, cap, w, budget FROM (SELECT {keys}, CAST(sum(tokens) * {epochs} AS HUGEINT) AS cap, CAST({weight(level)} AS HUGEINT) AS w FROM leaves GROUP BY {keys}) {using}),
f_{level} AS (SELECT *, coalesce(sum(cap) OVER b, 0) AS c0, coalesce(sum(w) OVER b, 0) AS w0, sum(w) OVER a AS wall FROM c_{level}
  WINDOW b AS ({part} ORDER BY CAST(cap AS DOUBLE) / w, {level} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), a AS ({part})),
g_{level} AS (SELECT *, cap * (wall - w0) <= w * (budget - c0) AS fl FROM f_{level}),
h_{level} AS (SELECT *, budget - sum(CASE WHEN fl THEN cap ELSE 0 END) OVER a AS rest0, sum(CASE WHEN fl THEN 0 ELSE w END) OVER a AS open0 FROM g_{level} WINDOW a AS ({part})),
i_{level} AS (SELECT *, CASE WHEN fl THEN cap ELSE CAST(w * rest0 AS HUGEINT) // CAST(open0 AS HUGEINT) END AS q0 FROM h_{level}),
j_{level} AS (SELECT *, rest0 - sum(CASE WHEN fl THEN 0 ELSE q0 END) OVER a AS left0, sum(CASE WHEN fl THEN 0 ELSE 1 END) OVER b AS place
  FROM i_{level} WINDOW a AS ({part}), b AS ({part} ORDER BY CAST(cap AS DOUBLE) / w, {level} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)),
{name} AS (SELECT {keys}, CAST(q0 + CASE WHEN NOT fl AND place <= left0 THEN 1 ELSE 0 END AS HUGEINT) AS budget FROM j_{level})""")
        parent.append(level)
    return f"""
WITH base AS (
  SELECT doc_id, 'domain' || CAST(coalesce(TRY_CAST(regexp_extract(coalesce(source, 'unknown'), '([0-9]{{1,9}})$', 1) AS INTEGER), 0) % 4 AS VARCHAR) AS domain,
    coalesce(lang, 'unknown') AS lang, coalesce(source, 'unknown') AS source, lang AS lang0, source AS source0, md5(coalesce(text, '')) AS dg,
    len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '')) AS n_tokens FROM documents
), d AS (SELECT * FROM base WHERE n_tokens > 0),
leaves AS (SELECT domain, lang, source, sum(n_tokens) AS tokens FROM d GROUP BY ALL),
root AS (SELECT CAST(sum(tokens) * {percent} AS HUGEINT) // 100 AS budget FROM leaves),
{",".join(steps)},
plan AS (SELECT domain, lang, source, CAST(budget // tokens AS INTEGER) AS whole, CAST(budget % tokens AS BIGINT) AS rest FROM q_source JOIN leaves USING (domain, lang, source)),
x AS (SELECT d.*, whole, rest, CAST('0x' || substr(md5('{seed}|' || whole || '|' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15) AS BIGINT) AS h FROM d JOIN plan USING (domain, lang, source)),
y AS (SELECT *, coalesce(sum(n_tokens) OVER (PARTITION BY domain, lang, source ORDER BY h, doc_id, dg ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before0 FROM x)
SELECT doc_id, domain, lang0 AS lang, source0 AS source, CAST(e AS INTEGER) AS epoch, CAST(n_tokens AS BIGINT) AS n_tokens, CAST(n_tokens AS BIGINT) AS take_tokens
FROM (SELECT *, unnest(range(0, whole)) AS e FROM y)
UNION ALL
SELECT doc_id, domain, lang0, source0, whole, CAST(n_tokens AS BIGINT), CAST(least(n_tokens, rest - before0) AS BIGINT) FROM y WHERE before0 < rest
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_substring_dedup": SUBSTRING, "op3_exact_topk": TOPK, "op4_source_mixing": _mixing(), "op5_url_filter": _url_filter(), "op8_decontamination": _decontamination()}
