"""DuckDB SQL for those corpus operators that SQL can express."""

ORACLES: dict[str, str] = {}

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

ORACLES["op5_line_dedup"] = f"""
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
k AS (
  SELECT doc_id, pos, line,
         translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{_UPPER}', '{_LOWER}') AS key
  FROM l),
c AS (
  SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 20
  GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
f AS (SELECT k.*, coalesce(k.doc_id < c.keeper, false) AS gone FROM k LEFT JOIN c USING (key))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM f GROUP BY doc_id
"""

ORACLES["op3_ngram_jaccard"] = rf"""
WITH RECURSIVE w AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x20\x09-\x0D]+') AS a FROM documents),
s AS MATERIALIZED (
  SELECT doc_id, unnest(CASE WHEN len(a) = 0 THEN [] WHEN len(a) < 5 THEN [array_to_string(a, ' ')]
    ELSE list_distinct(list_transform(range(1, len(a) - 3), lambda i: array_to_string(a[i:i + 4], ' '))) END) AS g FROM w),
n AS MATERIALIZED (SELECT doc_id, count(*) AS k FROM s GROUP BY doc_id),
b AS MATERIALIZED (SELECT x.doc_id AS p, y.doc_id AS q, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY ALL),
e AS MATERIALIZED (
  SELECT p, q FROM b JOIN n np ON np.doc_id = p JOIN n nq ON nq.doc_id = q WHERE 100 * c >= 80 * (np.k + nq.k - c)),
r AS (SELECT doc_id AS v, doc_id AS u FROM documents UNION SELECT r.v, e.q FROM r JOIN e ON e.p = r.u)
SELECT v AS doc_id, coalesce(any_value(n.k), 0) AS n_shingles, min(u) AS component_id
FROM r LEFT JOIN n ON n.doc_id = v GROUP BY v
"""

ORACLES["token_rollup_words"] = r"""
SELECT source, lang, 'words-1' AS tokenizer_version, count(*) AS docs,
  CAST(sum(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))) AS BIGINT) AS tokens, CAST(sum(length(coalesce(text, ''))) AS BIGINT) AS chars
FROM documents GROUP BY source, lang
"""

ORACLES["op10_exact_topk"] = """
WITH v AS MATERIALIZED (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q JOIN v c ON c.vec_id <> q.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""

_TARGET = """pow(m_{d}, {t}) / sum(pow(m_{d}, {t}) * own / (m_{d} * total)) OVER () * total AS t_{d}"""
_ALL = ", ".join(_TARGET.format(d=d, t=t) for d, t in (("source", 0.7), ("lang", 0.8), ("topic", 0.9)))

ORACLES["op6_source_mixing"] = rf"""
WITH RECURSIVE d AS MATERIALIZED (
  SELECT doc_id, coalesce(source, '(none)') AS source, coalesce(lang, '(none)') AS lang,
    CASE WHEN contains(coalesce(text, ''), 'icense') THEN 'license' WHEN contains(coalesce(text, ''), '@') THEN 'contact'
      WHEN contains(coalesce(text, ''), '***') THEN 'markup' WHEN length(coalesce(text, '')) < 600 THEN 'note'
      WHEN length(coalesce(text, '')) < 6000 THEN 'article' ELSE 'book' END AS topic,
    len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS n_tokens,
    ('0x' || substr(md5(concat_ws('|', doc_id::VARCHAR, 'mix')), 1, 8))::BIGINT / 4294967296.0 AS draw
  FROM documents),
c AS (SELECT source, lang, topic, sum(n_tokens)::DOUBLE AS own FROM d GROUP BY ALL HAVING sum(n_tokens) > 0),
m AS (
  SELECT *, sum(own) OVER () AS total, sum(own) OVER (PARTITION BY source) / sum(own) OVER () AS m_source,
    sum(own) OVER (PARTITION BY lang) / sum(own) OVER () AS m_lang, sum(own) OVER (PARTITION BY topic) / sum(own) OVER () AS m_topic FROM c),
t AS MATERIALIZED (SELECT source, lang, topic, own, {_ALL} FROM m),
r AS (
  SELECT 0 AS turn, source, lang, topic, own, t_source, t_lang, t_topic, own AS x FROM t
  UNION ALL
  SELECT turn + 1, source, lang, topic, own, t_source, t_lang, t_topic, y * t_topic / sum(y) OVER (PARTITION BY topic) FROM (
    SELECT *, w * t_lang / sum(w) OVER (PARTITION BY lang) AS y FROM (
      SELECT *, x * t_source / sum(x) OVER (PARTITION BY source) AS w FROM r WHERE turn < 20))),
f AS (SELECT source, lang, topic, 0.8 * x / own AS ratio FROM r WHERE turn = 20)
SELECT doc_id, d.source, d.lang, d.topic, n_tokens, round(coalesce(ratio, 1), 6) AS ratio,
  round(least(coalesce(ratio, 1), 1), 6) AS probability, draw < least(coalesce(ratio, 1), 1) AS kept,
  CAST(floor(coalesce(ratio, 1)) + (draw < coalesce(ratio, 1) - floor(coalesce(ratio, 1)))::INT AS INTEGER) AS copies
FROM d LEFT JOIN f USING (source, lang, topic)
"""
