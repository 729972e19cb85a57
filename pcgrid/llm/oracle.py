"""DuckDB SQL for the corpus queries that SQL can express, by plain means."""

from __future__ import annotations

import math

from .license_scan import PHRASES, STRIDE, THRESHOLD, _tokens, notice_sets
from .packing import PackingParams
from .quality import QualityParams

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _list(values) -> str:
    return "[" + ", ".join("'" + v.replace("'", "''") + "'" for v in values) + "]"


def license_sql() -> str:
    notices = ", ".join(f"({i}, '{label}', {_list(s)}, {len(s)}, {math.ceil(THRESHOLD * len(s) - 1e-9)})" for i, (label, s) in enumerate(notice_sets()))
    phrases = ", ".join(f"('{label}', {_list(_tokens(p))})" for p, label in PHRASES.items())
    return f"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
notice(k, label, tokens, size, least) AS (VALUES {notices}),
phrase(label, tokens) AS (VALUES {phrases}),
place AS (SELECT doc_id, label, i FROM (SELECT doc_id, w, unnest(range(len(w))) AS i FROM d) x, phrase WHERE w[i + 1] = tokens[1] AND list_slice(w, i + 1, i + len(tokens)) = tokens),
base AS (SELECT doc_id, count(*) AS n_base, min(i) AS first_word, max(i) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM place GROUP BY doc_id),
block AS (SELECT doc_id, list_slice(w, s + 1, s + {2 * STRIDE}) AS b FROM (SELECT doc_id, w, unnest(range(0, len(w), {STRIDE})) AS s FROM d)),
hit AS (SELECT doc_id, label, len(list_intersect(tokens, b)) / size::DOUBLE AS share FROM block, notice WHERE len(list_intersect(tokens, b)) >= least),
every AS (SELECT doc_id, label, share FROM hit UNION ALL SELECT doc_id, label, 1.0 FROM place),
agg AS (SELECT doc_id, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(share) AS score FROM every GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
       coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0)::DOUBLE AS score
FROM d LEFT JOIN base USING (doc_id) LEFT JOIN agg USING (doc_id)"""


EXACT_SQL = r"""
WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS n, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS c FROM documents),
g AS (SELECT *, count(*) OVER (PARTITION BY c) AS group_size, first_value(doc_id) OVER (PARTITION BY c ORDER BY n DESC, doc_id) AS keep_id FROM d)
SELECT doc_id, keep_id, group_size::BIGINT AS group_size, doc_id = keep_id AS kept, sha256(c) AS text_sha256 FROM g"""


def quality_measures_sql(source: str = "documents", columns: str = "") -> str:
    """One row a document of ``source`` with the row rules; ``columns``: more of its columns, each followed by a comma."""
    p = QualityParams()
    return rf"""
SELECT *, n_words < {p.least_words} OR 100 * n_repeat_words > {p.repeat_percent} * n_words AS base_failed,
       100 * n_symbols > {p.symbol_percent} * n_words OR n_dup_lines >= {p.dup_lines} OR word_chars NOT BETWEEN {p.word_length[0]} * n_words AND {p.word_length[1]} * n_words AS soft_failed FROM (
SELECT doc_id, source, {columns} len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
       length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
       (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines,
       (SELECT count(DISTINCT p) FROM (SELECT unnest([i, i + 1, i + 2]) AS p FROM (
           SELECT i, count(*) OVER (PARTITION BY g) AS n FROM (SELECT unnest(range(len(w) - 2)) AS i, unnest([array_to_string(w[k + 1:k + 3], ' ') FOR k IN range(len(w) - 2)]) AS g)) WHERE n > 1))::BIGINT AS n_repeat_words
FROM (SELECT *, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
             list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM {source}))"""


def quality_verdict_sql(measures: str = "m") -> str:
    """Adds ``kept`` to the rows of ``measures``."""
    p = QualityParams()
    return f"""
SELECT {measures}.*, NOT base_failed AND (rate < suspect OR rate < round((1 + limit_at) / 2, 9) AND NOT soft_failed) AS kept
FROM {measures} JOIN (
  SELECT host, round((x + mu * wt) / (n + wt), 9) AS rate, round(limit_at, 9) AS suspect, limit_at FROM (
    SELECT *, mu + least(greatest({p.deviations} * sqrt(mu * (1 - mu) / (wt + 1)), {p.least_share} * (1 - mu)), {p.most_share} * (1 - mu)) AS limit_at FROM (
      SELECT *, CASE WHEN rho > 0 THEN least({p.most_weight}, greatest({p.least_weight}, 1 / rho - 1)) ELSE {p.most_weight} END AS wt FROM (
        SELECT host, n, x, mu, CASE WHEN mu > 0 AND mu < 1 AND n_all - nn / n_all - (k - 1) > 0 THEN ((q - x_all * mu) / (mu * (1 - mu)) - (k - 1)) / (n_all - nn / n_all - (k - 1)) ELSE 0 END AS rho
        FROM (SELECT coalesce(source, '') AS host, count(*)::DOUBLE AS n, sum((base_failed OR soft_failed)::INT)::DOUBLE AS x FROM {measures} GROUP BY 1),
             (SELECT count(*)::DOUBLE AS k, sum(n)::DOUBLE AS n_all, sum(x)::DOUBLE AS x_all, sum(n * n)::DOUBLE AS nn, sum(x * x / n) AS q, sum(x)::DOUBLE / sum(n) AS mu
              FROM (SELECT count(*)::DOUBLE AS n, sum((base_failed OR soft_failed)::INT)::DOUBLE AS x FROM {measures} GROUP BY coalesce(source, ''))))))) v
  ON coalesce({measures}.source, '') = v.host"""


def quality_sql() -> str:
    return f"WITH m AS MATERIALIZED ({quality_measures_sql()}), v AS ({quality_verdict_sql()}) SELECT * EXCLUDE (source) FROM v"


CHAT_SQL = r"""
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
           UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (SELECT *, role || text LIKE '%<s>%' OR role || text LIKE '%</s>%' OR role || text LIKE '%[INST]%' OR role || text LIKE '%[/INST]%' AS clash,
             length(regexp_replace(replace(role, '\', '\b'), '</?s>|\[/?INST\]', 'X\0', 'g')) + length(regexp_replace(replace(text, '\', '\b'), '</?s>|\[/?INST\]', 'X\0', 'g')) AS longer FROM t)
SELECT conv_id, count(*)::BIGINT AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       (3 + sum(18 + CASE WHEN conv_clash THEN longer ELSE length(role) + length(text) END))::BIGINT AS formatted_chars, max(conv_clash::INT)::BIGINT AS level
FROM (SELECT *, bool_or(clash) OVER (PARTITION BY conv_id) AS conv_clash FROM e) GROUP BY conv_id""".replace("'\\\\'", "'\\'").replace("'\\\\b'", "'\\b'")


def jaccard_sql(source: str = "documents") -> str:
    """Every pair that shares a shingle, counted; reach by repeated joins. For small tables."""
    return rf"""
WITH RECURSIVE jd AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x20\x09-\x0D]+') AS w FROM {source}),
sh AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 4 THEN [array_to_string(w[i + 1:i + 4], ' ') FOR i IN range(len(w) - 3)] WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM jd),
sz AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
link AS (SELECT x, y FROM (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2) p JOIN sz p1 ON x = p1.doc_id JOIN sz p2 ON y = p2.doc_id WHERE 100 * c >= 85 * (p1.n + p2.n - c)),
reach(x, y) AS (SELECT x, y FROM link UNION SELECT r.x, l.y FROM reach r JOIN link l ON r.y = l.x)
SELECT jd.doc_id, coalesce(any_value(sz.n), 0)::BIGINT AS n_shingles, least(jd.doc_id, coalesce(min(reach.y), jd.doc_id)) AS component_id
FROM jd LEFT JOIN sz USING (doc_id) LEFT JOIN reach ON reach.x = jd.doc_id GROUP BY jd.doc_id"""


def packing_sql(source: str = "documents", columns: str = "", n_tokens: str = r"len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))") -> str:
    """The dynamic programme as a recursion over the number of buckets, every boundary against every other; for 64 shards."""
    p = PackingParams()
    return rf"""
WITH RECURSIVE pd AS (SELECT doc_id, {columns} {n_tokens}::BIGINT AS n_tokens FROM {source}),
b AS (SELECT n_tokens AS edge, count(*) AS n, sum(n_tokens)::BIGINT AS total FROM pd GROUP BY n_tokens),
c AS (SELECT row_number() OVER (ORDER BY edge) AS j, edge, sum(n) OVER (ORDER BY edge)::BIGINT AS cn, sum(total) OVER (ORDER BY edge)::BIGINT AS ct FROM b),
c0 AS (SELECT 0 AS j, 0 AS edge, 0 AS cn, 0 AS ct UNION ALL SELECT * FROM c),
best(layer, j, cost, edges) AS (
  SELECT 0, 0::BIGINT, 0::BIGINT, []::BIGINT[]
  UNION ALL
  SELECT min(layer) + 1, j, min(total_cost), arg_min(path, {{'c': total_cost, 'i': i}}) FROM (
    SELECT best.layer, best.j AS i, x.j, list_append(best.edges, x.edge) AS path, best.cost + x.edge * (x.cn - y.cn) - (x.ct - y.ct) AS total_cost
    FROM best JOIN c0 y ON y.j = best.j JOIN c x ON x.j > best.j WHERE best.layer < least({p.buckets}, (SELECT count(*) FROM c))) GROUP BY j),
final AS (SELECT edges FROM best WHERE j = (SELECT max(j) FROM c) AND layer = least({p.buckets}, (SELECT count(*) FROM c))),
k AS (SELECT pd.*, (SELECT list_min(list_filter(edges, lambda e: e >= n_tokens)) FROM final) AS bucket_len FROM pd),
r AS (SELECT *, row_number() OVER (PARTITION BY bucket_len ORDER BY doc_id % {p.least_shards}, doc_id, n_tokens) - 1 AS place, greatest(1, {p.token_budget} // greatest(bucket_len, 1)) AS capacity FROM k)
SELECT doc_id, {columns} n_tokens, bucket_len, (place // capacity)::BIGINT AS batch_id, (place % capacity)::BIGINT AS slot FROM r"""


def oracle_sql() -> dict[str, str]:
    return {"op1_license_scan": license_sql(), "op3_chat_format": CHAT_SQL, "op4_ngram_join": jaccard_sql(), "op5_packing": packing_sql(), "op7_exact_dedup": EXACT_SQL, "op10_quality_rules": quality_sql()}
