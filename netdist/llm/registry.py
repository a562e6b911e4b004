"""Queries of the training-data operators and, where SQL can express them, their DuckDB twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from netdist.llm.decontamination import op6_suffix_automaton_decontamination
from netdist.llm.embeddings import op4_epsilon_grid_order_join
from netdist.llm.packing import op5_cost_balanced_packing
from netdist.llm.pii import op1_bootstrapped_pii
from netdist.llm.recompression import op7_recompression_dedup
from netdist.llm.secrets import op9_decoding_secret_scan
from netdist.llm.sharding import op8_hypergeometric_sharding
from netdist.llm.simhash import op2_simhash_gray_index
from netdist.llm.suffix_intervals import op10_interval_expansion_dedup
from netdist.llm.toxicity import op3_boosted_toxicity

_QUERIES = (
    op1_bootstrapped_pii,
    op2_simhash_gray_index,
    op3_boosted_toxicity,
    op4_epsilon_grid_order_join,
    op5_cost_balanced_packing,
    op6_suffix_automaton_decontamination,
    op7_recompression_dedup,
    op8_hypergeometric_sharding,
    op9_decoding_secret_scan,
    op10_interval_expansion_dedup,
)

_SQL_OP4 = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings
), good AS (
  SELECT vec_id, label, e, sqrt(list_sum(list_transform(e, lambda x: x * x))) AS norm FROM v
  WHERE label IS NOT NULL AND e IS NOT NULL AND list_count(e) = len(e) AND len(list_filter(e, lambda x: NOT isfinite(x))) = 0
), l AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE a.norm > 0 AND b.norm > 0 AND list_dot_product(a.e, b.e) / (a.norm * b.norm) >= 0.98
), reach(vec_id, least) USING KEY (vec_id) AS (
  SELECT vec_id, vec_id FROM embeddings
  UNION
  SELECT l.a, min(r.least) FROM l JOIN reach r ON l.b = r.vec_id JOIN recurring.reach o ON o.vec_id = l.a WHERE r.least < o.least GROUP BY l.a
)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, r.least AS component_id, e.vec_id = r.least AS kept
FROM embeddings e JOIN reach r USING (vec_id) LEFT JOIN (SELECT a AS vec_id, count(*) AS n FROM l GROUP BY a) n USING (vec_id)
"""

_SQL_OP6 = r"""
WITH fold AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), item AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), win AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i:i + least(10, len(w)) - 1], ' ') AS t
  FROM item, unnest(range(1, greatest(2, len(w) - 8))) AS u(i) WHERE len(w) > 0
), size AS (SELECT DISTINCT n FROM win
), occ AS (
  SELECT f.doc_id, u.i, s.n, array_to_string(f.w[u.i:u.i + s.n - 1], ' ') AS t FROM fold f, size s, unnest(range(1, len(f.w) - s.n + 2)) AS u(i)
), hit AS (SELECT o.doc_id, o.i, o.n, win.item_id FROM occ o JOIN win ON o.t = win.t AND o.n = win.n
), word AS (SELECT DISTINCT doc_id, i + k AS p FROM hit, unnest(range(n)) AS r(k)
), per AS (
  SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM hit GROUP BY doc_id
)
SELECT f.doc_id, len(f.w)::BIGINT AS n_words, coalesce(h.n, 0)::BIGINT AS n_hit, coalesce(p.n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(p.items, '')) AS items_sha256, coalesce(h.n, 0) > 0 AS contaminated
FROM fold f LEFT JOIN (SELECT doc_id, count(*) AS n FROM word GROUP BY doc_id) h USING (doc_id) LEFT JOIN per p USING (doc_id)
"""

_SQL_OP7 = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), s AS (SELECT doc_id, i, sha256(array_to_string(w[i:i + 12], ' ')) AS h FROM d, unnest(range(1, len(w) - 11)) AS u(i)
), m AS (SELECT h, min(doc_id) AS first FROM s GROUP BY h
), c AS (SELECT DISTINCT s.doc_id, s.i + k AS p FROM s JOIN m USING (h), unnest(range(13)) AS r(k) WHERE m.first < s.doc_id
), word AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM d
), k AS (
  SELECT word.doc_id, count(c.p) AS gone, string_agg(word.word, ' ' ORDER BY word.p) FILTER (c.p IS NULL) AS kept
  FROM word LEFT JOIN c ON c.doc_id = word.doc_id AND c.p = word.p GROUP BY word.doc_id
)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(k.gone, 0)::BIGINT AS n_removed, sha256(coalesce(k.kept, '')) AS kept_sha256
FROM d LEFT JOIN k USING (doc_id)
"""

_SQL_OP10 = """
WITH d AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents
), part AS (SELECT r, k * 500 AS base, substr(x, 1000 * k + 1, 1400) AS x FROM d, unnest(range(len(x) // 1000 + 1)) AS u(k)
), s AS (SELECT r, base + i AS i, md5(substr(x, 2 * i + 1, 400)) AS h FROM part, unnest(range(least(500, len(x) // 2 - 199))) AS u(i)
), m AS (SELECT r, i FROM s QUALIFY count(*) OVER (PARTITION BY h) > 1
), edge AS (SELECT r, i, coalesce(i - lag(i) OVER (PARTITION BY r ORDER BY i) > 200, true) AS new FROM m
), run AS (SELECT r, min(i) AS a, max(i) + 200 AS b FROM (SELECT *, count(*) FILTER (new) OVER (PARTITION BY r ORDER BY i) AS k FROM edge) GROUP BY r, k
), gap AS (SELECT r, a, b, coalesce(lag(b) OVER (PARTITION BY r ORDER BY a), 0) AS e FROM run
), per AS (
  SELECT gap.r, count(*) AS n_spans, sum(b - a) AS n_removed, max(b) AS last, string_agg(substr(d.x, 2 * e + 1, 2 * (a - e)), '' ORDER BY a) AS kept
  FROM gap JOIN d USING (r) GROUP BY gap.r
)
SELECT doc_id, (len(x) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans,
  sha256(unhex(coalesce(kept, '') || substr(x, 2 * coalesce(last, 0) + 1))) AS kept_sha256
FROM d LEFT JOIN per USING (r)
"""

_DIGITS = "regexp_replace(m, '[^0-9]', '', 'g')"
_LUHN = f"list_sum(list_transform(range(1, len({_DIGITS}) + 1), lambda i: CASE WHEN (len({_DIGITS}) - i) % 2 = 0 THEN {_DIGITS}[i]::INT ELSE [0, 2, 4, 6, 8, 1, 3, 5, 7, 9][{_DIGITS}[i]::INT + 1] END)) % 10 = 0"
_PII = (
    ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "true"),
    ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "list_max(list_transform(string_split(m, '.'), lambda x: x::HUGEINT)) <= 255"),
    ("card", r"[0-9]([\x20-]?[0-9])+", f"CASE WHEN len({_DIGITS}) BETWEEN 14 AND 19 THEN {_LUHN} END"),
    ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", f"len({_DIGITS}) BETWEEN 10 AND 15"),
)
_KEYWORDS = "|".join("".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in w) for w in ("password", "passwd", "secret", "token", "api_?key"))
_ASSIGN = rf"""({_KEYWORDS})["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)"""
_SECRETS = (
    ("assign", _ASSIGN, f"len(regexp_extract(m, '{_ASSIGN}', 2)) >= 12"),
    ("access", "AKIA[A-Z0-9]+", "len(m) >= 18"),
    ("hex", "[0-9a-f]+", "len(m) >= 16"),
)


def _sql_base(kinds) -> str:
    """Base spans of (kind, pattern, condition on the match m): their counts, and a hash of their names."""
    each = " UNION ALL ".join(f"SELECT r, {i} AS kind, '{name}' AS name, regexp_extract_all(t, '{regex}') AS ms, string_split_regex(t, '{regex}') AS gaps FROM d" for i, (name, regex, _) in enumerate(kinds))
    good = " ".join(f"WHEN {i} THEN {test}" for i, (_, _, test) in enumerate(kinds))
    return f"""WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents
), f AS ({each}
), place AS (
  SELECT r, kind, name, unnest(ms) AS m, unnest(gaps[:len(ms)]) AS gap, unnest(range(len(ms))) AS k FROM f WHERE len(ms) > 0
), span AS (
  SELECT r, kind, name, m, (sum(len(gap) + len(m)) OVER (PARTITION BY r, kind ORDER BY k))::BIGINT AS b FROM place
), good AS (SELECT r, kind, name, b - len(m) AS a, b FROM span WHERE CASE kind {good} END
), per AS (
  SELECT r, {', '.join(f"count(*) FILTER (kind = {i}) AS n_{name}" for i, (name, _, _) in enumerate(kinds))},
    string_agg(name || ':' || a || ':' || b, ',' ORDER BY a, kind) AS names FROM good GROUP BY r
)
SELECT doc_id, {', '.join(f"coalesce(n_{name}, 0)::BIGINT AS n_{name}" for name, _, _ in kinds)}, sha256(coalesce(names, '')) AS base_sha256
FROM d LEFT JOIN per USING (r)
"""


def base_of_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op1's rows say of the base patterns, which SQL can express; op1 adds the discovered spans."""
    return op1_bootstrapped_pii(spark, sf_dir).drop("spans")


def base_of_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op9's rows say of the base patterns, which SQL can express; op9 adds the decoded spans."""
    return op9_decoding_secret_scan(spark, sf_dir).drop("spans")


def queries() -> dict:
    import corpus_pipeline

    return {f.__name__: f for f in (*_QUERIES, base_of_pii, base_of_secrets)} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    return {
        "op4_epsilon_grid_order_join": _SQL_OP4,
        "op6_suffix_automaton_decontamination": _SQL_OP6,
        "op7_recompression_dedup": _SQL_OP7,
        "op10_interval_expansion_dedup": _SQL_OP10,
        "base_of_pii": _sql_base(_PII),
        "base_of_secrets": _sql_base(_SECRETS),
    }
