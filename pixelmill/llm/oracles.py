"""SQL for the queries that SQL can express."""

from __future__ import annotations

from pixelmill.llm import license_scan as ls
from pixelmill.llm import quality as ql
from pixelmill.llm import url_filter as uf
from pixelmill.llm.common import LOWER, UPPER



def _values(rows) -> str:
    quote = lambda v: "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v).lower() if isinstance(v, bool) else str(v)
    return ", ".join("(" + ", ".join(map(quote, r)) + ")" for r in rows)


def license_sql() -> str:
    grams = ls.template_grams(ls.BASE_PHRASES, ls.TEMPLATES)
    each = lambda k: f"SELECT rid, {k} AS k, i AS pos, array_to_string(w[i + 1:i + {k}], ' ') AS gram FROM (SELECT rid, w, unnest(range(len(w) - {k - 1})) AS i FROM d WHERE len(w) >= {k})"
    score = "CAST(held AS DOUBLE) / t_grams"
    return f"""
    WITH tp(gram, k, t_id, t_pos, t_grams, label, base) AS (VALUES {_values(grams)}),
    d AS (SELECT row_number() OVER () AS rid, doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '') AS w FROM documents),
    g AS ({each(ls.SHORT_GRAM)} UNION ALL {each(ls.LONG_GRAM)}),
    v AS (SELECT rid, t_id, label, base, t_grams, pos - t_pos AS diagonal, min(pos) AS f, max(pos) AS l, list(DISTINCT t_pos) AS held_at FROM g JOIN tp ON g.gram = tp.gram AND g.k = tp.k GROUP BY 1, 2, 3, 4, 5, 6),
    a AS (SELECT *, CASE WHEN coalesce(base OR diagonal - lag(diagonal) OVER q > {ls.MERGE_WORDS} OR f - lag(l) OVER q > t_grams, true) THEN 1 ELSE 0 END AS apart FROM v WINDOW q AS (PARTITION BY rid, t_id ORDER BY diagonal, f)),
    r AS (SELECT *, sum(apart) OVER (PARTITION BY rid, t_id ORDER BY diagonal, f) AS run FROM a),
    s AS (SELECT rid, t_id, label, base, t_grams, run, min(f) AS f, max(l) AS l, len(list_distinct(flatten(list(held_at)))) AS held FROM r GROUP BY 1, 2, 3, 4, 5, 6),
    h AS (SELECT *, base AND held = t_grams AS b, {score} AS score, NOT base AND ({score} >= {ls.MIN_SCORE} OR (held >= t_grams - {ls.LOST_GRAMS} AND {score} >= {ls.LEAST_SCORE})) AS own FROM s),
    n AS (SELECT *, b OR (own AND (score >= {ls.MIN_SCORE} OR NOT EXISTS (SELECT 1 FROM h o WHERE o.rid = h.rid AND o.own AND o.score > h.score AND o.f <= h.l AND h.f <= o.l))) AS named FROM h),
    o AS (SELECT rid, count(*) FILTER (WHERE b) AS n_base, min(f) FILTER (WHERE b) AS first_word, max(f) FILTER (WHERE b) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) FILTER (WHERE b) AS base_labels,
      string_agg(DISTINCT label, ',' ORDER BY label) FILTER (WHERE named) AS labels, max(score) FILTER (WHERE named) AS score, count(*) FILTER (WHERE named) AS n_spans FROM n GROUP BY 1)
    SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_base, 0) AS n_base, CAST(first_word AS BIGINT) AS first_word, CAST(last_word AS BIGINT) AS last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels,
      coalesce(score, 0.0::DOUBLE) AS score, coalesce(n_spans, 0) AS n_spans FROM d LEFT JOIN o ON d.rid = o.rid"""


def quality_sql() -> str:
    word = r"[^\x20\x09-\x0D]"
    grams, sums, joins, verdict = [], [], [], []
    for k in sorted({*ql.COVER_SHARE, *ql.TOP_SHARE}):
        grams.append(f"g{k} AS (SELECT rid, i, array_to_string(w[i:i + {k - 1}], chr(1)) AS g FROM (SELECT rid, w, unnest(range(1, len(w) - {k - 2})) AS i FROM d WHERE len(w) >= {k}))")
        if k in ql.COVER_SHARE:
            grams.append(f"c{k} AS (SELECT DISTINCT rid, i + j AS i FROM (SELECT rid, i, unnest(range({k})) AS j FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS t FROM g{k}) WHERE t > 1))")
            sums.append(f"s{k} AS (SELECT c.rid, count(*) AS n, sum(octet_length(encode(d.w[c.i]))) AS b FROM c{k} c JOIN d ON d.rid = c.rid GROUP BY 1)")
            most = ql.COVER_SHARE[k]
        else:
            size = "octet_length(encode(replace(g, chr(1), '')))"
            # Of equally frequent n-grams the one that starts first is measured.
            sums.append(f"s{k} AS (SELECT rid, b FROM (SELECT rid, t * {size} AS b, t, row_number() OVER (PARTITION BY rid ORDER BY t DESC, f) AS r FROM (SELECT rid, g, count(*) AS t, min(i) AS f FROM g{k} GROUP BY 1, 2)) WHERE r = 1 AND t > 1)")
            most = ql.TOP_SHARE[k]
        joins.append(f"LEFT JOIN s{k} ON s{k}.rid = m.rid")
        verdict.append(f"CAST(coalesce(s{k}.b, 0) AS DOUBLE) / greatest(whole, 1) <= {most}")
    best = lambda ks: "greatest(" + ", ".join(f"CAST(coalesce(s{k}.b, 0) AS DOUBLE) / greatest(whole, 1)" for k in ks) + ")"
    long = f"n_words >= {ql.LEAST_WORDS}"
    return f"""
    WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{word}+') AS w FROM documents),
    {", ".join(grams + sums)},
    lr AS (SELECT rid, line, count(*) AS t FROM (SELECT rid, unnest(string_split(text, chr(10))) AS line FROM d) WHERE regexp_matches(line, '{word}') GROUP BY 1, 2),
    ln AS (SELECT rid, sum(t) AS lines, sum(t - 1) AS dup, sum((t - 1) * octet_length(encode(line))) AS dup_chars, sum(t * octet_length(encode(line))) AS chars FROM lr GROUP BY 1),
    m AS (SELECT d.rid, doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) AS word_chars, coalesce(list_sum(list_transform(w, lambda x: octet_length(encode(x)))), 0) AS whole,
      length(text) - length(translate(text, '#*$%&|<>', '')) AS n_symbols, coalesce(ln.dup, 0) AS dup, coalesce(ln.lines, 0) AS lines, coalesce(dup_chars, 0) AS dup_chars, coalesce(ln.chars, 0) AS chars FROM d LEFT JOIN ln ON ln.rid = d.rid),
    f AS (SELECT m.*, coalesce(s5.n, 0) AS rep, n_words < {ql.BASE_LEAST_WORDS} OR 100 * coalesce(s5.n, 0) > {ql.BASE_MOST_REPEATED} * n_words AS base_failed,
      (NOT {long} OR ({" AND ".join(verdict)})) AND (NOT {long} OR (dup <= {ql.LINE_SHARE} * lines AND dup_chars <= {ql.LINE_CHARS_SHARE} * chars)) AND n_symbols <= {ql.SYMBOL_SHARE} * n_words AS fine,
      CASE WHEN {long} THEN {best(ql.TOP_SHARE)} ELSE 0 END AS top_share, CASE WHEN {long} THEN {best(ql.COVER_SHARE)} ELSE 0 END AS cover_share FROM m {" ".join(joins)})
    SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(dup AS BIGINT) AS n_dup_lines, CAST(rep AS BIGINT) AS n_repeat_words, base_failed, NOT base_failed AND fine AS kept,
      round(CAST(top_share AS DOUBLE), 9) AS top_share, round(CAST(cover_share AS DOUBLE), 9) AS cover_share FROM f"""


TOPK_SQL = """
    WITH e AS (SELECT vec_id, list_transform(embedding, lambda c: CAST(floor(256 * CAST(c AS DOUBLE)) AS BIGINT)) AS v FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda c: c IS NULL OR NOT isfinite(c))) = 0),
    s AS (SELECT a.vec_id AS query_id, b.vec_id, CAST(coalesce(list_sum(list_transform(range(1, least(len(a.v), len(b.v)) + 1), lambda i: a.v[i] * b.v[i])), 0) AS BIGINT) AS score FROM e a JOIN e b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0)
    SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM s) WHERE r <= 5"""


def url_sql() -> str:
    rules, own = [(*r, False) for r in uf.RULES], [(h.removesuffix(uf.ANY), v) for h, _, v in uf.own_rules()]
    pattern = "^(?s:.*?)://([^/?#]*)([^?#]*)"
    return f"""
    WITH r(rh, rp, rv, own) AS (VALUES {_values(rules)}),
    p AS (SELECT row_number() OVER () AS rid, page_id, translate(regexp_extract(coalesce(url, ''), '{pattern}', 1), '{UPPER}', '{LOWER}') AS host, regexp_extract(coalesce(url, ''), '{pattern}', 2) AS path FROM pages),
    l(label, lv) AS (VALUES {_values(own)}),
    f AS (SELECT rid, rh || rp AS rule, rv, own, length(rh) + length(rp) AS size, length(rh) AS host_size FROM p JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)
      UNION ALL SELECT rid, label || '{uf.ANY}', lv, true, length(label) + {len(uf.ANY)}, length(label) + {len(uf.ANY)} FROM (SELECT rid, unnest(list_distinct(string_split(host, '.'))) AS x FROM p) JOIN l ON x = label),
    m AS (SELECT rid, rule, rv, own, row_number() OVER (PARTITION BY rid ORDER BY own, size DESC, host_size DESC, rv DESC, rule DESC) AS k FROM f)
    SELECT page_id, host, path, CASE WHEN NOT own THEN rule END AS rule, coalesce(rv, 'allow') AS verdict, CASE WHEN own THEN rule END AS own_rule FROM p LEFT JOIN m ON p.rid = m.rid AND k = 1"""


def oracle_sql() -> dict[str, str]:
    return {"op1_license_scan": license_sql(), "op5_quality_rules": quality_sql(), "op8_impact_topk": TOPK_SQL, "op9_url_filter": url_sql()}
