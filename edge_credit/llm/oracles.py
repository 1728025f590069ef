"""SQL twins of the queries that SQL can express: secret spans, quality rules, Jaccard components."""

from __future__ import annotations

from edge_credit.llm.quality_rules import FENCE, LEAST_GROUP, MEASURES
from edge_credit.llm.secrets import BASE_RULES, RULES

SPACE = r"[\x20\x09-\x0D]"
WORDS = f"list_filter(regexp_split_to_array(TEXT, '{SPACE}+'), lambda w: w <> '')"


def quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def secret_sql() -> str:
    """All spans of each text by splitting it at each rule's pattern, as whole numbers in one list."""
    parts = []
    for rank, rule in enumerate(RULES):
        p = quoted(rule.pattern)
        parts.append(
            f"SELECT doc_id, {rank} AS rank, {quoted(rule.kind)} AS kind, {rule.least} AS least, list_transform(string_split_regex(t, {p}), lambda x: length(x)) AS gaps, "
            f"list_transform(regexp_extract_all(t, {p}, 0), lambda x: length(x)) AS sizes, list_transform(regexp_extract_all(t, {p}, {rule.measured}), lambda x: length(x)) AS parts FROM d"
        )
    base = ", ".join(quoted(r.kind) for r in BASE_RULES)
    counts = ", ".join(f"count(*) FILTER (kind = {quoted(r.kind)}) AS n_{r.kind}" for r in BASE_RULES)
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), m AS ({" UNION ALL ".join(parts)}),
    s AS (SELECT doc_id, rank, kind, least, gaps, sizes, parts, unnest(range(1, len(sizes) + 1)) AS i FROM m WHERE len(sizes) > 0),
    e AS (SELECT doc_id, rank, kind, (list_sum(gaps[1:i]) + list_sum(sizes[1:i]))::BIGINT AS fin, sizes[i] AS size FROM s WHERE parts[i] >= least),
    j AS (SELECT doc_id, {counts}, string_agg(kind || ':' || (fin - size) || ':' || fin, ',' ORDER BY fin - size, fin, rank) AS spans,
      string_agg(kind || ':' || (fin - size) || ':' || fin, ',' ORDER BY fin - size, fin, rank) FILTER (kind IN ({base})) AS base FROM e GROUP BY doc_id)
    SELECT d.doc_id, {", ".join(f"coalesce(n_{r.kind}, 0) AS n_{r.kind}" for r in BASE_RULES)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN j ON j.doc_id = d.doc_id"""


def rules_sql() -> str:
    bounds = ", ".join(f"max(CASE WHEN measure = '{m}' THEN q1 - greatest((q3 - q1) * {FENCE}, {slack}) END) AS {m}_low, max(CASE WHEN measure = '{m}' THEN q3 + greatest((q3 - q1) * {FENCE}, {slack}) END) AS {m}_high" for m, slack in MEASURES.items())
    inside = " AND ".join(f"coalesce({m} BETWEEN {m}_low AND {m}_high, TRUE)" for m in MEASURES)
    shift = "greatest(length(bin(v)) - 8, 0)::INT"
    return f"""WITH w AS (SELECT doc_id, lang, source, coalesce(text, '') AS t, {WORDS.replace("TEXT", "coalesce(text, '')")} AS ws FROM documents),
    win AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS s FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w WHERE len(ws) >= 3)),
    often AS (SELECT doc_id, s FROM win GROUP BY doc_id, s HAVING count(*) > 1),
    cov AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT win.doc_id, unnest([i, i + 1, i + 2]) AS p FROM win JOIN often ON often.doc_id = win.doc_id AND often.s = win.s) GROUP BY doc_id),
    ln AS (SELECT doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM w),
    b AS (SELECT w.doc_id, lang, source, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars, (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
      (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words FROM w JOIN ln ON ln.doc_id = w.doc_id LEFT JOIN cov ON cov.doc_id = w.doc_id),
    k AS (SELECT *, n_words < 50 OR n_repeat_words * 100 > n_words * 50 AS base_failed, CASE WHEN n_words = 0 THEN 0 ELSE word_chars * 1000 // n_words END AS word_length,
      CASE WHEN word_chars = 0 THEN 0 ELSE n_symbols * 1000 // word_chars END AS symbol_share, CASE WHEN n_words = 0 THEN 0 ELSE n_dup_lines * 10000 // n_words END AS dup_line_share FROM b),
    lo AS ({" UNION ALL ".join(f"SELECT lang, source, '{m}' AS measure, {m} AS v FROM k WHERE NOT base_failed" for m in MEASURES)}),
    sk AS (SELECT lang, source, measure, (v >> {shift}) << {shift} AS bucket, count(*) AS n FROM lo GROUP BY ALL),
    si AS (SELECT *, sum(n) OVER (PARTITION BY lang, source, measure) AS own, sum(n) OVER (PARTITION BY lang, measure) AS shared FROM sk),
    gr AS (SELECT DISTINCT lang, source, measure, own, shared FROM si WHERE own < {LEAST_GROUP}),
    me AS (SELECT lang, source, measure, bucket, n FROM si WHERE own >= {LEAST_GROUP}
      UNION ALL SELECT g.lang, g.source, g.measure, s.bucket, s.n FROM gr g JOIN (SELECT lang, measure, bucket, sum(n) AS n FROM sk GROUP BY ALL) s ON s.lang IS NOT DISTINCT FROM g.lang AND s.measure = g.measure WHERE g.shared >= {LEAST_GROUP}
      UNION ALL SELECT g.lang, g.source, g.measure, s.bucket, s.n FROM gr g JOIN (SELECT measure, bucket, sum(n) AS n FROM sk GROUP BY ALL) s ON s.measure = g.measure WHERE g.shared < {LEAST_GROUP}),
    ra AS (SELECT *, sum(n) OVER (PARTITION BY lang, source, measure ORDER BY bucket) AS upto, sum(n) OVER (PARTITION BY lang, source, measure) AS total FROM me),
    qu AS (SELECT lang, source, measure, min(CASE WHEN upto * 4 >= total THEN bucket END) AS q1, min(CASE WHEN upto * 4 >= total * 3 THEN bucket END) AS q3 FROM ra GROUP BY ALL),
    th AS (SELECT lang, source, {bounds} FROM qu GROUP BY ALL)
    SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND {inside} AS kept FROM k LEFT JOIN th ON th.lang IS NOT DISTINCT FROM k.lang AND th.source IS NOT DISTINCT FROM k.source"""


def jaccard_sql(words: int = 4, numerator: int = 85, denominator: int = 100) -> str:
    lower = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""WITH RECURSIVE w AS (SELECT doc_id, {WORDS.replace("TEXT", lower)} AS ws FROM documents),
    sh AS (SELECT DISTINCT doc_id, s FROM (SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < {words} THEN [array_to_string(ws, ' ')] ELSE list_transform(range(1, len(ws) - {words} + 2), lambda i: array_to_string(ws[i:i + {words} - 1], ' ')) END) AS s FROM w)),
    n AS (SELECT doc_id, count(*) AS n, md5(string_agg(s, chr(10) ORDER BY s)) AS digest FROM sh GROUP BY doc_id),
    pr AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY ALL),
    li AS (SELECT a, b FROM pr JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE {denominator} * c >= {numerator} * (x.n + y.n - c)),
    re AS (SELECT a, b FROM li UNION SELECT re.a, li.b FROM re JOIN li ON re.b = li.a),
    ro AS (SELECT a, min(b) AS root FROM re GROUP BY a), cl AS (SELECT digest, min(doc_id) AS class_id FROM n GROUP BY digest)
    SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(ro.root, w.doc_id)) AS component_id, coalesce(cl.class_id, w.doc_id) AS class_id
    FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN cl ON cl.digest = n.digest LEFT JOIN ro ON ro.a = w.doc_id"""


def oracle_sql() -> dict[str, str]:
    return {"op3_secret_scan": secret_sql(), "op7_quality_rules": rules_sql(), "op10_jaccard": jaccard_sql()}
