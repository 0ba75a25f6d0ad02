"""SQL for the text operators that SQL can express whole, by plain means (strings instead of hashes, no index, no sketch)."""

from __future__ import annotations

from . import decontaminate, license_scan, quality_rules

LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

#: All pairs that share a shingle, their similarity, and what can be reached.
JACCARD = rf"""
WITH RECURSIVE d AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all({LOWER}, '[^\x20\x09-\x0D]+') AS w FROM documents
), g AS MATERIALIZED (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM d
), n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id
), links AS MATERIALIZED (
  SELECT a, b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM g x JOIN g y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY 1, 2)
  JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 80 * (na.n + nb.n - c)
), both_ways AS MATERIALIZED (SELECT a, b FROM links UNION SELECT b, a FROM links
), reach AS (
  SELECT a AS root, a AS node FROM both_ways UNION SELECT root, b FROM reach JOIN both_ways ON a = node
), low AS (SELECT node, min(root) AS component FROM reach GROUP BY node)
SELECT doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(component, doc_id) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN low ON node = doc_id
"""


def license_sql() -> str:
    """The scan's votes, merged diagonals and spans over the words themselves."""
    k = license_scan.K
    rows = []
    for tid, (base, label, text) in enumerate([(True, b, a) for a, b in license_scan.PHRASES] + [(False, a, b) for a, b in license_scan.TEMPLATES]):
        w = license_scan._words(text)
        rows += [f"({tid}, '{label}', {str(base).lower()}, {len(w) - k + 1}, {i}, '{' '.join(w[i : i + k])}')" for i in range(len(w) - k + 1)]
    return rf"""
WITH t(tid, label, base, n_runs, tpos, g) AS (VALUES {', '.join(rows)}),
d AS MATERIALIZED (SELECT row_number() OVER () AS k, doc_id, regexp_extract_all({LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
r AS (SELECT k, unnest(range(0, len(w) - {k - 1})) AS pos, unnest(list_transform(range(1, len(w) - {k - 2}), lambda i: array_to_string(w[i:i + {k - 1}], ' '))) AS g FROM d WHERE len(w) >= {k}),
lines AS MATERIALIZED (SELECT k, tid, label, base, n_runs, pos - tpos AS diagonal, min(tpos) AS low, max(tpos) AS high, list(DISTINCT tpos) AS seen FROM r JOIN t USING (g) GROUP BY ALL),
parts AS (SELECT *, sum(far) OVER (PARTITION BY k, tid ORDER BY diagonal) AS part FROM (SELECT *, CASE WHEN base OR diagonal - lag(diagonal, 1, -1000000000) OVER (PARTITION BY k, tid ORDER BY diagonal) > {license_scan.DRIFT} THEN 1 ELSE 0 END AS far FROM lines)),
spans AS (SELECT k, tid, label, base, min(diagonal + low) AS first, len(list_distinct(flatten(list(seen)))) / n_runs AS share FROM parts GROUP BY k, tid, label, base, n_runs, part),
found AS (SELECT * FROM spans WHERE share >= CASE WHEN base THEN 1.0 ELSE {license_scan.LEAST} END)
SELECT doc_id, len(w) AS n_words, count(tid) FILTER (WHERE base) AS n_base, min(first) FILTER (WHERE base) AS first_word, max(first) FILTER (WHERE base) AS last_word,
  coalesce(array_to_string(list_sort(list(DISTINCT label) FILTER (WHERE base)), ','), '') AS base_labels, coalesce(array_to_string(list_sort(list(DISTINCT label) FILTER (WHERE label IS NOT NULL)), ','), '') AS labels, coalesce(max(share), 0.0) AS score
FROM d LEFT JOIN found USING (k) GROUP BY k, doc_id, w
"""


def quality_sql(rounds: int = quality_rules.ROUNDS) -> str:
    """Counts, votes and every round of the fit, over the table of patterns."""
    vote = lambda bad, good: f"CASE WHEN {bad} THEN 0 WHEN {good} THEN 2 ELSE 1 END"
    n, c = "greatest(n_words, 1)", "greatest(word_chars, 1)"
    rules = [
        vote("n_words < 10", "n_words >= 40"),
        vote(f"word_chars / {n} < 2 OR word_chars / {n} > 15", f"word_chars / {n} BETWEEN 3 AND 10"),
        vote(f"n_symbols / {n} > 0.1", f"n_symbols / {n} < 0.03"),
        vote("n_symbols > 0.03::DOUBLE * word_chars", "n_symbols < 0.01::DOUBLE * word_chars"),
        vote(f"n_ends / {n} > 0.1", f"n_ends / {n} < 0.03"),
        vote("n_lines > 2 AND n_dup_lines > 0.3::DOUBLE * n_lines", "n_lines > 2 AND n_dup_lines < 0.1::DOUBLE * n_lines"),
        vote(f"n_repeat_words / {n} > 0.2", f"n_repeat_words / {n} < 0.05"),
        vote(f"n_capitals / {c} > 0.3", f"n_capitals / {c} < 0.1"),
        vote(f"n_shouts / {n} > 0.2", f"n_shouts / {n} < 0.05"),
        vote("n_words >= 50 AND n_distinct < 0.2::DOUBLE * n_words", "n_distinct > 0.4::DOUBLE * n_words"),
    ]
    kinds = 3 * len(rules)
    start = ", ".join(f"ln({x}::DOUBLE)" for x in ("0.01 / 0.15", "0.04 / 0.05", "0.95 / 0.8") * len(rules))
    steps = [f"f0 AS MATERIALIZED (SELECT 0.85::DOUBLE AS share, [{start}] AS ratios)"]
    for i in range(rounds + 1):
        steps.append(f"e{i} AS MATERIALIZED (SELECT v, p.n, 1 / (1 + exp(-(ln(share / (1 - share)) + list_sum(list_transform(v, lambda k: ratios[k + 1]))))) AS q FROM p CROSS JOIN f{i})")
        if i < rounds:
            ratio = ", ".join(f"ln((sum(CASE WHEN list_contains(v, {k}) THEN n * q ELSE 0 END) + 0.5) / (sum(n * q) + 1.5)) - ln((sum(CASE WHEN list_contains(v, {k}) THEN n * (1 - q) ELSE 0 END) + 0.5) / (sum(n) - sum(n * q) + 1.5))" for k in range(kinds))
            steps.append(f"f{i + 1} AS MATERIALIZED (SELECT greatest(0.5::DOUBLE, least(0.98::DOUBLE, sum(n * q) / greatest(sum(n), 1.0::DOUBLE))) AS share, [{ratio}] AS ratios FROM e{i})")
    return rf"""
WITH d AS MATERIALIZED (SELECT row_number() OVER () AS id, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
l AS MATERIALIZED (SELECT id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM d),
g AS MATERIALIZED (SELECT id, unnest(range(1, len(w) - 3)) AS pos, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) AS g FROM d WHERE len(w) >= 5),
r AS (SELECT id, count(DISTINCT pos + o) AS n FROM (SELECT id, pos FROM g QUALIFY count(*) OVER (PARTITION BY id, g) > 1) CROSS JOIN (SELECT unnest(range(0, 5)) AS o) GROUP BY id),
m AS MATERIALIZED (
  SELECT d.id, doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, len(regexp_extract_all(t, '[#*$%&|<>]')) AS n_symbols, len(list_filter(w, lambda x: regexp_matches(x, '[#*$%&|<>]$'))) AS n_ends,
    len(regexp_extract_all(t, '\p{{Lu}}')) AS n_capitals, len(regexp_extract_all(t, '!')) AS n_shouts, len(list_distinct(w)) AS n_distinct, len(l) AS n_lines, len(l) - len(list_distinct(l)) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words
  FROM d JOIN l USING (id) LEFT JOIN r USING (id)
),
x AS MATERIALIZED (SELECT *, [{", ".join(f"{3 * j} + ({rule})" for j, rule in enumerate(rules))}] AS v, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m),
p AS MATERIALIZED (SELECT v, count(*)::DOUBLE AS n FROM x GROUP BY v),
{", ".join(steps)}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND q >= 0.5 AS kept, round(q, 6) AS posterior FROM x JOIN e{rounds} USING (v)
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_decontaminate": decontaminate.ORACLE, "op2_license_scan": license_sql(), "op7_jaccard_join": JACCARD, "op8_quality_rules": quality_sql()}
