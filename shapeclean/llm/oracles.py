"""DuckDB SQL of the operators that SQL can express."""

from __future__ import annotations

from .decontaminate import WINDOW_WORDS
from .quality_rules import DELTA, MAX_REPEAT_PERCENT, MIN_WORDS, RISK, RULES, RUNGS
from .url_lists import ORACLE as URL_LISTS

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = rf"regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

DECONTAMINATION = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT CAST(item_id AS varchar) AS item, {_WORDS} AS w FROM benchmark WHERE text IS NOT NULL AND item_id IS NOT NULL),
bw AS (SELECT DISTINCT item, array_to_string(w[i:i + {WINDOW_WORDS - 1}], ' ') AS g, least(len(w), {WINDOW_WORDS}) AS n FROM b, unnest(range(1, greatest(len(w) - {WINDOW_WORDS}, 0) + 2)) t(i) WHERE len(w) > 0),
dw AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS g FROM d, (SELECT DISTINCT n FROM bw) s, unnest(range(1, len(w) - n + 2)) t(i) WHERE len(w) >= n),
hit AS (SELECT doc_id, i, dw.n, item FROM dw JOIN bw ON dw.g = bw.g AND dw.n = bw.n),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hit) GROUP BY doc_id),
items AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS ids FROM hit GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS bigint) AS n_words, CAST(coalesce(n_hit, 0) AS bigint) AS n_hit, CAST(coalesce(n_items, 0) AS bigint) AS n_items,
    sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN covered ON d.doc_id = covered.doc_id LEFT JOIN items ON d.doc_id = items.doc_id
"""

_LEVEL = ", ".join(
    "len(list_filter([{0}], lambda c: c >= coalesce(CASE WHEN {2} = 0 THEN NULL ELSE {1}::double / {2} END, 0))) + 1".format(", ".join(f"{c}::double" for c in cutoffs), *signal.split(" / "))
    for signal, cutoffs in RULES.values()
)
_P = repr(RISK)

QUALITY_RULES = rf"""
WITH t AS (SELECT doc_id, coalesce(lang, '') AS stratum, coalesce(text, '') AS text, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda l: regexp_matches(l, '[^\x20\x09-\x0D]')) AS ls FROM documents),
g AS (SELECT doc_id, i, w[i:i + 2] AS g FROM t, unnest(range(1, len(w) - 1)) s(i) WHERE len(w) >= 3),
twice AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g) WHERE n > 1),
inside AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM twice) GROUP BY doc_id),
f AS (SELECT t.doc_id, stratum, CAST(len(w) AS bigint) AS n_words, CAST(length(array_to_string(w, '')) AS bigint) AS word_chars, CAST(len(regexp_extract_all(text, '[#*$%&|<>]')) AS bigint) AS n_symbols,
    CAST(len(ls) - len(list_distinct(ls)) AS bigint) AS n_dup_lines, CAST(coalesce(inside.n, 0) AS bigint) AS n_repeat_words, len(regexp_extract_all(text, '[A-Z]')) AS n_capitals, len(regexp_extract_all(text, '!')) AS n_exclamations
    FROM t LEFT JOIN inside ON t.doc_id = inside.doc_id),
m AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed, CAST(least({_LEVEL}) AS int) AS level FROM f),
truth AS (SELECT doc_id, min(quality) AS good FROM labels WHERE quality IS NOT NULL GROUP BY doc_id),
held AS (SELECT stratum, level, good FROM m JOIN truth USING (doc_id) WHERE NOT base_failed),
strata AS (SELECT *, count(*) OVER () AS n_strata FROM (SELECT stratum, sum(CASE WHEN good = 1 THEN 1 ELSE 0 END) AS n_good, sum(CASE WHEN good <> 1 THEN 1 ELSE 0 END) AS n_bad FROM held GROUP BY stratum) WHERE n_good > 0),
rungs AS (SELECT s.stratum, any_value(n_good)::double AS n, any_value(n_bad) AS n_bad, any_value(n_strata) AS n_strata, rung, sum(CASE WHEN good = 1 AND level <= rung THEN 1 ELSE 0 END)::double AS k, sum(CASE WHEN good <> 1 AND level <= rung THEN 1 ELSE 0 END) AS bad
    FROM strata s JOIN held h ON s.stratum = h.stratum, unnest(range(1, {RUNGS + 1})) r(rung) GROUP BY s.stratum, rung),
p AS (SELECT *, CASE WHEN k >= n * {_P} THEN 1 ELSE list_sum(list_transform(range(0, k::bigint + 1), lambda i: exp(lgamma(n + 1) - lgamma(i + 1) - lgamma(n - i + 1) + i * ln({_P}) + (n - i) * ln(1 - {_P})))) END AS p_value FROM rungs),
accepted AS (SELECT *, max(CASE WHEN p_value > {DELTA} / n_strata THEN 1 ELSE 0 END) OVER (PARTITION BY stratum ORDER BY rung) = 0 AS ok, coalesce(bad / nullif(n_bad, 0), 0) - k / n AS gain FROM p),
best AS (SELECT stratum, rung FROM (SELECT *, row_number() OVER (PARTITION BY stratum ORDER BY gain DESC, rung) AS r FROM accepted WHERE ok) WHERE r = 1)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND level > coalesce(rung, 0) AS kept, m.stratum, level FROM m LEFT JOIN best ON m.stratum = best.stratum
"""

ORACLES = {"op3_url_lists": URL_LISTS, "op4_quality_rules": QUALITY_RULES, "op8_decontamination": DECONTAMINATION}
