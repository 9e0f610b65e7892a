"""SQL twins of the corpus queries that SQL can express over whole tables.

Not among them: classifiers and EM (2, 3, 10), the mix, whose order is a Spark hash (6), validated spans (7) and the
model's verdicts (9); the tests hold these against brute force. What SQL can say of 3, 6 and 9 stands under ``base_*``.
"""

from __future__ import annotations

from .common import LOWER, UPPER
from .licences import TEMPLATES, size_bounds, template_bigrams

_BLANKS = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"

LINE_DEDUP = (
    f"WITH s AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents), "
    f"l AS (SELECT doc_id, unnest(lines) AS line, generate_subscripts(lines, 1) AS pos FROM s), "
    f"k AS (SELECT doc_id, line, pos, translate(trim(line, {_BLANKS}), '{UPPER}', '{LOWER}') AS key FROM l), "
    "f AS (SELECT key, max(doc_id) AS last FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5), "
    "m AS (SELECT k.*, f.key IS NOT NULL AND doc_id <> last AS gone FROM k LEFT JOIN f ON f.key = k.key) "
    "SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped, "
    "sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256 FROM m GROUP BY doc_id"
)


def license_scan(threshold: float = 0.8) -> str:
    rows = []
    for name, body in TEMPLATES.items():
        grams = template_bigrams(body)
        low, high = size_bounds(len(grams), threshold)
        rows.append(f"('{name}', [{', '.join(repr(g) for g in grams)}], {low}, {high})")
    return (
        f"WITH t(name, grams, low, high) AS (VALUES {', '.join(rows)}), "
        "d AS (SELECT doc_id, coalesce(text, '') AS body FROM documents), "
        f"p AS (SELECT doc_id, string_split(body, chr(10)) || list_filter(string_split_regex(body, '\\n[ \\t\\r]*\\n'), lambda x: contains(x, chr(10))) || CASE WHEN contains(body, chr(10)) THEN [body] ELSE [] END AS units FROM d), "
        "u AS (SELECT doc_id, unnest(units) AS body, generate_subscripts(units, 1) - 1 AS unit FROM p), "
        f"w AS (SELECT doc_id, unit, string_split(trim(regexp_replace(translate(body, '{UPPER}', '{LOWER}'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+', ' ', 'g'), ' '), ' ') AS words FROM u), "
        "g AS (SELECT doc_id, unit, CASE WHEN len(words) > 1 THEN list_distinct(list_transform(range(1, len(words)), lambda i: words[i] || ' ' || words[i + 1])) ELSE words END AS grams FROM w), "
        "s AS (SELECT doc_id, unit, name, 2.0::DOUBLE * len(list_intersect(g.grams, t.grams)) / (len(g.grams) + len(t.grams)) AS dice FROM g JOIN t ON len(g.grams) BETWEEN low AND high), "
        f"h AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY dice DESC, name, unit) AS rn FROM s WHERE dice >= {threshold}), "
        "n AS (SELECT doc_id, count(DISTINCT name) AS n FROM h GROUP BY doc_id) "
        "SELECT d.doc_id, h.name AS license, round(coalesce(h.dice, 0.0::DOUBLE), 9) AS dice, h.unit::INT AS license_unit, coalesce(n.n, 0) AS n_licenses "
        "FROM d LEFT JOIN h ON h.doc_id = d.doc_id AND rn = 1 LEFT JOIN n ON n.doc_id = d.doc_id"
    )


_WORD = "[^\\x20\\x09-\\x0D]+"


def _lower(text: str) -> str:
    return f"translate(coalesce({text}, ''), '{UPPER}', '{LOWER}')"


def jaccard(k: int = 4, percent: int = 85) -> str:
    """All pairs that share a shingle, counted; components by walking the links."""
    return (
        f"WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_lower('text')}, '{_WORD}') AS words FROM documents), "
        f"g AS (SELECT doc_id, CASE WHEN len(words) >= {k} THEN list_distinct(list_transform(range(1, len(words) - {k - 2}), lambda i: array_to_string(words[i : i + {k - 1}], ' '))) WHEN len(words) > 0 THEN [array_to_string(words, ' ')] ELSE [] END AS grams FROM w), "
        "n AS (SELECT doc_id, len(grams) AS n FROM g), s AS (SELECT doc_id, unnest(grams) AS gram FROM g), "
        "p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS shared FROM s a JOIN s b ON a.gram = b.gram AND a.doc_id < b.doc_id GROUP BY ALL), "
        f"o AS (SELECT x, y, shared = a.n AND shared = b.n AS same FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * shared >= {percent} * (a.n + b.n - shared)), "
        "l AS (SELECT x, y, same FROM o UNION ALL SELECT y, x, same FROM o), "
        "r(id, root) AS (SELECT doc_id, doc_id FROM n UNION SELECT l.y, r.root FROM r JOIN l ON l.x = r.id WHERE r.root < l.y), "
        "c AS (SELECT id, min(root) AS component_id FROM r GROUP BY id), t AS (SELECT x, count(*) AS same FROM l WHERE same GROUP BY x) "
        "SELECT n.doc_id, n.n AS n_shingles, component_id, coalesce(same, 0) + 1 AS copies FROM n JOIN c ON c.id = n.doc_id LEFT JOIN t ON t.x = n.doc_id"
    )


def contamination(window: int = 10) -> str:
    """Every window of every item against every run of as many document words."""
    words = "regexp_extract_all(" + _lower("{}") + ", '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
    return (
        f"WITH i AS (SELECT item_id, {words.format('text')} AS words FROM benchmark), "
        f"z AS (SELECT item_id, words, least(len(words), {window}) AS size FROM i WHERE len(words) > 0), "
        "y AS (SELECT item_id, size, words, unnest(range(1, len(words) - size + 2)) AS k FROM z), "
        "x AS (SELECT DISTINCT item_id, size, array_to_string(words[k : k + size - 1], ' ') AS run FROM y), "
        f"d AS (SELECT doc_id, {words.format('text')} AS words FROM documents), "
        "a AS (SELECT doc_id, words, size, unnest(range(1, len(words) - size + 2)) AS k FROM d, (SELECT DISTINCT size FROM x)), "
        "h AS (SELECT doc_id, item_id, a.size, k FROM (SELECT doc_id, size, k, array_to_string(words[k : k + size - 1], ' ') AS run FROM a) a JOIN x ON x.size = a.size AND x.run = a.run), "
        "n AS (SELECT doc_id, count(DISTINCT pos) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + size)) AS pos FROM h) GROUP BY doc_id), "
        "t AS (SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS id FROM h) GROUP BY doc_id) "
        "SELECT d.doc_id, len(words) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, n_hit IS NOT NULL AS contaminated "
        "FROM d LEFT JOIN n USING (doc_id) LEFT JOIN t USING (doc_id)"
    )


RULE_BASE = (
    f"WITH w AS (SELECT doc_id, coalesce(text, '') AS body, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS words, "
    f"list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '{_WORD}')) AS lines FROM documents), "
    "k AS (SELECT doc_id, words, unnest(range(1, len(words) - 3)) AS k FROM w), s AS (SELECT doc_id, k, array_to_string(words[k : k + 4], ' ') AS run FROM k), "
    "m AS (SELECT doc_id, k, count(*) OVER (PARTITION BY doc_id, run) AS n FROM s), "
    "r AS (SELECT doc_id, count(DISTINCT pos) AS n FROM (SELECT doc_id, unnest(range(k, k + 5)) AS pos FROM m WHERE n > 1) GROUP BY doc_id), "
    "b AS (SELECT w.doc_id, len(words) AS n_words, length(array_to_string(words, '')) AS word_chars, length(regexp_replace(body, '[^#*$%&|<>]', '', 'g')) AS n_symbols, "
    "len(lines) - len(list_distinct(lines)) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words FROM w LEFT JOIN r USING (doc_id)) "
    "SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM b"
)

MIX_BASE = (
    f"WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{_WORD}')) AS size FROM documents), "
    "s AS (SELECT source, sum(size)::BIGINT AS source_size, ([3.0, 1.0, 2.0])[(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1]::DOUBLE AS weight FROM d GROUP BY source), "
    "o AS (SELECT *, 2.0::DOUBLE * source_size AS most, sum(source_size) OVER () * 1.5::DOUBLE AS budget, sum(weight) OVER () AS every FROM s), "
    "f AS (SELECT *, coalesce(sum(most) OVER b, 0) AS filled, coalesce(sum(weight) OVER b, 0) AS light FROM o WINDOW b AS (ORDER BY most / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)), "
    "v AS (SELECT max((budget - filled) / (every - light)) FILTER (WHERE most > (budget - filled) / (every - light) * weight) AS level FROM f) "
    "SELECT doc_id, size, source_size, round(least(most, coalesce(level * weight, most)), 6) AS target FROM d JOIN o ON o.source IS NOT DISTINCT FROM d.source, v"
)


def url_rules() -> str:
    from .url_filter import RULES

    fits = " ".join(
        f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN {{'rule': '{h}{p}', 'verdict': '{v}'}}" for v, h, p in sorted(RULES, key=lambda r: -len(r[1] + r[2]))
    )
    return (
        "WITH r AS (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages), "
        f"p AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), '{UPPER}', '{LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM r), "
        f"f AS (SELECT *, CASE {fits} END AS f FROM p) SELECT page_id, host, path, f.rule AS rule, f.verdict AS ruled FROM f"
    )


ORACLES: dict[str, str] = {
    "op1_license_scan": license_scan(),
    "op4_line_dedup": LINE_DEDUP,
    "op5_jaccard_join": jaccard(),
    "op8_decontaminate": contamination(),
    "base_op3_quality_rules": RULE_BASE,
    "base_op6_mixing": MIX_BASE,
    "base_op9_url_filter": url_rules(),
}
