"""SQL for the training-data queries that SQL can express over whole tables."""

from __future__ import annotations

from eventrules.llm.hostrules import Rules

_WORD = r"[^\x20\x09-\x0D]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

NEARDUP = f"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '{_WORD}') AS w FROM documents),
    l AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS l FROM w),
    s AS (SELECT doc_id, unnest(l) AS sh FROM l), n AS (SELECT doc_id, CAST(len(l) AS BIGINT) AS n FROM l),
    c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS inter FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY ALL),
    k AS (SELECT a, b, inter = x.n AND inter = y.n AS same FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * inter >= 85 * (x.n + y.n - inter)),
    e AS (SELECT a AS x, b AS y FROM k UNION ALL SELECT b, a FROM k),
    r AS (SELECT x AS doc_id, x AS reached FROM e UNION SELECT r.doc_id, e.y FROM r JOIN e ON e.x = r.reached),
    m AS (SELECT doc_id, min(reached) AS component_id FROM r GROUP BY doc_id), q AS (SELECT b AS doc_id, min(a) AS class_id FROM k WHERE same GROUP BY b)
    SELECT n.doc_id, n.n AS n_shingles, coalesce(component_id, n.doc_id) AS component_id, coalesce(component_id, n.doc_id) = n.doc_id AS kept, coalesce(class_id, n.doc_id) AS class_id
    FROM n LEFT JOIN m USING (doc_id) LEFT JOIN q USING (doc_id)"""

EXACTDUP = r"""WITH n AS (SELECT doc_id, coalesce(text, '') AS t, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm FROM documents),
    k AS (SELECT doc_id, first_value(doc_id) OVER (PARTITION BY norm ORDER BY length(t) DESC, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS keep_id,
        CAST(count(*) OVER (PARTITION BY norm) AS BIGINT) AS group_size, sha256(norm) AS text_sha256 FROM n)
    SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM k"""


def host_rules(rules: Rules = Rules()) -> str:
    names = [n for n, _ in rules.rules]
    clip = lambda n: f"least(greatest(avg(f_{n} / n), 0.0001), 0.9999)"
    moments = ", ".join(f"{clip(n)} AS m_{n}, coalesce(var_samp(f_{n} / n), 0) AS v_{n}" for n in names)
    weight = lambda n: f"least(greatest(CASE WHEN v_{n} > 0 THEN m_{n} * (1 - m_{n}) / v_{n} - 1 ELSE 1000 END, 2), 1000)"
    bad = ", ".join(f"(f_{n} + m_{n} * {weight(n)}) / (n + {weight(n)}) > {rules.limit} AS bad_{n}" for n in names)
    return rf"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source AS host, coalesce(text, '') AS t FROM documents),
    w AS (SELECT *, regexp_extract_all(t, '{_WORD}') AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{_WORD}')) AS l FROM d),
    p AS (SELECT rid, w, unnest(range(1, len(w) - 1)) AS i FROM w), g AS (SELECT rid, i, count(*) OVER (PARTITION BY rid, w[i], w[i + 1], w[i + 2]) AS c FROM p),
    v AS (SELECT rid, count(DISTINCT pos) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS pos FROM g WHERE c > 1) GROUP BY rid),
    m AS (SELECT w.rid, doc_id, host, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
        CAST(len(l) AS BIGINT) AS n_lines, CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, CAST(coalesce(v.n, 0) AS BIGINT) AS n_repeat_words FROM w LEFT JOIN v USING (rid)),
    h AS (SELECT host, count(*) AS n, {", ".join(f"sum(CAST({test} AS INTEGER)) AS f_{name}" for name, test in rules.rules)} FROM m GROUP BY host),
    o AS (SELECT {moments} FROM h), b AS (SELECT host, {bad} FROM h, o),
    x AS (SELECT m.*, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, {" OR ".join(f"(bad_{name} AND ({test}))" for name, test in rules.rules)} AS host_failed FROM m JOIN b ON m.host IS NOT DISTINCT FROM b.host)
    SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, host_failed, NOT base_failed AND NOT host_failed AS kept FROM x"""
