"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

# chr(11) and chr(12) have no escapes in DuckDB's strings
_WHITE = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
_UPPER, _LOWER = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ'", "'abcdefghijklmnopqrstuvwxyz'"
_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

# op8: what each document measures.
_MEASURED = rf"""
        WITH d AS (SELECT doc_id, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
        grams AS (
            SELECT doc_id, s, array_to_string(w[s:s + 2], ' ') AS g
            FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS s FROM d WHERE len(w) >= 3)),
        often AS (SELECT doc_id, s FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, g) AS n FROM grams) WHERE n > 1),
        again AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(s, s + 3)) AS p FROM often) GROUP BY doc_id),
        lines AS (
            SELECT doc_id, count(*) AS n_text_lines, count(*) - count(DISTINCT line) AS n_dup
            FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d)
            WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id),
        m AS (
            SELECT doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
                length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
                coalesce(n_dup, 0)::BIGINT AS n_dup_lines, coalesce(again.n, 0)::BIGINT AS n_repeat_words,
                coalesce(n_text_lines, 0) AS n_text_lines
            FROM d LEFT JOIN lines USING (doc_id) LEFT JOIN again USING (doc_id))"""

# op10: windows of 100 bytes are told apart by a polynomial hash modulo a prime, from prefix sums over a row for each byte.
_PRIME, _BASE = (1 << 61) - 1, 257
_BASE_BACK = pow(_BASE, -1, _PRIME)
_OP10 = f"""
WITH RECURSIVE lo(k, p, i) AS (
    SELECT 0, 1::HUGEINT, 1::HUGEINT UNION ALL SELECT k + 1, p * {_BASE} % {_PRIME}, i * {_BASE_BACK} % {_PRIME} FROM lo WHERE k < 256),
hi(k, p, i) AS (
    SELECT 0, 1::HUGEINT, 1::HUGEINT UNION ALL
    SELECT hi.k + 1, hi.p * lo.p % {_PRIME}, hi.i * lo.i % {_PRIME} FROM hi JOIN lo ON lo.k = 256 WHERE hi.k < (SELECT max(strlen(text)) // 256 + 1 FROM documents)),
power AS (SELECT hi.k * 256 + lo.k AS k, hi.p * lo.p % {_PRIME} AS p, hi.i * lo.i % {_PRIME} AS i FROM hi, lo WHERE lo.k < 256),
raw AS (SELECT row_number() OVER (ORDER BY doc_id) AS d, doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
rows AS (SELECT d, unnest(l) AS c, generate_subscripts(l, 1) AS k FROM (SELECT d, regexp_extract_all(x, '..') AS l FROM raw)),
sums AS (SELECT d, rows.k, c, i, p * (1 + ('0x' || c)::INT) AS t, sum(p * (1 + ('0x' || c)::INT) % {_PRIME}) OVER (PARTITION BY d ORDER BY rows.k) AS h FROM rows JOIN power USING (k)),
starts AS (SELECT d, k, c, (lead(h, 99) OVER (PARTITION BY d ORDER BY k) - h + t % {_PRIME}) % {_PRIME} * i % {_PRIME} AS w FROM sums),
first AS (SELECT w, min(d * 4294967296 + k) AS f FROM starts WHERE w IS NOT NULL GROUP BY w HAVING count(*) > 1),
hit AS (SELECT d, k, c, coalesce(d * 4294967296 + k > f, false) AS again FROM starts LEFT JOIN first USING (w)),
gone AS (SELECT d, k, c, bool_or(again) OVER (PARTITION BY d ORDER BY k ROWS BETWEEN 99 PRECEDING AND CURRENT ROW) AS g FROM hit),
edge AS (SELECT d, k, c, g, g AND NOT coalesce(lag(g) OVER (PARTITION BY d ORDER BY k), false) AS opens FROM gone),
per AS (SELECT d, count(*) AS n, count(*) FILTER (g) AS r, count(*) FILTER (opens) AS o, string_agg(c, '' ORDER BY k) FILTER (NOT g) AS kept FROM edge GROUP BY d)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_bytes, coalesce(r, 0)::BIGINT AS n_removed, coalesce(o, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept, ''))) AS kept_sha256
FROM raw LEFT JOIN per USING (d)
"""

ORACLE_SQL = {
    "op1_line_dedup": f"""
        WITH lines AS (
            SELECT doc_id, generate_subscripts(l, 1) AS pos, unnest(l) AS line
            FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents)),
        keyed AS (
            SELECT *, translate(trim(line, {_WHITE}), {_UPPER}, {_LOWER}) AS key FROM lines),
        often AS (
            SELECT key, max(doc_id) AS keeper FROM keyed WHERE length(key) >= 40
            GROUP BY key HAVING count(DISTINCT doc_id) >= 5)
        SELECT doc_id, count(*)::BIGINT AS n_lines,
            count(*) FILTER (keeper IS NOT NULL AND keeper <> doc_id)::BIGINT AS n_dropped,
            sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (keeper IS NULL OR keeper = doc_id), '')) AS kept_sha256
        FROM keyed LEFT JOIN often USING (key) GROUP BY doc_id""",
    "op2_warc": """
        WITH sized AS (
            SELECT page_id, coalesce(html, '') AS html, octet_length(encode(coalesce(html, '')))::BIGINT AS n FROM pages),
        heads AS (SELECT html, max(page_id) AS head FROM sized WHERE n >= 1000 GROUP BY html)
        SELECT page_id, n AS payload_bytes, sha1(html) AS payload_digest,
            CASE WHEN head IS NULL OR head = page_id THEN 'response' ELSE 'revisit' END AS record_type,
            CASE WHEN head <> page_id THEN head END AS refers_to
        FROM sized LEFT JOIN heads USING (html)""",
    "op3_preferences": """
        WITH t AS (
            SELECT conv_id, coalesce(role, '') AS role, coalesce(text, '') AS text,
                row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS k
            FROM conversations),
        opening AS (
            SELECT conv_id, any_value(role || chr(10) || text) FILTER (k = 1) AS opening,
                coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS said
            FROM t GROUP BY conv_id),
        best AS (
            SELECT opening, first(conv_id ORDER BY said DESC, conv_id) AS chosen_id
            FROM opening GROUP BY opening HAVING count(*) > 1),
        answers AS (
            SELECT conv_id, k, row_number() OVER (PARTITION BY conv_id ORDER BY k DESC) AS back FROM t WHERE role = 'assistant'),
        swap AS (
            SELECT a.conv_id, a.k AS last, b.k AS before
            FROM answers a JOIN answers b ON a.conv_id = b.conv_id AND a.back = 1 AND b.back = 2),
        pairs AS (
            SELECT 'shared_opening' AS kind, chosen_id, conv_id AS rejected_id
            FROM opening JOIN best USING (opening) WHERE conv_id <> chosen_id
            UNION ALL SELECT 'reply_swap', conv_id, conv_id FROM swap),
        sides AS (
            SELECT kind, chosen_id, rejected_id, 'c' AS side, k, role, text
            FROM pairs JOIN t ON t.conv_id = chosen_id WHERE kind = 'shared_opening'
            UNION ALL SELECT kind, chosen_id, rejected_id, 'r', k, role, text
            FROM pairs JOIN t ON t.conv_id = rejected_id WHERE kind = 'shared_opening'
            UNION ALL SELECT 'reply_swap', t.conv_id, t.conv_id, 'c', k, role, text
            FROM swap JOIN t USING (conv_id) WHERE k <= last
            UNION ALL SELECT 'reply_swap', t.conv_id, t.conv_id, 'r', CASE WHEN k = before AND m THEN last ELSE k END, role, text
            FROM swap JOIN t USING (conv_id), (VALUES (false), (true)) AS v(m) WHERE (NOT m AND k < last) OR (m AND k = before)),
        matched AS (
            SELECT kind, chosen_id, rejected_id, k,
                count(*) = 2 AND count(DISTINCT role) = 1 AND count(DISTINCT text) = 1 AS same
            FROM sides GROUP BY ALL),
        shared AS (
            SELECT kind, chosen_id, rejected_id, coalesce(min(k) FILTER (NOT same) - 1, max(k)) AS n_shared
            FROM matched GROUP BY ALL),
        drawn AS (
            SELECT s.*, n_shared, '<|' || role || '|>' || chr(10) || text || chr(10) AS turn_text
            FROM sides s JOIN shared USING (kind, chosen_id, rejected_id)),
        placed AS (
            SELECT *, coalesce(sum(length(turn_text)) FILTER (k > n_shared) OVER (
                PARTITION BY kind, chosen_id, rejected_id, side ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off
            FROM drawn),
        spanned AS (
            SELECT *, CASE WHEN role = 'assistant' AND k > n_shared
                THEN (off + length(role) + 5)::BIGINT || ':' || (length(text) + 1)::BIGINT END AS span FROM placed)
        SELECT kind, chosen_id, rejected_id, any_value(n_shared)::BIGINT AS n_shared,
            sha256(coalesce(string_agg(turn_text, '' ORDER BY k) FILTER (side = 'c' AND k <= n_shared), '')) AS prompt_sha256,
            sha256(coalesce(string_agg(turn_text, '' ORDER BY k) FILTER (side = 'c' AND k > n_shared), '')) AS chosen_sha256,
            sha256(coalesce(string_agg(turn_text, '' ORDER BY k) FILTER (side = 'r' AND k > n_shared), '')) AS rejected_sha256,
            coalesce(string_agg(span, ',' ORDER BY k) FILTER (side = 'c' AND span IS NOT NULL), '') AS chosen_spans,
            coalesce(string_agg(span, ',' ORDER BY k) FILTER (side = 'r' AND span IS NOT NULL), '') AS rejected_spans
        FROM spanned GROUP BY kind, chosen_id, rejected_id""",
    "op4_decontaminate": rf"""
        WITH d AS (
            SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {_UPPER}, {_LOWER}), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
            FROM documents),
        i AS (
            SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), {_UPPER}, {_LOWER}), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
            FROM benchmark),
        iw AS (
            SELECT DISTINCT item_id, n, array_to_string(w[s:s + n - 1], ' ') AS win FROM (
                SELECT *, unnest(range(1, len(w) - n + 2)) AS s FROM (SELECT *, least(10, len(w)) AS n FROM i WHERE len(w) > 0))),
        lengths AS (SELECT DISTINCT n FROM iw),
        dw AS (
            SELECT doc_id, s, n, array_to_string(w[s:s + n - 1], ' ') AS win FROM (
                SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, lengths WHERE len(w) >= n)),
        hits AS (SELECT doc_id, s, n, item_id FROM dw JOIN iw USING (n, win)),
        covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM hits) GROUP BY doc_id),
        items AS (
            SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
            FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM hits) GROUP BY doc_id)
        SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
            sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM d LEFT JOIN covered USING (doc_id) LEFT JOIN items USING (doc_id)""",
    "op8_quality": _MEASURED + """,
        judged AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m)
        SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
            NOT (base_failed OR 10 * n_symbols > n_words OR word_chars < 3 * n_words - n_words // 2
                OR word_chars > 12 * n_words OR 10 * n_dup_lines > 3 * n_text_lines) AS kept
        FROM judged""",
    "op8_ablations": _MEASURED + """,
        f AS (SELECT list_filter([
            CASE WHEN n_words < 50 THEN 'few_words' END, CASE WHEN 100 * n_repeat_words > 50 * n_words THEN 'repeated_words' END,
            CASE WHEN 10 * n_symbols > n_words THEN 'symbols' END, CASE WHEN word_chars < 3 * n_words - n_words // 2 THEN 'short_words' END,
            CASE WHEN word_chars > 12 * n_words THEN 'long_words' END, CASE WHEN 10 * n_dup_lines > 3 * n_text_lines THEN 'repeated_lines' END],
            lambda x: x IS NOT NULL) AS failed FROM m),
        policies AS (
            SELECT 'base' AS version, ['few_words', 'repeated_words'] AS rules UNION ALL SELECT '2024-01', ['few_words', 'repeated_words', 'symbols']
            UNION ALL SELECT '2024-02', ['few_words', 'repeated_words', 'symbols', 'short_words', 'long_words', 'repeated_lines'])
        SELECT version, rule, count(*)::BIGINT AS n_docs, (count(*) FILTER (len(list_intersect(failed, rules)) > 0))::BIGINT AS n_rejected,
            (count(*) FILTER (list_contains(failed, rule)))::BIGINT AS n_failing, (count(*) FILTER (list_intersect(failed, rules) = [rule]))::BIGINT AS n_only
        FROM f, (SELECT version, rules, unnest(rules) AS rule FROM policies) GROUP BY version, rule""",
    "op9_phrases": rf"""
        WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
        wins AS (
            SELECT doc_id, s, array_to_string(w[s:s + 12], ' ') AS win
            FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS s FROM d WHERE len(w) >= 13)),
        firsts AS (SELECT win, min(doc_id) AS head FROM wins GROUP BY win),
        gone AS (
            SELECT DISTINCT doc_id, unnest(range(s, s + 13)) AS pos FROM wins JOIN firsts USING (win) WHERE head < doc_id),
        words AS (SELECT doc_id, generate_subscripts(w, 1) AS pos, unnest(w) AS word FROM d),
        kept AS (
            SELECT doc_id, string_agg(word, ' ' ORDER BY pos) AS text, count(*) AS n
            FROM words ANTI JOIN gone USING (doc_id, pos) GROUP BY doc_id)
        SELECT doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed,
            sha256(coalesce(kept.text, '')) AS kept_sha256
        FROM d LEFT JOIN kept USING (doc_id)""",
    "op10_suffixes": _OP10,
}
