"""DuckDB oracles of the corpus queries that SQL can express."""

from __future__ import annotations

#: Words as the contracts have them: runs of characters that are none of these six.
_WORDS = r"list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '')"

_RECORD = "'WARC/1.0' || chr(13) || chr(10) || 'WARC-Type: resource' || chr(13) || chr(10) || 'WARC-Target-URI: ' || coalesce(url, '') || chr(13) || chr(10) || 'WARC-Record-ID: <urn:record:' || page_id || '>' || chr(13) || chr(10) || 'Content-Type: text/html' || chr(13) || chr(10) || 'Content-Length: ' || octet_length(encode(body)) || chr(13) || chr(10) || chr(13) || chr(10) || body || chr(13) || chr(10) || chr(13) || chr(10)"

ORACLES: dict[str, str] = {
    "op2_de_bruijn_repeats": rf"""
        WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
        win AS (SELECT doc_id, p, sha256(array_to_string(w[p : p + 34], ' ')) AS h FROM d, unnest(range(1, len(w) - 33)) AS u(p)),
        twice AS (SELECT h FROM win GROUP BY h HAVING count(*) > 1),
        gone AS (SELECT DISTINCT doc_id, p + j AS i FROM win JOIN twice USING (h), range(0, 35) AS r(j)),
        word AS (SELECT doc_id, i, w[i] AS x FROM d, unnest(range(1, len(w) + 1)) AS u(i)),
        kept AS (SELECT doc_id, string_agg(x, ' ' ORDER BY i) AS t, count(*) AS n FROM word ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
        SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
        FROM d LEFT JOIN kept USING (doc_id)""",
    "op3_merkle_fixity": f"""
        WITH p AS (SELECT page_id, url, html, CAST(floor(page_id / 500) AS BIGINT) AS file FROM pages),
        a AS (SELECT page_id, file, {_RECORD} AS r FROM (SELECT *, coalesce(html, '') AS body FROM p)),
        b AS (SELECT page_id, {_RECORD} AS r FROM (SELECT *, CASE WHEN page_id % 97 = 13 THEN '?' || substr(html, 2) ELSE coalesce(html, '') END AS body FROM p)),
        laid AS (SELECT page_id, file, r, octet_length(encode(r)) AS n, row_number() OVER o - 1 AS record, sum(octet_length(encode(r))) OVER o AS past FROM a WINDOW o AS (PARTITION BY file ORDER BY page_id))
        SELECT file, record, CAST(past - n AS BIGINT) AS start_offset, CAST(past AS BIGINT) AS end_offset, sha256(laid.r) AS digest_a, sha256(b.r) AS digest_b
        FROM laid JOIN b USING (page_id) WHERE laid.r <> b.r""",
    "op4_pivot_distance": """
        WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS q FROM embeddings
            WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
        s AS (SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0)
        SELECT query_id, CAST(row_number() OVER w AS INTEGER) AS rank, vec_id, score FROM s
        WINDOW w AS (PARTITION BY query_id ORDER BY score DESC, vec_id) QUALIFY row_number() OVER w <= 5""",
    "op6_site_lines": """
        WITH d AS (SELECT doc_id, source, text, string_split(text, chr(10)) AS ls FROM documents),
        page AS (SELECT DISTINCT source, text, ls FROM d),
        own AS (SELECT DISTINCT source, text, trim(x, ' ') AS line FROM page, unnest(ls) AS u(x) WHERE trim(x, ' ') <> ''),
        pages AS (SELECT source, line, count(*) AS n FROM own GROUP BY ALL),
        total AS (SELECT source, count(*) AS all_pages FROM page GROUP BY source),
        common AS (SELECT *, count(*) OVER s AS k, sum(n) OVER s AS every FROM pages JOIN total ON pages.source IS NOT DISTINCT FROM total.source WHERE 100 * n >= all_pages WINDOW s AS (PARTITION BY total.source)),
        rare AS (SELECT *, greatest((every - n) / greatest(k - 1, 1) - 0.01 * all_pages, 1.0) AS mean_excess FROM common WHERE n >= 10),
        bad AS (SELECT source, list(line) AS lines FROM rare WHERE n > 0.2 * all_pages OR k > 1 AND (k - 1) * exp((0.01 * all_pages - n) / mean_excess) < 0.05 GROUP BY source),
        k AS (SELECT d.*, list_filter(ls, lambda x: trim(x, ' ') = '' OR NOT list_contains(coalesce(lines, []), trim(x, ' '))) AS kept FROM d LEFT JOIN bad ON d.source IS NOT DISTINCT FROM bad.source)
        SELECT doc_id, CAST(coalesce(len(ls), 0) AS BIGINT) AS n_lines, CAST(coalesce(len(ls) - len(kept), 0) AS BIGINT) AS n_dropped,
            sha256(coalesce(array_to_string(kept, chr(10)), '')) AS kept_sha256 FROM k""",
    "op9_host_quality": rf"""
        WITH d AS (SELECT doc_id, source, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
        tri AS (SELECT doc_id, p, array_to_string(w[p : p + 2], ' ') AS g FROM d, unnest(range(1, len(w) - 1)) AS u(p)),
        rep AS (SELECT doc_id, count(DISTINCT p + j) AS n FROM (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, g) AS k FROM tri), range(0, 3) AS r(j) WHERE k > 1 GROUP BY doc_id),
        c AS (SELECT doc_id, source, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
            list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls, coalesce(rep.n, 0) AS n_repeat_words FROM d LEFT JOIN rep USING (doc_id)),
        f AS (SELECT *, len(ls) - len(list_distinct(ls)) AS n_dup_lines, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
            n_words = 0 OR n_symbols > 0.1 * n_words OR len(ls) - len(list_distinct(ls)) > 0.3 * len(ls) OR NOT word_chars / n_words BETWEEN 2 AND 12 AS soft_failed FROM c),
        h AS (SELECT source, count(*) AS n, sum((base_failed OR soft_failed)::INT) AS failed FROM f GROUP BY source),
        t AS (SELECT count(*) AS h, sum(n) AS s, sum(failed) / sum(n) AS m, sum(n * n) AS s2, sum(failed * failed / n) AS q FROM h),
        spread AS (SELECT m, m * (1 - m) AS chance, CASE WHEN h > 1 THEN (q - s * m * m - m * (1 - m) * (h - 1)) / (s - s2 / s) END AS v FROM t),
        prior AS (SELECT m, CASE WHEN v > 0 THEN greatest(1.0, least(1000.0, chance / v - 1)) ELSE 1000.0 END AS k FROM spread),
        rate AS (SELECT source, m, (failed + m * k) / (n + k) AS host_rate FROM h, prior),
        e AS (SELECT f.*, host_rate, m, CASE WHEN n_words > 0 THEN greatest(n_symbols / (0.1 * n_words), n_dup_lines / (0.3 * greatest(len(ls), 1)), 2 * n_words / word_chars, word_chars / n_words / 12) END AS excess
            FROM f JOIN rate ON f.source IS NOT DISTINCT FROM rate.source)
        SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
            CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed, soft_failed, round(host_rate, 9) AS host_rate,
            NOT base_failed AND NOT (soft_failed AND excess > CASE WHEN host_rate > 0.3 THEN 0 ELSE 2 * m / host_rate END) AS kept
        FROM e""",
}
