"""DuckDB SQL of the text operators that SQL can express."""

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def decontamination(window: int = 10) -> str:
    """Windows of the items' words, looked up among all runs of as many words of the documents."""
    words = lambda t, key: f"SELECT {key}, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{WORD}') AS w FROM {t}"
    return f"""
    WITH d AS ({words("documents", "doc_id")}), b AS ({words("benchmark", "CAST(item_id AS VARCHAR) AS item")}),
    sized AS (SELECT item, w, least({window}, len(w)) AS m FROM b WHERE len(w) > 0),
    tests AS (SELECT item, m, p, array_to_string(w[p:p + m - 1], ' ') AS g FROM (SELECT item, w, m, unnest(range(1, len(w) - m + 2)) AS p FROM sized)),
    runs AS (SELECT doc_id, m, i, array_to_string(w[i:i + m - 1], ' ') AS g FROM (SELECT doc_id, w, m, unnest(range(1, len(w) - m + 2)) AS i FROM d, (SELECT DISTINCT m FROM sized))),
    met AS (SELECT doc_id, item, m, p, i FROM runs JOIN tests USING (m, g)),
    hit AS (SELECT doc_id, count(DISTINCT x) AS n FROM (SELECT doc_id, unnest(range(i, i + m)) AS x FROM met) GROUP BY 1),
    found AS (SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM met) GROUP BY 1),
    islands AS (SELECT doc_id, item, m, i - p AS diagonal, i - row_number() OVER (PARTITION BY doc_id, item, i - p ORDER BY i) AS island FROM met),
    longest AS (SELECT doc_id, max(n) AS n FROM (SELECT doc_id, count(*) + any_value(m) - 1 AS n FROM islands GROUP BY doc_id, item, diagonal, island) GROUP BY 1)
    SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(hit.n, 0) AS n_hit, coalesce(found.n, 0) AS n_items, sha256(coalesce(found.items, '')) AS items_sha256,
        coalesce(hit.n, 0) > 0 AS contaminated, CAST(coalesce(longest.n, 0) AS BIGINT) AS longest_match
    FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN found USING (doc_id) LEFT JOIN longest USING (doc_id)"""
