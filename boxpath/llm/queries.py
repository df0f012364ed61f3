"""The registered queries of this subpackage: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from . import decontamination, language_id, media_ogg, ngram_join, packing, substring_dedup, token_counts, token_files, toxicity, warc
from .common import load


def _documents(f):
    return lambda spark, sf_dir: f(load(spark, sf_dir, "documents"))


QUERIES = {
    "op1_ngram_jaccard_join": _documents(ngram_join.ngram_join),
    "op2_ogg_media": _documents(media_ogg.ogg_media),
    "op3_benchmark_decontamination": lambda spark, sf_dir: decontamination.contamination(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark")),
    "op4_token_counts": _documents(token_counts.token_counts),
    "op5_addressable_token_files": _documents(token_files.token_files),
    "op6_toxic_segments": lambda spark, sf_dir: toxicity.toxicity(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")),
    "op7_substring_dedup": _documents(substring_dedup.substring_dedup),
    "op8_language_id": _documents(language_id.language_id),
    "op9_warc_bundles": lambda spark, sf_dir: warc.warc_bundles(load(spark, sf_dir, "pages")),
    "op10_linear_grouping_packing": _documents(packing.pack_documents),
}

ORACLES: dict[str, str] = {
    "op1_ngram_jaccard_join": """
        WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
        s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 3], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 1) + 1)) AS i FROM d WHERE len(w) > 0)),
        n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
        p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b USING (g) WHERE a.doc_id <> b.doc_id GROUP BY ALL),
        l AS (SELECT x, y FROM p JOIN n a ON x = a.doc_id JOIN n b ON y = b.doc_id WHERE 100 * c >= 85 * (a.n + b.n - c)),
        r AS (SELECT x, y FROM l UNION SELECT r.x, l.y FROM r JOIN l ON r.y = l.x)
        SELECT d.doc_id, coalesce(any_value(n.n), 0) AS n_shingles, least(d.doc_id, coalesce(min(r.y), d.doc_id)) AS component_id
        FROM d LEFT JOIN n USING (doc_id) LEFT JOIN r ON r.x = d.doc_id GROUP BY d.doc_id
    """,
    "op7_substring_dedup": """
        WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
        win AS (SELECT doc_id, i, array_to_string(w[i:i + 12], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d WHERE len(w) >= 13)),
        low AS (SELECT g, min(doc_id) AS first_id FROM win GROUP BY g),
        hit AS (SELECT DISTINCT doc_id, i FROM win JOIN low USING (g) WHERE doc_id > first_id),
        gone AS (SELECT DISTINCT doc_id, i + k AS p FROM hit, range(13) t(k)),
        words AS (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS p FROM d),
        kept AS (SELECT doc_id, count(*) AS n, string_agg(x, ' ' ORDER BY p) AS t FROM words ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id)
        SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
        FROM d LEFT JOIN kept USING (doc_id)
    """,
    "op9_warc_bundles": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
        d AS (SELECT page_id, strlen(h) AS n, sha256(h) AS digest FROM p),
        f AS (SELECT digest, min(page_id) AS first_id FROM d WHERE n >= 100 GROUP BY digest)
        SELECT d.page_id, CAST(n AS BIGINT) AS payload_bytes, d.digest AS payload_digest,
               CASE WHEN page_id > first_id THEN 'revisit' ELSE 'response' END AS record_type,
               CASE WHEN page_id > first_id THEN first_id END AS refers_to
        FROM d LEFT JOIN f USING (digest)
    """,
}
