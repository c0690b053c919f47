"""Queries of the training-data operators, one per operator, and their SQL where SQL can express them."""

from __future__ import annotations

from .cotraining import op6_cotraining_quality
from .mixing import op4_source_mix
from .near_dups import op3_simhash_bktree
from .neighbours import op9_projection_forest
from .packing import op8_pattern_packing
from .quality_rules import op7_robust_outliers
from .sharding import op10_feistel_sharding
from .substring_dedup import op2_debruijn_dedup
from .toxicity import op1_toxicity_lexicon
from .warc import op5_warc_zstd


def queries():
    return {
        "op1_toxicity_lexicon": op1_toxicity_lexicon,
        "op2_debruijn_dedup": op2_debruijn_dedup,
        "op3_simhash_bktree": op3_simhash_bktree,
        "op6_cotraining_quality": op6_cotraining_quality,
        "op7_robust_outliers": op7_robust_outliers,
        "op4_source_mix": op4_source_mix,
        "op5_warc_zstd": op5_warc_zstd,
        "op8_pattern_packing": op8_pattern_packing,
        "op9_projection_forest": op9_projection_forest,
        "op10_feistel_sharding": op10_feistel_sharding,
    }


#: Every window of twenty words is written out and ranked by where it starts; what later ones cover goes.
WINDOWS = r"""WITH d AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
  t AS (SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS pos FROM d),
  windows AS (SELECT doc_id, i AS pos, array_to_string(w[i + 1 : i + 20], ' ') AS s FROM (SELECT doc_id, w, unnest(range(len(w) - 19)) AS i FROM d WHERE len(w) >= 20)),
  later AS (SELECT doc_id, pos FROM (SELECT doc_id, pos, row_number() OVER (PARTITION BY s ORDER BY doc_id, pos) AS k FROM windows) WHERE k > 1),
  gone AS (SELECT DISTINCT doc_id, pos + o AS pos FROM later CROSS JOIN (SELECT unnest(range(20)) AS o)),
  kept AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY pos) AS s FROM t ANTI JOIN gone USING (doc_id, pos) GROUP BY doc_id)
  SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(s, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (doc_id)"""

PAGES = """WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages), q AS (SELECT page_id, h, max(page_id) OVER (PARTITION BY h) AS last FROM p),
  r AS (SELECT *, strlen(h) >= 1000 AND last <> page_id AS again FROM q)
  SELECT page_id, CAST(strlen(h) AS BIGINT) AS payload_bytes, sha1(h) AS payload_digest, CASE WHEN again THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN again THEN last END AS refers_to FROM r"""


def oracle_sql():
    """What DuckDB can state: it has neither XXH64 nor CRC-32, and no estimates, trees, packing or training."""
    return {"op2_debruijn_dedup": WINDOWS, "op5_warc_zstd": PAGES}
