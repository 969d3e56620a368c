"""Queries of this folder and, where SQL can state them, their SQL."""

from __future__ import annotations

from .bpe import op2_byte_bpe
from .decontamination import op7_decontamination
from .lm_scoring import op9_lm_scoring
from .quality_rules import op1_quality_rules
from .simhash import op3_simhash
from .substring_dedup import op8_substring_dedup
from .suffix_dedup import op6_suffix_dedup
from .token_counts import op5_token_counts
from .toxicity import op10_toxicity
from .warc import op4_warc


def _pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries():
    return {"pipeline": _pipeline, "op1_quality_rules": op1_quality_rules, "op2_byte_bpe": op2_byte_bpe, "op3_simhash": op3_simhash, "op4_warc": op4_warc, "op5_token_counts": op5_token_counts, "op6_suffix_dedup": op6_suffix_dedup, "op7_decontamination": op7_decontamination, "op8_substring_dedup": op8_substring_dedup, "op9_lm_scoring": op9_lm_scoring, "op10_toxicity": op10_toxicity}


#: The others are fitted, or rest on hashes and tokenizers that SQL lacks; tests hold them against plain versions.
WARC_SQL = """WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS n, sha256(coalesce(html, '')) AS d FROM pages),
f AS (SELECT d, min(page_id) AS first FROM p WHERE n >= 100 GROUP BY d)
SELECT page_id, n AS payload_bytes, d AS payload_digest, CASE WHEN n >= 100 AND first < page_id THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN n >= 100 AND first < page_id THEN first END AS refers_to
FROM p LEFT JOIN f USING (d)"""


def oracle_sql() -> dict[str, str]:
    return {"op4_warc": WARC_SQL}
