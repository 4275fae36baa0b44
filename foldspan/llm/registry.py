"""The queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

import corpus_pipeline
from foldspan.llm.digest import op9_rare_feature_digest
from foldspan.llm.licenses import op1_license_scan, oracle_sql
from foldspan.llm.media import op8_flac_media
from foldspan.llm.mixing import op4_source_mix
from foldspan.llm.packing import op6_best_fit_packing
from foldspan.llm.quality import op2_quality
from foldspan.llm.simhash import op10_simhash_classes
from foldspan.llm.tokens import op5_training_order
from foldspan.llm.toxicity import op7_toxicity
from foldspan.llm.warc import ORACLE_SQL as WARC_SQL
from foldspan.llm.warc import op3_warc_round_trip

QUERIES = {
    "op1_license_scan": op1_license_scan,
    "op2_quality": op2_quality,
    "op3_warc_round_trip": op3_warc_round_trip,
    "op4_source_mix": op4_source_mix,
    "op5_training_order": op5_training_order,
    "op6_best_fit_packing": op6_best_fit_packing,
    "op7_toxicity": op7_toxicity,
    "op8_flac_media": op8_flac_media,
    "op9_rare_feature_digest": op9_rare_feature_digest,
    "op10_simhash_classes": op10_simhash_classes,
    "pipeline": corpus_pipeline.run,
}
ORACLE_SQL: dict[str, str] = {"op1_license_scan": oracle_sql(), "op3_warc_round_trip": WARC_SQL}
