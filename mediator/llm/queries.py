"""The queries of this subpackage, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import decontamination, license_scan, line_dedup, multi_index, resharding, sentencepiece_codec, simhash, substring_dedup, surrogates, toxicity

QUERIES = {
    "op1_sentencepiece": sentencepiece_codec.op1_sentencepiece,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_multi_index": multi_index.op5_multi_index,
    "op6_simhash": simhash.op6_simhash,
    "op2_surrogates": surrogates.op2_surrogates,
    "op8_license_scan": license_scan.op8_license_scan,
    "op3_decontamination": decontamination.op3_decontamination,
    "op9_substring_dedup": substring_dedup.op9_substring_dedup,
    "op7_line_dedup": line_dedup.op7_line_dedup,
    "op10_resharding": resharding.op10_resharding,
}
SQL = decontamination.SQL | line_dedup.SQL | substring_dedup.SQL
