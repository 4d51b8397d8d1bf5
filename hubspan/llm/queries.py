"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from hubspan.llm import contamination, extraction, language, mixing, scoring, sharding, simhash, suffixes, syncmers, warc

QUERIES = {
    "op1_suffix_dedup": suffixes.op1_suffix_dedup,
    "op2_syncmers": syncmers.op2_syncmers,
    "op3_extraction": extraction.op3_extraction,
    "op4_simhash_groups": simhash.op4_simhash_groups,
    "op5_recurrent_scores": scoring.op5_recurrent_scores,
    "op6_mixing": mixing.op6_mixing,
    "op7_decontamination": contamination.op7_decontamination,
    "op8_sharding": sharding.op8_sharding,
    "op9_language": language.op9_language,
    "op10_warc": warc.op10_warc,
}

ORACLES = {
    "op6_mixing": mixing.OP6_SQL,
    "op7_decontamination": contamination.OP7_SQL,
}
