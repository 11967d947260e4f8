"""Queries of the corpus operators and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

from . import decontamination, language_model, licences, neighbours, quality, sentencepiece_codec, sharding, simhash, toxicity, warc

QUERIES = {
    "op1_licences": licences.op1_licences,
    "op2_decontamination": decontamination.op2_decontamination,
    "op3_sentencepiece": sentencepiece_codec.op3_sentencepiece,
    "op4_simhash": simhash.op4_simhash,
    "op5_quality": quality.op5_quality,
    "op6_toxicity": toxicity.op6_toxicity,
    "op7_neighbours": neighbours.op7_neighbours,
    "op8_sharding": sharding.op8_sharding,
    "op9_language_model": language_model.op9_language_model,
    "op10_warc": warc.op10_warc,
}
ORACLE_SQL = {"op2_decontamination": decontamination.OP2_SQL, "op10_warc": warc.OP10_SQL}
