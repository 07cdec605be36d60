"""Queries of this package, and their SQL where there is one."""

from __future__ import annotations

from entity_engine.llm.decontamination import OP8_SQL, op8_decontamination
from entity_engine.llm.html_text import op6_html_text
from entity_engine.llm.jaccard_join import OP2_SQL, op2_ngram_jaccard
from entity_engine.llm.language_id import op4_language_id
from entity_engine.llm.license_scan import OP5_SQL, op5_license_scan
from entity_engine.llm.packing import op1_packing
from entity_engine.llm.pii import op3_pii
from entity_engine.llm.quality_classifier import op7_quality_classifier
from entity_engine.llm.quality_rules import op9_quality_rules
from entity_engine.llm.toxicity import op10_toxicity

QUERIES = {f.__name__: f for f in (op1_packing, op2_ngram_jaccard, op3_pii, op4_language_id, op5_license_scan, op6_html_text, op7_quality_classifier, op8_decontamination, op9_quality_rules, op10_toxicity)}
ORACLES = {"op2_ngram_jaccard": OP2_SQL, "op5_license_scan": OP5_SQL, "op8_decontamination": OP8_SQL}
