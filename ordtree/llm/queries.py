"""Queries of the training-data operators and their DuckDB texts."""

from __future__ import annotations

from corpus_pipeline import ORACLE_SQL, run
from ordtree.llm.chat import OP7_SQL, op7_chat_formatting
from ordtree.llm.decontaminate import OP9_SQL, op9_decontamination
from ordtree.llm.langid import language_id_pages, op8_language_id
from ordtree.llm.lm import op6_lm_scoring
from ordtree.llm.ngram_join import OP2_SQL, op2_ngram_jaccard_join
from ordtree.llm.packing import op10_best_fit_packing
from ordtree.llm.quality import OP5_SQL, op5_quality_rules
from ordtree.llm.tokenfile import op1_token_output
from ordtree.llm.toxicity import op4_toxicity
from ordtree.llm.urls import RULES_SQL, op3_url_filter, url_rules

QUERIES = {
    "op1_token_output": op1_token_output,
    "op2_ngram_jaccard_join": op2_ngram_jaccard_join,
    "op3_url_filter": op3_url_filter,
    "op4_toxicity": op4_toxicity,
    "op5_quality_rules": op5_quality_rules,
    "op6_lm_scoring": op6_lm_scoring,
    "op7_chat_formatting": op7_chat_formatting,
    "op8_language_id": op8_language_id,
    "op9_decontamination": op9_decontamination,
    "op10_best_fit_packing": op10_best_fit_packing,
    "pipeline": run,
    "llm_language_id_pages": language_id_pages,
    "llm_url_rules": url_rules,
}
ORACLES = {"op2_ngram_jaccard_join": OP2_SQL, "op5_quality_rules": OP5_SQL, "op7_chat_formatting": OP7_SQL, "op9_decontamination": OP9_SQL, "llm_url_rules": RULES_SQL}
if ORACLE_SQL is not None:
    ORACLES["pipeline"] = ORACLE_SQL
