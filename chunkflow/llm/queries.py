"""The corpus operators as registered queries, with DuckDB oracles where SQL expresses them."""

from __future__ import annotations

from .op1_toxicity import op1_toxicity
from .op2_html import op2_html_extraction
from .op3_quality import op3_quality_classifier
from .op4_langid import op4_language_id
from .op5_bpe import op5_bpe_round_trip
from .op6_substring import OP6_SQL, op6_substring_dedup
from .op7_exact import OP7_SQL, op7_exact_dedup
from .op8_near import OP8_SQL, op8_near_duplicates
from .op9_rules import op9_quality_rules
from .op10_mix import OP10_SQL, op10_mix_sources

QUERIES = {
    f.__name__: f for f in (op1_toxicity, op2_html_extraction, op3_quality_classifier, op4_language_id, op5_bpe_round_trip, op6_substring_dedup, op7_exact_dedup, op8_near_duplicates, op9_quality_rules, op10_mix_sources)
}

ORACLES = {"op8_near_duplicates": OP8_SQL, "op6_substring_dedup": OP6_SQL, "op7_exact_dedup": OP7_SQL, "op10_mix_sources": OP10_SQL}
