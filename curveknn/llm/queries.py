"""Registered queries of the corpus operators, and the SQL of those that SQL can express."""

from __future__ import annotations

from .decontamination import OP4_SQL, op4_decontamination
from .fingerprints import op3_fingerprints
from .html_extraction import op9_html_extraction
from .language_id import op8_language_id
from .line_dedup import OP2_SQL, op2_line_dedup
from .packing import op7_best_fit_packing
from .quality import op5_quality_classifier
from .simhash_dedup import op1_simhash_near_dedup
from .token_counts import op6_token_counts
from .token_store import op10_token_store

QUERIES = {f.__name__: f for f in (op1_simhash_near_dedup, op2_line_dedup, op3_fingerprints, op4_decontamination, op5_quality_classifier, op6_token_counts, op7_best_fit_packing, op8_language_id, op9_html_extraction, op10_token_store)}
ORACLES = {"op2_line_dedup": OP2_SQL, "op4_decontamination": OP4_SQL}
