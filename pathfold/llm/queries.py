"""Queries of the corpus operators, each over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from pathfold.llm.fingerprints import op9_chunk_fingerprints
from pathfold.llm.frames import op6_token_files
from pathfold.llm.html import op1_html_text
from pathfold.llm.langid import op2_language_id
from pathfold.llm.mixing import ORACLE_SQL as MIXING_SQL
from pathfold.llm.mixing import op7_source_mixing
from pathfold.llm.neardup import ORACLE_SQL as NEARDUP_SQL
from pathfold.llm.neardup import op3_vector_neardup
from pathfold.llm.packing import op8_harmonic_packing
from pathfold.llm.quality import op5_quality
from pathfold.llm.setjoin import ORACLE_SQL as SETJOIN_SQL
from pathfold.llm.setjoin import op10_jaccard_components
from pathfold.llm.toxicity import op4_toxicity

QUERIES = {
    "op1_html_text": op1_html_text,
    "op2_language_id": op2_language_id,
    "op3_vector_neardup": op3_vector_neardup,
    "op4_toxicity": op4_toxicity,
    "op5_quality": op5_quality,
    "op6_token_files": op6_token_files,
    "op7_source_mixing": op7_source_mixing,
    "op8_harmonic_packing": op8_harmonic_packing,
    "op9_chunk_fingerprints": op9_chunk_fingerprints,
    "op10_jaccard_components": op10_jaccard_components,
}
ORACLES: dict[str, str] = {"op3_vector_neardup": NEARDUP_SQL, "op7_source_mixing": MIXING_SQL, "op10_jaccard_components": SETJOIN_SQL}
