"""Catalogue of the corpus operators' queries and their SQL."""

from __future__ import annotations

from lexiflow.llm.ann import op10_nearest
from lexiflow.llm.compaction import OP3_SQL, op3_compaction
from lexiflow.llm.decontaminate import OP6_SQL, op6_decontamination
from lexiflow.llm.html_text import op2_html_text
from lexiflow.llm.lang_id import op7_language_id
from lexiflow.llm.near_dup import op9_near_dup
from lexiflow.llm.packing import op4_packing
from lexiflow.llm.token_counts import op8_token_counts
from lexiflow.llm.token_files import op5_token_files
from lexiflow.llm.url_filter import op1_url_filter

QUERIES = {
    "op1_url_filter": op1_url_filter,
    "op2_html_text": op2_html_text,
    "op3_compaction": op3_compaction,
    "op4_packing": op4_packing,
    "op5_token_files": op5_token_files,
    "op6_decontamination": op6_decontamination,
    "op7_language_id": op7_language_id,
    "op8_token_counts": op8_token_counts,
    "op9_near_dup": op9_near_dup,
    "op10_nearest": op10_nearest,
}
ORACLES = {"op3_compaction": OP3_SQL, "op6_decontamination": OP6_SQL}
