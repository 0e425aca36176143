"""The subpackage's queries and their SQL, for __spark_entry__."""

from __future__ import annotations

from . import decontaminate as op4
from . import html_extract as op1
from . import language_id as op9
from . import line_dedup as op10
from . import mixing as op2
from . import ngram_join as op7
from . import quality_knn as op3
from . import quality_rules as op8
from . import substring_dedup as op5
from . import token_count as op6

QUERIES = {"op1_html_extraction": op1.op1_html_extraction, "op2_mixing": op2.op2_mixing, "op3_quality_knn": op3.op3_quality_knn, "op4_decontamination": op4.op4_decontamination,
    "op5_substring_dedup": op5.op5_substring_dedup, "op6_token_count": op6.op6_token_count,
    "op7_ngram_join": op7.op7_ngram_join,
    "op8_quality_rules": op8.op8_quality_rules, "op9_language_id": op9.op9_language_id,
    "op10_line_dedup": op10.op10_line_dedup,
}
SQL = {"op2_mixing": op2.OP2_SQL, "op4_decontamination": op4.OP4_SQL, "op5_substring_dedup": op5.OP5_SQL, "op7_ngram_join": op7.OP7_SQL, "op8_quality_rules": op8.OP8_SQL}
