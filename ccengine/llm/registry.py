"""The queries of this subpackage by name, and their SQL where SQL can say the same."""

from __future__ import annotations

from ccengine.llm.decontaminate import OP5_SQL, op5_decontamination
from ccengine.llm.html_text import op10_html_text
from ccengine.llm.langid import op9_language_id
from ccengine.llm.line_dedup import OP1_SQL, op1_line_dedup
from ccengine.llm.mixing import op3_mixing
from ccengine.llm.ngram_join import OP6_SQL, op6_ngram_join
from ccengine.llm.token_counts import op8_token_counts
from ccengine.llm.topk import OP2_SQL, op2_topk
from ccengine.llm.toxicity import op4_toxicity
from ccengine.llm.url_filter import op7_url_filter

QUERIES = {
    "op1_line_dedup": op1_line_dedup,
    "op2_topk": op2_topk,
    "op3_mixing": op3_mixing,
    "op4_toxicity": op4_toxicity,
    "op5_decontamination": op5_decontamination,
    "op6_ngram_join": op6_ngram_join,
    "op7_url_filter": op7_url_filter,
    "op8_token_counts": op8_token_counts,
    "op9_language_id": op9_language_id,
    "op10_html_text": op10_html_text,
}

ORACLES = {"op1_line_dedup": OP1_SQL, "op2_topk": OP2_SQL, "op5_decontamination": OP5_SQL, "op6_ngram_join": OP6_SQL}
