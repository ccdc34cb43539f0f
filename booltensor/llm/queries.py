"""Queries of the training-data operators and, where SQL can say the same, their DuckDB twins."""

from __future__ import annotations

from .chat import OP2_SQL, op2_query
from .decontaminate import op10_query
from .exact_digest import op7_query
from .exact_repeats import op5_query
from .pieces import op4_query
from .simhash import op8_query
from .token_counts import op3_query
from .token_files import op1_query
from .toxicity import op6_query
from .web_archive import OP9_SQL, op9_query

QUERIES = {
    "op1_token_files": op1_query,
    "op2_chat_format": op2_query,
    "op3_token_counts": op3_query,
    "op4_sentencepiece": op4_query,
    "op5_suffix_dedup": op5_query,
    "op6_toxicity": op6_query,
    "op7_exact_digest": op7_query,
    "op8_simhash_near_dedup": op8_query,
    "op9_web_archive": op9_query,
    "op10_decontamination": op10_query,
}

ORACLES: dict[str, str] = {"op2_chat_format": OP2_SQL, "op9_web_archive": OP9_SQL}
