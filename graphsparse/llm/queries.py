"""Queries of the training-data operators: name to query, and DuckDB SQL where it can express one."""

from __future__ import annotations

from graphsparse.llm.decontaminate import op6_spaced_seeds
from graphsparse.llm.html_text import op1_template_removal
from graphsparse.llm.jaccard import op4_token_group_matrix
from graphsparse.llm.lines import op9_patience_lines
from graphsparse.llm.lm import OP3_SQL, op3_stupid_backoff
from graphsparse.llm.packing import op8_large_item_matching
from graphsparse.llm.quality import OP2_SQL, op2_repetition
from graphsparse.llm.sharding import op7_jump_hash
from graphsparse.llm.store import op5_content_store
from graphsparse.llm.substrings import op10_repeated_windows

QUERIES = {
    "op9_patience_lines": op9_patience_lines,
    "op3_stupid_backoff": op3_stupid_backoff,
    "op4_token_group_matrix": op4_token_group_matrix,
    "op10_repeated_windows": op10_repeated_windows,
    "op6_spaced_seeds": op6_spaced_seeds,
    "op1_template_removal": op1_template_removal,
    "op7_jump_hash": op7_jump_hash,
    "op5_content_store": op5_content_store,
    "op8_large_item_matching": op8_large_item_matching,
    "op2_repetition": op2_repetition,
}

ORACLE_SQL: dict[str, str] = {
    "op2_repetition": OP2_SQL,
    "op3_stupid_backoff": OP3_SQL,
}
