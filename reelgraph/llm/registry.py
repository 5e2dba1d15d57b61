"""The queries of this subpackage and their DuckDB twins."""

from __future__ import annotations

from .chat_format import OP2_SQL, op2_chat_format
from .decontaminate import OP8_SQL, op8_prefix_decontaminate
from .fm_dedup import OP5_SQL, op5_fm_substring_dedup
from .jaccard_join import OP3_SQL, op3_jaccard_join
from .language_id import op9_language_id
from .lz_fingerprint import op4_lz_fingerprint
from .packing import op7_vector_packing
from .suffix_dedup import OP1_SQL, op1_suffix_array_dedup
from .token_files import op6_token_files
from .toxicity import op10_toxicity_fm

QUERIES = {
    "op1_suffix_array_dedup": op1_suffix_array_dedup,
    "op2_chat_format": op2_chat_format,
    "op3_jaccard_join": op3_jaccard_join,
    "op4_lz_fingerprint": op4_lz_fingerprint,
    "op5_fm_substring_dedup": op5_fm_substring_dedup,
    "op6_token_files": op6_token_files,
    "op7_vector_packing": op7_vector_packing,
    "op8_prefix_decontaminate": op8_prefix_decontaminate,
    "op9_language_id": op9_language_id,
    "op10_toxicity_fm": op10_toxicity_fm,
}

ORACLE_SQL: dict[str, str] = {
    "op1_suffix_array_dedup": OP1_SQL,
    "op2_chat_format": OP2_SQL,
    "op3_jaccard_join": OP3_SQL,
    "op5_fm_substring_dedup": OP5_SQL,
    "op8_prefix_decontaminate": OP8_SQL,
}
