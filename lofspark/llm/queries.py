"""The queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from .chat import OP6_SQL, op6_chat
from .decontaminate import op1_decontaminate
from .exact import OP7_SQL, op7_exact
from .packing import op9_packing
from .pii import op4_pii
from .quality import op3_quality
from .simhash import op2_simhash
from .substring import op5_substring
from .tokens import op10_tokens
from .toxicity import op8_toxicity

QUERIES = {
    "op1_decontaminate": op1_decontaminate,
    "op2_simhash": op2_simhash,
    "op3_quality": op3_quality,
    "op4_pii": op4_pii,
    "op5_substring": op5_substring,
    "op6_chat": op6_chat,
    "op7_exact": op7_exact,
    "op8_toxicity": op8_toxicity,
    "op9_packing": op9_packing,
    "op10_tokens": op10_tokens,
}

ORACLE_SQL: dict[str, str] = {
    "op6_chat": OP6_SQL,
    "op7_exact": OP7_SQL,
}
