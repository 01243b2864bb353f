"""The ten operators as registered queries, and SQL for those that SQL can express."""

from __future__ import annotations

from .chat import OP7_SQL, op7_chat_format
from .factoring import OP3_SQL, op3_factor_dedup
from .language import op5_language_id
from .latent import op8_latent_decontamination
from .neardup import OP2_SQL, op2_jaccard_forest
from .quality import op1_ordinal_quality
from .suffixes import OP10_SQL, op10_suffix_dedup
from .token_counts import op6_token_counts
from .topk import OP4_SQL, op4_norm_topk
from .transducer import op9_bpe_transducer

QUERIES = {
    "op1_ordinal_quality": op1_ordinal_quality,
    "op2_jaccard_forest": op2_jaccard_forest,
    "op3_factor_dedup": op3_factor_dedup,
    "op4_norm_topk": op4_norm_topk,
    "op5_language_id": op5_language_id,
    "op6_token_counts": op6_token_counts,
    "op7_chat_format": op7_chat_format,
    "op8_latent_decontamination": op8_latent_decontamination,
    "op9_bpe_transducer": op9_bpe_transducer,
    "op10_suffix_dedup": op10_suffix_dedup,
}
SQL = {"op2_jaccard_forest": OP2_SQL, "op3_factor_dedup": OP3_SQL, "op4_norm_topk": OP4_SQL, "op7_chat_format": OP7_SQL, "op10_suffix_dedup": OP10_SQL}
