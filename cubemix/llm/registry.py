"""The corpus operators' queries and their reference SQL."""

from __future__ import annotations

from cubemix.llm.chat import op4_chat
from cubemix.llm.media import op5_media
from cubemix.llm.near_dup import op3_near_dup
from cubemix.llm.packing import op2_packing
from cubemix.llm.piece_sampling import op9_piece_sampling
from cubemix.llm.recurrent_lm import op8_recurrent_lm
from cubemix.llm.reference_sql import NEAR_DUP_SQL, secrets_sql
from cubemix.llm.secrets import op1_secrets
from cubemix.llm.substring_dedup import op7_substring_dedup
from cubemix.llm.topk import OP6_SQL, op6_exact_topk
from cubemix.llm.toxicity import op10_toxicity

_QUERIES = (
    op1_secrets,
    op2_packing,
    op3_near_dup,
    op4_chat,
    op5_media,
    op6_exact_topk,
    op7_substring_dedup,
    op8_recurrent_lm,
    op9_piece_sampling,
    op10_toxicity,
)


def queries():
    return {f.__name__: f for f in _QUERIES}


def oracle_sql():
    return {"op1_secrets": secrets_sql(), "op3_near_dup": NEAR_DUP_SQL, "op6_exact_topk": OP6_SQL}
