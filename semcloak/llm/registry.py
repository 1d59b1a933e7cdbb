"""Registered queries of the training-data operators."""

from __future__ import annotations

from semcloak.llm.cube_mixing import op7_cube_mixing
from semcloak.llm.fast_dedup import op6_fast_dedup
from semcloak.llm.host_suffix import op1_host_suffix
from semcloak.llm.license_cosine import op10_license_cosine
from semcloak.llm.oracles import ORACLES
from semcloak.llm.rank_language import op8_rank_language
from semcloak.llm.secret_index import op3_secret_index
from semcloak.llm.token_store import op9_token_store
from semcloak.llm.tree_quality import op4_tree_quality
from semcloak.llm.vertical_topk import op2_vertical_topk
from semcloak.llm.winnowing import op5_winnowing


def queries() -> dict:
    found = (op1_host_suffix, op2_vertical_topk, op3_secret_index, op4_tree_quality, op5_winnowing, op6_fast_dedup, op7_cube_mixing, op8_rank_language, op9_token_store, op10_license_cosine)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict:
    return dict(ORACLES)
