"""Queries of this subpackage, by name, and their SQL where SQL can express them."""

from __future__ import annotations

from catflow.llm.html_main import op7_html_main
from catflow.llm.inner_product import op10_inner_product
from catflow.llm.jaccard import op8_jaccard
from catflow.llm.language import op4_language
from catflow.llm.lpf_dedup import op6_lpf_dedup
from catflow.llm.mixing import ORACLE as MIXING_SQL
from catflow.llm.mixing import op2_mixing
from catflow.llm.pieces import op9_pieces
from catflow.llm.quality import op5_quality
from catflow.llm.toxicity import op3_toxicity
from catflow.llm.transport_stream import op1_transport_stream


def queries() -> dict:
    return {f.__name__: f for f in (op1_transport_stream, op2_mixing, op3_toxicity, op4_language, op5_quality, op6_lpf_dedup, op7_html_main, op8_jaccard, op9_pieces, op10_inner_product)}


def oracle_sql() -> dict[str, str]:
    return {"op2_mixing": MIXING_SQL}
