"""Queries of the training-data operators, and their SQL where SQL can say the same."""

from __future__ import annotations

from . import decontaminate, html, neardup, packing, pii, sharding, substrings, topk, toxicity, warc

QUERIES = {
    "op1_packing": packing.op1_packing,
    "op2_neardup": neardup.op2_neardup,
    "op3_warc": warc.op3_warc,
    "op4_sharding": sharding.op4_sharding,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_pii": pii.op6_pii,
    "op7_topk": topk.op7_topk,
    "op8_decontamination": decontaminate.op8_decontamination,
    "op9_substrings": substrings.op9_substrings,
    "op10_html": html.op10_html,
}
SQL = {
    "op3_warc": warc.OP3_SQL,
    "op4_sharding": sharding.OP4_SQL,
    "op7_topk": topk.OP7_SQL,
    "op8_decontamination": decontaminate.OP8_SQL,
    "op10_html": html.OP10_SQL,
}
