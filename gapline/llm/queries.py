"""Queries of the corpus operators over the given tables, and their SQL."""

from __future__ import annotations

from . import decontam, langid, mixing, neighbours, privacy, repeats, secrets, simhash, tokencount, tokenstore

QUERIES = {
    "op1_repeats": repeats.op1_repeats,
    "op2_decontamination": decontam.op2_decontamination,
    "op3_token_store": tokenstore.op3_token_store,
    "op4_neighbours": neighbours.op4_neighbours,
    "op5_secrets": secrets.op5_secrets,
    "op6_mixing": mixing.op6_mixing,
    "op7_simhash": simhash.op7_simhash,
    "op8_token_counts": tokencount.op8_token_counts,
    "op9_language_id": langid.op9_language_id,
    "op10_privacy": privacy.op10_privacy,
}
SQL = {"op4_neighbours": neighbours.SQL, "op6_mixing": mixing.MIX_SQL}
