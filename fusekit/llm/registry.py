"""Queries of this subpackage, by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from fusekit.llm import bpe, chaining, html, jaccard, langid, lm, media, packing, quality, tokenfile


def queries() -> dict:
    return {
        "op1_packing": packing.op1_packing,
        "op2_flac": media.op2_flac,
        "op3_html": html.op3_html,
        "op4_substrings": chaining.op4_substrings,
        "op5_bpe": bpe.op5_bpe,
        "op6_langid": langid.op6_langid,
        "op7_jaccard": jaccard.op7_jaccard,
        "op8_token_files": tokenfile.op8_token_files,
        "op9_backoff": lm.op9_backoff,
        "op10_quality": quality.op10_quality,
    }


def oracles() -> dict[str, str]:
    return {
        "op7_jaccard": jaccard.ORACLE,
        "op9_backoff": lm.ORACLE,
        "op10_quality": quality.ORACLE,
    }
