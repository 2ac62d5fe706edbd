"""The contract queries of this package, and their SQL where SQL can express them."""

from __future__ import annotations

from . import fingerprints, media, mixing, packing, pii, quality, simhash, substrings, suffixes, wrappers


def queries() -> dict:
    return {
        "op1_mix": mixing.op1_mix,
        "op2_wrappers": wrappers.op2_wrappers,
        "op3_media": media.op3_media,
        "op4_quality": quality.op4_quality,
        "op5_pii": pii.op5_pii,
        "op6_fingerprints": fingerprints.op6_fingerprints,
        "op7_simhash": simhash.op7_simhash,
        "op8_substrings": substrings.op8_substrings,
        "op9_pack": packing.op9_pack,
        "op10_suffixes": suffixes.op10_suffixes,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_mix": mixing.ORACLE_OP1,
    }
