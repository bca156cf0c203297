"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from tuplepack.llm import decontam, htmltext, langid, licenses, linededup, media, mixing, pseudolm, quality, simhash


def queries() -> dict:
    import corpus_pipeline

    return {
        "pipeline": corpus_pipeline.run,
        "op1_media": media.op1_media,
        "op2_simhash": simhash.op2_simhash,
        "op3_quality": quality.op3_quality,
        "op4_decontam": decontam.op4_decontam,
        "op5_pseudolm": pseudolm.op5_pseudolm,
        "op6_htmltext": htmltext.op6_htmltext,
        "op7_licenses": licenses.op7_licenses,
        "op8_langid": langid.op8_langid,
        "op9_linededup": linededup.op9_linededup,
        "op10_mixing": mixing.op10_mixing,
    }


def oracle_sql() -> dict[str, str]:
    return {}
