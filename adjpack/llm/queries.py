"""The registered queries of this subpackage, and the SQL of those that SQL can express."""

from . import decontaminate, exactdup, htmltext, language, mixing, neardup, quality, tokencount, toxicity, urls


def queries() -> dict:
    out = {
        "op1_language_id": language.op1_language_id, "op2_toxicity": toxicity.op2_toxicity, "op3_mixing": mixing.op3_mixing,
        "op4_url_filter": urls.op4_url_filter, "op5_decontaminate": decontaminate.op5_decontaminate, "op6_minhash": neardup.op6_minhash,
        "op7_exact_dedup": exactdup.op7_exact_dedup, "op8_html_text": htmltext.op8_html_text, "op9_token_counts": tokencount.op9_token_counts,
        "op10_quality": quality.op10_quality,
    }
    import corpus_pipeline

    return out | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    return {"op3_mixing": mixing.oracle(), "op4_url_filter": urls.oracle(), "op5_decontaminate": decontaminate.oracle(), "op6_minhash": neardup.oracle(), "op7_exact_dedup": exactdup.oracle()}
