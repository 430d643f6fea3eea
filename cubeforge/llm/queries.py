"""Registered queries of the corpus operators and their SQL."""

from cubeforge.llm import curve_search, decontamination, mixing, ngram_join, recurrent_lm, substring_dedup, suffix_dedup, token_counts, toxicity, warc


def queries() -> dict:
    return {
        "op1_substring_dedup": substring_dedup.op1_substring_dedup,
        "op2_token_counts": token_counts.op2_token_counts,
        "op3_warc": warc.op3_warc,
        "op4_curve_search": curve_search.op4_curve_search,
        "op5_toxicity": toxicity.op5_toxicity,
        "op6_ngram_join": ngram_join.op6_ngram_join,
        "op7_decontamination": decontamination.op7_decontamination,
        "op8_mixing": mixing.op8_mixing,
        "op9_suffix_dedup": suffix_dedup.op9_suffix_dedup,
        "op10_recurrent_lm": recurrent_lm.op10_recurrent_lm,
    }


def oracle_sql() -> dict[str, str]:
    return {"op7_decontamination": decontamination.SQL}
