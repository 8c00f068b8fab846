"""Queries and SQL of the corpus operators."""

from strandsift.llm import chat_format, decontaminate, language_mixture, page_extract, phrase_automata, quality_ordinal, simhash_dedup, source_mix, toxicity, voronoi_knn


def queries() -> dict:
    return {
        "op1_quality_ordinal": quality_ordinal.op1_quality_ordinal,
        "op2_voronoi_knn": voronoi_knn.op2_voronoi_knn,
        "op3_subword_toxicity": toxicity.op3_subword_toxicity,
        "op4_source_mix": source_mix.op4_source_mix,
        "op5_simhash_dedup": simhash_dedup.op5_simhash_dedup,
        "op6_decontaminate": decontaminate.op6_decontaminate,
        "op7_language_mixture": language_mixture.op7_language_mixture,
        "op8_phrase_automata": phrase_automata.op8_phrase_automata,
        "op9_chat_format": chat_format.op9_chat_format,
        "op10_page_extract": page_extract.op10_page_extract,
    }


def oracle_sql() -> dict:
    return {
        "op2_voronoi_knn": voronoi_knn.OP2_SQL,
        "op4_source_mix": source_mix.OP4_SQL,
        "op8_phrase_automata": phrase_automata.OP8_SQL,
        "op9_chat_format": chat_format.OP9_SQL,
    }
