"""Queries of the corpus operators, one per operator, and the pipeline."""

from __future__ import annotations

from subgrid.llm.decontaminate import ORACLE as OP10_SQL
from subgrid.llm.decontaminate import op10_decontaminate
from subgrid.llm.hash_tree import op9_hash_tree_shards
from subgrid.llm.jaccard_join import ORACLE as OP8_SQL
from subgrid.llm.jaccard_join import op8_jaccard_join
from subgrid.llm.language import op2_language_codes
from subgrid.llm.licenses import op5_license_scan
from subgrid.llm.matroska import op4_matroska
from subgrid.llm.pfair_mix import op6_pfair_mix
from subgrid.llm.suffix_dedup import ORACLE as OP1_SQL
from subgrid.llm.suffix_dedup import op1_suffix_dedup
from subgrid.llm.token_files import op3_token_files
from subgrid.llm.toxicity import op7_toxicity_grammar

QUERIES = {
    "op1_suffix_dedup": op1_suffix_dedup,
    "op2_language_codes": op2_language_codes,
    "op3_token_files": op3_token_files,
    "op4_matroska": op4_matroska,
    "op5_license_scan": op5_license_scan,
    "op6_pfair_mix": op6_pfair_mix,
    "op7_toxicity_grammar": op7_toxicity_grammar,
    "op8_jaccard_join": op8_jaccard_join,
    "op9_hash_tree_shards": op9_hash_tree_shards,
    "op10_decontaminate": op10_decontaminate,
}


def pipeline(spark, sf_dir: str):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return QUERIES | {"pipeline": pipeline}


def oracle_sql() -> dict:
    return {"op1_suffix_dedup": OP1_SQL, "op8_jaccard_join": OP8_SQL, "op10_decontaminate": OP10_SQL}
