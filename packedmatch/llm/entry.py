"""Registered queries of the training-data operators, and SQL where SQL expresses them."""

from __future__ import annotations

from packedmatch.llm.ann import op5_learned_partition_neighbours
from packedmatch.llm.decontaminate import op3_prefix_filtered_decontamination
from packedmatch.llm.langid import op8_cross_parsing_language
from packedmatch.llm.mixing import op6_pfair_mixing
from packedmatch.llm.near_dedup import op1_simhash_near_dedup
from packedmatch.llm.sharding import op2_best_fit_shards
from packedmatch.llm.spans import op10_merged_transforms_dedup
from packedmatch.llm.tokens import op4_simple8b_tokens
from packedmatch.llm.toxicity import op7_recurrent_toxicity
from packedmatch.llm.warc import OP9_SQL, op9_revisit_resolution

_ALL = (
    op1_simhash_near_dedup,
    op2_best_fit_shards,
    op3_prefix_filtered_decontamination,
    op4_simple8b_tokens,
    op5_learned_partition_neighbours,
    op6_pfair_mixing,
    op7_recurrent_toxicity,
    op8_cross_parsing_language,
    op9_revisit_resolution,
    op10_merged_transforms_dedup,
)


def queries() -> dict:
    return {f.__name__: f for f in _ALL}


def oracle_sql() -> dict[str, str]:
    return {"op9_revisit_resolution": OP9_SQL}
