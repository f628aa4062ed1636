"""The queries of this subpackage and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from contractflow.llm.bin_packing import op4_bin_packing
from contractflow.llm.chat_format import OP10_SQL, op10_chat_format
from contractflow.llm.debruijn_dedup import op8_debruijn_dedup
from contractflow.llm.decontamination import op5_decontamination
from contractflow.llm.jaccard_join import op1_jaccard_join
from contractflow.llm.language_id import op2_language_id
from contractflow.llm.oracles import OP1_SQL, OP3_SQL, OP7_SQL, OP8_SQL
from contractflow.llm.prefix_free_dedup import op7_prefix_free_dedup
from contractflow.llm.pseudo_likelihood import op6_pseudo_likelihood
from contractflow.llm.quality_divergence import op3_quality_divergence
from contractflow.llm.toxicity_chain import op9_toxicity_chain

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    import corpus_pipeline

    made = (
        op1_jaccard_join, op2_language_id, op3_quality_divergence, op4_bin_packing, op5_decontamination,
        op6_pseudo_likelihood, op7_prefix_free_dedup, op8_debruijn_dedup, op9_toxicity_chain, op10_chat_format,
    )
    return {f.__name__: f for f in made} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    return {"op1_jaccard_join": OP1_SQL, "op3_quality_divergence": OP3_SQL, "op7_prefix_free_dedup": OP7_SQL, "op8_debruijn_dedup": OP8_SQL, "op10_chat_format": OP10_SQL}
