"""Operators of a training-data pipeline. Nothing else in the package imports them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import brown_lm, itq, mixing, nbsvm, order_minhash, packing, pii, token_files, topk, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_source_mix": mixing.op1_source_mix,
        "op2_pii_surrogates": pii.op2_pii_surrogates,
        "op3_mil_toxicity": toxicity.op3_mil_toxicity,
        "op4_itq_near_dup": itq.op4_itq_near_dup,
        "op5_nb_svm_quality": nbsvm.op5_nb_svm_quality,
        "op6_token_files": token_files.op6_token_files,
        "op7_order_minhash": order_minhash.op7_order_minhash,
        "op8_tiered_packing": packing.op8_tiered_packing,
        "op9_brown_class_lm": brown_lm.op9_brown_class_lm,
        "op10_exact_topk": topk.op10_exact_topk,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_itq_near_dup": itq.OP4_SQL, "op10_exact_topk": topk.OP10_SQL}
