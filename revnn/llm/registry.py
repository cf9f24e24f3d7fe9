"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from revnn.llm import chat, decontaminate, fingerprint, line_dedup, near_dup, packing, pii, secret_scan, token_count, toxicity


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "op1_fingerprint": fingerprint.op1, "op2_token_counts": token_count.op2, "op3_chat": chat.op3, "op4_decontaminate": decontaminate.op4,
        "op5_secrets": secret_scan.op5, "op6_line_dedup": line_dedup.op6, "op7_packing": packing.op7, "op8_pii": pii.op8,
        "op9_near_dup": near_dup.op9, "op10_toxicity": toxicity.op10, "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_chat": chat.ORACLE, "op6_line_dedup": line_dedup.ORACLE}
