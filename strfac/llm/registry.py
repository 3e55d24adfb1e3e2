"""The queries of the training-data operators and their SQL."""

from strfac.llm import attention_lm, html_extract, lattice_dedup, license_scan, minhash_dedup, packing, pii, quality, secret_scan, subword_dropout


def queries():
    return {
        "op1_line_quality": quality.op1_line_quality,
        "op2_pack_sequences": packing.op2_pack_sequences,
        "op3_license_scan": license_scan.op3_license_scan,
        "op4_merge_dropout": subword_dropout.op4_merge_dropout,
        "op5_secret_scan": secret_scan.op5_secret_scan,
        "op6_attention_scores": attention_lm.op6_attention_scores,
        "op7_main_text": html_extract.op7_main_text,
        "op8_pii_scan": pii.op8_pii_scan,
        "op9_near_duplicates": minhash_dedup.op9_near_duplicates,
        "pack_conversations": packing.conversation_packs,
        "op10_vector_duplicates": lattice_dedup.op10_vector_duplicates,
    }


def oracle_sql():
    return {"op1_line_quality": quality.OP1_SQL, "op9_near_duplicates": minhash_dedup.OP9_SQL, "op10_vector_duplicates": lattice_dedup.OP10_SQL}
