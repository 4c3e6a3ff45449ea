"""The operators as queries over the given tables, and their SQL where SQL can express them."""

from . import license_scan, lm_scoring, mixing, near_dedup, piece_codec, quality_grade, quality_rules, token_counts, topk_search, toxicity
from .common import table


def over(fn, *names):
    return lambda spark, sf_dir: fn(*(table(spark, sf_dir, n) for n in names))


QUERIES = {
    "op1_license_scan": over(license_scan.op1_license_scan, "documents"),
    "op2_vector_topk": over(topk_search.op2_vector_topk, "embeddings"),
    "op3_toxicity": over(toxicity.op3_toxicity, "documents", "labels"),
    "op4_token_counts": over(token_counts.op4_token_counts, "documents"),
    "op5_near_dedup": over(near_dedup.op5_near_dedup, "documents"),
    "op6_piece_codec": over(piece_codec.op6_piece_codec, "documents"),
    "op7_quality_grade": over(quality_grade.op7_quality_grade, "documents", "labels"),
    "op8_lm_scoring": over(lm_scoring.op8_lm_scoring, "documents"),
    "op9_quality_cascade": over(quality_rules.op9_quality_cascade, "documents"),
    "op10_curriculum_mix": over(mixing.op10_curriculum_mix, "documents"),
}

ORACLE_SQL = {
    "op1_license_scan": license_scan.OP1_SQL, "op2_vector_topk": topk_search.OP2_SQL, "op5_near_dedup": near_dedup.OP5_SQL,
    "op9_quality_cascade": quality_rules.OP9_SQL, "op10_curriculum_mix": mixing.OP10_SQL,
}
