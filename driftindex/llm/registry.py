"""The queries of this subpackage and their SQL."""

from . import bpe, language, lm, merkle, mixing, quality, simhash, suffix_dedup, token_counts, warc

QUERIES = {"op1_lm": lm.op1_lm, "op2_bpe": bpe.op2_bpe, "op3_merkle": merkle.op3_merkle, "op4_token_counts": token_counts.op4_token_counts, "op5_quality": quality.op5_quality, "op6_simhash": simhash.op6_simhash, "op7_warc": warc.op7_warc, "op8_suffix_dedup": suffix_dedup.op8_suffix_dedup, "op9_mixing": mixing.op9_mixing, "op10_language": language.op10_language}
ORACLES = {"op5_quality": quality.ORACLE_SQL, "op7_warc": warc.ORACLE_SQL}
