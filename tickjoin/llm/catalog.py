"""Queries of the operators of this subpackage, and the SQL twins of those that SQL can express."""

from __future__ import annotations

from . import bpe, fingerprints, jaccard, language, mixing, sharding, substrings, tokens, topk, warc
from .common import read

QUERIES = {
    "op1_token_files": lambda spark, sf: tokens.query(read(spark, sf, "documents")),
    "op2_sharding": lambda spark, sf: sharding.query(read(spark, sf, "documents")),
    "op3_language": lambda spark, sf: language.query(read(spark, sf, "documents")),
    "op4_bpe": lambda spark, sf: bpe.query(read(spark, sf, "documents")),
    "op5_fingerprints": lambda spark, sf: fingerprints.query(read(spark, sf, "documents")),
    "op6_mixing": lambda spark, sf: mixing.query(read(spark, sf, "documents")),
    "op7_substrings": lambda spark, sf: substrings.query(read(spark, sf, "documents")),
    "op8_warc": lambda spark, sf: warc.query(read(spark, sf, "pages")),
    "op9_jaccard": lambda spark, sf: jaccard.query(read(spark, sf, "documents")),
    "op10_topk": lambda spark, sf: topk.query(read(spark, sf, "embeddings")),
}
ORACLES = {
    "op2_sharding": sharding.ORACLE,
    "op7_substrings": substrings.ORACLE,
    "op8_warc": warc.ORACLE,
    "op9_jaccard": jaccard.ORACLE,
    "op10_topk": topk.ORACLE,
}
