"""The queries of the training-data operators, and their SQL where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, licenses, ngram_join, packing, secrets, substrings, toxicity, vectors

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ngram_jaccard": ngram_join.op1_ngram_jaccard,
    "op2_mixture_packing": packing.op2_mixture_packing,
    "op3_reply_trees": chat.op3_reply_trees,
    "op4_toxicity_lexicon": toxicity.op4_toxicity_lexicon,
    "op5_secret_forest": secrets.op5_secret_forest,
    "op6_bpe_transducer": bpe.op6_bpe_transducer,
    "op7_super_kmers": substrings.op7_super_kmers,
    "op8_license_join": licenses.op8_license_join,
    "op9_segment_top_k": vectors.op9_segment_top_k,
    "op10_projection_forest": vectors.op10_projection_forest,
}

ORACLE_SQL: dict[str, str] = {
    "op1_ngram_jaccard": ngram_join.OP1_SQL,
    "op3_reply_trees": chat.OP3_SQL,
    "op7_super_kmers": substrings.OP7_SQL,
    "op9_segment_top_k": vectors.OP9_SQL,
}
