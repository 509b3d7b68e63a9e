"""Queries of the training-data operators and the SQL that some of them can be held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from graphsel.llm.bpe import op8_bpe
from graphsel.llm.chunks import op9_lines
from graphsel.llm.dart import op7_near_duplicates
from graphsel.llm.fingerprints import op1_fingerprints
from graphsel.llm.language import op10_language
from graphsel.llm.mixing import op4_mixing
from graphsel.llm.oracles import OP4, OP5
from graphsel.llm.secrets import op3_secrets
from graphsel.llm.units import op5_substrings
from graphsel.llm.vectors import op2_vectors
from graphsel.llm.warc import op6_warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_fingerprints": op1_fingerprints,
    "op2_vectors": op2_vectors,
    "op3_secrets": op3_secrets,
    "op4_mixing": op4_mixing,
    "op5_substrings": op5_substrings,
    "op6_warc": op6_warc,
    "op7_near_duplicates": op7_near_duplicates,
    "op8_bpe": op8_bpe,
    "op9_lines": op9_lines,
    "op10_language": op10_language,
    "pipeline": corpus_pipeline.run,
}

ORACLES: dict[str, str] = {"op4_mixing": OP4, "op5_substrings": OP5}
