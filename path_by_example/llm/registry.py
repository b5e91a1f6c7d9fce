"""Queries and DuckDB texts of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from path_by_example.llm import chat, decontamination, line_crf, minhash, packing, permutation_search, sharding, substring, surrogates, warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_permutation": permutation_search.op1_permutation,
    "op2_decontamination": decontamination.op2_decontamination,
    "op3_warc": warc.op3_warc,
    "op4_surrogates": surrogates.op4_surrogates,
    "op5_quality": line_crf.op5_quality,
    "op6_substring": substring.op6_substring,
    "op7_chat": chat.op7_chat,
    "op8_sharding": sharding.op8_sharding,
    "op9_minhash": minhash.op9_minhash,
    "op10_packing": packing.op10_packing,
}

SQL: dict[str, str] = {**chat.SQL, **minhash.SQL, **sharding.SQL, **substring.SQL, **warc.SQL}
