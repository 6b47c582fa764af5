"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .chat_tree import OP4_SQL, op4_chat_tree
from .exact_dedup import OP5_SQL, op5_exact_dedup
from .mixing import OP1_SQL, op1_mix_sources
from .packing import op10_pack, packed_windows
from .paragraph_sketch import op7_paragraph_sketch
from .personal_data import op8_personal_data
from .quality import op9_quality
from .simhash import op6_simhash
from .substring_dedup import OP2_SQL, op2_substring_dedup
from .table_files import op3_token_tables

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_mix_sources": op1_mix_sources,
    "op2_substring_dedup": op2_substring_dedup,
    "op3_token_tables": op3_token_tables,
    "op4_chat_tree": op4_chat_tree,
    "op5_exact_dedup": op5_exact_dedup,
    "op6_simhash": op6_simhash,
    "op7_paragraph_sketch": op7_paragraph_sketch,
    "op8_personal_data": op8_personal_data,
    "op9_quality": op9_quality,
    "op10_pack": op10_pack,
    "packed_windows": packed_windows,
}
SQL: dict[str, str] = {"op1_mix_sources": OP1_SQL, "op2_substring_dedup": OP2_SQL, "op4_chat_tree": OP4_SQL, "op5_exact_dedup": OP5_SQL}
