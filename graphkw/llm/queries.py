"""The registered queries of this folder and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from graphkw.llm.decontaminate import op3_decontaminate
from graphkw.llm.html_text import op4_html_text
from graphkw.llm.neighbours import ORACLE as NEIGHBOURS_ORACLE
from graphkw.llm.neighbours import op1_one_bit
from graphkw.llm.packing import op7_best_fit
from graphkw.llm.quality import op8_quality
from graphkw.llm.sharding import op10_hash_tree
from graphkw.llm.simhash import op9_simhash
from graphkw.llm.suffix_dedup import op2_suffix_dedup
from graphkw.llm.token_files import op5_token_files
from graphkw.llm.warc import ORACLE as WARC_ORACLE
from graphkw.llm.warc import op6_warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_one_bit": op1_one_bit,
    "op2_suffix_dedup": op2_suffix_dedup,
    "op3_decontaminate": op3_decontaminate,
    "op4_html_text": op4_html_text,
    "op5_token_files": op5_token_files,
    "op6_warc": op6_warc,
    "op7_best_fit": op7_best_fit,
    "op8_quality": op8_quality,
    "op9_simhash": op9_simhash,
    "op10_hash_tree": op10_hash_tree,
}

ORACLES: dict[str, str] = {
    "op1_one_bit": NEIGHBOURS_ORACLE,
    "op6_warc": WARC_ORACLE,
}
