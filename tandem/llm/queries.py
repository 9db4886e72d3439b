"""Registry of the training-data queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tandem.llm.ann import op7_ann
from tandem.llm.audio import op9_audio
from tandem.llm.html_extract import op4_html_extract
from tandem.llm.language import op8_language
from tandem.llm.mixing import OP2_SQL, op2_mixing
from tandem.llm.near_dedup import op1_near_dedup
from tandem.llm.packing import op10_packing
from tandem.llm.secret_scan import op6_secret_scan
from tandem.llm.sharding import OP5_SQL, op5_sharding
from tandem.llm.toxicity import op3_toxicity

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_near_dedup": op1_near_dedup,
    "op2_mixing": op2_mixing,
    "op3_toxicity": op3_toxicity,
    "op4_html_extract": op4_html_extract,
    "op5_sharding": op5_sharding,
    "op6_secret_scan": op6_secret_scan,
    "op7_ann": op7_ann,
    "op8_language": op8_language,
    "op9_audio": op9_audio,
    "op10_packing": op10_packing,
}

ORACLE_SQL: dict[str, str] = {"op2_mixing": OP2_SQL, "op5_sharding": OP5_SQL}
