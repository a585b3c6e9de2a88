"""The queries of the corpus operators and, where SQL can express them, their DuckDB counterparts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import exactdup, minhash, sharding, substring
from .bpe import op5_bpe
from .exactdup import op3_exact_dedup
from .hmm import op8_lm_scoring
from .langid import op9_langid
from .media import op7_media
from .minhash import op4_minhash_dedup
from .packing import op1_packing
from .quality import op6_quality
from .sharding import op2_sharding
from .substring import op10_substring_dedup


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op1_packing": op1_packing, "op2_sharding": op2_sharding, "op3_exact_dedup": op3_exact_dedup, "op4_minhash_dedup": op4_minhash_dedup, "op5_bpe": op5_bpe, "op6_quality": op6_quality, "op7_media": op7_media, "op8_lm_scoring": op8_lm_scoring, "op9_langid": op9_langid, "op10_substring_dedup": op10_substring_dedup}


def oracle_sql() -> dict[str, str]:
    return {"op2_sharding": sharding.ORACLE, "op3_exact_dedup": exactdup.ORACLE, "op4_minhash_dedup": minhash.ORACLE, "op10_substring_dedup": substring.ORACLE}
