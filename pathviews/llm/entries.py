"""The registered queries of the training-data operators and, where SQL can say the same, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from pathviews.llm.fingerprints import op4_invertible_sketch
from pathviews.llm.langid import op8_language_crf
from pathviews.llm.licenses import op9_license_scan
from pathviews.llm.line_dedup import op2_fuzzy_lines
from pathviews.llm.media import op5_motion_jpeg
from pathviews.llm.mixing import op7_temperature_mixing, schedule_sql
from pathviews.llm.packing import op1_nnls_packing
from pathviews.llm.paragraphs import op3_paragraph_minhash
from pathviews.llm.simhash import op6_simhash_groups
from pathviews.llm.suffix_dedup import op10_repeated_strings

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_nnls_packing, op2_fuzzy_lines, op3_paragraph_minhash, op4_invertible_sketch, op5_motion_jpeg, op6_simhash_groups,
        op7_temperature_mixing, op8_language_crf, op9_license_scan, op10_repeated_strings,
    )
}

#: The others use 64-bit hashes, models, a tokenizer or peeling that DuckDB lacks, and are tested by brute force.
ORACLE_SQL: dict[str, str] = {"op7_temperature_mixing": schedule_sql()}
