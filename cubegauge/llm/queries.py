"""Queries of the corpus operators, by name, and SQL for those that SQL can express on whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .byte_bpe import op9_ranked_merge_bpe
from .decontamination import OP5_SQL, op5_suffix_array_decontamination
from .language_id import op4_subword_language_id
from .license_scan import op7_fuzzy_license_notices
from .media_sequences import op3_interleaved_media
from .near_duplicates import OP2_SQL, op2_parity_sketch_join
from .secrets import OP8_SQL, op8_blob_ledger_secrets
from .sharding import op1_hypergeometric_shards
from .url_filter import OP6_SQL, op6_redirect_equivalence
from .warc import OP10_SQL, op10_warc_salvage


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [
        op1_hypergeometric_shards, op2_parity_sketch_join, op3_interleaved_media, op4_subword_language_id,
        op5_suffix_array_decontamination, op6_redirect_equivalence, op7_fuzzy_license_notices, op8_blob_ledger_secrets,
        op9_ranked_merge_bpe, op10_warc_salvage,
    ]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {
        "op2_parity_sketch_join": OP2_SQL, "op5_suffix_array_decontamination": OP5_SQL, "op6_redirect_equivalence": OP6_SQL,
        "op8_blob_ledger_secrets": OP8_SQL, "op10_warc_salvage": OP10_SQL,
    }
