"""Queries of the training-data operators, and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from privmine.llm import licenses, quality_rules, set_join
from privmine.llm.byte_bpe import op7_byte_bpe
from privmine.llm.licenses import op5_license_scan
from privmine.llm.lm_quality import op8_lm_quality
from privmine.llm.packing import op9_best_fit_packing
from privmine.llm.pii import op2_pii_surrogates
from privmine.llm.prefix_forest import op4_prefix_forest
from privmine.llm.quality_rules import op6_quality_rules
from privmine.llm.secrets import op10_secret_scan
from privmine.llm.set_join import op3_set_join
from privmine.llm.toxicity import op1_toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    named = (op1_toxicity, op2_pii_surrogates, op3_set_join, op4_prefix_forest, op5_license_scan, op6_quality_rules, op7_byte_bpe, op8_lm_quality, op9_best_fit_packing, op10_secret_scan)
    return {f.__name__: f for f in named}


def oracle_sql() -> dict[str, str]:
    return {"op3_set_join": set_join.ORACLE_SQL, "op5_license_scan": licenses.oracle_sql(), "op6_quality_rules": quality_rules.ORACLE_SQL}
