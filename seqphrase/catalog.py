"""Every query of the library with its SQL twin where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from seqphrase.plans import audit, experiments, grammar, language, measures, models, relational, streams, text  # noqa: F401  (they register queries)
from seqphrase.registry import ORACLES, QUERIES  # noqa: F401


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["hmm_viterbi"](spark, sf_dir)
