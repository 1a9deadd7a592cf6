"""User corrections to a corpus as a stream: keyed state holds the last version of each sentence."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

STATE = "version bigint, text string"
OUT = "sent_id bigint, version bigint, text string, late bigint"


def _latest(key, frames, state):
    """Higher versions replace lower ones whatever the order of arrival; lower ones are counted as late."""
    version, text = state.get if state.exists else (-1, None)
    late = 0
    for frame in frames:
        for v, t in zip(frame["version"].tolist(), frame["text"].tolist()):
            if v > version:
                version, text = int(v), t
            else:
                late += 1
    state.update((version, text))
    yield pd.DataFrame({"sent_id": [key[0]], "version": [version], "text": [text], "late": [late]})


def apply_corrections(stream: DataFrame) -> DataFrame:
    """Rows (sent_id, version, text) to the last version of each sentence, one row per sentence and batch."""
    return stream.groupBy("sent_id").applyInPandasWithState(_latest, OUT, STATE, "update", GroupStateTimeout.NoTimeout)


def latest_batch(corrections: DataFrame) -> DataFrame:
    """The batch twin."""
    return corrections.groupBy("sent_id").agg(F.max(F.struct("version", "text")).alias("m")).select("sent_id", "m.version", "m.text")


def as_corrections(events: DataFrame, sentences: int = 997) -> DataFrame:
    """Events as clocked corrections: each one rewrites a sentence with its own kind and number."""
    return events.select((F.col("user_id") % sentences).alias("sent_id"), F.col("event_id").alias("version"), F.concat_ws(":", "event_type", F.col("event_id").cast("string")).alias("text"))
