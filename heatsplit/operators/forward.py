"""Classification by a full scan from past to present."""

from __future__ import annotations

from pyspark.sql import DataFrame

from . import selection, smoothing
from .classification import Classification


def classify(log: DataFrame, k: int, a: float, end: int | None = None, begin: int | None = None, initial: float = 1.0, record: str = "record_id") -> Classification:
    """The k hottest records: heat of every record, then the k largest.  One exchange and a merge of local tops."""
    heats = smoothing.heat(log, a, end, begin, initial, record)
    return Classification(selection.top_k(heats, k, record=record), k)
