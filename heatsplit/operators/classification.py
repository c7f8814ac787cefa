"""What classifiers return."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

TRACE = "round int, from_slice long, to_slice long, rows_read long, distinct_pairs long, entries_before long, entries_after long, kth_lower double, accept_slice long, contenders long, unseen_bound double, certified boolean"

COMMANDS = "message int, command string, streams int, thresholds int, threshold double, low long, up long"


@dataclass
class Classification:
    """``hot``: record_id and what is known of its heat.  ``steps``: a row for each round of a classifier.  ``messages``: a row
    for each command of the controller of streams."""

    hot: DataFrame
    k: int
    steps: list[tuple] = field(default_factory=list)
    messages: list[tuple] = field(default_factory=list)

    def trace(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.steps, TRACE)

    def commands(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i + 1, *m) for i, m in enumerate(self.messages)], COMMANDS)

    @property
    def max_entries(self) -> int:
        return max((s[5] for s in self.steps), default=0)

    @property
    def rows_read(self) -> int:
        return sum(s[3] for s in self.steps)
