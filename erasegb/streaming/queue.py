"""Deletion requests as a stream: micro-batches of requests are unlearned once each, in order.

``foreachBatch`` hands over each batch with its number; the queue remembers the last number applied beside the model version, so
a batch that is delivered again after a failure changes nothing. Requests that come later than the watermark are not
dropped, for an erasure is owed however late: only repeats within the watermark are filtered, and unlearning ignores ids
that the model no longer holds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from erasegb.operators import requests, unlearn
from erasegb.operators.boost import Model

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


class Forgetter:
    """A model that forgets users as their requests arrive."""

    def __init__(self, model: Model, orders: DataFrame, lines: DataFrame, limit: float = 0.1):
        self.model, self.orders, self.lines, self.limit = model, orders, lines, limit
        self.applied = -1
        self.log: list[tuple[int, int, int]] = []  # batch, version, rows removed so far

    @property
    def should_retrain(self) -> bool:
        """Deletions have passed the share beyond which retraining is cheaper and closer."""
        return self.model.removed > self.limit * self.model.rows

    def apply(self, batch: DataFrame, number: int) -> None:
        if number <= self.applied:
            return
        ids = requests.cascade(batch.select("user_id"), self.orders, self.lines).select("id")
        self.model = unlearn.unlearn(self.model, ids)
        self.applied = number
        self.log.append((number, self.model.version, self.model.removed))

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        asked = stream.where("event_type = 'error'").select("user_id")
        return asked.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def request_rate(stream: DataFrame, width: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Requests in tumbling windows, with a watermark."""
    asked = stream.where("event_type = 'error'").withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    return asked.groupBy(F.window("at", width)).agg(F.count(F.lit(1)).alias("requests")).select(F.col("window.start").alias("start"), "requests")


def first_requests(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """One row per user within the watermark: natural repeats of a request are one."""
    asked = stream.where("event_type = 'error'").withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    return asked.dropDuplicatesWithinWatermark(["user_id"])
