"""Sinks of streams: idempotent batches keyed by page and attempt."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.streaming import StreamingQuery


def stream_comments(comments: DataFrame, path: str, checkpoint: str, keys: tuple[str, ...] = ("page_id", "attempt"), available_now: bool = True) -> StreamingQuery:
    """Append each batch below ``path`` in a directory of its own number, so a batch that is run again replaces itself."""

    def put(batch: DataFrame, number: int) -> None:
        batch.dropDuplicates([k for k in keys if k in batch.columns] or batch.columns).write.mode("overwrite").parquet(f"{path}/batch={number}")

    w = comments.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
    return (w.trigger(availableNow=True) if available_now else w.trigger(processingTime="1 minute")).start()
