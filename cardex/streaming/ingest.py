"""Storm ingest as a stream: each micro-batch is one step, written as a run of the stored chain and then published."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.store import Store


def run(source: DataFrame, store: Store, checkpoint: str, compact_every: int = 8):
    """Start the ingest of ``id, v`` rows; ends when the source is used up.

    The batch number makes a replayed batch a no-op, and rows that are stored already are left out by the store, which reads only
    the segments that the batch touches.
    """

    def one(batch: DataFrame, number: int) -> None:
        store.commit(number, store.keyed(batch))
        if len(store.steps()) >= compact_every:
            store.compact()

    return source.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
