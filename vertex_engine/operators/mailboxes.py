"""Queues filled where their vertices lie: each takes what its in-neighbours have sent, message by message."""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.cloudpickle import register_pickle_by_value
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# What tasks run travels with the plan, so that workers need not find the package.
register_pickle_by_value(sys.modules[__name__])


def _queues(ins: pa.ListArray, senders: np.ndarray, messages: pa.Array) -> pa.ListArray:
    """Of every sender in a list the message; NULL where none of them has sent."""
    starts, flat = ins.offsets.to_numpy() - ins.offsets[0].as_py(), ins.flatten().to_numpy(zero_copy_only=False)
    at = np.searchsorted(senders, flat)
    hit = senders[np.minimum(at, len(senders) - 1)] == flat if len(senders) else np.zeros(len(flat), bool)
    offsets = np.concatenate([[0], np.cumsum(hit)])[starts].astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), messages.take(pa.array(at[hit])), mask=pa.array(offsets[1:] == offsets[:-1]))


def with_queues(state: DataFrame, sent: pa.Table, message: str) -> tuple[DataFrame, Broadcast]:
    """state, which has each vertex's in-neighbours in ``ins``, with the queue ``inbox`` of the messages in sent(src, message); and what its tasks are told."""
    sent = sent.filter(pc.is_valid(sent["message"]))
    order = np.argsort(sent["src"].to_numpy())
    held = state.sparkSession.sparkContext.broadcast((sent["src"].to_numpy()[order], sent["message"].combine_chunks().take(pa.array(order))))

    def fill(ins: pa.Array) -> pa.Array:
        return _queues(ins, *held.value)

    return state.withColumn("inbox", F.arrow_udf(fill, f"array<{message}>")("ins")), held
