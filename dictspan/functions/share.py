"""Objects of this package on the executors, which need no copy of the package."""

from __future__ import annotations

import io
import pickle
from typing import Any

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.broadcast import Broadcast
from pyspark.sql import SparkSession


class _Held(io.BytesIO):
    """Keeps its bytes when the stream that writes them is closed."""

    def close(self) -> None:
        pass


def share(spark: SparkSession, value: Any) -> Broadcast:
    """Broadcast of a value pickled together with its class (a plain broadcast would refer to the module)."""
    sink = _Held()
    with io.BufferedWriter(pa.CompressedOutputStream(sink, "lz4"), 1 << 20) as out:
        cloudpickle.dump(value, out)
    return spark.sparkContext.broadcast(sink.getvalue())


def shared_value(shared: Broadcast) -> Any:
    """The value; its compressed pickle is not held beside it but read anew where it is asked for again."""
    with io.BufferedReader(pa.CompressedInputStream(pa.BufferReader(shared.value), "lz4"), 1 << 20) as pickled:
        value = pickle.load(pickled)
    if "_path" in vars(shared):
        vars(shared).pop("_value", None)
    return value
