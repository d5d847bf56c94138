"""Objects of a bounded size sent to the executors once."""

from __future__ import annotations

import ctypes
import pickle
from typing import Any

from pyspark import cloudpickle
from pyspark.sql import SparkSession


def release_memory() -> None:
    """Give freed memory of a Python worker back to the system: workers are reused, and what one stage kept adds to the next one's need."""
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library: nothing to trim


class Shared:
    """A broadcast of any object of this package; classes travel by value, so executors need no copy of the package."""

    def __init__(self, spark: SparkSession, obj: Any):
        self._held = spark.sparkContext.broadcast(cloudpickle.dumps(obj))
        self._value: Any = None

    def __getstate__(self):
        return {"_held": self._held, "_value": None}

    @property
    def value(self) -> Any:
        if self._value is None:
            self._value = (pickle.loads(self._held.value),)
        return self._value[0]
