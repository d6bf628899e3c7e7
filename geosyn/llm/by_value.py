"""Objects of this package for workers that may not have it."""

from __future__ import annotations

from collections.abc import Callable
from typing import Any

from pyspark import cloudpickle
from pyspark.sql import SparkSession


def sent(spark: SparkSession, value: Any) -> Callable[[], Any]:
    """A broadcast of ``value`` with its classes by value, and what unpacks it on a worker.

    A plain broadcast pickles classes by reference, which fails where the package is not installed.
    """
    held = spark.sparkContext.broadcast(cloudpickle.dumps(value))

    def unpack() -> Any:
        import pickle

        return pickle.loads(held.value)

    return unpack


def given_back() -> None:
    """Pages that a worker has freed go back to the system, where the C library can do that: workers outlive a task, and a stage its caches."""
    import ctypes

    import pyarrow

    pyarrow.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


class Kept(dict):
    """A cache of a module that travels by value: it arrives empty. A function of functools.lru_cache would be looked up by name."""

    def __reduce__(self) -> tuple:
        return Kept, ()
