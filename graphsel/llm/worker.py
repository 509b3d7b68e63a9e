"""What a Python worker holds: one model at a time between tasks, and batches of few bytes."""

from __future__ import annotations

from collections.abc import Callable
from typing import Any

from pyspark.sql import SparkSession

#: Most bytes of rows that go to a Python worker at once; a single longer row goes alone.
BATCH_BYTES = 2 << 20
_HELD: dict[Any, Any] = {}


def held(key: Any, make: Callable[[], Any]) -> Any:
    """The value kept for ``key``, made if it is not there; whatever else was kept is let go first."""
    if key not in _HELD:
        _HELD.clear()
        _HELD[key] = make()
    return _HELD[key]


def small_batches(spark: SparkSession) -> None:
    """Rows go to Python workers in batches of at most ``BATCH_BYTES`` from now on, unless the session has less already.

    Plans read the setting when they run, which may be long after an operator has returned, so it stays.
    It bounds memory on both sides and changes no result.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    has = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(name))
    if has <= 0 or has > BATCH_BYTES:
        spark.conf.set(name, f"{BATCH_BYTES}b")
