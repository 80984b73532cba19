"""Independent parts of a query, planned and run at the same time.

A part that iterates waits for its own rounds only: while one task finishes a cascade, or a round of few
rows is all latency, the other cores work on the other parts.  Executors still take as many tasks as they
have cores, so no task gets less memory.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from typing import Any

from pyspark import inheritable_thread_target
from pyspark.sql import SparkSession

#: Parts that run at the same time at most: each holds some plans in the driver.
AT_ONCE = 8


def together(calls: list[Callable[[], Any]]) -> list:
    """What the calls return, in their order; the first error is raised once the running ones have ended, and no further call begins."""
    spark = SparkSession.getActiveSession()  # its tags and properties go with the calls
    begun = inheritable_thread_target(spark) if spark else inheritable_thread_target
    with ThreadPoolExecutor(max(1, min(AT_ONCE, len(calls)))) as pool:
        running = [pool.submit(begun(call)) for call in calls]
        try:
            return [f.result() for f in running]
        except BaseException:
            pool.shutdown(wait=False, cancel_futures=True)
            raise
