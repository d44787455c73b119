"""What Spark did: bytes scanned, shuffled, spilled and written, and seconds, by the stages that a piece of work ran."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Work:
    seconds: float = 0.0
    stages: int = 0
    scanned: int = 0
    written: int = 0
    shuffled: int = 0
    spilled: int = 0
    rows_shuffled: int = 0


def _stages(spark: SparkSession) -> dict[tuple[int, int], object]:
    """The stages that Spark's status store knows; it is there without the web pages, too."""
    context = spark.sparkContext
    none, quantiles = spark._jvm.java.util.ArrayList(), context._gateway.new_array(spark._jvm.double, 0)
    found = context._jsc.sc().statusStore().stageList(none, False, False, quantiles, none)
    return {(s.stageId(), s.attemptId()): s for s in (found.apply(i) for i in range(found.size()))}


def measured(spark: SparkSession, work: Callable[[], DataFrame | None]) -> Work:
    """Runs ``work``, and, if it gives a DataFrame, all of its rows, and adds up the new stages."""
    before, start = set(_stages(spark)), time.time()
    df = work()
    if df is not None:
        df.write.format("noop").mode("overwrite").save()
    seconds = time.time() - start
    time.sleep(0.2)  # the store hears of a stage a little later
    new = [s for key, s in _stages(spark).items() if key not in before]
    total = lambda f: sum(getattr(s, f)() for s in new)
    return Work(round(seconds, 3), len(new), total("inputBytes"), total("outputBytes"), total("shuffleWriteBytes"), total("diskBytesSpilled"), total("shuffleWriteRecords"))
