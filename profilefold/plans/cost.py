"""What a query costs: seconds, and bytes that its stages shuffled and spilled."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import SparkSession


def _stages(spark: SparkSession) -> list[tuple[int, int, int]]:
    """Id, bytes shuffled and bytes spilled of the stages that the session's status store still knows (the last thousand)."""
    context = spark.sparkContext
    context._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    stages = context._jsc.sc().statusStore().stageList(None, False, False, context._gateway.new_array(context._jvm.double, 0), None)
    return [(x.stageId(), x.shuffleWriteBytes(), x.diskBytesSpilled()) for x in map(stages.apply, range(stages.size()))]


def measured(spark: SparkSession, run: Callable[[], object]) -> tuple[object, dict[str, float]]:
    """The result of run(), and seconds, shuffled_mb and spilled_mb of the stages that ran meanwhile."""
    last, began = max((k for k, *_ in _stages(spark)), default=-1), time.time()
    out = run()
    seconds = time.time() - began
    own = [x for x in _stages(spark) if x[0] > last]
    return out, {"sec": round(seconds, 2), "shuffled_mb": round(sum(x[1] for x in own) / 1e6, 2), "spilled_mb": round(sum(x[2] for x in own) / 1e6, 2)}
