"""Meters: wall time over repetitions, exchanges and bytes of what ran, cost per sample, offline and online apart."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Meter:
    stage: str = "online"
    seconds: list[float] = field(default_factory=list)

    def wall(self, run: Callable[[], object], repetitions: int = 10) -> tuple[float, float]:
        """Mean and standard deviation."""
        for _ in range(repetitions):
            began = time.perf_counter()
            run()
            self.seconds.append(time.perf_counter() - began)
        return statistics.mean(self.seconds), statistics.stdev(self.seconds) if len(self.seconds) > 1 else 0.0


def materialise(df: DataFrame) -> None:
    """Runs a plan to its end without keeping rows."""
    df.write.format("noop").mode("overwrite").save()


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    """Shuffles and broadcasts in the plan: the analogue of rounds. Once ``df`` itself was collected, those of the plan that ran."""
    return sum(line.lstrip(" :+-").startswith(("Exchange", "BroadcastExchange")) for line in plan_text(df).split("+- == Initial Plan ==")[0].splitlines())


@dataclass(frozen=True)
class Traffic:
    """What the stages of a run read, shuffled and spilled, in bytes."""

    read: int
    shuffled: int
    spilled: int
    stages: int


def traffic(spark: SparkSession, run: Callable[[], object]) -> Traffic:
    """Runs and adds up the task metrics of the stages that it caused: the analogue of communication."""
    store, gateway = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._gateway
    no_quantiles = gateway.new_array(gateway.jvm.double, 0)

    def stages() -> dict[tuple[int, int], tuple[int, int, int]]:
        found = store.stageList(None, False, False, no_quantiles, None)
        each = (found.apply(k) for k in range(found.size()))
        return {(x.stageId(), x.attemptId()): (x.inputBytes(), x.shuffleWriteBytes(), x.memoryBytesSpilled()) for x in each if x.status().toString() == "COMPLETE"}

    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    before = set(stages())
    run()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    new = [v for k, v in stages().items() if k not in before]
    return Traffic(*(sum(v[k] for v in new) for k in range(3)), len(new))


def amortise(total: float, samples: int) -> float:
    """Cost of one sample of a batch."""
    return total / samples


def ladder_rows(n: int, rungs: list[int], samples: int | None = None) -> int:
    """Rows that a ladder of batches stores: about n a rung, or what ``samples`` a rung need."""
    return sum((n // (1 << r) if samples is None else samples) * (1 << r) for r in rungs)
