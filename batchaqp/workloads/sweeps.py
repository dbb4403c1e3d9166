"""The experiments as sweeps, one JSON line a point: ``python -m batchaqp.workloads.sweeps generation|rates|queries|scale [sf_dir ...]``.

generation: cost of one sample of each method at s = 50 over n (the events of each folder). rates: over sampling rates at fixed n. queries: the
four queries over rates for each system. scale: response time at 2 % over data sizes; the largest folder is also taken ten times over, with
shifted ids, which is synthetic (TIMES=2: a hundred times as well). Seconds are means over REPEAT runs; gates are the circuit model's.
"""

from __future__ import annotations

import json
import os
import sys
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import offline
from ..baselines import exact as engines
from ..cost.circuit import Model
from ..cost.meter import Meter, amortise, materialise, traffic
from ..online.answer import answer
from ..online.estimate import estimate
from ..online.spec import AggregateQuery
from ..pool import SamplePool
from ..primitives.rank import ranked
from ..sampling import batches, poisson, stratified
from ..sampling import without_replacement as wor
from ..session import settled, shared_folder
from ..tables import LINE_ORDER, flat_with_ids, load
from . import queries as q

RATES = (0.001, 0.002, 0.005, 0.01, 0.02, 0.05, 0.1, 0.2)
WORKLOADS = {"w1": q.PRICING, "w2": q.PRICING_TOTAL, "w3": q.MARKET_SHARE, "w4": q.PROFIT_BY_NATION}
REPEAT = int(os.environ.get("REPEAT", "10"))


def _generation(events: DataFrame, n: int, s: int) -> Iterator[dict]:
    model, samples = Model(sorter="two_server"), n // s
    build = {
        "shuffle": lambda: batches.shuffle_batch(events, s, 1, n),
        "with": lambda: batches.replacement_batch(events, s, 1, None, n),
        "without": lambda: wor.batch(events, s, 1, None, n),
        "stratified": lambda: stratified.batch(events, ["event_type"], ["event_id"], s, 1)[0],
    }
    for method, make in build.items():
        sent = traffic(events.sparkSession, lambda make=make: materialise(make()))
        mean, spread = Meter("offline").wall(lambda make=make: materialise(make()), REPEAT)
        yield {"method": method, "n": n, "s": s, "seconds_per_sample": amortise(mean, samples), "stdev": spread / samples, "shuffled_per_sample": sent.shuffled / samples, "gates": model.per_sample(method, n, s).size}
    mean, spread = Meter().wall(lambda: materialise(poisson.sample(events, s / n, 1, cap=2 * s)), REPEAT)
    yield {"method": "poisson", "n": n, "s": s, "seconds_per_sample": mean, "stdev": spread, "gates": model.per_sample("poisson", n, s).size}


def _events(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    events = settled(ranked(load(spark, d, "events").select("event_id", "event_type"), ["event_id"]))
    return events, events.count()


def generation(spark: SparkSession, folders: list[str]) -> Iterator[dict]:
    for d in folders:
        yield from _generation(*_events(spark, d), 50)


def rates(spark: SparkSession, folders: list[str]) -> Iterator[dict]:
    events, n = _events(spark, folders[-1])
    for rate in RATES:
        yield from ({"rate": rate, **point} for point in _generation(events, n, max(5, int(n * rate))))


def _systems(spark: SparkSession, d: str | None, table: DataFrame, n: int, name: str, wanted: AggregateQuery, rate: float) -> Iterator[dict]:
    model, s = Model(sorter="two_server"), max(8, int(n * rate))
    pool = SamplePool(spark, f"{shared_folder(spark)}/sweep-{uuid.uuid4().hex}")
    keys = [tuple(wanted.group_by)] if wanted.group_by else []
    grouped, aggs = bool(keys), len(wanted.aggs)
    if not keys or table.select(*wanted.group_by).distinct().count() <= s:
        offline.prepare(pool, table, LINE_ORDER, s, keys, samples=REPEAT + 2, seed=1, kinds=() if keys else ("without",))
        answer(pool, wanted).collect()
        mean, spread = Meter("online").wall(lambda: answer(pool, wanted).collect(), REPEAT)
        sent = traffic(spark, lambda: answer(pool, wanted).collect())
        yield {"query": name, "system": "prepared", "rate": rate, "n": n, "seconds": mean, "stdev": spread, "read": sent.read, "shuffled": sent.shuffled, "gates": model.query(s, grouped, aggs).size}
    run = {"poisson": lambda: estimate(poisson.sample(table, rate, 1), wanted, 1.0, rate).collect(), "exact_flat": lambda: engines.exact_flat(table, wanted).collect()}
    table.createOrReplaceTempView("sweep_flat")
    run["plain_sql"] = lambda: spark.sql(sql_text(wanted, "sweep_flat")).collect()
    if d is not None and name in ("w3", "w4"):
        run["exact_joins"] = lambda: (engines.market_share if name == "w3" else engines.profit_by_nation)(spark, d).collect()
    for system, one in run.items():
        one()
        mean, spread = Meter("online").wall(one, REPEAT)
        sent = traffic(spark, one)
        gates = model.query(n, grouped, aggs).size if system != "poisson" else model.per_sample("poisson", n, s).size + model.query(s, grouped, aggs).size
        yield {"query": name, "system": system, "rate": rate, "n": n, "seconds": mean, "stdev": spread, "read": sent.read, "shuffled": sent.shuffled, "gates": gates}


def sql_text(wanted: AggregateQuery, relation: str) -> str:
    """The query as a user would write it."""
    outs = [f"{ {'count': 'count(*)', 'sum': f'sum({a.expr})', 'avg': f'avg({a.expr})'}.get(a.kind, f'sum({a.expr}) / sum({a.over})') } AS {a.alias}" for a in wanted.aggs]
    by = f" GROUP BY {', '.join(wanted.group_by)}" if wanted.group_by else ""
    return f"SELECT {', '.join([*wanted.group_by, *outs])} FROM {relation} WHERE {wanted.where}{by}"


def _stored(table: DataFrame, spark: SparkSession) -> DataFrame:
    """The denormalised table as a user holds it: parquet files."""
    path = f"{shared_folder(spark)}/flat-{uuid.uuid4().hex}"
    table.write.parquet(path)
    return spark.read.parquet(path)


def queries(spark: SparkSession, folders: list[str]) -> Iterator[dict]:
    table = _stored(flat_with_ids(spark, folders[-1]), spark)
    n = table.count()
    for rate in RATES:
        for name, wanted in WORKLOADS.items():
            yield from _systems(spark, folders[-1], table, n, name, wanted, rate)


def scale(spark: SparkSession, folders: list[str]) -> Iterator[dict]:
    for d in folders:
        table = _stored(flat_with_ids(spark, d), spark)
        n = table.count()
        for name, wanted in WORKLOADS.items():
            yield from _systems(spark, d, table, n, name, wanted, 0.02)
    for times in (10, 100)[: int(os.environ.get("TIMES", "1"))]:
        copies = table.withColumn("__k", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).withColumn("eid", F.col("eid") + F.col("__k") * n).drop("__k")
        large = _stored(copies, spark)
        for name, wanted in WORKLOADS.items():
            yield from ({"synthetic": True, **p} for p in _systems(spark, None, large, times * n, name, wanted, 0.02))


def main(args: list[str]) -> None:
    what, folders = args[0], args[1:] or [f"/root/testdata/sf{x}" for x in ("0.001", "0.01", "0.1")]
    spark = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for point in {"generation": generation, "rates": rates, "queries": queries, "scale": scale}[what](spark, folders):
        print(json.dumps(point), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
