"""Recall of the neighbour search against brute force: ``python -m batchaqp.llm.recall [sf_dir ...]`` prints a JSON line a table."""

from __future__ import annotations

import json
import sys
import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import nn_descent
from .common import table


def recall(vectors: DataFrame, found: DataFrame, k: int = 10) -> float:
    """Share of the true k nearest that ``found`` (query_id, vec_id) has. Brute force on the driver: for tables that fit there."""
    nodes = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("v")).where("vec_id IS NOT NULL AND v IS NOT NULL").distinct().collect()
    ids, x = np.array([r["vec_id"] for r in nodes]), np.array([r["v"] for r in nodes])
    usable = np.isfinite(x).all(axis=1) & (x != 0).any(axis=1)
    ids, x = ids[usable], x[usable]
    got: dict[int, set[int]] = {}
    for r in found.select("query_id", "vec_id").collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    hits = total = 0
    for query, near in got.items():
        d = np.sqrt(((x - x[ids == query][0]) ** 2).sum(axis=1))
        others = ids != query
        want = min(k, int(others.sum()))
        limit = np.sort(d[others])[want - 1]  # ties at the limit are as good
        hits += sum(bool((d[ids == v] <= limit * (1 + 1e-12)).any()) for v in near)
        total += want
    return hits / total if total else 1.0


def main(folders: list[str]) -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for d in folders:
        vectors, began = table(spark, d, "embeddings"), time.perf_counter()
        found = nn_descent.search(vectors, F.col("vec_id") % 100 == 0).cache()
        queries = found.select("query_id").distinct().count()
        seconds = round(time.perf_counter() - began, 1)
        print(json.dumps({"table": d, "vectors": vectors.count(), "queries": queries, "recall": round(recall(vectors, found), 4), "seconds": seconds}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:] or ["/root/testdata/sf0.01", "/root/testdata/sf0.1"])
