"""The pool of prepared samples: batches on shared storage, a catalog, claims that give each sample out once, ladders of sizes.

Layout under the pool's folder: batches/<id>/data (parquet, partitioned by bucket of sids), batches/<id>/alloc, batches/<id>/meta.json, and
claims/<id>/<sid>, made exclusively, so two clients can't get one sample. A claimed sample stays spent even if its query fails.
All paths go through Spark's file system. It must create a file without overwriting in one step, as HDFS does; object stores that only look
whether a file exists before they upload it may give one sample to two clients, so keep the claims of a pool elsewhere then (``claims``).
"""

from __future__ import annotations

import json
import math
import uuid
from dataclasses import dataclass
from typing import Any

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: Folder of samples that lie together; about so many rows.
BUCKET, BUCKET_ROWS = "sample_bucket", 250_000


class Drained(Exception):
    """No free sample is left in the batch asked for."""


def rung_for(size: int) -> int:
    """The smallest rung of 2, 4, 8, ... rows that holds ``size``."""
    if size < 1:
        raise ValueError("size must be 1 or more")
    return max(1, math.ceil(math.log2(size)))


@dataclass
class SampleHandle:
    batch: str
    kind: str
    strata: tuple[str, ...]
    sid: int
    rows: int
    n: int
    df: DataFrame
    alloc: DataFrame | None
    dependent: bool = False
    seed: int = 0


class SamplePool:
    def __init__(self, spark: SparkSession, folder: str, claims: str | None = None):
        self.spark, self.folder = spark, folder.rstrip("/")
        self.claims = (claims or f"{self.folder}/claims").rstrip("/")
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self._known: dict[str, dict[str, Any]] = {}  # a batch's description never changes

    def _fs(self, path: str):
        return self._path(path).getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _names(self, folder: str) -> list[str]:
        path, fs = self._path(folder), self._fs(folder)
        return sorted(x.getPath().getName() for x in fs.listStatus(path)) if fs.exists(path) else []

    def _write(self, name: str, text: str) -> bool:
        """Makes a file; False where there is one."""
        try:
            out = self._fs(name).create(self._path(name), False)
        except Py4JJavaError as error:
            if error.java_exception.getClass().getSimpleName() == "FileAlreadyExistsException":
                return False
            raise
        out.write(bytearray(text.encode()))
        out.close()
        return True

    def _meta(self, batch: str) -> dict[str, Any]:
        """Read through the file system, without a job."""
        if batch not in self._known:
            name = f"{self.folder}/batches/{batch}/meta.json"
            stream = self._fs(name).open(self._path(name))
            try:
                text = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
            finally:
                stream.close()
            self._known[batch] = json.loads(text)
        return self._known[batch]

    def free(self, batch: str) -> int:
        return self._meta(batch)["samples"] - len(self._names(f"{self.claims}/{batch}"))

    def add(self, kind: str, batch: DataFrame, n: int, rows: int, strata: tuple[str, ...] = (), alloc: DataFrame | None = None, per_bucket: int | None = None, seed: int = 0) -> str:
        """Stores a batch (columns sid and payload); it can be claimed once its meta file is there.

        A bucket is a folder that a claim reads alone: about ``BUCKET_ROWS`` rows where ``per_bucket`` samples aren't given.
        """
        if BUCKET in batch.columns:
            raise ValueError(f"{BUCKET} is a name that the pool uses")
        per_bucket = per_bucket or max(1, min(64, BUCKET_ROWS // max(1, rows)))
        name = uuid.uuid4().hex
        data = f"{self.folder}/batches/{name}"
        clustered = batch.withColumn(BUCKET, F.floor(F.col("sid") / per_bucket)).repartition(BUCKET).sortWithinPartitions(BUCKET, "sid")
        clustered.write.partitionBy(BUCKET).parquet(f"{data}/data")
        if alloc is not None:
            alloc.write.parquet(f"{data}/alloc")
        stored = self.spark.read.parquet(f"{data}/data")
        sids = stored.agg(F.max("sid")).first()[0]
        meta = {
            "kind": kind, "n": n, "rows": rows, "strata": list(strata), "samples": 0 if sids is None else sids + 1, "per_bucket": per_bucket, "seed": seed,
            "schema": stored.drop(BUCKET).schema.json(), "alloc": None if alloc is None else alloc.schema.json(),
        }
        self._write(f"{data}/meta.json", json.dumps(meta))
        return name

    def catalog(self) -> list[dict[str, Any]]:
        """A row for each batch, with how many samples are free."""
        return [self._meta(name) | {"batch": name, "free": self.free(name)} for name in self._batches()]

    def _batches(self) -> list[str]:
        return [name for name in self._names(f"{self.folder}/batches") if name in self._known or "meta.json" in self._names(f"{self.folder}/batches/{name}")]

    def claim(self, kind: str, strata: tuple[str, ...] = (), size: int | None = None) -> SampleHandle:
        """One unused sample of the smallest fitting size; of several clients only one gets it. Runs no job."""
        fits = [self._meta(b) | {"batch": b} for b in self._batches()]
        fits = [b for b in fits if b["kind"] == kind and tuple(b["strata"]) == tuple(strata) and (size is None or b["rows"] >= size)]
        for meta in sorted(fits, key=lambda b: (b["rows"], b["batch"])):
            taken = set(map(int, self._names(f"{self.claims}/{meta['batch']}")))
            for sid in range(meta["samples"]):
                if sid not in taken and self._write(f"{self.claims}/{meta['batch']}/{sid}", "claimed"):
                    return self._handle(meta, sid)
        raise Drained(f"no {kind} sample of {size} rows by {strata} is left")

    def _handle(self, meta: dict[str, Any], sid: int) -> SampleHandle:
        """The sample's rows: its own bucket's folder is all that is listed and read, by the schema that was stored."""
        data = f"{self.folder}/batches/{meta['batch']}"
        schema = StructType.fromJson(json.loads(meta["schema"]))
        rows = self.spark.read.schema(schema).parquet(f"{data}/data/{BUCKET}={sid // meta['per_bucket']}").where(F.col("sid") == sid)
        alloc = self.spark.read.schema(StructType.fromJson(json.loads(meta["alloc"]))).parquet(f"{data}/alloc") if meta["alloc"] else None
        return SampleHandle(meta["batch"], meta["kind"], tuple(meta["strata"]), sid, meta["rows"], meta["n"], rows, alloc, meta["kind"] == "shuffle", meta["seed"])

    def drop_spent(self) -> int:
        """Deletes batches without a free sample; returns how many."""
        gone = [b for b in self.catalog() if b["free"] <= 0]
        for b in gone:
            folder = f"{self.folder}/batches/{b['batch']}"
            self._fs(folder).delete(self._path(folder), True)
        return len(gone)
