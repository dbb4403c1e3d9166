"""Shared pieces of the training-data operators: loading, checkpoints, document keys, word patterns."""

from __future__ import annotations

import tempfile

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: White space that ends a word, in the operators' contracts: space and U+0009 to U+000D.
SPACES = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``. Only a session on one machine, as in tests, may do without: it gets a temporary folder."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return tempfile.mkdtemp(prefix="checkpoints-")


def checkpointed(df: DataFrame) -> DataFrame:
    """``df`` written to the shared checkpoint folder, lineage cut; safe when executors are lost.

    The folder is that of :func:`shared_folder`.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(shared_folder(spark))
    return df.checkpoint(eager=True)


def few(df: DataFrame, n: int, rows: int = 1 << 16) -> DataFrame:
    """``df``, of about ``n`` narrow rows, in as many partitions as have ``rows`` each; as it is where shuffles have no more than that.

    For the state of rounds: a few thousand edges would else pass through a task and a file for each shuffle partition at every step.
    """
    tasks = max(1, -(-n // rows))
    return df.coalesce(tasks) if tasks < shuffle_partitions(df.sparkSession) else df


def compacted(df: DataFrame, rows: int = 1 << 16) -> DataFrame:
    """:func:`checkpointed` rows in :func:`few` partitions; they are counted while they are written."""
    seen = Observation()
    written = checkpointed(df.observe(seen, F.count(F.lit(1)).alias("n")))
    return few(written, seen.get["n"], rows)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_or_empty(column: str = "text") -> Column:
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def keyed(docs: DataFrame) -> DataFrame:
    """(doc_id, text, text_key): rows with equal doc_id and text count as one document everywhere.

    A null text is the empty text; a null doc_id is a value like any other. Other columns are dropped, so their names can't clash.
    """
    text = text_or_empty()
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("text_key"))


def same_document(a: DataFrame, b: DataFrame) -> Column:
    return a["doc_id"].eqNullSafe(b["doc_id"]) & (a["text_key"] == b["text_key"])


def smallest_row() -> Column:
    """Aggregate over rows of :func:`keyed`: (none, doc_id, text_key) of the first by doc_id (null last), then text_key."""
    return F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_key"))


def rows_of(docs: DataFrame, chosen: DataFrame) -> DataFrame:
    """The row of ``docs`` for each ``one`` (doc_id, text_key) of ``chosen``; of several rows equal in both, the same one at every run."""
    row, all_columns = F.struct(*[F.col(f"`{c}`") for c in docs.columns]), [F.col(f"`{c}`") for c in docs.columns]
    left = docs.select(row.alias("__row"), F.xxhash64(*all_columns).alias("__hash"), F.col("doc_id").cast("long").alias("__id"), F.xxhash64(text_or_empty()).alias("__key"))
    ones = chosen.selectExpr("one.doc_id AS __one_id", "one.text_key AS __one_key")
    found = left.join(ones, F.col("__id").eqNullSafe(F.col("__one_id")) & (F.col("__key") == F.col("__one_key")))
    return found.groupBy("__id", "__key").agg(F.min_by("__row", "__hash").alias("__row")).select("__row.*")


def words_sql(text: str = "text") -> str:
    """SQL for the array of words of a text; no word is empty."""
    return f"array_remove(split(translate({text}, '\\t\\n\\u000b\\u000c\\r', '     '), ' '), '')"


def without_spaces_sql(text: str) -> str:
    return f"translate({text}, ' \\t\\n\\u000b\\u000c\\r', '')"


def smallest(df: DataFrame, rank: Column, size: int, count: int) -> DataFrame:
    """The ``size`` rows with the smallest ``rank``, a 64-bit hash. Of ``count`` rows only about twice as many are sorted, however many there are."""
    share = 2.0 * (size + 100) / max(1, count)
    few = df if share >= 1 else df.where(rank < F.lit(int(-(2**63) + share * 2**64)).cast("long"))
    return few.orderBy(rank).limit(size)
