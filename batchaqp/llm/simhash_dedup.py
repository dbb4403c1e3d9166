"""SimHash near-duplicates: fingerprints of word shingles, pigeonhole blocks, exact Hamming check, components.

Fingerprints within ``bits`` differing bits are linked. The 64 bits are split into ``blocks`` parts; a linked pair agrees on at least
blocks - bits of them, so joining on every such choice of parts misses no pair. A bucket of at most ``bucket`` fingerprints is
compared pair by pair. In a larger one no pairs are made: each fingerprint is sent to its variants with one of the bits outside the
bucket's parts flipped (and to itself). Members of a variant's group are all linked to each other when bits = 2, since each is one bit
from the variant, and any pair within 2 bits has a variant in common. So a star on the group's smallest member keeps every link.

Defined cases: null text is the empty text; a text without words has fingerprint zero and is linked like any other; fewer words than a
shingle make one shingle of what there is; equal fingerprints are one class, so copies are never paired. component_id is the smallest
non-null doc_id of the component (null if there is none). Repeated rows stay, each with its class. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, keyed, rows_of, smallest_row
from .components import components

SEED = 42


def fingerprint(text: str, width: int) -> int:
    """Signed 64-bit fingerprint; A-Z lower-cased, words ended by ASCII white space."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    shingles = map(b" ".join, zip(*(words[k:] for k in range(width)))) if len(words) > width else [b" ".join(words)]
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(SEED)), dtype="<u8")
    ones = np.zeros(64, dtype=np.int64)
    for start in range(0, len(hashes), 1 << 16):
        part = hashes[start : start + (1 << 16)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """(doc_id, text_key, fp) for each row; narrow."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame({"doc_id": batch["doc_id"], "fp": np.array([fingerprint(t, width) for t in batch["text"]], dtype="i8")})

    return keyed(docs).mapInArrow(_arrow(run), "doc_id long, text_key long, fp long")


def _arrow(run):
    """Keeps null ids exact: Arrow batches in and out, pandas only for the text."""
    import pyarrow as pa

    def convert(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pd.DataFrame({"doc_id": 0, "text": batch.column("text").to_pylist()})
            out = next(iter(run([texts])))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_key"), pa.array(out["fp"].to_numpy())], names=["doc_id", "text_key", "fp"])

    return convert


def _masks(blocks: int, bits: int) -> list[int]:
    """64-bit masks, one for each choice of blocks - bits parts."""
    edges = [round(64 * k / blocks) for k in range(blocks + 1)]
    parts = [((1 << high) - (1 << low)) for low, high in zip(edges, edges[1:])]
    return [sum(chosen) for chosen in combinations(parts, blocks - bits)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _literal(x: int) -> Column:
    return F.lit(_signed(x)).cast("long")


def links(fps: DataFrame, bits: int = 2, blocks: int = 6, bucket: int = 16) -> DataFrame:
    """(a, b) edges between distinct fingerprints (column fp): the same components as all pairs within ``bits``."""
    if bits != 2:
        raise ValueError("variant stars are exact for two differing bits")
    masks = _masks(blocks, bits)
    keys = F.array(*[F.struct(F.lit(k).alias("block"), F.col("fp").bitwiseAND(_literal(m)).alias("part")) for k, m in enumerate(masks)])
    dealt = fps.select("fp", F.explode(keys).alias("key")).select("fp", "key.block", "key.part")
    sizes = dealt.groupBy("block", "part").agg(F.count("*").alias("n"), F.min("fp").alias("one"), F.max("fp").alias("other")).where("n > 1")
    pairs = sizes.where("n = 2").select(F.col("one").alias("a"), F.col("other").alias("b"))
    shared = checkpointed(dealt.join(sizes.where("n > 2").select("block", "part", "n"), ["block", "part"]))
    few = shared.where(F.col("n") <= bucket).groupBy("block", "part").agg(F.sort_array(F.collect_list("fp")).alias("fps"))
    within = few.selectExpr("explode(fps) AS a", "fps").selectExpr("a", "explode(filter(fps, b -> b > a AND bit_count(a ^ b) <= 2)) AS b")
    outside = F.array(*[_bits_outside(m) for m in masks])
    flips = shared.where(F.col("n") > bucket).select("block", "fp", F.explode(F.element_at(outside, F.col("block") + 1)).alias("bit"))
    variants = flips.select("block", "fp", F.expr("fp ^ bit").alias("variant"))
    least = variants.groupBy("block", "variant").agg(F.min("fp").alias("a"), F.max("fp").alias("top")).where("a < top").drop("top")
    stars = variants.join(least, ["block", "variant"]).where("fp <> a").select("a", F.col("fp").alias("b"))
    return pairs.where("bit_count(a ^ b) <= 2").union(within).union(stars).distinct()


def _bits_outside(mask: int) -> Column:
    free = [0, *(1 << k for k in range(64) if not mask >> k & 1)]
    return F.array(*[_literal(x) for x in free])


def _grouped(rows: DataFrame, bits: int) -> DataFrame:
    """(fp, first, root) for each fingerprint: its smallest row and its component."""
    classes = rows.groupBy("fp").agg(smallest_row().alias("first"))
    linked = components(links(classes.select("fp"), bits))
    return classes.join(linked.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))


def simhash_components(docs: DataFrame, width: int = 3, bits: int = 2) -> DataFrame:
    """(doc_id, fp, component_id) for each row."""
    rows = checkpointed(fingerprints(docs, width))
    grouped = _grouped(rows, bits)
    ids = grouped.groupBy("root").agg(F.min("first").getField("doc_id").alias("component_id"))
    return rows.join(grouped.join(ids, "root").select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


def one_of_each(docs: DataFrame, width: int = 3, bits: int = 2) -> DataFrame:
    """The rows of ``docs`` that stand for their component: one each, with the smallest doc_id (null last), then text_key."""
    grouped = _grouped(checkpointed(fingerprints(docs, width)), bits)
    return rows_of(docs, grouped.groupBy("root").agg(F.min("first").alias("one")))
