"""Packing of token sequences: byte-level BPE ids, pieces of at most one sequence, sum-of-squares placement.

A document is its ids and a closing id. A longer one than a sequence is cut from its end: full pieces, of which each is a sequence, and
a shorter first piece. The shorter pieces are dealt to shards of a bounded number of rows; within a shard, longest first, each piece
goes into the open sequence that makes the sum over residual gaps of (open sequences with that gap)^2 smallest (ties: the smallest
gap). ``opening`` says when a sequence is opened: ``weighed``, the plain method, where the sum comes out smaller that way, or ``needed``,
the default, where none has room: measured on 64,000 lengths this needs 4 sequences over the lower bound of 22,663, weighing needs 138.
A shard leaves a few open sequences at most, so their share shrinks with ``shard_rows``.

Defined cases: null text is the empty text, of which the closing id is left; null and repeated doc_ids are packed row by row; a special
token's string in a text is that token, as the tokenizers library has it; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import json
import re
import zlib
from array import array
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, text_or_empty

CAPACITY, CLOSING_ID, SHARD_ROWS = 2048, 0, 65_536


def default_vocabulary() -> str:
    from batchaqp import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


@lru_cache(maxsize=2)
def encoder(vocabulary: str) -> Callable[[str], bytes]:
    """text -> ids as little-endian unsigned 32-bit integers, equal to the tokenizers library's with add_special_tokens=False.

    Byte-level BPE whose ids follow its merges is run by a faster engine on the same vocabulary; anything else by the library itself.
    """
    import tiktoken
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(vocabulary)
    spec = json.load(open(vocabulary, encoding="utf-8"))
    specials = {x["content"]: x["id"] for x in spec["added_tokens"]}
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte_of = {chr(b): b for b in printable} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in printable)}
    ranks = {bytes(byte_of[c] for c in token): i for token, i in spec["model"]["vocab"].items()}
    split = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}++| ?\p{N}++| ?[^\s\p{L}\p{N}]++|\s++$|\s+(?!\S)|\s"
    fast = tiktoken.Encoding("own", pat_str=split, mergeable_ranks=ranks, special_tokens={})
    pieces = re.compile("(" + "|".join(map(re.escape, specials)) + ")").split if specials else lambda t: [t]

    def ids(text: str) -> list[int]:
        out: list[int] = []
        for k, part in enumerate(pieces(text)):
            out += [specials[part]] if k % 2 else fast.encode_ordinary(part) if part else []
        return out

    def encode(text: str) -> bytes:
        try:
            found = ids(text)
        except BaseException as error:  # the fast engine gives up on some very long runs with an exception of its own
            if isinstance(error, (KeyboardInterrupt, SystemExit, MemoryError)):
                raise
            found = slow.encode(text, add_special_tokens=False).ids
        return array("I", found).tobytes()

    return encode


def pieces(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, closing: int = CLOSING_ID) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of each row's pieces; narrow."""
    path = vocabulary or default_vocabulary()
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, end = encoder(path), array("I", [closing]).tobytes()
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text")):
                ids = encode(text.as_py()) + end
                n = len(ids) // 4
                first = n % capacity or capacity
                for k, stop in enumerate(range(first, n + 1, capacity)):
                    start = max(0, stop - capacity) if k else 0
                    rows.append((doc_id, k, start, stop - start, zlib.crc32(ids[4 * start : 4 * stop])))
            columns = list(zip(*rows)) or [()] * 5
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds)], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, schema)


def sum_of_squares(lengths: np.ndarray, capacity: int = CAPACITY, opening: str = "needed") -> tuple[np.ndarray, np.ndarray]:
    """(sequence, offset) of each length in the order given; lengths are 1 to capacity."""
    if opening not in ("needed", "weighed"):
        raise ValueError(opening)
    open_with = np.zeros(capacity + 1, dtype=np.int64)  # open sequences by gap; gap 0 is closed and stays out of the sum
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    sequence, offset, made = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), 0
    never = np.iinfo(np.int64).max
    for k, size in enumerate(lengths.tolist()):
        left = capacity - size
        gaps, after = open_with[size:capacity], open_with[:left]
        best, least = 0, never
        if left:
            growth = np.where(gaps > 0, 2 * (after - gaps + 1), never)
            if gaps[0]:
                growth[0] -= 1  # an exact fit adds to no gap
            best = int(growth.argmin())
            least = int(growth[best])
        fresh = 2 * int(open_with[left]) + 1 if left else 0
        if least < never and (opening == "needed" or least <= fresh):
            gap = size + best
            chosen = stacks[gap].pop()
            open_with[gap] -= 1
        else:
            gap, chosen, made = capacity, made, made + 1
        sequence[k], offset[k] = chosen, capacity - gap
        if gap > size:
            stacks[gap - size].append(chosen)
            open_with[gap - size] += 1
    return sequence, offset


def packed(cut: DataFrame, capacity: int = CAPACITY, shard_rows: int = SHARD_ROWS, opening: str = "needed") -> DataFrame:
    """Adds sequence_id and offset to rows with a length; sequence ids of shards are disjoint."""
    rows = checkpointed(cut.withColumn("row_number", F.monotonically_increasing_id()))
    short = rows.where(F.col("length") < capacity)
    shards = max(1, -(-short.count() // shard_rows))
    names = [f.name for f in cut.schema]
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in cut.schema) + ", sequence_id long, offset long"

    def place(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["length", "row_number"], ascending=[False, True], ignore_index=True)
        sequence, offset = sum_of_squares(group["length"].to_numpy(), capacity, opening)
        out = group[names].copy()
        out["sequence_id"], out["offset"] = (group["shard"].to_numpy() << 32) + sequence, offset
        return out

    dealt = short.withColumn("shard", F.pmod(F.xxhash64("row_number"), F.lit(shards)))
    placed = dealt.groupBy("shard").applyInPandas(place, schema)
    full = rows.where(F.col("length") == capacity).select(*names, (-F.col("row_number") - 1).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return placed.unionByName(full)


def pack_documents(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, shard_rows: int = SHARD_ROWS, opening: str = "needed") -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    return packed(pieces(docs, vocabulary, capacity), capacity, shard_rows, opening)
