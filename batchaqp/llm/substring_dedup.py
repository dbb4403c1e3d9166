"""Substring dedup: texts are cut into units, unit digests are grouped over all documents, all but the first occurrence go.

Units are lines, paragraphs (ended by an empty line), or lines that are broken after each sentence, which also finds passages inside a
line. They are compared lower-cased with white space collapsed. A unit of fewer than ``least_words`` words is joined with what follows it. Units
that occur earlier go where they make a run of at least ``run_words`` words: a single sentence or stock phrase that documents share is left
alone, a passage isn't. Offsets are code points of the original text, end exclusive; a removed span is a whole run.

With ``edges`` a run is first extended word by word into the units beside it, as far as these agree with those beside the first occurrence
of its outer units: a passage that starts or ends inside a sentence goes from its first to its last word. The registered query has no
edges, as its SQL twin states.

Defined cases: null text is the empty text; rows with equal doc_id and text are one document and get the same result; the earliest
occurrence is by doc_id (null first), then place; a text of fewer than ``run_words`` words in all goes only as a copy of another as a
whole; a document whose units all go keeps its row with an empty text; other columns stay.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .common import checkpointed, keyed
from .repeats import later_occurrences, rewritten, with_first

#: Patterns of units; what they leave out is white space (of ASCII) between units.
_SPACE = r" \t\n\x0b\x0c\r"
UNITS = {"line": rf"[^{_SPACE}][^\n]*+", "paragraph": rf"[^{_SPACE}][^\n]*+(?:\n[^\n]+)*+", "sentence": rf"[^{_SPACE}.!?][^\n.!?]*+[.!?]*+"}
#: A unit of fewer words is joined with what follows; runs of repeated units of fewer words stay.
LEAST_WORDS, RUN_WORDS = 8, 25


def joined(parts: list[tuple[int, int, list[str]]], least_words: int) -> list[tuple[int, int, list[str]]]:
    """Units of ``least_words`` words or more, but for the last: each ends with the first part that is that long by itself.

    Where a unit ends depends on the part there alone, so a passage is cut alike wherever it stands.
    """
    out: list[tuple[int, int, list[str]]] = []
    open_at, words = None, []
    for start, stop, more in parts:
        open_at = start if open_at is None else open_at
        words = words + more if words else more
        if len(more) >= least_words:
            out.append((open_at, stop, words))
            open_at, words = None, []
    if open_at is not None:
        out.append((open_at, parts[-1][1], words))
    return out


def cut(parts: list[tuple[int, int, list[str]]], least_words: int, run_words: int) -> tuple[int, list[tuple[int, int, list[str]]]]:
    """(words of the text, its units). A text of fewer than ``run_words`` words is one unit, marked as such."""
    total = sum(len(p[2]) for p in parts)
    if 0 < total < run_words:
        return total, [(parts[0][0], parts[-1][1], ["\x1f", *(w for p in parts for w in p[2])])]
    return total, joined(parts, least_words)


def units(docs: DataFrame, unit: str = "sentence", least_words: int = LEAST_WORDS, run_words: int = RUN_WORDS) -> DataFrame:
    """A row for each unit: doc_id, text_key, place (its number, its words), span (start, stop), k1 and k2 (digest); narrow.

    Pairs are packed into a long, 32 bits each. A text of fewer than ``run_words`` words is one unit, equal only to another such text.
    """
    found = re.compile(UNITS[unit]).finditer
    names = ["doc_id", "text_key", "place", "span", "k1", "k2"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, key, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text_key", "text"))):
                parts = [(*m.span(), m[0].lower().split()) for m in found(text)]
                total, of_text = cut(parts, least_words, run_words)
                for number, (start, stop, words) in enumerate(of_text):
                    size = run_words if total < run_words else len(words)
                    digest = xxhash.xxh3_128_digest(" ".join(words).encode("utf-8", "surrogatepass"))
                    rows.append((doc_id, key, number << 32 | size, start << 32 | stop, *struct.unpack(">qq", digest)))
            columns = list(zip(*rows)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=names)

    return keyed(docs).mapInArrow(run, ", ".join(f"{n} long" for n in names))


def words_of(text: str, start: int, stop: int) -> tuple[list[int], list[int]]:
    """The words of a unit, twice: from the last, with where they start, and from the first, with where they stop; 32 bits of digest come first."""
    found = [(zlib.crc32(m[0].lower().encode("utf-8", "surrogatepass")), m) for m in re.finditer(r"\S+", text[start:stop])]
    signed = [(digest - (digest >> 31 << 32) << 32, start + m.start(), start + m.end()) for digest, m in found]
    return [digest | first for digest, first, _ in signed[::-1]], [digest | end for digest, _, end in signed]


def _beside(docs: DataFrame, wanted: DataFrame, unit: str, least_words: int, run_words: int) -> DataFrame:
    """(doc_id, text_key, place, near): words of the unit before or after each wanted place (number << 1, and 1 for after), nearest first."""
    found = re.compile(UNITS[unit]).finditer
    names, types = ["doc_id", "text_key", "place", "near"], [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, size = [], 0
            for doc_id, key, text, places in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text_key", "text", "places"))):
                _, of_text = cut([(*m.span(), m[0].lower().split()) for m in found(text)], least_words, run_words)
                for place in places:
                    after, at = place & 1, (place >> 1) + (1 if place & 1 else -1)
                    near = words_of(text, *of_text[at][:2])[after] if 0 <= at < len(of_text) else []
                    rows.append((doc_id, key, place, near))
                    size += 1 + len(near)
                if size > 100_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=names)
                    rows, size = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=names)

    w = wanted.groupBy("doc_id", "text_key").agg(F.collect_set("place").alias("places")).selectExpr("doc_id AS w_id", "text_key AS w_key", "places")
    asked = keyed(docs).join(w, F.expr("doc_id <=> w_id AND text_key = w_key")).select("doc_id", "text_key", "text", "places")
    return asked.mapInArrow(run, "doc_id long, text_key long, place long, near array<long>").dropDuplicates(names[:3])


def _merged(spans: Column) -> Column:
    """Sorted ``spans`` without overlaps."""

    def add(done: Column, span: Column) -> Column:
        last = F.element_at(done, -1)
        longer = F.struct(last["start"].alias("start"), F.greatest(last["stop"], span["stop"]).alias("stop"))
        overlaps = F.when(F.size(done) > 0, last["stop"] >= span["start"]).otherwise(False)
        return F.when(overlaps, F.concat(F.slice(done, 1, F.size(done) - 1), F.array(longer))).otherwise(F.concat(done, F.array(span)))

    return F.aggregate(spans, F.expr("cast(array() AS array<struct<start: bigint, stop: bigint>>)"), add)


def _extended(docs: DataFrame, later: DataFrame, unit: str, least_words: int, run_words: int) -> DataFrame:
    """(doc_id, text_key, removed) as of :func:`later_spans`, with edges. ``later``: with run, and first."""
    low = F.lit((1 << 32) - 1)
    first = F.struct("span", F.col("number").alias("own"), F.col("first.doc_id").alias("doc_id"), F.col("first.text_key").alias("text_key"), F.shiftright("first.place", 32).alias("number"))
    runs = later.groupBy("doc_id", "text_key", "run").agg(F.sum("words").alias("words"), F.array(F.min_by(first, "number"), F.max_by(first, "number")).alias("ends"))
    # a row for each end of a run: 0 its start, 1 its stop
    ends = runs.select("doc_id", "text_key", "run", "words", F.posexplode("ends").alias("after", "end"))
    place = lambda number: F.shiftleft(number, 1).bitwiseOR(F.col("after").cast("long"))
    char = F.when(F.col("after") == 0, F.shiftright("end.span", 32)).otherwise(F.col("end.span").bitwiseAND(low))
    ends = checkpointed(ends.select("doc_id", "text_key", "run", "words", "after", char.alias("char"), place(F.col("end.own")).alias("place"), *[F.col(f"end.{c}").alias(f"f_{c}") for c in ("doc_id", "text_key")], place(F.col("end.number")).alias("f_place")))
    of_first = ends.select(*[F.col(f"f_{c}").alias(c) for c in ("doc_id", "text_key", "place")])
    near = checkpointed(_beside(docs, ends.select("doc_id", "text_key", "place").union(of_first).distinct(), unit, least_words, run_words))
    own, other = near.toDF("o_id", "o_key", "o_place", "near"), near.toDF("x_id", "x_key", "x_place", "f_near")
    both = ends.join(own, F.expr("doc_id <=> o_id AND text_key = o_key AND place = o_place"))
    both = both.join(other, F.expr("f_doc_id <=> x_id AND f_text_key = x_key AND f_place = x_place"))
    same = F.zip_with("near", "f_near", lambda x, y: F.coalesce(F.shiftright(x, 32) == F.shiftright(y, 32), F.lit(False)))
    differs = F.array_position(same, F.lit(False))
    n = F.when(differs == 0, F.size(same)).otherwise(differs - 1).cast("int")
    at = F.when(n > 0, F.element_at("near", F.greatest(n, F.lit(1))).bitwiseAND(low)).otherwise(F.col("char"))
    gained = both.select("doc_id", "text_key", "run", "words", n.alias("n"), at.alias("at"))
    whole = gained.groupBy("doc_id", "text_key", "run").agg((F.first("words") + F.sum("n")).alias("words"), F.struct(F.min("at").alias("start"), F.max("at").alias("stop")).alias("span"))
    return whole.where(F.col("words") >= run_words).groupBy("doc_id", "text_key").agg(_merged(F.sort_array(F.collect_list("span"))).alias("removed"))


def later_spans(docs: DataFrame, unit: str = "sentence", least_words: int = LEAST_WORDS, run_words: int = RUN_WORDS, edges: bool = False) -> DataFrame:
    """(doc_id, text_key, removed): sorted [start, stop) spans of runs of units that occur earlier, for documents that have such."""
    low = F.lit((1 << 32) - 1)
    found, first = units(docs, unit, least_words, run_words), ["first"] if edges else []
    later = (with_first(found) if edges else later_occurrences(found)).select("doc_id", "text_key", F.shiftright("place", 32).alias("number"), F.col("place").bitwiseAND(low).alias("words"), "span", *first).distinct()
    # neighbours in a run have the same distance from their rank; a document's own units are all that a window holds
    rank = F.row_number().over(Window.partitionBy("doc_id", "text_key").orderBy("number"))
    later = later.withColumn("run", F.col("number") - rank)
    if edges:
        return _extended(docs, later, unit, least_words, run_words)
    runs = later.groupBy("doc_id", "text_key", "run").agg(F.sum("words").alias("words"), F.min("span").alias("first"), F.max("span").alias("last"))
    long_enough = runs.where(F.col("words") >= run_words)
    span = F.struct(F.shiftright("first", 32).alias("start"), F.col("last").bitwiseAND(low).alias("stop"))
    return long_enough.groupBy("doc_id", "text_key").agg(F.sort_array(F.collect_list(span)).alias("removed"))


@F.udf(StringType(), useArrow=True)
def without(text, spans):
    """``text`` without the spans, and without the white space that followed a removed span on its line."""
    if text is None or spans is None:
        return text
    out, at = [], 0
    for start, stop in spans:
        out.append(text[at:start])
        at = stop
        while at < len(text) and text[at] in " \t":
            at += 1
    return "".join(out) + text[at:]


def dedup_substrings(docs: DataFrame, unit: str = "sentence", least_words: int = LEAST_WORDS, run_words: int = RUN_WORDS, edges: bool = False) -> DataFrame:
    """``docs`` with later occurrences out of text, and removed_spans (array of start, stop in the original text)."""
    empty = "cast(array() AS array<struct<start: bigint, stop: bigint>>)"
    marked = rewritten(docs, later_spans(docs, unit, least_words, run_words, edges), "x.text", {"removed_spans": f"coalesce(d.removed, {empty})"})
    cut = F.when(F.size("removed_spans") > 0, without("text", "removed_spans")).otherwise(F.col("text"))
    return marked.select(*[cut.alias(c) if c == "text" else F.col(f"`{c}`") for c in marked.columns])
