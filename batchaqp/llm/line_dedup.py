"""Line dedup by winnowing over line hashes, in DataFrame functions alone.

In every window of ``run`` lines the line with the smallest hash is selected (ties: the later). Selected lines alone are fingerprints, a row
each: any run of that many lines that occurs twice has a fingerprint in common at the same place of the run. Fingerprints that occur at
one place only go no further. The positions of the others are joined, and each match is extended both ways over the neighbouring hashes
that a fingerprint carries: where they equal those around an earlier position, the lines belong to a repeated run. Of equal runs the first
by (doc_id, line) stays; the later ones, merged to their full length, go.

With ``alone``, a line of at least that many words is a fingerprint that needs no neighbours, so a long line that is repeated between
different neighbours goes as well; and a document of fewer lines than a run is one run, equal only to another such document as a whole.

Defined cases: lines end at \\n and are compared without surrounding spaces; blank lines belong to no run and always stay; null text is the
empty text; rows with equal doc_id and text are one document and get the same result; null doc_ids come first; a document whose lines all
go keeps its row with an empty text; other columns are kept as they are.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, keyed, words_sql
from .quality_rules import let
from .repeats import later_occurrences, rewritten

RUN = 2
#: Words from which a line repeated by itself is no chance, for callers that take single lines.
ALONE = 10


def fingerprints(docs: DataFrame, run: int = RUN, alone: int | None = None) -> DataFrame:
    """A row for each selected line: doc_id, text_key, place (among lines with text), h (its hash), near and numbers (hashes of the lines
    around it, as far as a run through it can reach, and where they are), own (its place in near), many (long enough alone), short (fewer lines than a run in all)."""
    many = "false" if alone is None else f"size({words_sql('l')}) >= {alone}"
    lines = f"filter(transform(split(text, '\\n'), (l, i) -> struct(i AS i, xxhash64(trim(l)) AS h, trim(l) <> '' AS some, {many} AS many)), x -> x.some)"
    smallest = _smallest("ls[{}].h", "s", run)
    picked = f"CASE WHEN size(ls) >= {run} THEN transform(sequence(0, size(ls) - {run}), s -> {smallest}) WHEN size(ls) > 0 THEN array(0) ELSE array() END"
    spots = "transform(filter(transform(ls, (x, i) -> struct(x.many AS many, i AS i)), y -> y.many), y -> y.i)"
    places = f"array_distinct({picked if alone is None else f'concat({picked}, {spots})'})"
    start = f"greatest(p - {run - 1}, 0)"
    around = f"slice(ls, {start} + 1, least(p + {run}, size(ls)) - {start})"
    row = f"struct(p AS place, ls[p].h AS h, transform({around}, x -> x.h) AS near, transform({around}, x -> x.i) AS numbers, p - {start} AS own, ls[p].many AS many, size(ls) < {run} AS short)"
    rows = keyed(docs).select("doc_id", "text_key", F.explode(F.expr(let("ls", lines, f"transform({places}, p -> {row})"))).alias("f"))
    return rows.select("doc_id", "text_key", "f.*")


def _smallest(hashes: str, start: str, run: int) -> str:
    """SQL for the place of the smallest of ``run`` hashes from ``start``; of equal ones the last."""
    places = [f"{start} + {k}" for k in range(run)]
    return "-array_min(array(" + ", ".join(f"struct({hashes.format(p)} AS h, -({p}) AS at)" for p in places) + ")).at"


def extended(shared: DataFrame, run: int = RUN, alone: int | None = None) -> DataFrame:
    """(doc_id, text_key, place, lines, k1, k2): the runs through each fingerprint, by the hashes of its neighbours.

    A run is stated at the fingerprint that was selected in it, so it is stated once.
    """
    hashes = ", ".join(f"near[s + {k}]" for k in range(run))
    through = f"filter(sequence(0, size(near) - {run}), s -> {_smallest('near[{}]', 's', run)} = own)"
    whole_run = f"struct(place - own + s AS place, slice(numbers, s + 1, {run}) AS lines, xxhash64({hashes}) AS k1, xxhash64({run}, {hashes}) AS k2)"
    runs = f"CASE WHEN NOT short THEN transform({through}, s -> {whole_run}) ELSE array() END"
    if alone is not None:
        single = "CASE WHEN many THEN array(struct(place AS place, array(numbers[own]) AS lines, xxhash64('alone', h) AS k1, xxhash64(h, 'alone') AS k2)) ELSE array() END"
        whole = "CASE WHEN short AND own = 0 THEN array(struct(place AS place, numbers AS lines, xxhash64('whole', near) AS k1, xxhash64(near, 'whole') AS k2)) ELSE array() END"
        runs = f"concat({runs}, {single}, {whole})"
    return shared.select("doc_id", "text_key", F.explode(F.expr(runs)).alias("r")).select("doc_id", "text_key", "r.*")


def later_runs(docs: DataFrame, run: int = RUN, alone: int | None = None) -> DataFrame:
    """(doc_id, text_key, removed): sorted numbers of the lines that later repeated runs cover, for documents that have such."""
    marks = checkpointed(fingerprints(docs, run, alone))
    place = F.xxhash64("doc_id", "text_key", "place")
    repeated = checkpointed(marks.groupBy("h").agg(F.min(place).alias("a"), F.max(place).alias("b")).where("a <> b").select("h"))
    later = later_occurrences(extended(marks.join(repeated, "h"), run, alone))
    return later.groupBy("doc_id", "text_key").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("lines")))).alias("removed"))


def dedup_lines(docs: DataFrame, run: int = RUN, alone: int | None = None) -> DataFrame:
    """``docs`` with later repeated runs out of text, and removed_lines (numbers of the lines taken, from 0)."""
    kept = "array_join(transform(array_except(sequence(0, size(split(x.text, '\\n')) - 1), d.removed), i -> l[i]), '\\n')"
    return rewritten(docs, later_runs(docs, run, alone), let("l", "split(x.text, '\\n')", kept), {"removed_lines": "coalesce(d.removed, array())"})
