"""Personal data: fixed patterns give seeds, a bootstrapped graph of contexts and identifiers adds what they miss.

Base spans are the leftmost non-overlapping matches of each kind that pass the kind's check. Around them and around other strings that
look like identifiers (digits or an at sign, but no base span), lexical patterns are taken: the words before, and the words on both
sides, each with the coarse shape of the string. Patterns and strings form a bipartite graph over the whole corpus. In each round a
pattern's confidence in a kind is the share of its distinct strings known to be of that kind, and it counts from ``support`` known
strings on; a string's score is the chance that one of its confident patterns is right. Strings scored ``accept`` or more become known
and teach further patterns. At the end each mention of a known string is a span of its kind.

Defined cases: null text is the empty text; rows with equal doc_id and text count once in the graph and get equal results; offsets are code
points, end exclusive; spans of one kind don't overlap, those of different kinds may; other columns are ignored or, in ``redacted``, kept.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .common import checkpointed, keyed
from .repeats import rewritten

KINDS = ("email", "ip", "card", "phone")
SUPPORT, CONFIDENT, ACCEPT, ROUNDS = 5, 0.8, 0.9, 3

_HINT = re.compile("[0-9@]").search
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+").finditer
# a match can only start where a run of digits starts, and a run is taken whole: the same matches in linear time
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++").finditer
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+").finditer
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]").finditer
_DIGITS = re.compile("[0-9]").findall
_ODD = re.compile(r"[^\s,;:\"'<>\[\]{}|=]+").finditer
_WORD = re.compile(r"[^\W_]+")


class Mention(NamedTuple):
    kind: str | None
    start: int
    stop: int
    string: str
    patterns: list[str]


def _luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) * (1 + k % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    out, free = [], 0
    for m in _DOMAIN(text):
        start = m.start()
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < m.start():
            out.append((start, m.end()))
            free = m.end()
    return out


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    """Spans of each kind, by the fixed patterns and checks."""
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    if not _HINT(text):
        return out
    if "@" in text:
        out["email"] = _emails(text)
    out["ip"] = [m.span() for m in _IP(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in _CARD(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 13 <= len(digits) <= 19 and _luhn(digits):
            out["card"].append(m.span())
    if "+" in text:
        out["phone"] = [m.span() for m in _PHONE(text) if 9 <= len(_DIGITS(m[0])) <= 15]
    return out


def _shape(string: str) -> str:
    if "@" in string:
        return "at"
    return "digits" if not any(c.isalpha() for c in string) else "mixed"


def _patterns(text: str, start: int, stop: int, string: str) -> list[str]:
    before = [w.lower() for w in _WORD.findall(text[max(0, start - 60) : start])][-2:]
    after = [w.lower() for w in _WORD.findall(text[stop : stop + 40])][:1]
    shape = _shape(string)
    out = [f"{shape}|{' '.join(before)}|"] if len(before) == 2 else []
    return out + ([f"{shape}|{before[-1]}|{after[0]}"] if before and after else [])


def mentions(text: str, base: dict[str, list[tuple[int, int]]]) -> list[Mention]:
    """Base spans and other strings that look like identifiers, with their patterns."""
    taken = sorted((s, e, k) for k, spans in base.items() for s, e in spans)
    out = [Mention(k, s, e, text[s:e].lower(), _patterns(text, s, e, text[s:e])) for s, e, k in taken]
    if not _HINT(text):
        return out
    at = 0
    for source in (_CARD, _ODD):
        at, found = 0, sorted((m.start, m.stop) for m in out)
        for m in source(text):
            start, stop = m.span()
            while at < len(found) and found[at][1] <= start:
                at += 1
            string = m[0].strip("().!?-")
            if at < len(found) and found[at][0] < stop or not string or not ("@" in string or len(_DIGITS(string)) >= 6):
                continue
            start += m[0].index(string)
            out.append(Mention(None, start, start + len(string), string.lower(), _patterns(text, start, start + len(string), string)))
    return out


def listed(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in spans[k])


_MENTION = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("string", pa.string()), ("patterns", pa.list_(pa.string()))])


def extracted(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, n_email, n_ip, n_card, n_phone, base, found) of each row; base lists the base spans, found all mentions. Narrow."""
    names = ["doc_id", "text_key", *(f"n_{k}" for k in KINDS), "base", "found"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: list[list[int]] = [[] for _ in KINDS]
            base, found = [], []
            for value in batch.column("text"):
                text = value.as_py()
                spans = base_spans(text)
                for column, kind in zip(counts, KINDS):
                    column.append(len(spans[kind]))
                base.append(listed(spans))
                found.append([m._asdict() for m in mentions(text, spans)])
            columns = [batch.column("doc_id"), batch.column("text_key"), *(pa.array(c, pa.int64()) for c in counts), pa.array(base, pa.string()), pa.array(found, pa.list_(_MENTION))]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    schema = "doc_id long, text_key long, n_email long, n_ip long, n_card long, n_phone long, base string, found array<struct<kind: string, start: bigint, stop: bigint, string: string, patterns: array<string>>>"
    return keyed(docs).mapInArrow(run, schema)


def known_strings(found: DataFrame, support: int = SUPPORT, confident: float = CONFIDENT, accept: float = ACCEPT, rounds: int = ROUNDS) -> DataFrame:
    """(string, kind) of strings that the graph adds to the seeds. ``found``: mentions (kind, string, patterns) of distinct documents."""
    edges = checkpointed(found.select("string", F.explode("patterns").alias("pattern")).distinct())
    seeds = found.where("kind IS NOT NULL").groupBy("string").agg(F.min("kind").alias("kind")).withColumn("weight", F.lit(1.0))
    seeds = checkpointed(seeds)
    known, added = seeds, None
    for _ in range(rounds):
        stated = edges.join(known, "string", "left").groupBy("pattern").agg(
            F.count("*").alias("n"),
            *[F.sum(F.when(F.col("kind") == k, F.col("weight")).otherwise(0.0)).alias(k) for k in KINDS],
        )
        votes = F.array(*[F.struct(F.col(k).alias("known"), F.lit(k).alias("kind")) for k in KINDS])
        best = stated.select("pattern", "n", F.array_max(votes).alias("b")).where((F.col("b.known") >= support) & (F.col("b.known") >= confident * F.col("n")))
        rules = best.select("pattern", "b.kind", F.least(F.lit(0.99), F.col("b.known") / (F.col("n") + 1)).alias("confidence"))
        unsure = edges.join(seeds.select("string"), "string", "left_anti").join(rules, "pattern")
        score = (1 - F.exp(F.sum(F.log(1 - F.col("confidence"))))).alias("weight")
        scored = unsure.groupBy("string", "kind").agg(score).where(F.col("weight") >= accept)
        top = scored.groupBy("string").agg(F.max(F.struct("weight", "kind")).alias("t")).select("string", "t.kind", "t.weight")
        added = checkpointed(top)
        known = seeds.unionByName(added)
    return added.select("string", "kind")


def found_spans(docs: DataFrame, **options: float) -> DataFrame:
    """Per row: doc_id, text_key, the base counts, base (listed spans) and spans: all as an array of (kind, start, stop), by kind, start."""
    rows = checkpointed(extracted(docs))
    some = rows.where(F.size("found") > 0)
    distinct = some.groupBy("doc_id", "text_key").agg(F.first("found").alias("found"))
    each = distinct.select("doc_id", "text_key", F.explode("found").alias("m")).select("doc_id", "text_key", "m.*")
    each = checkpointed(each)
    extra = each.where("kind IS NULL").drop("kind", "patterns").join(known_strings(each, **options), "string")
    order = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind"))
    kept = each.where("kind IS NOT NULL").select("doc_id", "text_key", "kind", "start", "stop").unionByName(extra.select("doc_id", "text_key", "kind", "start", "stop"))
    spans = kept.groupBy("doc_id", "text_key").agg(F.sort_array(F.collect_list(F.struct(order.alias("o"), "start", "stop", "kind"))).alias("all"))
    by_document = spans.select(F.col("doc_id").alias("i"), F.col("text_key").alias("k"), F.transform("all", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["stop"].alias("stop"))).alias("spans"))
    empty = F.expr("cast(array() AS array<struct<kind: string, start: bigint, stop: bigint>>)")
    joined = rows.drop("found").join(by_document, F.expr("doc_id <=> i AND text_key = k"), "left").drop("i", "k")
    return joined.withColumn("spans", F.coalesce("spans", empty))


def digests(docs: DataFrame, **options: float) -> DataFrame:
    """Per row: doc_id, base counts, base_sha256 and spans as text."""
    shown = F.array_join(F.transform("spans", lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")
    out = found_spans(docs, **options)
    return out.select("doc_id", *(f"n_{k}" for k in KINDS), F.sha2("base", 256).alias("base_sha256"), shown.alias("spans"))


def base_digest(text: str) -> str:
    return hashlib.sha256(listed(base_spans(text)).encode()).hexdigest()


@F.udf(StringType(), useArrow=True)
def masked(text, spans):
    """``text`` with each span replaced by its kind in brackets; of overlapping spans the one that starts first, then the longest."""
    if text is None or spans is None:
        return text
    out, at = [], 0
    for start, stop, kind in sorted(((s["start"], s["stop"], s["kind"]) for s in spans), key=lambda x: (x[0], -x[1])):
        if start >= at:
            out += [text[at:start], f"[{kind.upper()}]"]
            at = stop
    return "".join(out) + text[at:]


def redacted(docs: DataFrame, **options: float) -> DataFrame:
    """``docs`` with personal data masked in text; all rows and columns stay."""
    spans = found_spans(docs, **options).where(F.size("spans") > 0).groupBy("doc_id", "text_key").agg(F.first("spans").alias("spans"))
    extra = "__spans"
    marked = rewritten(docs, spans, "x.text", {extra: "d.spans"})
    cut = F.when(F.col(extra).isNotNull(), masked("text", extra)).otherwise(F.col("text"))
    return marked.select(*[cut.alias(c) if c == "text" else F.col(f"`{c}`") for c in docs.columns])
