"""Weak-label quality model: overlapping heuristic labellers, expectation-maximisation, a hashed linear scorer.

1. Each labeller votes good (1), bad (0) or abstains (2) on each whole text. A document's votes make a pattern; there are 3^labellers
   patterns at most, so counts of patterns over all documents are a table of bounded size, on which expectation-maximisation runs on
   the driver. Junk is of several kinds, and a labeller sees few of them; so the model has one class of good documents and one class of
   bad ones for each labeller to begin with, and estimates each labeller's accuracy on each class and the share of each class. The
   priors are ``PRIOR_VOTES`` votes a class; nothing is clamped. A kind that one labeller alone can see can't be told from its errors:
   labellers overlap, two or more to a kind.
2. Posterior labels of a bounded sample (``sample`` documents a class, those with the smallest hashes) train a logistic scorer on hashed
   byte n-grams and word repetition.
3. The scorer scores every document; those under ``threshold`` are rejected.

Defined cases: null text is the empty text: all labellers abstain and the score is the share of good documents; equal texts get equal
scores; repeated rows stay; where the posterior labels have one class only, or the table is empty, the score is the posterior of the
pattern. Other columns are ignored by ``scored`` and kept by ``good_documents``.
"""

from __future__ import annotations

from collections.abc import Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, keyed, smallest, text_or_empty
from .quality_rules import STOP_WORDS

GOOD, BAD, ABSTAIN = 1, 0, 2
BUCKETS, SAMPLE, THRESHOLD = 2048, 2048, 0.5
LABELLERS = 9
#: Prior: this many votes of a labeller on each class, with these shares of bad votes: on good documents, on the kind of junk that the
#: labeller is there for, on other kinds. They name the classes; from some hundred documents on the data decide.
PRIOR_VOTES, BAD_ON_GOOD, BAD_ON_OWN, BAD_ON_OTHER, SHARE_GOOD = 20.0, 0.02, 0.9, 0.3, 0.9
#: Words from which on the scorer's evidence counts in full; below, the score leans to the share of good documents.
FULL_WORDS = 50
_STOPS = frozenset(STOP_WORDS)


def _vote(value: float, good_to: float, bad_from: float) -> int:
    return GOOD if value <= good_to else BAD if value >= bad_from else ABSTAIN


def _trimmed(word: str) -> str:
    return word.rstrip(".,;:!?\"')")


def votes(text: str) -> tuple[int, ...]:
    """The labellers' votes on one text."""
    words = text.split()
    n = len(words)
    if n < 5:
        return (ABSTAIN,) * LABELLERS
    chars = sum(map(len, words))
    lower = [w.lower() for w in words]
    common = sum(map(_STOPS.__contains__, lower))
    return (
        _vote(sum(map(text.count, "#*$%&|<>")) / chars, 0.01, 0.05),
        _vote(0.5 - common / n, 0.42, 0.47) if n >= 20 else ABSTAIN,
        _vote(abs(chars / n - 5), 2.0, 4.0),
        _vote(sum(map(text.count, "ABCDEFGHIJKLMNOPQRSTUVWXYZ")) / chars, 0.15, 0.5),
        _vote(text.count("!") / n, 0.05, 0.3),
        _vote(sum(map(eq, lower, lower[1:])) / n, 0.05, 0.25),
        _vote(1 - sum(map(str.isalnum, {*map(_trimmed, words)})) / len({*map(_trimmed, words)}), 0.2, 0.5),
        _vote(3 - len(_STOPS.intersection(lower)), 0, 3) if n >= 30 else ABSTAIN,
        _vote(n**0.5 / len({*lower}), 0.3, 0.45) if n >= 20 else ABSTAIN,
    )


def patterns(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, pattern) of each row: votes as digits to the base 3; narrow."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes = []
            for text in batch.column("text"):
                code = 0
                for v in votes(text.as_py()):
                    code = 3 * code + v
                codes.append(code)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_key"), pa.array(codes, pa.int32())], names=["doc_id", "text_key", "pattern"])

    return keyed(docs).mapInArrow(run, "doc_id long, text_key long, pattern int")


def expectation_maximisation(codes: np.ndarray, counts: np.ndarray, labellers: int = LABELLERS, rounds: int = 200) -> dict:
    """posterior: of good, for each pattern; share: of good documents; on_good: each labeller's accuracy on good documents; on_bad: that
    on bad ones of all kinds; kinds: the shares of the kinds; bad_votes: the share of bad votes by class (0: good) and labeller."""
    cast = np.stack([codes // 3 ** (labellers - 1 - k) % 3 for k in range(labellers)], axis=1) if len(codes) else np.zeros((0, labellers), int)
    said_good, said_bad = (cast == GOOD).astype(float), (cast == BAD).astype(float)
    prior = np.full((labellers + 1, labellers), BAD_ON_OTHER)
    prior[0] = BAD_ON_GOOD
    prior[np.arange(labellers) + 1, np.arange(labellers)] = BAD_ON_OWN
    mix_prior = np.r_[SHARE_GOOD, np.full(labellers, (1 - SHARE_GOOD) / labellers)]
    rate, mix = prior, mix_prior
    weight = np.zeros((len(codes), labellers + 1))
    for _ in range(rounds):
        likely = np.log(mix) + said_good @ np.log(1 - rate).T + said_bad @ np.log(rate).T
        weight = np.exp(likely - likely.max(axis=1, keepdims=True)) if len(codes) else weight
        weight /= weight.sum(axis=1, keepdims=True)
        mass = counts[:, None] * weight
        mix = (mass.sum(axis=0) + PRIOR_VOTES * mix_prior) / (counts.sum() + PRIOR_VOTES)
        rate = (mass.T @ said_bad + PRIOR_VOTES * prior) / (mass.T @ (said_good + said_bad) + PRIOR_VOTES)
    bad = mix[1:] / mix[1:].sum()
    return {"posterior": weight[:, 0], "share": float(mix[0]), "on_good": 1 - rate[0], "on_bad": bad @ rate[1:], "kinds": mix[1:], "bad_votes": rate}


def features(text: str, buckets: int = BUCKETS) -> np.ndarray:
    """Unit vector of hashed counts of 1 to 3 bytes, the last two entries for word repetition and a constant."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    out = np.zeros(buckets, np.float64)
    gram = data
    for size in (1, 2, 3):
        if len(data) >= size:
            gram = data if size == 1 else gram[:-1] * np.uint32(256) + data[size - 1 :]
            slots = (gram * np.uint32(2654435761) + np.uint32(size)) >> np.uint32(16)
            out[: buckets - 2] += np.bincount(slots % (buckets - 2), minlength=buckets - 2)
    out = np.sqrt(out)
    norm = np.linalg.norm(out)
    out /= norm or 1.0
    words = text.lower().split()
    out[-2] = 4 * sum(map(eq, words, words[1:])) / len(words) if words else 0.0
    out[-1] = 1.0
    return out


def fitted(x: np.ndarray, y: np.ndarray, rounds: int = 300, decay: float = 1e-4) -> np.ndarray:
    """Logistic weights by accelerated gradient steps; classes weigh the same."""
    weight = np.where(y > 0.5, 0.5 / max(1, (y > 0.5).sum()), 0.5 / max(1, (y <= 0.5).sum()))
    w, ahead, step = np.zeros(x.shape[1]), np.zeros(x.shape[1]), 2.0
    for k in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ ahead, -30, 30)))
        new = ahead - step * (x.T @ (weight * (p - y)) + decay * ahead)
        ahead, w = new + k / (k + 3) * (new - w), new
    return w


def scored_text(text: str, weights: np.ndarray, share: float) -> float:
    """Probability of good: the scorer's odds, and for short texts in part the odds of the share of good documents."""
    part = min(1.0, len(text.split()) / FULL_WORDS)
    odds = (1 - part) * np.log(share / (1 - share)) + (part * (features(text, len(weights)) @ weights) if part else 0.0)
    return float(1 / (1 + np.exp(-np.clip(odds, -30, 30))))


def scored(docs: DataFrame, threshold: float = THRESHOLD, sample: int = SAMPLE, buckets: int = BUCKETS) -> DataFrame:
    """(doc_id, text_key, weak_label, score, kept) of each row: weak_label is the posterior of the votes."""
    spark = docs.sparkSession
    cast = checkpointed(patterns(docs))
    table = sorted((r["pattern"], r["count"]) for r in cast.groupBy("pattern").count().collect())
    codes, counts = np.array([t[0] for t in table], np.int64), np.array([t[1] for t in table], np.float64)
    model = expectation_maximisation(codes, counts)
    posterior, share = model["posterior"], model["share"]
    by_code = dict(zip(codes.tolist(), posterior.tolist()))
    known = spark.createDataFrame(list(by_code.items()), "pattern int, weak_label double")  # as many rows as patterns
    labelled = cast.join(F.broadcast(known), "pattern")
    rank = F.xxhash64("doc_id", "text_key")
    chosen = None
    for side, votes_so in (("weak_label >= 0.9", posterior >= 0.9), ("weak_label <= 0.1", posterior <= 0.1)):
        rows = labelled.where(side).select("doc_id", "text_key", "weak_label")
        part = smallest(rows, rank, 2 * sample, int(counts[votes_so].sum())).distinct().orderBy(rank).limit(sample)
        chosen = part if chosen is None else chosen.unionByName(part)
    chosen = checkpointed(chosen)
    source = keyed(docs)
    taken = source.join(F.broadcast(chosen.withColumnsRenamed({"doc_id": "i", "text_key": "k"})), F.expr("doc_id <=> i AND text_key = k")).select("doc_id", "text_key", "text", "weak_label")

    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [features(t.as_py(), buckets).astype(np.float32).tobytes() for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("weak_label"), pa.array(found, pa.binary())], names=["weak_label", "x"])

    rows = taken.dropDuplicates(["doc_id", "text_key"]).orderBy("doc_id", "text_key").mapInArrow(vectors, "weak_label double, x binary").collect()
    y = np.array([r["weak_label"] for r in rows])
    weights = None
    if len(y) and (y > 0.5).any() and (y < 0.5).any():
        weights = fitted(np.stack([np.frombuffer(r["x"], np.float32) for r in rows]).astype(np.float64), y)

    labels = labelled.select(F.col("doc_id").alias("i"), F.col("text_key").alias("k"), "weak_label").distinct()
    here = F.expr("doc_id <=> i AND text_key = k")
    if weights is None:
        out = cast.join(labels, here).withColumn("score", F.col("weak_label"))
    else:

        def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                scores = [scored_text(text.as_py(), weights, share) for text in batch.column("text")]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_key"), pa.array(scores, pa.float64())], names=["doc_id", "text_key", "score"])

        out = source.mapInArrow(score, "doc_id long, text_key long, score double").join(labels, here)
    return out.select("doc_id", "text_key", "weak_label", "score", (F.col("score") >= threshold).alias("kept"))


def good_documents(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that the scorer keeps, with their columns."""
    kept = scored(docs, threshold).where("kept").select(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key")).distinct()
    match = F.col("doc_id").cast("long").eqNullSafe(F.col("__id")) & (F.xxhash64(text_or_empty()) == F.col("__key"))
    return docs.join(kept, match, "left_semi")
