"""Language-model scoring: prediction by partial matching over bytes, its context trie kept and resolved as tables.

The trie of contexts of up to ``order`` bytes is a table of grams (a context and the byte after it) with counts over the training
documents. Going from the shortest context to the longest, each gram gets its probability: the count's share where the byte was seen
after the context, otherwise the escape estimate (distinct bytes over occurrences plus distinct bytes) times the probability after the
next shorter context, from which the bytes of the longer one are excluded. A shorter context has seen all that a longer one has, so what
escape and exclusion need are three numbers a context: occurrences, distinct bytes, and occurrences of those bytes one level down. A
document's code length is the sum over its bytes and an end symbol.

Of the model only the ``HEAD`` most frequent grams and the ``HEAD_WORDS`` most frequent words are broadcast, bounds that no corpus exceeds.
Texts are dealt to chunks of a bounded number of bytes; a chunk sends each of its other distinct words and grams once, gets back their
counts and probabilities by a join with the tables of words and grams, and scores its documents with these. Words are counted with
partial sums before any shuffle; so no task gathers a frequent word, and a task holds a chunk and its own part of the model, whatever the
size of the corpus.

Defined cases: null text is the empty text (its end is still scored); a null doc_id counts as the empty string in the split and passes
through; repeated rows are documents of their own; without training documents all counts are zero; other columns are ignored.
"""

from __future__ import annotations

import ctypes
import math
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpointed, text_or_empty

ORDER, CHUNK_BYTES, BLOCK_BYTES, EDGE = 5, 12 << 20, 1 << 20, 255
#: Grams that every task is told beforehand: the most frequent ones, 16 bytes each. All others are asked for chunk by chunk.
HEAD = 1 << 19
#: Words that every task is told beforehand.
HEAD_WORDS = 1 << 16
ALPHABET = 256  # all bytes; the edge byte, which UTF-8 never has, stands for the end
#: Bytes of text, and keys of a table, that are worked on at a time: bounds on memory, which no result depends on.
SLICE_BYTES, SLICE_KEYS = 4 << 20, 1 << 17


def held_out() -> Column:
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 10 == 0


def release() -> None:
    """Gives freed memory back to the system. A Python worker lives on for later tasks, and its allocators would keep the most it ever had."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # only glibc has it
        pass


def lean(work: Callable[..., pa.Table], *given) -> pa.Table:
    """What ``work`` makes of ``given``, once what it left behind is released."""
    out = work(*given)
    release()
    return out


def _blocks(texts: Iterable[bytes], order: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(grams, first gram of each piece, document of each piece): long texts are cut into pieces that overlap by a context."""
    pad, pieces, owners, size = bytes([EDGE]) * order, [], [], 0
    for k, text in enumerate(texts):
        whole = pad + text + bytes([EDGE])
        for start in range(order, len(whole), BLOCK_BYTES):
            piece = whole[start - order : start + BLOCK_BYTES]
            pieces.append(piece)
            owners.append(k)
            size += len(piece)
            if size >= BLOCK_BYTES:
                yield _grams(pieces, owners, order)
                pieces, owners, size = [], [], 0
    if pieces:
        yield _grams(pieces, owners, order)


def _grams(pieces: list[bytes], owners: list[int], order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    data = np.frombuffer(b"".join(pieces), np.uint8)
    lengths = np.array([len(p) for p in pieces])
    starts = np.cumsum(lengths) - lengths
    gram = np.zeros(len(data) - order, np.int64)
    for k in range(order + 1):
        gram <<= 8
        gram |= data[k : len(data) - order + k]
    use = np.ones(len(gram), bool)
    gone = (starts[1:, None] - order + np.arange(order)).ravel() if len(starts) > 1 else np.zeros(0, int)
    use[gone] = False  # windows across two pieces
    return gram[use], starts - order * np.arange(len(starts)), np.array(owners)


def _summed(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    every = np.concatenate(keys)
    by_key = np.argsort(every)
    every = every[by_key]
    edge = np.flatnonzero(np.r_[True, every[1:] != every[:-1]])
    return every[edge], np.add.reduceat(np.concatenate(counts)[by_key], edge)


def _lowered(values: Iterable[pa.Scalar]) -> Iterator[bytes]:
    return (t.as_py().encode("utf-8", "surrogatepass").lower() for t in values)


def _slices(texts: pa.Array | pa.ChunkedArray) -> Iterator[pa.Array]:
    """``texts`` in order, about ``SLICE_BYTES`` at a time."""
    for part in texts.chunks if isinstance(texts, pa.ChunkedArray) else [texts]:
        number = np.cumsum(pc.binary_length(part).to_numpy(zero_copy_only=False), dtype=np.int64) // SLICE_BYTES
        edges = [0, *(np.flatnonzero(np.diff(number)) + 1).tolist(), len(part)]
        yield from (part.slice(a, b - a) for a, b in zip(edges[:-1], edges[1:]))


def split_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(place where each text's words begin and the last end, number of each word, distinct words): lower-cased, no word is empty."""
    parts = pc.ascii_split_whitespace(pc.ascii_lower(texts))
    flat = parts.flatten()
    real = pc.binary_length(flat).to_numpy(zero_copy_only=False) > 0  # white space at either end leaves empty ones
    ends = np.r_[0, np.cumsum(parts.value_lengths().to_numpy(zero_copy_only=False))]
    coded = flat.filter(pa.array(real)).dictionary_encode()
    return np.r_[0, np.cumsum(real)][ends], coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.cast(pa.binary())


def gram_counts(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """(gram, n): grams of all documents with their counts in training documents. ``docs``: held boolean, text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys: list[np.ndarray] = []
        counts: list[np.ndarray] = []

        def out() -> pa.RecordBatch:
            found, n = _summed(keys, counts)
            keys.clear()
            counts.clear()
            return pa.RecordBatch.from_arrays([pa.array(found), pa.array(n)], names=["gram", "n"])

        for batch in batches:
            held = np.array(batch.column("held").to_pylist(), bool)
            for side in (False, True):
                for gram, _, _ in _blocks(_lowered(t for t, h in zip(batch.column("text"), held) if h == side), order):
                    gram.sort()
                    edge = np.flatnonzero(np.r_[True, gram[1:] != gram[:-1]])
                    keys.append(gram[edge])
                    counts.append(np.zeros(len(edge), np.int64) if side else np.diff(np.r_[edge, len(gram)]))
                    if sum(map(len, keys)) > 1_000_000:
                        found, n = _summed(keys, counts)
                        keys[:], counts[:] = [found], [n]
                        if len(found) > 500_000:
                            yield out()
        if keys:
            yield out()
        release()

    return docs.select("held", "text").mapInArrow(run, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n"))


def resolved(grams: DataFrame, order: int = ORDER) -> DataFrame:
    """(gram, n, logp): log10 probability of each gram's last byte after the bytes before it."""
    levels = [grams.select("gram", "n")]
    for j in range(order - 1, -1, -1):
        shorter = levels[0].select((F.col("gram").bitwiseAND(F.lit((1 << 8 * (j + 1)) - 1))).alias("gram"), "n")
        levels.insert(0, checkpointed(shorter.groupBy("gram").agg(F.sum("n").alias("n"))))
    below: DataFrame | None = None
    for j, level in enumerate(levels):
        # each context has at most as many rows as there are bytes, so these windows stay small
        here = level.withColumn("context", F.shiftright("gram", 8))
        if below is None:
            here = here.withColumns({"n_below": F.lit(0).cast("long"), "t_below": F.lit(0).cast("long"), "d_below": F.lit(0).cast("long"), "escaped": F.lit(0.0)})
        else:
            cut = here.withColumn("shorter", F.col("gram").bitwiseAND(F.lit((1 << 8 * j) - 1)))
            here = cut.join(below, "shorter", "left").drop("shorter")
        w = Window.partitionBy("context")
        seen = F.col("n") > 0
        stats = here.withColumns({"t": F.sum("n").over(w), "d": F.sum(seen.cast("long")).over(w), "x": F.sum(F.when(seen, F.col("n_below")).otherwise(0)).over(w)})
        # the probability one level down, for a byte that escapes from this context
        left_t, left_d = F.col("t_below") - F.col("x"), F.col("d_below") - F.col("d")
        left = left_t + left_d
        if below is None:
            down = F.lit(1.0) / F.greatest(F.lit(1), F.lit(ALPHABET) - F.col("d"))
        else:
            escape = F.when(left > 0, left_d / left).otherwise(1.0)
            down = F.when(F.col("n_below") > 0, F.col("n_below") / F.greatest(left, F.lit(1))).otherwise(escape * F.col("escaped"))
        stats = stats.withColumn("down", down)
        if j < order:
            below = stats.select(F.col("gram").alias("shorter"), F.col("n").alias("n_below"), F.col("t").alias("t_below"), F.col("d").alias("d_below"), F.col("down").alias("escaped"))
            below = checkpointed(below)
        else:
            total = F.col("t") + F.col("d")
            p = F.when(seen, F.col("n") / total).when(total > 0, F.col("d") / total * F.col("down")).otherwise(F.col("down"))
            return stats.select("gram", "n", F.log10(p).alias("logp"))
    raise ValueError("order must be 0 or more")


def _summed_words(tables: list[pa.Table]) -> pa.Table:
    if len(tables) == 1:
        return tables[0]
    return pa.concat_tables(tables).group_by("key").aggregate([("c", "sum")]).select(["key", "c_sum"]).rename_columns(["key", "c"])


def word_counts(docs: DataFrame) -> DataFrame:
    """(key, c): the words of training documents with their counts. ``docs``: held boolean, text. Summed in each task before they move."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: list[pa.Table] = []
        for batch in batches:
            for texts in _slices(batch.column("text")):
                _, numbers, words = split_words(texts)
                sums.append(pa.table({"key": words, "c": np.bincount(numbers, minlength=len(words)).astype(np.int64)}))
                if sum(map(len, sums)) > 500_000 and len(sums) > 1:
                    sums = [_summed_words(sums)]
                if sum(map(len, sums)) > 500_000:
                    yield from _summed_words(sums).to_batches()
                    sums = []
        if sums:
            yield from _summed_words(sums).to_batches()
            sums = []
        release()

    return docs.where("NOT held").select("text").mapInArrow(run, "key binary, c long").groupBy("key").agg(F.sum("c").alias("c"))


def most_frequent(counts: DataFrame, column: str, most: int) -> DataFrame:
    """``most`` rows at most: those of the upper classes of counts. There are few classes, and no task sorts or sees all rows."""
    level = F.floor(F.log2(column) * 16).cast("int")
    seen = counts.where(F.col(column) > 0)
    sizes = sorted(((r["level"], r["count"]) for r in seen.groupBy(level.alias("level")).count().collect()), reverse=True)
    taken, cut = 0, None
    for at, size in sizes:
        taken += size
        if taken > most:
            break
        cut = at
    return seen.where(level >= cut if cut is not None else F.lit(False))


class _Table:
    """Gathers values of 64-bit keys: open addressing, ``SLICE_KEYS`` keys at once. A third to two thirds of its slots are taken."""

    def __init__(self, *parts: np.ndarray):
        """``parts``: keys and their values, in turn."""
        self.bits = max(4, int(1.5 * sum(map(len, parts[::2]))).bit_length())
        self.keys, self.values = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits)
        for keys, values in zip(parts[::2], parts[1::2]):
            for a in range(0, len(keys), SLICE_KEYS):
                self._put(keys[a : a + SLICE_KEYS], values[a : a + SLICE_KEYS])

    def _put(self, keys: np.ndarray, values: np.ndarray) -> None:
        slot, rest = self._slot(keys), np.arange(len(keys))
        while len(rest):
            at = slot[rest]
            free = self.keys[at] == -1
            self.keys[at[free]] = keys[rest[free]]  # of several in one slot the last stays
            won = self.keys[at] == keys[rest]
            self.values[at[won]] = values[rest[won]]
            rest = rest[~won]
            slot[rest] = (slot[rest] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def missing(self, keys: np.ndarray) -> np.ndarray:
        """Those of ``keys`` that it doesn't have, in order."""
        return np.concatenate([keys[:0], *(self._missing(keys[a : a + SLICE_KEYS]) for a in range(0, len(keys), SLICE_KEYS))])

    def _missing(self, keys: np.ndarray) -> np.ndarray:
        slot = self._slot(keys)
        at = self.keys[slot]
        rest = np.flatnonzero(at != keys)
        gone, at = [], at[rest]
        while len(rest):
            gone.append(rest[at == -1])
            rest = rest[at != -1]
            slot[rest] = (slot[rest] + 1) & ((1 << self.bits) - 1)
            at = self.keys[slot[rest]]
            rest, at = rest[at != keys[rest]], at[at != keys[rest]]
        return keys[np.sort(np.concatenate(gone))] if gone else keys[:0]

    def get(self, keys: np.ndarray) -> np.ndarray:
        out = np.empty(len(keys))
        for a in range(0, len(keys), SLICE_KEYS):
            out[a : a + SLICE_KEYS] = self._get(keys[a : a + SLICE_KEYS])
        return out

    def _get(self, keys: np.ndarray) -> np.ndarray:
        slot = self._slot(keys)
        out = self.values[slot]
        rest = np.flatnonzero(self.keys[slot] != keys)
        while len(rest):
            slot[rest] = (slot[rest] + 1) & ((1 << self.bits) - 1)
            out[rest] = self.values[slot[rest]]
            rest = rest[self.keys[slot[rest]] != keys[rest]]
        return out


def _binary(rows: np.ndarray) -> pa.Array:
    """A row of bytes each."""
    n, width = rows.shape
    offsets = np.arange(0, (n + 1) * width, width, dtype=np.int32)
    return pa.BinaryArray.from_buffers(pa.binary(), n, [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(rows))])


def _bytes_of(keys: pa.Array, width: int) -> np.ndarray:
    """A row of bytes for each key, all of them ``width`` long."""
    if not len(keys):
        return np.zeros((0, width), np.uint8)
    first, last = np.frombuffer(keys.buffers()[1], np.int32)[[keys.offset, keys.offset + len(keys)]]
    return np.frombuffer(keys.buffers()[2], np.uint8)[first:last].reshape(-1, width)


#: log10 of a word's count and 0.1, of one without a count; no other count gives it.
UNKNOWN = math.log10(0.1)


def word_logs(counts: np.ndarray) -> np.ndarray:
    each, which = np.unique(counts, return_inverse=True)
    return np.array([math.log10(c + 0.1) for c in each.tolist()], np.float64)[which]


def word_sums(texts: pa.Array | pa.ChunkedArray, words: pa.Array, logs: np.ndarray) -> tuple[list[int], list[int], list[float]]:
    """Per text: words, those with a count, sum of their ``logs``. ``words`` has all words of the texts; each distinct one of a slice is looked up once."""
    n, seen, base = [], [], []
    for part in _slices(texts):
        ends, numbers, distinct = split_words(part)
        values = logs[pc.index_in(distinct, value_set=words).to_numpy(zero_copy_only=False)][numbers]
        counted = np.r_[0, np.cumsum(values != UNKNOWN)]
        n += np.diff(ends).tolist()
        seen += np.diff(counted[ends]).tolist()
        base += [math.fsum(values[a:b].tolist()) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
    return n, seen, base


def scored(docs: DataFrame, order: int = ORDER, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """Per row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score (words), score (bytes)."""
    if not 0 <= order <= 6:
        raise ValueError("order must be 0 to 6")
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).withColumn("held", held_out())
    size = source.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    chunks = max(1, -(-size // chunk_bytes))
    grams = checkpointed(gram_counts(source, order))
    model = checkpointed(resolved(grams, order))
    words_table = checkpointed(word_counts(source))
    distinct, words = words_table.agg(F.count("*"), F.sum("c")).first()
    ends = source.where("NOT held").count()
    width = order + 2
    top = most_frequent(model, "n", HEAD).select("gram", "logp").toArrow()
    head, head_logp = np.array(top.column("gram"), np.int64), np.array(top.column("logp"), np.float64)
    by_gram = np.argsort(head)
    head, head_logp = head[by_gram], head_logp[by_gram]
    top_words = most_frequent(words_table, "c", HEAD_WORDS).toArrow()
    told_words = docs.sparkSession.sparkContext.broadcast((pa.array(top_words.column("key").to_pylist(), pa.binary()), word_logs(np.array(top_words.column("c"), np.int64))))

    def asked(table: pa.Table) -> pa.Table:
        """Each distinct word and gram of the chunk that isn't known beforehand."""
        chunk, found = table.column("chunk")[0].as_py(), []
        of_slices = (split_words(texts)[2] for texts in _slices(table.column("text")))
        words = pc.unique(pa.concat_arrays([w.filter(pc.invert(pc.is_in(w, value_set=told_words.value[0]))) for w in of_slices]))
        told = _Table(head, head_logp)
        for gram, _, _ in _blocks(_lowered(table.column("text")), order):
            gram.sort()
            found.append(told.missing(gram[np.r_[True, gram[1:] != gram[:-1]]]))
            if len(found) > 8:
                found = [np.unique(np.concatenate(found))]
        distinct = np.unique(np.concatenate(found))
        shown = np.empty((len(distinct), width), np.uint8)
        shown[:, 0] = EDGE  # no word has it
        shown[:, 1:] = distinct.astype(">i8").view(np.uint8).reshape(-1, 8)[:, 8 - order - 1 :]
        key = pa.concat_arrays([words, _binary(shown)])
        return pa.table({"key": key, "chunk": pa.array(np.full(len(key), chunk, np.int64))})

    def keys(table: pa.Table) -> pa.Table:
        return lean(asked, table)

    dealt = source.withColumn("chunk", F.pmod(F.xxhash64("doc_id", "text"), F.lit(chunks)))
    of_chunks = dealt.groupBy("chunk").applyInArrow(keys, "key binary, chunk long")
    as_key = F.unhex(F.concat(F.lit(f"{EDGE:02X}"), F.lpad(F.hex("gram"), 2 * (order + 1), "0")))
    of_model = model.select(as_key.alias("key"), F.lit(None).cast("long").alias("c"), "logp")
    known = of_model.unionByName(words_table.select("key", "c", F.lit(None).cast("double").alias("logp")))
    told = of_chunks.join(known, "key", "left").select("chunk", "key", "c", "logp")

    def logs(right: pa.Table) -> tuple[pa.Array, np.ndarray]:
        """Words of the chunk and their logs."""
        is_word = right.column("logp").is_null()
        others = right.column("key").filter(is_word).combine_chunks().cast(pa.binary())
        c = np.nan_to_num(right.column("c").filter(is_word).to_numpy().astype(np.float64))
        return pa.concat_arrays([told_words.value[0], others]), np.r_[told_words.value[1], word_logs(c)]

    def gram_logs(right: pa.Table) -> _Table:
        is_gram = right.column("logp").is_valid()
        shown = _bytes_of(right.column("key").filter(is_gram).combine_chunks(), width)
        wide = np.zeros((len(shown), 8), np.uint8)
        wide[:, 8 - order - 1 :] = shown[:, 1:]
        return _Table(head, head_logp, wide.view(">i8").ravel().astype(np.int64), right.column("logp").filter(is_gram).to_numpy())

    def of_chunk(left: pa.Table, right: pa.Table) -> pa.Table:
        n, seen, base = word_sums(left.column("text"), *logs(right))
        of_gram = gram_logs(right)
        total = np.zeros(len(left))
        for gram, starts, owners in _blocks(_lowered(left.column("text")), order):
            total += np.bincount(owners, weights=np.add.reduceat(of_gram.get(gram), starts), minlength=len(total))
        columns = [left.column("doc_id"), left.column("held"), pa.array(n, pa.int64()), pa.array(seen, pa.int64()), pa.array(base, pa.float64()), pa.array(total)]
        return pa.table(columns, names=["doc_id", "held_out", "n", "known", "base", "score"])

    def score(left: pa.Table, right: pa.Table) -> pa.Table:
        return lean(of_chunk, left, right)

    rows = dealt.groupBy("chunk").cogroup(told.groupBy("chunk")).applyInArrow(score, "doc_id long, held_out boolean, n long, known long, base double, score double")
    tokens = (words or 0) + ends
    share = math.log10(tokens + 0.1 * (distinct + bool(ends) + 1))
    return rows.select(
        "doc_id",
        "held_out",
        (F.col("n") + 1).alias("n_tokens"),
        (F.col("known") + int(ends > 0)).alias("n_known"),
        F.lit(tokens).cast("long").alias("train_tokens"),
        (F.col("base") + F.lit(math.log10(ends + 0.1)) - (F.col("n") + 1) * F.lit(share)).alias("base_score"),
        "score",
    )
