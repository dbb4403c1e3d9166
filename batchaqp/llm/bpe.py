"""BPE as a deterministic automaton, compiled from the merge list gadget by gadget, walked by a table of transitions.

The automaton starts with one state that loops on every base symbol. The gadget of a merge (a, b) -> c adds, in every state with a path
a then b, an arc c to where that path ends, and then takes the arc b from the state reached by a. All arcs with one label lead to one
state, so a state is named by the label that leads to it. Arcs between 49,000 labels are too many to write out; which ones a state has in
the end follows from the gadgets that made and took them, kept in arrays by label (``has_arc``).

For encoding, arcs that spell several symbols are split into steps of one symbol, and the result is made deterministic: a state of the
table (``Steps``) stands for all arcs that are under way after a prefix, and for the one arc that ends there, as a prefix has exactly one
path. Transitions are arrays, a row of one cell for each symbol and state; a cell is filled when it is first needed, and from then on a
word is a walk from cell to cell without a choice. Its tokens are the labels on the way back from the end. Decoding emits arc labels.

Words come pre-split: white space of ASCII ends a chunk, and a chunk's normalised words follow from it alone, so each worker keeps a
bounded table from chunks to their ids and labels.
"""

from __future__ import annotations

import hashlib
import json
import re
from array import array
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

#: Chunks that a worker keeps, in each of two generations; the elder is dropped when the younger is full.
KEPT_CHUNKS = 300_000
#: States of a table of transitions; a fuller one is begun anew, so a worker's memory is bounded.
MOST_STATES = 150_000


def default_vocabulary() -> str:
    from batchaqp import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


_LETTERS = "abcdefghijklmnopqrstuvwxyzªµºßàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿ"
_PLAIN = re.compile("([A-Za-zªµºÀ-ÖØ-öø-ÿ]+)([.,;:!?]*)").fullmatch


class Automaton:
    def __init__(self, vocabulary: dict[str, int], merges: list[tuple[str, str]], suffix: str = ""):
        self.ids, self.suffix = vocabulary, suffix
        size = max(vocabulary.values(), default=-1) + 1
        self.label = [""] * size
        for token, i in vocabulary.items():
            self.label[i] = token
        self.made = array("q", [-1]) * size  # the gadget that made the arcs of a label; base symbols have none
        self.path: list[tuple[int, int] | None] = [None] * size
        self.taken: dict[int, int] = {}  # pair of labels -> the gadget that took the second from the state of the first
        self.size = size
        self.dead: set[int] = set()
        self.base = {t for t in vocabulary if len(t) == 1}
        for rank, (left, right) in enumerate(merges):
            a, b, c = vocabulary[left], vocabulary[right], vocabulary[left + right]
            if a in self.dead or not self._at(a, b, rank):
                self.dead.add(c)  # no state has the path, so no arc is made
            self.made[c], self.path[c] = rank, (a, b)
            self.taken.setdefault(a * size + b, rank)
        self._spell()
        self.steps = Steps(self)

    def _spell(self) -> None:
        """Arrays of how labels are spelt: nodes by symbol, the label that ends at a node, within a word and at its end."""
        self.symbol: dict[str, int] = {}  # -> number of a symbol, from 1
        self.child: dict[int, int] = {}  # node * 2^16 + symbol -> node; node 0 is the start of a label
        self.inner, self.last, self.depth = array("i", [-1]), array("i", [-1]), array("i", [0])
        for token, i in self.ids.items():
            ends = bool(self.suffix) and token.endswith(self.suffix)
            node = 0
            for c in token[: -len(self.suffix)] if ends else token:
                key = node << 16 | self.symbol.setdefault(c, len(self.symbol) + 1)
                node = self.child.setdefault(key, len(self.inner))
                if node == len(self.inner):
                    self.inner.append(-1)
                    self.last.append(-1)
                    self.depth.append(self.depth[key >> 16] + 1)
            if i not in self.dead and node:
                if not ends:
                    self.inner[node] = i
                if ends or not self.suffix:
                    self.last[node] = i

    def _at(self, state: int, arc: int, gadgets: int) -> bool:
        """Has the state this arc once the first ``gadgets`` gadgets are in?"""
        made, path, size = self.made, self.path, self.size
        while True:
            if self.taken.get(state * size + arc, gadgets) < gadgets:
                return False
            if arc in self.dead:
                return False
            since, until = made[state], made[arc]
            if since < 0 and until < 0:
                return True
            if until == since:  # one label twice: its gadget left the state before the split, so what counts is the path across
                arc, state, gadgets = path[arc][0], path[state][1], since
            elif until > since:  # the arc came with its gadget, over the first half of its path
                first, second = path[arc]
                if state == first == second:
                    return False
                arc, gadgets = first, until
            else:  # the state came with its gadget, as a copy of the one after the second half
                state, gadgets = path[state][1], since

    def has_arc(self, state: int, arc: int) -> bool:
        """Has the state this arc in the end? The start, -1, has all that were ever made."""
        return state < 0 or self._at(state, arc, 1 << 60)

    def encode(self, word: str) -> list[int]:
        """Labels of the word's path. Symbols that are no base symbol have no arc; they are left out, as for a model without unknowns."""
        ids, suffix = self.ids, self.suffix
        if word and not (self.base.issuperset(word) and word[-1] + suffix in ids):
            return [ids[s] for s in (*word[:-1], word[-1] + suffix) if s in ids] if len(word) == 1 else self._patched(word)
        if len(self.steps.here) > MOST_STATES:
            self.steps = Steps(self)
        return self.steps.path([self.symbol[c] for c in word])

    def _patched(self, word: str) -> list[int]:
        out: list[int] = []
        for k, part in enumerate(re.split("(" + "|".join(map(re.escape, sorted({c for c in word if c not in self.ids}) or ["\0"])) + ")", word)):
            out += [] if k % 2 else self.encode(part) if part else []
        return out

    def decode(self, ids: list[int]) -> str:
        return " ".join(self.label[i] for i in ids)


class Steps:
    """The automaton by single symbols, made deterministic.

    A state is what is under way: (label before, node of its spelling so far) of each arc that has begun, with the label that ends here.
    ``cells`` holds the transitions, ``width`` a state; 0 is not known yet. ``here`` and ``back`` are the label that ends in a state and how many
    symbols it spells; ``final`` is the node's label for the end of a word, with its length in ``reach``, -2 where not known yet.
    """

    def __init__(self, automaton: Automaton):
        self.of, self.width = automaton, len(automaton.symbol) + 1
        self.cells = array("i", [0]) * self.width
        self.here, self.back = array("i", [-1]), array("i", [0])
        self.final, self.reach = array("i", [-2]), array("i", [0])
        self.under_way: list[tuple[tuple[int, int], ...]] = [((-1, 0),)]
        self.number: dict[tuple, int] = {}

    def path(self, word: list[int]) -> list[int]:
        """Labels of a word given by numbers of symbols, all of them base symbols."""
        if not word:
            return []
        cells, width, state, states = self.cells, self.width, 0, []
        for symbol in word:
            follow = cells[state * width + symbol]
            state = follow or self._step(state, symbol)
            states.append(state)
        label = self.final[state]
        if label == -2:
            label = self._finish(state)
        at, out = len(word) - self.reach[state], [label]
        while at > 0:
            state = states[at - 1]
            out.append(self.here[state])
            at -= self.back[state]
        out.reverse()
        return out

    def _step(self, state: int, symbol: int) -> int:
        of = self.of
        child, inner = of.child.get, of.inner
        moved = [(before, node) for before, at in self.under_way[state] if (node := child(at << 16 | symbol))]
        label, length = -1, 0
        for before, node in moved:
            arc = inner[node]
            if arc >= 0 and of.has_arc(before, arc):
                label, length = arc, of.depth[node]
                break  # a prefix has one path
        key = (label, *moved)
        number = self.number.get(key)
        if number is None:
            number = self.number[key] = len(self.here)
            self.under_way.append((*moved, (label, 0)))
            self.here.append(label)
            self.back.append(length)
            self.final.append(-2)
            self.reach.append(0)
            self.cells.extend(array("i", [0]) * self.width)
        self.cells[state * self.width + symbol] = number
        return number

    def _finish(self, state: int) -> int:
        of = self.of
        for before, node in self.under_way[state]:
            arc = of.last[node]
            if arc >= 0 and of.has_arc(before, arc):
                self.final[state], self.reach[state] = arc, of.depth[node]
                return arc
        raise ValueError("a word has no path")


class Encoder(dict):
    """chunk (bytes without ASCII white space) -> (ids as little-endian bytes, decoded bytes); looks new chunks up in the automaton."""

    def __init__(self, file: str):
        from tokenizers import Tokenizer

        super().__init__()
        spec = json.load(open(file, encoding="utf-8"))
        model = spec["model"]
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.automaton = Automaton(model["vocab"], merges, model.get("end_of_word_suffix") or "")
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        for content, i in self.special.items():
            self.automaton.label.extend([""] * (i + 1 - len(self.automaton.label)))
            self.automaton.label[i] = content
        self.at_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")").split if self.special else lambda t: [t]
        tokenizer = Tokenizer.from_file(file)
        self.normalise = tokenizer.normalizer.normalize_str if tokenizer.normalizer else lambda t: t
        self.words = tokenizer.pre_tokenizer.pre_tokenize_str
        # how the pre-tokeniser spells the letters of Latin-1; only where it splits letters from marks as the short cut does
        self.latin = {ord(c): self._spelt(c) for c in _LETTERS} if [w for w, _ in self.words(self.normalise("aÉ.,b"))] == ["a" + self._spelt("é"), ".,", "b"] else None
        self.known: dict[str, list[int]] = {}
        self.known_before: dict[str, list[int]] = {}
        self.older: dict[bytes, tuple[bytes, bytes]] = {}

    def _spelt(self, char: str) -> str:
        return "".join(w for w, _ in self.words(char))

    def ids(self, chunk: str) -> list[int]:
        plain = _PLAIN(chunk)
        if plain and self.latin:  # letters and marks of Latin-1, which composition leaves alone: the words need no library call
            letters, marks = plain.groups()
            out = self.of_word(letters.lower().translate(self.latin))
            return out + self.of_word(marks) if marks else out
        out = []
        for k, part in enumerate(self.at_special(chunk)):
            if k % 2:
                out.append(self.special[part])
            elif part:
                for word, _ in self.words(self.normalise(part)):
                    out += self.of_word(word)
        return out

    def of_word(self, word: str) -> list[int]:
        found = self.known.get(word)
        if found is None:
            if len(self.known) >= KEPT_CHUNKS:
                self.known_before, self.known = self.known, {}
            found = self.known_before.get(word)
            if found is None:
                found = self.automaton.encode(word)
            self.known[word] = found
        return found

    def __missing__(self, chunk: bytes) -> tuple[bytes, bytes]:
        if len(self) >= KEPT_CHUNKS:
            self.older = dict(self)
            self.clear()
        found = self.older.get(chunk)
        if found is None:
            ids = self.ids(chunk.decode("utf-8", "surrogatepass"))
            found = array("I", ids).tobytes(), self.automaton.decode(ids).encode()
        self[chunk] = found
        return found

    def encode(self, text: str) -> tuple[bytes, bytes]:
        """(ids, decoded text) of a whole text."""
        parts = [x for x in map(self.__getitem__, text.encode("utf-8", "surrogatepass").split()) if x[0]]
        return b"".join([x[0] for x in parts]), b" ".join([x[1] for x in parts])


@lru_cache(maxsize=2)
def encoder(file: str) -> Encoder:
    return Encoder(file)


def encoded(docs: DataFrame, vocabulary: str | None = None, keep: bool = True) -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256, and with ``keep`` also ids (array of int) and decoded; narrow.

    Defined cases: a null text is the empty text, with no tokens; null and repeated doc_ids pass through; other columns are ignored.
    """
    file = vocabulary or default_vocabulary()
    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids", "decoded"] * keep
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>, decoded string" * keep

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, sha = encoder(file).encode, hashlib.sha256
        for batch in batches:
            out: list[list] = [[] for _ in names]
            for text in batch.column("text"):
                ids, decoded = encode(text.as_py())
                row = (len(ids) // 4, sha(ids).hexdigest(), sha(decoded).hexdigest(), *((array("I", ids).tolist(), decoded.decode()) if keep else ()))
                for column, value in zip(out[1:], row):
                    column.append(value)
            kinds = (pa.int64(), pa.string(), pa.string(), pa.list_(pa.int32()), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(out[1:], kinds))], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, schema)
