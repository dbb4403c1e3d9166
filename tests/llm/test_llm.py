"""Operators for training data, held against brute force on small tables with odd rows."""

import hashlib
import itertools
import math
import random
import re
import zlib
from array import array
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from batchaqp.llm import bpe, line_dedup, nn_descent, packing, pii, ppm, quality_classifier, quality_rules, simhash_dedup, substring_dedup
from batchaqp.llm.components import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"word{k % 977}" for k in range(40_000))


def odd_rows():
    """Nulls in every column, empty and long texts, ties, repeated rows."""
    body = "The cat sat on the mat and looked at the moon.\nThen it went home to sleep for the night.\nNobody saw it again until the morning came."
    rows = [
        (1, body, "en", "a", 100),
        (2, body, "en", "a", 100),
        (2, body, "en", "a", 100),
        (3, None, None, None, None),
        (None, body + "\nOne more line of text that differs from all.", "en", "b", 5),
        (None, None, None, None, None),
        (4, "", "", "", 0),
        (5, "   \n\t \n", "en", "c", 7),
        (6, LONG, "en", "c", len(LONG)),
        (7, "same line here today ok\nsame line here today ok\nsame line here today ok\nsame line here today ok", "en", "c", 3),
        (8, "mail john.doe+x@mail.example.com or +1 (377) 555-0271, card 4111 1111 1111 1111, ip 10.0.0.255", "en", "d", 9),
        (9, "Ünïcödé ñandú 中文 😀 <|endoftext|> end", "es", "d", 9),
        (10, "x" * 5000, "en", "d", 1),
    ]
    rng = random.Random(5)
    pool = ["the river runs to the sea every day", "a stone lies on the hill for years", "birds sing at dawn in the old wood", "rain falls on the roof of the house"]
    for k in range(20, 45):
        rows.append((k, "\n".join(rng.choice(pool) + (f" {rng.randint(0, 3)}" if rng.random() < 0.4 else "") for _ in range(rng.randint(1, 8))), "en", "e", k))
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(odd_rows(), SCHEMA).withColumn("n_words", F.lit("clash")).withColumn("kept", F.lit(1)).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words_of(text):
    return [w for w in re.split("[ \t\n\x0b\x0c\r]+", text or "") if w]


# --- quality rules -------------------------------------------------------------------------------------------------
def test_quality_rules(docs, empty):
    got = Counter((r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) for r in quality_rules.quality_rules(docs).collect())
    want = Counter()
    for doc_id, text, *_ in odd_rows():
        text, ws = text or "", words_of(text)
        windows = defaultdict(list)
        for i in range(len(ws) - 4):
            windows[tuple(ws[i : i + 5])].append(i)
        covered = {i + k for at in windows.values() if len(at) > 1 for i in at for k in range(5)}
        lines = [x for x in text.split("\n") if words_of(x)]
        failed = len(ws) < 10 or 100 * len(covered) > 20 * len(ws)
        want[(doc_id, len(ws), sum(map(len, ws)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered), failed)] += 1
    assert got == want and quality_rules.quality_rules(empty).count() == 0


def test_quality_rules_stay_lazy_under_filters(docs):
    kept = quality_rules.quality_rules(docs).where("kept AND n_repeat_words < 5").select("doc_id")
    assert {r["doc_id"] for r in kept.collect()} <= {r[0] for r in odd_rows()}
    plan = kept._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# --- line dedup ----------------------------------------------------------------------------------------------------
def brute_lines(rows, run, alone=None):
    documents = sorted({(r[0], r[1] or "") for r in rows}, key=lambda x: (x[0] is not None, x[0] or 0, xxh(x[1])))
    seen, out = set(), {}
    for doc in documents:
        lines = [(i, x.strip(" ")) for i, x in enumerate(doc[1].split("\n")) if x.strip(" ")]
        spans = [("run", lines[s : s + run]) for s in range(len(lines) - run + 1)]
        if alone is not None:
            spans += [("alone", [x]) for x in lines if len(words_of(x[1])) >= alone] + ([("whole", lines)] if 0 < len(lines) < run else [])
        gone = set()
        for kind, span in spans:
            key = (kind, *(x for _, x in span))
            if key in seen:
                gone |= {i for i, _ in span}
            seen.add(key)
        out[doc] = ("\n".join(x for i, x in enumerate(doc[1].split("\n")) if i not in gone), sorted(gone))
    return out


def xxh(text):
    h = xxhash.xxh64_intdigest(text.encode(), 42)
    return h - (1 << 64) if h >> 63 else h


@pytest.mark.parametrize("run,alone", [(1, None), (2, None), (3, None), (2, 9), (4, 8)])
def test_line_dedup(docs, run, alone):
    want = brute_lines(odd_rows(), run, alone)
    got = line_dedup.dedup_lines(docs, run, alone)
    assert set(docs.columns) < set(got.columns)
    rows = got.collect()
    assert len(rows) == len(odd_rows())
    expected = Counter()
    for r in odd_rows():
        text, gone = want[(r[0], r[1] or "")]
        expected[(r[0], text if gone else r[1], tuple(gone))] += 1
    assert Counter((r["doc_id"], r["text"], tuple(r["removed_lines"])) for r in rows) == expected


def test_only_selected_lines_are_sent(docs):
    """Fingerprints thin out as runs grow, and every run has one."""
    lines = len({(d, t, i) for d, t, *_ in odd_rows() for i, x in enumerate((t or "").split("\n")) if x.strip(" ")})
    sent = [line_dedup.fingerprints(docs, run).select("doc_id", "text_key", "place").distinct().count() for run in (1, 2, 4, 6)]
    assert sent[0] == lines > sent[1] > sent[2] > sent[3] > 0
    for r in line_dedup.fingerprints(docs, 3).where("NOT short").collect():
        assert r["near"][r["own"]] == r["h"] and 3 <= len(r["near"]) <= 5


def test_line_dedup_is_native(docs, empty):
    plan = line_dedup.dedup_lines(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and line_dedup.dedup_lines(empty).count() == 0


# --- substring dedup -----------------------------------------------------------------------------------------------
@pytest.mark.parametrize("unit,least,run", [("line", 4, 8), ("paragraph", 1, 1), ("sentence", 4, 10), ("sentence", 8, 25)])
def test_substring_dedup(docs, empty, unit, least, run):
    found = re.compile(substring_dedup.UNITS[unit]).finditer
    documents = sorted({(r[0], r[1] or "") for r in odd_rows()}, key=lambda x: (x[0] is not None, x[0] or 0, xxh(x[1])))
    seen, spans = set(), defaultdict(list)
    for doc in documents:
        parts = [(m.start(), m.end(), m[0].lower().split()) for m in found(doc[1])]
        total, cut = sum(len(p[2]) for p in parts), [[]]
        for k, part in enumerate(parts):
            cut[-1].append(part)
            if total >= run and len(part[2]) >= least and k + 1 < len(parts):
                cut.append([])
        chain = []
        for unit_parts in [*cut, []]:
            content = (total < run, *(w for p in unit_parts for w in p[2]))
            if unit_parts and content in seen:
                chain += unit_parts
            else:
                if chain and (total < run or sum(len(p[2]) for p in chain) >= run):
                    spans[doc].append((chain[0][0], chain[-1][1]))
                chain = []
            if unit_parts:
                seen.add(content)
    rows = substring_dedup.dedup_substrings(docs, unit, least, run).collect()
    assert len(rows) == len(odd_rows())
    originals = Counter((r[0], r[1] or "") for r in odd_rows())
    by_spans = Counter((r["doc_id"], tuple((s["start"], s["stop"]) for s in r["removed_spans"])) for r in rows)
    assert by_spans == Counter((d[0], tuple(spans[d])) for d in originals.elements())
    assert substring_dedup.dedup_substrings(empty, unit).count() == 0


def test_short_units_go_with_their_passage(spark):
    passage = "It rained. All of the people in the town stayed at home that day. No one came. They read. Then the sun came out again over all the roofs."
    df = spark.createDataFrame([(0, f"Alpha one. Once there was a house at the edge of town. {passage} Omega one."), (1, f"Beta two. Far away a ship set out for the open sea. {passage} Psi two."), (2, "No one came. That was it for the whole of the long week.")], "doc_id long, text string")
    texts = {r["doc_id"]: r["text"] for r in substring_dedup.dedup_substrings(df).collect()}
    assert passage in texts[0] and texts[1] == "Beta two. Far away a ship set out for the open sea. Psi two." and texts[2].startswith("No one came")


def test_stock_sentences_stay_and_short_copies_go(spark):
    stock = "All rights are reserved by the authors of this text."
    rows = [(k, f"{stock} Document number {k} has words of its own, as every one of its kind should have.") for k in range(5)] + [(10, "Short legal text."), (11, "short  LEGAL text."), (12, "Short legal text. More.")]
    got = {r["doc_id"]: r["text"] for r in substring_dedup.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {**dict(rows), 11: ""}


def test_passage_inside_a_line_goes(spark):
    passage = ". ".join(f"this is sentence number {k} of a passage that many documents share" for k in range(6))
    df = spark.createDataFrame([(k, f"opening words of {k} alone. {passage}. closing words {k}.") for k in range(4)], "doc_id long, text string")
    texts = {r["doc_id"]: r["text"] for r in substring_dedup.dedup_substrings(df).collect()}
    assert passage in texts[0] and all("sentence number 3" not in texts[k] and f"closing words {k}" in texts[k] for k in (1, 2, 3))


def test_edges_follow_a_passage(spark):
    """A passage that starts and ends inside sentences goes from its first to its last word, also where its whole sentences alone are too few."""
    words = [f"word{k}" for k in range(60)]
    cuts = [words[:12], words[12:26], words[26:48], words[48:]]
    long, short = ". ".join(" ".join(c) for c in cuts), ". ".join(" ".join(c) for c in ([f"x{k}" for k in range(9)], [f"y{k}" for k in range(14)], [f"z{k}" for k in range(9)]))
    rows = []
    for k, passage in enumerate((long, short)):
        rows += [(10 * k, f"Alpha of {k} says that {passage} and then it went on."), (10 * k + 1, f"Gamma of {k} wrote how {passage} but nobody knew."), (10 * k + 2, f"{passage} yet none the wiser.")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["text"] for r in substring_dedup.dedup_substrings(df, edges=True).collect()}
    for k in (0, 1):
        assert got[10 * k] == dict(rows)[10 * k] and got[10 * k + 1] == f"Gamma of {k} wrote how but nobody knew." and got[10 * k + 2] == "yet none the wiser."
    plain = {r["doc_id"]: r["text"] for r in substring_dedup.dedup_substrings(df).collect()}
    assert "word0 " in plain[1] and "word59" in plain[1] and plain[11] == dict(rows)[11]


@pytest.mark.parametrize("least,run", [(2, 8), (4, 12)])
def test_edges_against_brute_force(spark, empty, least, run):
    rng = np.random.default_rng(8)
    make = lambda n: " ".join(f"{'aBcdeF'[w]}{'. ' if p < 0.15 else ''}" for w, p in zip(rng.integers(0, 6, n), rng.random(n)))
    passages = [make(n) for n in (10, 20, 30, 40)]
    texts = [" ".join(x for _ in range(rng.integers(1, 4)) for x in (make(rng.integers(0, 30)), passages[rng.integers(0, 4)])) for _ in range(60)] + ["a b. a b. " * 20, "", None, make(5)]
    found = re.compile(substring_dedup.UNITS["sentence"]).finditer
    first, spans = {}, {}
    for k, text in enumerate(texts):
        parts = [(m.start(), m.end(), m[0].lower().split()) for m in found(text or "")]
        total = sum(len(p[2]) for p in parts)
        bounds = [(u[0], u[1]) for u in substring_dedup.joined(parts, least)] if total >= run else [(parts[0][0], parts[-1][1])] if total else []
        cut = [[(m[0].lower(), a + m.start(), a + m.end()) for m in re.finditer(r"\S+", text[a:b])] for a, b in bounds]
        runs = []
        for i, unit in enumerate(cut):
            content = (total < run, *(w[0] for w in unit))
            if content not in first:
                first[content] = (cut, i)
            elif runs and runs[-1][-1][0] == i - 1:
                runs[-1].append((i, *first[content]))
            else:
                runs.append([(i, *first[content])])
        marked = [False] * len(text or "")
        for chain in runs:
            i, of, at = chain[0]
            pairs = zip(cut[i - 1][::-1] if i else [], of[at - 1][::-1] if at else [])
            left = [x for x, _ in itertools.takewhile(lambda p: p[0][0] == p[1][0], pairs)]
            j, of, at = chain[-1]
            right = [x for x, _ in itertools.takewhile(lambda p: p[0][0] == p[1][0], zip(cut[j + 1] if j + 1 < len(cut) else [], of[at + 1] if at + 1 < len(of) else []))]
            if total < run or len(left) + len(right) + sum(len(cut[u]) for u, _, _ in chain) >= run:
                a, b = (left[-1] if left else cut[i][0])[1], (right[-1] if right else cut[j][-1])[2]
                marked[a:b] = [True] * (b - a)
        spans[k] = [(m.start(), m.end()) for m in re.finditer("1+", "".join("01"[x] for x in marked))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: [(s["start"], s["stop"]) for s in r["removed_spans"]] for r in substring_dedup.dedup_substrings(df, "sentence", least, run, edges=True).collect()}
    assert got == spans and sum(map(len, spans.values())) > 40
    assert substring_dedup.dedup_substrings(empty, edges=True).count() == 0


# --- SimHash -------------------------------------------------------------------------------------------------------
def test_fingerprint_by_counting():
    for text in ("", "One", "a b c d e", LONG[:3000], "Ä B ä b C"):
        ws = words_of(re.sub("[A-Z]", lambda m: m[0].lower(), text))
        shingles = [" ".join(ws[i : i + 3]) for i in range(len(ws) - 2)] or ([" ".join(ws)] if ws else [])
        hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))
        assert simhash_dedup.fingerprint(text, 3) % (1 << 64) == want


def find_components(values, linked):
    root = {v: v for v in values}

    def top(v):
        while root[v] != v:
            v = root[v]
        return v

    for a in values:
        for b in values:
            if a < b and linked(a, b):
                x, y = top(a), top(b)
                root[max(x, y)] = min(x, y)
    return {v: top(v) for v in values}


@pytest.mark.parametrize("bucket", [1, 16])
def test_links_keep_components(spark, bucket):
    """Near fingerprints in one hot group, and far ones; with small buckets all goes by stars."""
    rng, values = random.Random(3), set()
    for _ in range(12):
        base = rng.getrandbits(64)
        for _ in range(rng.randint(1, 25)):
            v = base
            for _ in range(rng.randint(0, 3)):
                v ^= 1 << rng.randrange(64)
            values.add(v - (1 << 64) if v >> 63 else v)
    fps = spark.createDataFrame([(v,) for v in values], "fp long")
    got = {r["node"]: r["root"] for r in components(simhash_dedup.links(fps, bucket=bucket)).collect()}
    want = find_components(sorted(values), lambda a, b: bin((a ^ b) % (1 << 64)).count("1") <= 2)
    assert all(got.get(v, v) == want[v] for v in values)


def test_long_chain_is_one_component(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(200)] + [(500, 500), (None, 3)], "a long, b long")
    got = {r["node"]: r["root"] for r in components(edges).collect()}
    assert len(got) == 201 and set(got.values()) == {0}


def test_simhash_components(docs, empty):
    rows = simhash_dedup.simhash_components(docs).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter(r[0] for r in odd_rows())
    ids = {r["doc_id"]: r["component_id"] for r in rows}
    assert ids[2] == 1 and ids[4] == 3 and ids[5] == 3
    assert simhash_dedup.simhash_components(empty).count() == 0
    kept = simhash_dedup.one_of_each(docs)
    assert kept.columns == docs.columns and kept.where("doc_id IN (2, 4, 5)").isEmpty() and kept.where("doc_id = 1").count() == 1


# --- personal data -------------------------------------------------------------------------------------------------
def plain_spans(text):
    """The fixed patterns as they are written, checks after matching."""
    out = {
        "email": [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)],
        "ip": [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))],
        "card": [],
        "phone": [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= sum(c in "0123456789" for c in m[0]) <= 15],
    }
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        ds = [int(c) for c in m[0] if c in "0123456789"]
        total = sum(sum(divmod(2 * d, 10)) if k % 2 else d for k, d in enumerate(reversed(ds)))
        if 13 <= len(ds) <= 19 and total % 10 == 0:
            out["card"].append(m.span())
    return out


@settings(max_examples=500, deadline=None)
@given(st.text(alphabet="ab1.@+- ()%9_é\n٣", max_size=60))
def test_base_spans(text):
    assert pii.base_spans(text) == plain_spans(text)


def test_long_hostile_texts_are_linear():
    for text in ("1" * 200_000, "a" * 300_000 + "@", "1." * 100_000, "@" * 100_000, "+1" * 50_000):
        spans = pii.base_spans(text)
        assert pii.mentions(text, spans) is not None


def test_contexts_find_unseen_numbers(spark):
    rng = random.Random(1)

    def card(valid):
        while True:
            digits = "".join(rng.choice("0123456789") for _ in range(16))
            if bool(plain_spans(digits)["card"]) == valid:
                return digits

    rows = [(k, f"please note my card number {card(True)} thanks a lot {k}") for k in range(30)]
    rows += [(100, f"please note my card number {card(False)} thanks a lot"), (101, f"order {card(False)} shipped"), (102, None), (None, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("found", F.lit(1))
    out = {r["doc_id"]: r for r in pii.digests(df).collect()}
    assert len(out) == 34 and out[100]["n_card"] == 0 and out[100]["spans"].startswith("card:27:43") and out[101]["spans"] == "" and out[0]["spans"] == "card:27:43"
    assert out[0]["base_sha256"] == hashlib.sha256(b"card:27:43").hexdigest()
    masked = {r["doc_id"]: r["text"] for r in pii.redacted(df).collect()}
    assert "[CARD]" in masked[100] and masked[102] is None and masked[101] == rows[31][1]


def test_pii_odd_rows(docs, empty):
    rows = pii.digests(docs).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter(r[0] for r in odd_rows())
    eight = next(r for r in rows if r["doc_id"] == 8)
    assert (eight["n_email"], eight["n_ip"], eight["n_card"], eight["n_phone"]) == (1, 1, 1, 1)
    assert pii.digests(empty).count() == 0 and pii.redacted(docs).columns == docs.columns


# --- tokens --------------------------------------------------------------------------------------------------------
def reference(name):
    from batchaqp import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path(name))


def odd_texts():
    rng = random.Random(2)
    texts = [r[1] or "" for r in odd_rows()] + ["a  b \n\n c\t", "don't WE'LL o'clock", "ΑΣ ΣΑΣ İstanbul", "é é\x1cx\x85y　z", "!!!!!!!!!!!!!", "aaaaaaaaaaaaaaaaaaaa"]
    texts += ["".join(rng.choice("abcdefhilnorst'.,!  ") for _ in range(rng.randint(1, 60))) for _ in range(2000)]
    return texts + ["".join(chr(rng.choice([rng.randint(32, 500), rng.randint(0x300, 0x3000), rng.randint(9, 40)])) for _ in range(20)) for _ in range(500)]


def test_automaton_encodes_as_the_library():
    tokenizer, encoder = reference("word_bpe_49k.json"), bpe.encoder(bpe.default_vocabulary())
    for text in odd_texts():
        ids, decoded = encoder.encode(text)
        want = tokenizer.encode(text, add_special_tokens=False).ids
        assert array("I", ids).tolist() == want and decoded.decode() == tokenizer.decode(want, skip_special_tokens=False)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(st.sampled_from("ab"), st.sampled_from("ab")), min_size=1, max_size=1), st.data())
def test_small_automata_against_merging(first, data):
    """Random merge lists over two symbols, against applying merges by rank."""
    vocabulary, merges = {"a": 0, "b": 1}, []
    for _ in range(data.draw(st.integers(1, 8))):
        known = sorted(vocabulary)
        pair = (data.draw(st.sampled_from(known)), data.draw(st.sampled_from(known)))
        if "".join(pair) not in vocabulary:
            vocabulary["".join(pair)] = len(vocabulary)
            merges.append(pair)
    machine = bpe.Automaton(vocabulary, merges)
    for word in ("a", "ab", "abba", "aabbaabb", "babababab", "aaaaaaa", "abaabaaab"):
        parts = list(word)
        for left, right in merges:
            k = 0
            while k < len(parts) - 1:
                if (parts[k], parts[k + 1]) == (left, right):
                    parts[k : k + 2] = [left + right]
                k += 1
        assert [machine.label[i] for i in machine.encode(word)] == parts


def test_bpe_rows(docs, empty):
    rows = bpe.encoded(docs).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter(r[0] for r in odd_rows())
    for r in rows:
        assert r["ids_sha256"] == hashlib.sha256(array("I", r["ids"]).tobytes()).hexdigest() and len(r["ids"]) == r["n_tokens"]
    assert bpe.encoded(empty).count() == 0


def test_packing(docs, empty):
    tokenizer = reference("byte_bpe_50k.json")
    encode = packing.encoder(packing.default_vocabulary())
    for text in odd_texts():
        assert array("I", encode(text)).tolist() == tokenizer.encode(text, add_special_tokens=False).ids
    rows = packing.pack_documents(docs).collect()
    want = Counter()
    for doc_id, text, *_ in odd_rows():
        ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 0]
        first = len(ids) % 2048 or 2048
        for k, stop in enumerate(range(first, len(ids) + 1, 2048)):
            start = stop - 2048 if k else 0
            want[(doc_id, k, start, stop - start, zlib.crc32(array("I", ids[start:stop]).tobytes()))] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
    check_places(rows)
    assert packing.pack_documents(empty).count() == 0


def check_places(rows):
    by_sequence = defaultdict(list)
    for r in rows:
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    return len(by_sequence)


def test_packing_is_near_the_bound(spark):
    rng = np.random.default_rng(0)
    lengths = rng.integers(1, 2048, 20_000)
    cut = spark.createDataFrame([(int(k), int(n)) for k, n in enumerate(lengths)], "doc_id long, length long")
    used = check_places(packing.packed(cut, shard_rows=5_000).collect())
    assert used <= 1.01 * math.ceil(lengths.sum() / 2048)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.integers(1, 12), max_size=60), st.sampled_from(["needed", "weighed"]))
def test_each_piece_makes_the_sum_smallest(lengths, opening):
    """Against sums of squares written out in full; of equal sums the smallest gap, an open sequence before a new one."""
    left, sequence, offset = [], *packing.sum_of_squares(np.array(lengths, dtype=np.int64), 12, opening)
    for size, chosen, at in zip(lengths, sequence, offset):
        def total(gaps):
            return sum(n * n for gap, n in Counter(gaps).items() if gap)

        options = [(total([*left[:k], gap - size, *left[k + 1 :]]), gap) for k, gap in enumerate(left) if gap >= size]
        fresh = total([*left, 12 - size])
        if options and (opening == "needed" or min(options)[0] <= fresh):
            assert chosen < len(left) and left[chosen] == min(options)[1] and at == 12 - left[chosen]
            left[chosen] -= size
        else:
            assert chosen == len(left) and at == 0
            left.append(12 - size)


# --- language model ------------------------------------------------------------------------------------------------
def test_scores_against_a_trie(docs, empty, spark):
    order, rows = 3, [r for r in odd_rows() if r[0] != 6]
    held = lambda r: zlib.crc32(("" if r[0] is None else str(r[0])).encode()) % 10 == 0
    low = lambda t: (t or "").encode().lower()
    trie, counts = [defaultdict(Counter) for _ in range(order + 1)], Counter()
    for r in rows:
        if not held(r):
            counts.update(low(r[1]).split())
            counts[None] += 1
            data = b"\xff" * order + low(r[1]) + b"\xff"
            for i in range(order, len(data)):
                for j in range(order + 1):
                    trie[j][data[i - j : i]][data[i]] += 1

    def p(context, x):
        out, gone = 1.0, set()
        for j in range(order, -1, -1):
            seen = trie[j].get(context[len(context) - j :])
            if seen:
                left = {y: n for y, n in seen.items() if y not in gone}
                total = sum(left.values()) + len(left)
                if x in left:
                    return out * left[x] / total
                out *= len(left) / total if total else 1.0
                gone |= set(seen)
        return out / (256 - len(gone))

    assert math.isclose(sum(p(b"the", x) for x in range(256)), 1)
    n, v = sum(counts.values()), len(counts)
    df = docs.where("doc_id IS NULL OR doc_id <> 6")
    got = sorted(((r["doc_id"] or -1, r["n_tokens"], round(r["base_score"], 6), round(r["score"], 6), r["n_known"], r["held_out"], r["train_tokens"]) for r in ppm.scored(df, order, chunk_bytes=4000).collect()))
    want = []
    for r in rows:
        ws, data = [*low(r[1]).split(), None], b"\xff" * order + low(r[1]) + b"\xff"
        base = sum(math.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws)
        score = sum(math.log10(p(data[i - order : i], data[i])) for i in range(order, len(data)))
        want.append((r[0] or -1, len(ws), round(base, 6), round(score, 6), sum(counts[w] > 0 for w in ws), held(r), n))
    assert got == sorted(want)
    assert ppm.scored(empty).count() == 0


def test_scores_without_training_documents(spark):
    """All held out: no count is above zero, every byte is as likely as any other."""
    ids = [k for k in range(60) if zlib.crc32(str(k).encode()) % 10 == 0]
    df = spark.createDataFrame([(k, "A word, or two") for k in ids] + [(ids[0], None)], "doc_id long, text string")
    rows = ppm.scored(df).collect()
    assert len(rows) == len(ids) + 1
    for r in rows:
        assert r["held_out"] and r["n_known"] == 0 and r["train_tokens"] == 0
        length = (14 if r["n_tokens"] == 5 else 0) + 1
        assert math.isclose(r["score"], -length * math.log10(256), rel_tol=1e-9) and math.isclose(r["base_score"], 0, abs_tol=1e-9)


def test_words_and_grams_are_looked_up_in_bulk(spark):
    """Arrow's words are those of bytes.split, each distinct one is looked up once; grams that are told already aren't asked for."""
    import pyarrow as pa

    texts = ["", "  a  B\t\n\x0b\x0cc\r ", " x  y\x1cz \x85", "\u00c0\u00c9 Ab b B a\u00a0", " ", LONG[:4000]]
    words = sorted({w for t in texts for w in t.encode().lower().split()})
    counts = np.arange(len(words)) % 3
    got = ppm.word_sums(pa.array([texts[3], *texts]).slice(1), pa.array(words, pa.binary()), ppm.word_logs(counts))
    of = dict(zip(words, counts.tolist()))
    for text, n, known, base in zip(texts, *got, strict=True):
        tokens = text.encode().lower().split()
        assert n == len(tokens) and known == sum(of[w] > 0 for w in tokens) and base == math.fsum(math.log10(of[w] + 0.1) for w in tokens)
    rng = np.random.default_rng(6)
    keys = np.unique(rng.integers(0, 1 << 48, 5000))
    table, asked = ppm._Table(keys[::2], np.zeros(len(keys[::2]))), rng.permutation(keys)
    assert np.array_equal(table.missing(asked), asked[~np.isin(asked, keys[::2])]) and len(table.missing(keys[::2])) == 0
    assert np.array_equal(ppm._Table(keys[:0], np.zeros(0)).missing(keys), keys)
    df = spark.createDataFrame([(t, k % 2 == 1) for k, t in enumerate(texts)], "text string, held boolean")
    want = Counter(w for k, t in enumerate(texts) if k % 2 == 0 for w in t.encode().lower().split())
    assert {bytes(r["key"]): r["c"] for r in ppm.word_counts(df).collect()} == want


def test_scoring_works_in_slices_of_bounded_memory():
    """Lookups and words take a few times less than their input beside it; what is freed goes back to the system."""
    import os
    import tracemalloc

    import pyarrow as pa

    rng = np.random.default_rng(7)
    keys = np.unique(rng.integers(0, 1 << 48, 60_000))
    values = rng.random(len(keys))
    table, chosen = ppm._Table(keys, values), rng.integers(0, len(keys), 1 << 21)
    tracemalloc.start()
    got = table.get(keys[chosen])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.array_equal(got, values[chosen]) and peak < 3 * got.nbytes  # asked keys, answers, and a slice

    words = [f"w{k}" for k in range(50_000)]
    texts = pa.array([" ".join(words[a : a + 500]) for a in rng.integers(0, 49_500, 8_000).tolist()])
    pool, before = pa.proxy_memory_pool(pa.default_memory_pool()), pa.default_memory_pool()
    pa.set_memory_pool(pool)
    try:
        n, known, _ = ppm.word_sums(texts, pa.array(words, pa.binary()), ppm.word_logs(np.ones(len(words), int)))
    finally:
        pa.set_memory_pool(before)
    assert set(n) == set(known) == {500} and pool.max_memory() < texts.nbytes
    held = lambda: int(open("/proc/self/statm").read().split()[1]) * os.sysconf("SC_PAGESIZE")  # noqa: E731, SIM115
    blocks = [np.ones(8_000) for _ in range(4_000)]  # 64 kB each, 256 MB
    blocks = blocks[::16]  # those that stay lie between those that are free
    full = held()
    assert ppm.lean(lambda: len(blocks)) == 250 and held() < full - 100e6


# --- neighbours ----------------------------------------------------------------------------------------------------
def test_neighbours(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(900, 16)) + rng.integers(0, 5, (900, 1))
    x[300:420] = x[0]  # a group of copies
    rows = [(k, v.tolist()) for k, v in enumerate(x)]
    rows += [(1000, None), (1100, [0.0] * 16), (1200, [float("nan")] * 16), (1300, [1.0, None] + [0.0] * 14), (None, x[5].tolist()), (1400, [1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("rank", F.lit(0))
    got = nn_descent.search(df, F.col("vec_id") % 100 == 0, leaf=64).collect()
    by_query = defaultdict(list)
    for r in got:
        by_query[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    assert set(by_query) == set(range(0, 900, 100))
    hits = 0
    for query, found in by_query.items():
        d = np.sqrt(((x - x[query]) ** 2).sum(1))
        want = [k for k in np.lexsort((np.arange(900), d)) if k != query][:10]
        found.sort()
        assert [r for r, _, _ in found] == list(range(1, 11)) and [s for _, _, s in found] == sorted(s for _, _, s in found)
        assert all(math.isclose(d[v], s, abs_tol=1e-12) for _, v, s in found)
        hits += len(set(want) & {v for _, v, _ in found})
    assert hits >= 0.9 * 10 * len(by_query)
    assert [v for _, v, _ in sorted(by_query[300])] == [0, *range(301, 310)] or [v for _, v, _ in sorted(by_query[300])] == [0, 301, 302, 303, 304, 305, 306, 307, 308, 309]


def test_few_and_no_vectors(spark):
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0]), (100, [1.0, 0.0])], "vec_id long, embedding array<float>")
    got = sorted((r["query_id"], r["rank"], r["vec_id"]) for r in nn_descent.search(few, F.col("vec_id") % 100 == 0).collect())
    assert got == [(0, 1, 100), (0, 2, 1), (100, 1, 0), (100, 2, 1)]
    assert nn_descent.search(few.where("vec_id < 0"), F.col("vec_id") % 100 == 0).count() == 0


def test_repeated_ids_take_one_place(spark):
    rows = [(0, [1.0, 0.0])] * 13 + [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 1.0])]
    got = sorted((r["query_id"], r["rank"], r["vec_id"]) for r in nn_descent.search(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") == 0).collect())
    assert got == [(0, 1, 1), (0, 2, 2), (0, 3, 3)]


def test_every_shard_is_searched(spark):
    """Vectors are dealt to tasks of a bounded size, move twice and no more, and a query finds its neighbours in all of them."""
    x = np.random.default_rng(4).normal(size=(1200, 16))
    df = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)] + [(k, x[0].tolist()) for k in range(1200, 1230)], "vec_id long, embedding array<float>")
    found = nn_descent.search(df, F.col("vec_id") % 100 == 0, shard=200, leaf=64)
    plan = found._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[-1]
    vectors_sent = [line for line in plan.split("\n") if "Exchange" in line]
    assert 0 < len(vectors_sent) <= 4  # by hash, distinct queries, to shards, the nearest of all shards
    got, x32 = defaultdict(list), np.array(x, np.float32).astype(float)
    for r in found.collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    assert set(got) == set(range(0, 1230, 100)) and [v for _, v, _ in sorted(got[0])] == list(range(1200, 1210)) and [v for _, v, _ in sorted(got[1200])] == [0, *range(1201, 1210)]
    hits = 0
    for query in range(100, 1200, 100):
        d = np.sqrt(((x32 - x32[query]) ** 2).sum(1))
        d = np.r_[d, [d[0]] * 30]
        want = [k for k in np.lexsort((np.arange(1230), d)) if k != query][:10]
        assert all(math.isclose(d[v], s, abs_tol=1e-12) for _, v, s in got[query])
        hits += len(set(want) & {v for _, v, _ in got[query]})
    assert hits >= 0.9 * 110


def test_recall_on_the_given_vectors(spark):
    from batchaqp.llm.queries import op6_nn_descent
    from batchaqp.llm.recall import recall

    d = "/root/testdata/sf0.01"
    vectors = spark.read.parquet(f"{d}/embeddings.parquet")
    assert recall(vectors, op6_nn_descent(spark, d)) >= 0.9


# --- quality classifier --------------------------------------------------------------------------------------------
@pytest.mark.parametrize("good_share", [0.6, 0.85])
def test_labellers_accuracies_are_found(good_share):
    """Votes drawn with accuracies that are far from the priors: two kinds of junk, each seen by some labellers, some careless ones."""
    rng, n, m = np.random.default_rng(0), 40_000, quality_classifier.LABELLERS
    kind = rng.choice(3, n, p=[good_share, (1 - good_share) / 2, (1 - good_share) / 2])
    bad_votes = np.array([[0.1, 0.02, 0.15, 0.01, 0.05, 0.02, 0.1, 0.03, 0.02], [0.8, 0.7, 0.15, 0.9, 0.05, 0.02, 0.6, 0.03, 0.02], [0.1, 0.02, 0.7, 0.01, 0.85, 0.6, 0.1, 0.9, 0.75]])
    cast = np.where(rng.random((n, m)) < bad_votes[kind], quality_classifier.BAD, quality_classifier.GOOD)
    cast[rng.random((n, m)) < 0.1] = quality_classifier.ABSTAIN
    codes = (cast * 3 ** np.arange(m)[::-1]).sum(1)
    found, counts = np.unique(codes, return_counts=True)
    model = quality_classifier.expectation_maximisation(found, counts.astype(float))
    assert abs(model["share"] - good_share) < 0.02 and np.abs(model["on_good"] - (1 - bad_votes[0])).max() < 0.02
    assert np.abs(model["on_bad"] - bad_votes[1:].mean(axis=0)).max() < 0.05
    label = dict(zip(found, model["posterior"] > 0.5))
    likely = np.log([good_share, (1 - good_share) / 2, (1 - good_share) / 2]) + (cast == 1) @ np.log(1 - bad_votes).T + (cast == 0) @ np.log(bad_votes).T
    best = np.mean((np.exp(likely[:, 0]) > np.exp(likely[:, 1:]).sum(axis=1)) == (kind == 0))  # what the true accuracies would give
    assert np.mean([label[c] == (k == 0) for c, k in zip(codes, kind)]) > best - 0.005


def test_one_class_of_labels(spark):
    """All documents alike: there is nothing to fit, the posterior is the score."""
    rows = [(k, f"The house of the man and the dog is in the town number {k} for all of us to see.") for k in range(8)]
    out = quality_classifier.scored(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(out) == 8 and all(r["kept"] and r["score"] == r["weak_label"] for r in out)


def test_classifier_on_labelled_documents(spark):
    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    rows = quality_classifier.scored(docs).join(labels, "doc_id").groupBy("quality", "kept").count().collect()
    n = {(r["quality"], r["kept"]): r["count"] for r in rows}
    assert n.get((1, False), 0) <= 0.01 * n[(1, True)] and n[(0, False)] >= 0.8 * (n[(0, False)] + n.get((0, True), 0))


def test_classifier_odd_rows(docs, empty):
    rows = quality_classifier.scored(docs).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter(r[0] for r in odd_rows()) and all(0 <= r["score"] <= 1 for r in rows)
    assert quality_classifier.good_documents(docs).columns == docs.columns and quality_classifier.scored(empty).count() == 0


def test_compacted_state(spark):
    from batchaqp.llm.common import compacted

    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = spark.range(100).selectExpr("id % 40 AS a", "id AS b").repartition(tasks, "a")
    for size, most in ((1000, 1), (50, 2), (1, tasks)):
        got = compacted(rows, size)
        assert got.rdd.getNumPartitions() <= most
        assert sorted(map(tuple, got.collect())) == sorted((i % 40, i) for i in range(100))
    assert compacted(rows.where("a < 0")).collect() == []
    assert components(spark.createDataFrame([], "a binary, b binary")).count() == 0
