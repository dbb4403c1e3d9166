"""The pipeline's stages: what each keeps and returns, and the whole against its parts."""

import random

import pytest
from pyspark.sql import functions as F

from batchaqp.llm import near_dedup, simhash_dedup

from .test_llm import SCHEMA, check_places, odd_rows


@pytest.fixture(scope="module")
def stages():
    return dict(pytest.importorskip("corpus_pipeline").STAGES)


def test_stages_keep_columns(spark, stages):
    docs = spark.createDataFrame(odd_rows(), SCHEMA)
    for name, stage in list(stages.items())[:-1]:
        out = stage(spark, docs, "")
        assert out.columns == docs.columns and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema], name
        docs = spark.createDataFrame(out.collect(), SCHEMA)
    rows = stages["best_fit_packing"](spark, docs, "").collect()
    check_places(rows)
    assert {r["doc_id"] for r in rows} == {r["doc_id"] for r in docs.collect()}


def test_stages_take_empty_tables(spark, stages):
    docs = spark.createDataFrame([], SCHEMA)
    assert all(stage(spark, docs, "").count() == 0 for stage in stages.values())


def test_clean_documents_pass(spark, stages):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    good = labels.where("quality = 1")
    kept = stages["quality_classifier"](spark, docs, "").join(good, "doc_id").count()
    assert kept >= 0.99 * good.count()


def test_decisions_take_effect(spark, stages):
    text = "The garden was quiet and the light of the evening fell on the wall.\nA man came in at the gate and sat down on the bench for a while.\nMail me at a.b@mail.example.com when you are in the town."
    docs = spark.createDataFrame([(1, text, "en", "s", 1), (2, text, "en", "s", 1), (3, "New lines are here of the sort that one likes.\n" + text, "en", "s", 1)], SCHEMA)
    lines = {r["doc_id"]: r for r in stages["line_dedup"](spark, docs, "").collect()}
    assert lines[1]["text"] == text and lines[2]["text"] == "" and lines[3]["text"].startswith("New") and "garden" not in lines[3]["text"] and lines[2]["n_chars"] == 0
    near = stages["simhash_near_dedup"](spark, docs, "")
    assert {r["doc_id"] for r in near.collect()} >= {1} and near.where("doc_id = 2").isEmpty()
    masked = {r["doc_id"]: r for r in stages["pii"](spark, docs, "").collect()}
    assert "[EMAIL]" in masked[1]["text"] and "a.b@" not in masked[1]["text"] and masked[1]["n_chars"] == len(masked[1]["text"])


def shingles_of(text):
    words = text.lower().split()
    return {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))}


def alike(a, b):
    a, b = shingles_of(a), shingles_of(b)
    return len(a & b) / len(a | b) >= 0.8


def test_edited_copies_go(spark, stages):
    rng = random.Random(3)
    rows, gone = [], set()
    for k in range(40):
        words = [f"w{rng.randrange(4000)}" for _ in range(rng.choice([80, 200, 600, 2000]))]
        rows.append((1000 + k, " ".join(words), "en", "s", 1))
        for at in rng.sample(range(5, len(words) - 5), max(1, len(words) // 80)):
            words[at] = "edited"
        rows.append((2000 + k, " ".join(words), "en", "s", 1))
        assert alike(rows[-2][1], rows[-1][1])
        gone.add(2000 + k)
        rows.append((3000 + k, " ".join(words[: len(words) // 2] + [f"x{rng.randrange(4000)}" for _ in range(len(words) // 2)]), "en", "s", 1))
        assert not alike(rows[-3][1], rows[-1][1])
    kept = [r["doc_id"] for r in stages["simhash_near_dedup"](spark, spark.createDataFrame(rows, SCHEMA), "").collect()]
    assert sorted(kept) == [r[0] for r in sorted(rows) if r[0] not in gone]


def test_fingerprints_find_near_copies_without_bands(spark):
    rng = random.Random(6)
    rows, want = [], set()
    for k in range(12):
        words = [f"w{rng.randrange(4000)}" for _ in range(3000)]
        pair = [" ".join(words), " ".join([*words[:1500], "edited", *words[1501:]])]
        rows += [(2 * k, pair[0], "en", "s", 1), (2 * k + 1, pair[1], "en", "s", 1)]
        one, other = (near_dedup.fingerprint(near_dedup.shingles(text)) for text in pair)
        if ((one ^ other) & (1 << 64) - 1).bit_count() <= 2:
            want.add((2 * k, 2 * k + 1))
    docs = spark.createDataFrame(rows, SCHEMA)
    found = near_dedup.signatures(docs).withColumn("bands", F.array(F.xxhash64("node")))  # no band in common
    classes = found.select("node", "size", "fp", "bands", F.struct("doc_id", "text_key").alias("one"))
    ids = {bytes(r["node"]): r["doc_id"] for r in found.collect()}
    got = {tuple(sorted((ids[bytes(r["a"])], ids[bytes(r["b"])]))) for r in near_dedup.links(docs, classes).collect()}
    assert len(want) > 3 and got == want


def test_large_near_copy_group_leaves_one(spark, stages):
    rng = random.Random(4)
    words = [f"w{k}" for k in range(300)]
    rows = [(k, " ".join(["edited" if j == at else w for j, w in enumerate(words)]), "en", "s", 1) for k, at in enumerate(rng.sample(range(300), 120))]
    assert [r["doc_id"] for r in stages["simhash_near_dedup"](spark, spark.createDataFrame(rows, SCHEMA), "").collect()] == [0]


def test_long_lines_go_between_different_neighbours(spark, stages):
    passage = " ".join(f"passage{k}" for k in range(50))
    rows = [
        (1, f"first above\n{passage}\nfirst below\nYes.", "en", "s", 1),
        (2, f"second above\n {passage}\nsecond below\nYes.\nsecond end", "en", "s", 1),
        (3, passage, "en", "s", 1),
        (4, "one short line", "en", "s", 1),
        (5, "\none short line ", "en", "s", 1),
        (6, "other words\none short line\nmore words", "en", "s", 1),
    ]
    texts = {r["doc_id"]: r["text"] for r in stages["line_dedup"](spark, spark.createDataFrame(rows, SCHEMA), "").collect()}
    assert texts == {1: rows[0][1], 2: "second above\nsecond below\nYes.\nsecond end", 3: "", 4: "one short line", 5: "", 6: rows[5][1]}


def test_null_and_repeated_ids_lose_no_group(spark, stages):
    rng = random.Random(5)
    texts = [" ".join(f"w{rng.randrange(4000)}" for _ in range(100)) for _ in range(6)]
    # texts 0 and 1 share id 7, 2 and 3 have none, 4 stands under 9 only as a copy of 3's row, 5 under 7 as a copy of id 1
    rows = [(7, texts[0], "en", "a", 1), (7, texts[1], "en", "a", 1), (None, texts[2], "en", "b", 2), (None, texts[3], "en", "b", 2)]
    rows += [(7, texts[5], "en", "c", 3), (1, texts[5], "en", "c", 3), (None, texts[4], "en", "d", 4), (9, texts[4], "en", "d", 4), (9, texts[4], "en", "e", 5)]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    want = sorted([(7, texts[0]), (7, texts[1]), (0, texts[2]), (0, texts[3]), (1, texts[5]), (9, texts[4])])
    for dedup in (simhash_dedup.one_of_each, lambda d: stages["simhash_near_dedup"](spark, d, "")):
        found = {tuple(sorted((r["doc_id"] or 0, r["text"]) for r in dedup(docs.repartition(k)).collect())) for k in (1, 3)}
        assert found == {tuple(want)}
