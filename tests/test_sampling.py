import itertools
import math
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from batchaqp.primitives.rank import ranked
from batchaqp.sampling import batches, poisson, stratified
from batchaqp.sampling import without_replacement as wor
from batchaqp.workloads import QUERIES


@st.composite
def draws(draw):
    n = draw(st.integers(1, 30))
    s = draw(st.integers(1, n))
    return n, s, [draw(st.integers(1, n - s + i)) for i in range(1, s + 1)]


@settings(max_examples=300, deadline=None)
@given(draws())
def test_graph_equals_sequential_draws(case):
    n, s, a = case
    b = np.arange(n - s + 1, n + 1)
    got = wor.solve(np.array(a), b, wor.jump_count(n, s, mode="exact"))
    assert set(got.tolist()) == wor.sequential(n, s, a) and len(set(got.tolist())) == s


@pytest.mark.parametrize("n,s,times", [(4, 2, 2), (5, 3, 6), (6, 4, 24)])
def test_every_subset_is_as_likely(n, s, times):
    choices = itertools.product(*(range(1, n - s + i + 1) for i in range(1, s + 1)))
    b = np.arange(n - s + 1, n + 1)
    found = Counter(frozenset(wor.solve(np.array(a), b, 3).tolist()) for a in choices)
    assert len(found) == math.comb(n, s) and set(found.values()) == {times}


def test_stratified_enumeration_is_uniform():
    """Sizes 1, 6, 6 with quotas 1, 2, 2: 900 draw vectors, 225 samples, 4 times each."""
    found = Counter()
    for x in itertools.product(range(2, 7), range(2, 8), range(8, 13), range(8, 14)):
        two = wor.solve(np.array(x[:2]), np.array([6, 7]), 2)
        three = wor.solve(np.array(x[2:]), np.array([12, 13]), 2)
        found[frozenset((1, *two.tolist(), *three.tolist()))] += 1
    assert len(found) == 225 and set(found.values()) == {4}


@pytest.mark.parametrize("n,rounds", [(1_000, 7), (60_000, 7), (6_000_000, 7), (10**12, 8)])
def test_jump_count(n, rounds):
    assert wor.jump_count(n, n, 40) == rounds


def _table(spark, n):
    return spark.range(1, n + 1).withColumnRenamed("id", "eid").withColumn("g", F.col("eid") % 5)


def test_variants_agree_and_ids_differ(spark):
    a = wor.indices(spark, 500, 50, 3, variant="joins").collect()
    b = wor.indices(spark, 500, 50, 3).collect()
    assert {tuple(r) for r in a} == {tuple(r) for r in b} and len(b) == 500
    by_sid = Counter(r["sid"] for r in {(r["sid"], r["eid"]): r for r in b}.values())
    assert set(by_sid.values()) == {50} and all(1 <= r["eid"] <= 500 for r in b)


@pytest.mark.parametrize("n,s", [(1, 1), (7, 7), (10, 3)])
def test_edge_sizes(spark, n, s):
    rows = wor.batch(_table(spark, n), s, 1).collect()
    assert len(rows) == n // s * s
    shuffled = batches.shuffle_batch(_table(spark, n), s, 1).collect()
    assert len({r["eid"] for r in shuffled}) == n // s * s


def test_too_large_a_sample(spark):
    with pytest.raises(ValueError):
        wor.batch(_table(spark, 4), 5, 1)


def test_shuffle_is_the_local_permutation(spark):
    rows = batches.shuffle_batch(_table(spark, 40), 8, 9).orderBy("sid", "pos").collect()
    assert [r["eid"] for r in rows] == batches.permutation(40, 9)


def test_repartitioning_changes_nothing(spark):
    a = batches.replacement_batch(_table(spark, 100), 10, 5)
    b = batches.replacement_batch(_table(spark, 100).repartition(7), 10, 5)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_strata_keep_their_quota(spark):
    rows, alloc = stratified.batch(_table(spark, 103), ["g"], ["eid"], 23, 4, samples=6)
    want = {r["j"]: r["k"] for r in alloc.collect()}
    got = Counter((r["sid"], r["j"]) for r in rows.collect())
    assert {k for (_, j), k in got.items() if k != want[j]} == set() and len(got) == 30
    other, _ = stratified.batch(_table(spark, 103), ["g"], ["eid"], 23, 4, samples=6, variant="joins")
    assert {(r["sid"], r["eid"]) for r in rows.collect()} == {(r["sid"], r["eid"]) for r in other.collect()}


def _sizes(spark, d):
    return spark.createDataFrame([(j, x) for j, x in enumerate(d, 1)], "j long, d long")


@pytest.mark.parametrize("d,s,k,quotas", [((1, 6, 6), 5, 2, [1, 2, 2]), ((2, 3), 9, 3, [2, 3]), ((5, 5, 5), 7, 2, [2, 2, 2])])
def test_threshold_examples(spark, d, s, k, quotas):
    sizes = _sizes(spark, d)
    assert stratified.threshold_value(sizes, s) == k
    assert [r["k"] for r in stratified.allocate(sizes, s).orderBy("j").collect()] == quotas


def test_threshold_needs_a_place_for_each_stratum(spark):
    with pytest.raises(ValueError):
        stratified.threshold_value(_sizes(spark, (4, 4, 4)), 2)


def test_proportional_sums_to_s(spark):
    rows = stratified.allocate(_sizes(spark, (1, 1, 90, 8)), 20, "proportional").collect()
    assert sum(r["k"] for r in rows) == 20 and all(1 <= r["k"] <= r["d"] for r in rows)


def test_custom_quota_is_checked(spark):
    with pytest.raises(ValueError):
        stratified.allocate(_sizes(spark, (3, 1)), 4, "custom", rule=F.lit(2))


def test_poisson_size_and_cap(spark):
    table = _table(spark, 4000)
    kept = poisson.sample(table, 0.1, 3).count()
    assert abs(kept - 400) < 5 * math.sqrt(4000 * 0.09)
    capped = poisson.sample(table, 0.1, 3, cap=600).collect()
    assert len(capped) == 600 and sum(r["is_real"] for r in capped) == kept


def test_padding_is_never_sampled(spark):
    padded = batches.padded(_table(spark, 21), 32)
    rows = wor.batch(padded, 7, 2, samples=3, n=21).collect()
    assert len(rows) == 21 and all(r["is_real"] for r in rows)


def test_reduced_graph_degrees(spark):
    paths = wor.reduced(wor.edges(spark, 60, 60, 8, 1), ["sid"]).where("a <> b")
    assert paths.groupBy("a").count().where("count > 1").isEmpty() and paths.groupBy("b").count().where("count > 1").isEmpty()
    done = wor.jumped(wor.reduced(wor.edges(spark, 60, 60, 8, 1), ["sid"]), ["sid"], 6, early_stop=True)
    assert wor.unresolved(done, ["sid"]) == 0


def test_sequential_baseline(spark):
    drawn = wor.edges(spark, 30, 6, 2, 3)
    want = {(r["sid"], r["eid"]) for r in wor.indices(spark, 30, 6, 2, 3).collect()}
    assert {(r["sid"], r["eid"]) for r in wor.quadratic(drawn, 6).collect()} == want


def test_rank_of_empty_table(spark):
    assert ranked(spark.range(0).withColumnRenamed("id", "x"), ["x"]).count() == 0


def test_trimmed_samples_take_every_row_alike(spark):
    """400 samples of 20 out of 40, each cut to 5: a row is expected 50 times."""
    found = Counter()
    ids = wor.indices(spark, 40, 20, 7, 400).collect()
    by_sid = {}
    for r in ids:
        by_sid.setdefault(r["sid"], []).append((r["sid"], r["eid"]))
    from batchaqp.rng import random_key

    keyed = spark.createDataFrame([x for rows in by_sid.values() for x in rows], "sid long, eid long").withColumn("key", random_key([F.col("sid"), F.col("eid")], 7, "trim")).collect()
    keys = {(r["sid"], r["eid"]): r["key"] for r in keyed}
    for sid, rows in by_sid.items():
        found.update(e for _, e in sorted(rows, key=lambda x: (keys[x], x[1]))[:5])
    assert len(found) == 40 and sum(found.values()) == 2000 and all(abs(v - 50) < 32 for v in found.values())
    for sid in (0, 5):  # and that is what trimmed does
        one = spark.createDataFrame(by_sid[sid], "sid long, eid long")
        assert {r["eid"] for r in batches.trimmed(one, 5, 7).collect()} == {e for _, e in sorted(by_sid[sid], key=lambda x: (keys[x], x[1]))[:5]}


def test_one_stratum_is_a_sample_without_replacement(spark):
    """With one stratum the draws have the ranges of the plain method, and equal draws give equal ids."""
    n, s, samples = 50, 12, 8
    alloc = stratified.offsets(spark.createDataFrame([(1, n, s)], "j long, d long, k long"))
    drawn = stratified.draws(alloc, samples, 3).collect()
    assert Counter(r["sid"] for r in drawn) == {k: s for k in range(samples)} and {r["floor"] for r in drawn} == {n - s}
    got = {}
    for r in stratified.indices(alloc, s, samples, 3).collect():
        got.setdefault(r["sid"], set()).add(r["eid"])
    for sid in range(samples):
        steps = sorted((r["b"], r["a"]) for r in drawn if r["sid"] == sid)
        assert [b for b, _ in steps] == list(range(n - s + 1, n + 1)) and all(1 <= a <= b for b, a in steps)
        assert got[sid] == wor.sequential(n, s, [a for _, a in steps])


def test_draws_and_kernel_shuffle_nothing(spark):
    from batchaqp.cost.meter import plan_text

    alloc = stratified.offsets(spark.createDataFrame([(1, 30, 4), (2, 60, 6)], "j long, d long, k long"))
    assert "Exchange" not in plan_text(wor.indices(spark, 10_000, 100, 1))
    plan = plan_text(stratified.indices(alloc, 10, 9, 1))
    assert plan.count("Exchange") == plan.count("BroadcastExchange")


def test_samples_across_arrow_batches(spark):
    """Samples that end in the middle of a batch are solved whole."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "37")
    try:
        got = wor.indices(spark, 500, 50, 3).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert {tuple(r) for r in got} == {tuple(r) for r in wor.indices(spark, 500, 50, 3, variant="joins").collect()}


def test_null_strata_stay(spark):
    table = _table(spark, 60).withColumn("g", F.when(F.col("eid") % 3 != 0, F.col("eid") % 3))
    rates = table.select("g").distinct().withColumn("rate", F.lit(1.0))
    assert poisson.stratified(table, ["g"], rates, 1).count() == 60
    quotas = table.select("g").distinct().withColumn("k", F.lit(4).cast("long"))
    rows = stratified.public_batch(table, ["g"], ["eid"], quotas, 2, 1).collect()
    assert Counter((r["sid"], r["g"]) for r in rows) == {(s, g): 4 for s in (0, 1) for g in (None, 1, 2)}


def _written(spark, folder, **tables):
    """A folder of small tables for a registered query."""
    for name, rows in tables.items():
        rows.coalesce(1).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


def test_more_customers_than_places_are_taken_whole(spark, tmp_path):
    orders = spark.range(6100).selectExpr("id AS o_orderkey", "id % 6050 AS o_custkey", "'O' AS o_orderstatus", "0D AS o_totalprice", "timestamp '2000-01-01' AS o_orderdate", "'1' AS o_orderpriority")
    rows = QUERIES["w9_customers"](spark, _written(spark, tmp_path, orders=orders)).collect()
    assert sorted((r["j"], r["o_custkey"], r["d"], r["k"]) for r in rows) == [(c + 1, c, 1 + (c < 50), 1 + (c < 50)) for c in range(6050)]
    none = orders.where("o_custkey < 0")
    assert QUERIES["w9_customers"](spark, _written(spark, tmp_path / "none", orders=none)).count() == 0


def test_scaled_elements_are_rounded_in_their_own_precision(spark, tmp_path):
    near = 0.38749998807907104  # times 1000: 387.5 in single, a little less in double precision
    assert np.float32(near) * np.float32(1000) == 387.5 and near * 1000 < 387.5
    rows = [(1, [near, -near, near]), (2, [None, 0.002]), (3, []), (4, None), (5, [None])]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = QUERIES["fn_array"](spark, _written(spark, tmp_path, embeddings=vectors)).collect()
    assert sorted(tuple(r) for r in got) == [(1, 3, 388), (2, 2, 2), (3, 0, None), (4, None, None), (5, 1, None)]


@pytest.mark.parametrize("n", [107, 30, 0])
def test_an_epoch_has_every_vector(spark, tmp_path, n):
    vectors = spark.range(n).selectExpr("if(id = 1, 0, id) AS vec_id", "array(1F) AS embedding")
    got = sorted(tuple(r) for r in QUERIES["w11_epochs"](spark, _written(spark, tmp_path, embeddings=vectors)).collect())
    assert got == [(0 if k == 1 else k, 1) for k in range(n)]


def test_many_ids_are_not_broadcast(spark):
    """Ids made in place look like as few rows as their samples; a whole batch of them would go through the driver."""
    table = ranked(spark.range(200_000).withColumnRenamed("id", "v"), ["v"])
    plan = wor.batch(table, 200, 7)._jdf.queryExecution().sparkPlan().toString()
    assert "SortMergeJoin" in plan and "BuildLeft" not in plan
    few = wor.batch(table, 200, 7, 3)._jdf.queryExecution().sparkPlan().toString()
    assert "BuildLeft" in few
