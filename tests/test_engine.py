import math

import pytest
from pyspark.sql import functions as F

from batchaqp import accuracy, offline
from batchaqp.baselines.exact import is_free_connex
from batchaqp.cost.circuit import Model, comparators
from batchaqp.cost.meter import plan_text
from batchaqp.online.answer import answer, choose_sample
from batchaqp.online.estimate import estimate, exact
from batchaqp.online.spec import Agg, AggregateQuery, OwnerPolicy, Rejected, grouping_of
from batchaqp.pool import Drained, SamplePool, rung_for
from batchaqp.primitives import movement, networks, scan
from batchaqp.privacy import amplification as amp
from batchaqp.privacy import shares
from batchaqp.sampling import batches
from batchaqp.sampling import without_replacement as wor
from batchaqp.tables import LINE_ORDER, lineitem_with_ids
from batchaqp.workloads import ORACLES, QUERIES, queries


@pytest.fixture(scope="module")
def lines(spark, sf_dir):
    from batchaqp.session import settled

    return settled(lineitem_with_ids(spark, sf_dir))


def test_segmented_scan_example(spark):
    rows = spark.createDataFrame([(1, 2, 10), (2, 2, 20), (3, 4, 5), (4, 1, 7), (5, 1, 1)], "at int, key int, v int")
    got = scan.segmented_scan(rows, ["at"], ["key"], "v", block=1).orderBy("at").collect()
    assert [r["scan"] for r in got] == [10, 30, 5, 7, 8]


@pytest.mark.parametrize("op,want", [("sum", [3, 3, 1, 6]), ("max", [3, 3, 3, 5]), ("min", [3, 3, -2, -2]), ("last_non_null", [3, 3, -2, 5]), ("xor", [3, 3, 3 ^ -2, 3 ^ -2 ^ 5])])
def test_scans_over_blocks(spark, op, want):
    rows = spark.createDataFrame([(1, 3), (2, None), (3, -2), (4, 5)], "at int, v long")
    assert [r["scan"] for r in scan.prefix_scan(rows, ["at"], "v", op, block=2).orderBy("at").collect()] == want


@pytest.mark.parametrize("counts,want", [((3, 1, 2), "uuuvww"), ((2, 1, 0), "uuv"), ((0, 0, 0), "")])
def test_expand_examples(spark, counts, want):
    rows = spark.createDataFrame(list(zip((1, 2, 3), "uvw", counts)), "at int, x string, d int")
    got = movement.expand(rows, ["at"], "d").orderBy("pos").collect()
    assert "".join(r["x"] for r in got) == want and [r["pos"] for r in got] == list(range(1, len(want) + 1))


def test_expand_to_public_size(spark):
    rows = spark.createDataFrame([(1, "u", 2)], "at int, x string, d int")
    got = movement.expand(rows, ["at"], "d", size=4).orderBy("pos").collect()
    assert [r["is_real"] for r in got] == [True, True, False, False]


def test_compact_example(spark):
    rows = spark.createDataFrame([(x, m) for x, m in zip(range(1, 7), (0, 1, 1, 0, 0, 1))], "x int, m int").withColumn("m", F.col("m") == 1)
    assert [r["x"] for r in movement.compact(rows, ["x"], "m").orderBy("pos").collect()] == [2, 3, 6, 1, 4, 5]


def test_routing_network():
    assert networks.route([0, 3, 4, None], 6) == [0, None, None, 1, 2, None]
    assert len(networks.bitonic_schedule(64)) == 21
    with pytest.raises(ValueError):
        networks.bitonic_schedule(6)


def test_slices_average_to_the_exact_answer(lines):
    wanted = queries.PRICING_TOTAL
    n, s = lines.count(), 600
    assert n % s == 0
    real = exact(lines, wanted).first()
    batch = batches.shuffle_batch(lines, s, 3, n)
    means = batch.where(wanted.where).agg(F.count("*"), F.sum("price_cents")).first()
    assert means[0] == real["n_lines"] and means[1] == real["sum_price"]


def test_interval_coverage_and_slope(lines):
    n = lines.count()
    real = exact(lines, queries.PRICING_TOTAL).first()["sum_price"]
    errors = []
    for s, samples in ((50, 60), (800, 60)):
        batch = wor.batch(lines, s, 11, samples, n)
        sums = batch.where(queries.SHIPPED).groupBy("sid").agg(F.sum("price_cents").alias("y"), F.sum(F.col("price_cents").cast("double") ** 2).alias("yy")).collect()
        found = [r["y"] * n / s for r in sums]
        errors.append(accuracy.rmse(found, real) / real)
        spread = [math.sqrt(n * n * (1 - s / n) * ((r["yy"] - r["y"] ** 2 / s) / (s - 1)) / s) for r in sums]
        hit = accuracy.coverage([(f - 1.96 * e, f + 1.96 * e) for f, e in zip(found, spread)], real)
        assert hit >= 0.8
    assert -0.75 < accuracy.log_slope((50, 800), errors) < -0.3


def test_estimates_carry_bounds(lines):
    n = lines.count()
    out = estimate(wor.batch(lines, 600, 2, 1, n), queries.PRICING_TOTAL, n, 600).first()
    real = exact(lines, queries.PRICING_TOTAL).first()
    for alias in ("n_lines", "sum_price", "avg_qty"):
        assert out[f"{alias}_lo"] <= out[alias] <= out[f"{alias}_hi"]
        assert abs(out[alias] - float(real[alias])) < 6 * out[f"{alias}_stderr"] + 1e-9


def test_empty_filter(lines):
    wanted = AggregateQuery((Agg("sum", "x", "qty"), Agg("avg", "m", "qty")), "qty < 0")
    out = estimate(wor.batch(lines, 100, 2, 1), wanted, lines.count(), 100).first()
    assert out["x"] == 0 and out["m"] is None


def test_whole_table_as_sample_is_exact(lines):
    n = lines.count()
    out = estimate(lines, queries.PRICING_TOTAL, n, n).first()
    assert out["sum_price"] == exact(lines, queries.PRICING_TOTAL).first()["sum_price"] and out["sum_price_stderr"] == 0


def test_unscalable_aggregates_are_refused():
    with pytest.raises(ValueError):
        Agg("distinct", "x", "qty")


def test_pool_gives_each_sample_once(spark, lines, tmp_path):
    pool = SamplePool(spark, f"file://{tmp_path}/pool")
    offline.prepare(pool, lines, LINE_ORDER, 500, samples=3, seed=1)
    got = [pool.claim("without").sid for _ in range(3)]
    assert sorted(got) == [0, 1, 2]
    with pytest.raises(Drained):
        pool.claim("without")
    offline.refill(pool, lines, LINE_ORDER, s=500, samples=2)
    assert pool.claim("without").sid == 0 and len(pool.catalog()) == 1


def test_claimed_sample_through_the_data_source(spark, lines, tmp_path):
    from batchaqp.sources import samplepool

    pool = SamplePool(spark, str(tmp_path / "pool"))
    name = offline.prepare(pool, lines.select("eid", *LINE_ORDER), LINE_ORDER, 100, samples=2, seed=1)[0]
    samplepool.register(spark)
    df = spark.read.format("samplepool").schema("sid long, eid long").option("path", str(tmp_path / "pool/batches" / name / "data")).option("sid", "1").load()
    assert df.count() == 100 and df.agg(F.min("sid")).first()[0] == 1


def test_answers(spark, lines, tmp_path):
    pool = SamplePool(spark, str(tmp_path / "pool"))
    offline.prepare(pool, lines, LINE_ORDER, 1200, [queries.PRICING.group_by], samples=2, seed=1)
    grouped = answer(pool, queries.PRICING).collect()
    assert {r["_kind"] for r in grouped} == {"stratified"} and len(grouped) == 6
    by_size = AggregateQuery((Agg("count", "c"),), "true", ("l_linenumber",))
    assert choose_sample(pool, by_size).kind == "without"
    policy = OwnerPolicy(1.5, {"c": 1.0})
    noisy = answer(pool, AggregateQuery((Agg("count", "c"),)), policy, 1.0, seed=4).first()
    assert abs(noisy["_effective_eps"] - 1.0) < 1e-9
    with pytest.raises(Rejected):
        answer(pool, AggregateQuery((Agg("count", "c"),)), policy, 1.0)


def test_private_answers_give_nothing_exact(spark, lines, tmp_path):
    pool = SamplePool(spark, str(tmp_path / "pool"))
    offline.prepare(pool, lines, LINE_ORDER, 600, [("returnflag",)], samples=3, seed=1)
    wanted = AggregateQuery((Agg("count", "c"), Agg("sum", "q", "qty"), Agg("avg", "m", "qty"), Agg("ratio", "r", "qty", "price_cents")), "qty < 40", ("returnflag",))
    policy = OwnerPolicy(3.0, {"c": 1.0, "q": 50.0, "m": 50.0, "r": 50.0})
    with pytest.raises(Rejected, match="r_over"):
        answer(pool, wanted, policy, 1.0)
    policy.reach["r_over"] = 1e6
    out = answer(pool, wanted, policy, 1.0, seed=3)
    assert set(out.columns) == {"returnflag", "c", "q", "m", "r", *(f"{x}_noise" for x in ("c", "q", "m", "m_over", "r", "r_over")), "_kind", "_sample_rows", "_n", "_effective_eps"}
    rows = out.collect()
    assert policy.spent == 1.0 and len(rows) == 3 and all(abs(r["_effective_eps"] - 1) < 1e-9 for r in rows)
    for r in rows:  # totals of the sample, scaled or not, are near whole numbers; what goes out isn't
        assert all(abs(r[c] * k - round(r[c] * k)) > 1e-9 for c in ("c", "q") for k in (1, 200 / 2000))
    # strata that the filter empties are noisy zeros, not missing
    none = answer(pool, AggregateQuery((Agg("count", "c"),), "qty < 0", ("returnflag",)), policy, 1.0).collect()
    assert len(none) == 3 and all(r["c"] != 0 for r in none)
    with pytest.raises(Rejected):  # other groups only show in the sample
        answer(pool, AggregateQuery((Agg("count", "c"),), "true", ("l_linenumber",)), policy, 1.0)


def test_a_budget_is_charged_for_answers_only(spark, tmp_path):
    pool, policy = SamplePool(spark, str(tmp_path / "pool")), OwnerPolicy(1.0, {"c": 1.0})
    with pytest.raises(Drained):
        answer(pool, AggregateQuery((Agg("count", "c"),)), policy, 1.0)
    assert policy.spent == 0


def test_released_noise_has_the_stated_spread(spark):
    from batchaqp.privacy.laplace import PrivacyBudget, release

    totals = spark.range(20_000).select(F.col("id").alias("g"), F.lit(0.0).alias("a"), F.lit(0.0).alias("b"), F.when(F.col("id") % 2 == 0, 2).otherwise(5).alias("k"))
    out = release(totals, PrivacyBudget(1.0, {"a": 1.0, "b": 3.0}), ["g"], F.col("k"), F.lit(100), seed=5)
    for r in out.groupBy("k").agg(*[f(c).alias(f"{f.__name__}_{c}") for c in ("a", "b") for f in (F.stddev,)], F.max("a_noise").alias("wa"), F.max("b_noise").alias("wb")).collect():
        scale = 1 / math.log1p(math.expm1(0.5) * 100 / r["k"])
        assert math.isclose(r["wa"], accuracy.noise_stddev(scale, 100 / r["k"])) and math.isclose(r["wb"], 3 * r["wa"])
        assert abs(r["stddev_a"] / r["wa"] - 1) < 0.06 and abs(r["stddev_b"] / r["wb"] - 1) < 0.06


def test_null_groups_have_bounds(spark):
    rows = spark.createDataFrame([("a", 1), ("a", 2), ("b", 3), (None, 4), (None, 6)], "g string, v long")
    out = {r["g"]: r for r in estimate(rows, AggregateQuery((Agg("sum", "s", "v"), Agg("avg", "m", "v")), "true", ("g",)), 50, 5).collect()}
    assert set(out) == {"a", "b", None} and out[None]["s"] == 100 and out[None]["m"] == 5 and out[None]["s_lo"] < 100 < out[None]["s_hi"]


def test_bounds_are_those_of_the_textbook(spark):
    """Two strata, a ratio: against the linearised variance written out."""
    data = [(1, 10, 4, 3, 7), (1, 10, 4, 5, 9), (1, 10, 4, 2, 2), (1, 10, 4, 8, 11), (2, 30, 3, 1, 4), (2, 30, 3, 9, 6), (2, 30, 3, 4, 5)]
    rows = spark.createDataFrame(data, "j long, d long, k long, y long, x long")
    got = estimate(rows, AggregateQuery((Agg("ratio", "r", "y", "x"), Agg("sum", "s", "y"))), F.col("d"), F.col("k"), ("j", "d", "k")).first()
    ty, tx = (sum(r[1] / r[2] * r[at] for r in data) for at in (3, 4))
    variances = []
    for e in (lambda r: r[3] - ty / tx * r[4], lambda r: r[3]):
        v = 0.0
        for j, d, k in ((1, 10, 4), (2, 30, 3)):
            es = [e(r) for r in data if r[0] == j]
            mean = sum(es) / k
            v += d * d * (1 - k / d) * sum((x - mean) ** 2 for x in es) / (k - 1) / k
        variances.append(v)
    assert math.isclose(got["r"], ty / tx) and math.isclose(got["r_stderr"], math.sqrt(variances[0]) / tx, rel_tol=1e-9) and math.isclose(got["s_stderr"], math.sqrt(variances[1]), rel_tol=1e-9)


def test_names_that_samples_use_are_refused(spark, lines, tmp_path):
    from batchaqp.sampling import stratified

    with pytest.raises(ValueError, match="'d'"):
        stratified.batch(lines.withColumn("d", F.lit(1)), ["returnflag"], LINE_ORDER, 60, 1)
    with pytest.raises(ValueError, match="'sid'"):
        wor.batch(lines.withColumn("sid", F.lit(1)), 60, 1)
    pool = SamplePool(spark, str(tmp_path / "pool"))
    offline.prepare(pool, lines.select("eid", *LINE_ORDER, F.lit("x").alias("bucket")), LINE_ORDER, 100, samples=1, seed=1)
    assert pool.claim("without").df.where("bucket = 'x'").count() == 100


def test_more_groups_than_places_are_an_error(spark):
    from batchaqp import fixed_shape

    rows = spark.range(40).select("id", F.lit(True).alias("is_real"))
    with pytest.raises(ValueError, match="40 groups"):
        fixed_shape.stratum_slots(rows, ["id"], 32)
    with pytest.raises(ValueError, match="40 groups"):
        fixed_shape.aggregated(rows, AggregateQuery((Agg("count", "c"),), "true", ("id",)), 32)


def test_review_rejects_rows(spark, lines):
    lines.createOrReplaceTempView("t_lines")
    assert grouping_of(spark.sql("SELECT returnflag, count(*) FROM t_lines GROUP BY returnflag ORDER BY 1 LIMIT 3")) == ["returnflag"]
    with pytest.raises(Rejected):
        grouping_of(spark.sql("SELECT qty FROM t_lines"))
    with pytest.raises(Rejected):
        OwnerPolicy().review(AggregateQuery(()))


@pytest.mark.parametrize("size,rung", [(1, 1), (2, 1), (3, 2), (64, 6), (65, 7)])
def test_rungs(size, rung):
    assert rung_for(size) == rung


def test_amplification():
    assert math.isclose(amp.base_eps(1, 0.02), 4.465, abs_tol=1e-3) and amp.base_eps(1, 0.02, "linear") == 50
    assert math.isclose(amp.effective_eps(1, 0.02, "linear"), 46.09, abs_tol=0.01)
    assert math.isclose(amp.amplified("without", 1, 100, 2)[0], 0.03379, abs_tol=1e-5)
    assert amp.amplified("without", 1, 50, 50)[0] == pytest.approx(1) and amp.amplified("shuffle", 1, 50, 2) == (1, 0)
    eps, delta = amp.amplified("with", 1.0, 1000, 20)
    assert 0.02 < eps < 0.05 and 0 < amp.amplified("with", 1.0, 1000, 20, "printed")[1] < delta < 1e-3


def test_shares(spark):
    df = spark.createDataFrame([(1, 5), (2, -7)], "eid long, v long")
    shared = shares.share(df, ["v"], ["eid"], 1)
    assert "v" not in shared.columns and sorted(map(tuple, shares.reveal(shared, ["v"]).collect())) == [(1, 5), (2, -7)]
    both = shares.share(df.withColumn("u", F.lit(9).cast("long")), ["v", "u"], ["eid"], 1)
    x = shares.reveal(shares.share_xor(both, "v", "u", "x"), ["x"]).orderBy("eid").collect()
    assert [r["x"] for r in x] == [5 ^ 9, -7 ^ 9]


def test_each_bit_of_a_share_is_random(spark):
    rows = shares.share(spark.range(4000).select(F.col("id").alias("eid"), F.lit(5).cast("long").alias("v")), ["v"], ["eid"], 3).collect()
    for part in ("v__0", "v__1"):
        for bit in range(64):
            assert abs(sum(r[part] >> bit & 1 for r in rows) / 4000 - 0.5) < 0.05


def test_accuracy_formulas():
    assert accuracy.sampling_error("with", 100, 100) == 0.1 and accuracy.sampling_error("without", 100, 100) == 0
    assert accuracy.expected_overlap(100, 10) == 1 and len(accuracy.all_subsets(5, 2)) == 10
    assert accuracy.subset_distance([5] * 10, 5, 2) == 0


def test_cost_model_shape():
    assert [comparators(n) for n in (1_000, 10_000, 60_000, 100_000)] == [28_160, 860_160, 4_456_448, 10_027_008]
    m = Model(sorter="two_server")
    for n in (1_000, 10_000, 100_000):
        gates = {k: m.per_sample(k, n, 50).size for k in ("shuffle", "with", "without", "stratified", "poisson")}
        assert gates["shuffle"] < gates["with"] < gates["without"] <= gates["stratified"]
    growth = m.per_sample("without", 100_000, 50).size / m.per_sample("without", 1_000, 50).size
    assert growth < 3 and m.per_sample("poisson", 100_000, 50).size / m.per_sample("poisson", 1_000, 50).size > 50
    assert m.query(1200, True).size < m.query(60_000, True).size
    assert m.rounds(m.query(10, False)) == 2 and m.bytes(m.query(10, False)) > 0


def test_free_connex():
    share = [{"part", "line"}, {"line", "order", "supp"}, {"order", "cust", "year"}, {"supp", "nation"}, {"cust", "region"}]
    assert is_free_connex(share, {"year"})
    profit = [{"line", "part", "supp", "order"}, {"order", "year"}, {"supp", "nation"}]
    assert not is_free_connex(profit, {"nation", "year"})


def test_hot_paths_have_no_product_join(spark, sf_dir):
    plan = plan_text(QUERIES["w4_joins"](spark, sf_dir))
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan


def test_every_oracle_has_a_query():
    assert set(ORACLES) <= set(QUERIES) and len(QUERIES) > 100


def test_stream_equals_batch(spark, sf_dir, tmp_path):
    from batchaqp import streaming

    path = str(tmp_path / "in")
    spark.read.parquet(f"{sf_dir}/events.parquet").repartition(3).write.parquet(path)
    schema = spark.read.parquet(path).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    q = streaming.windowed_estimate(stream, streaming.tumbling(), 0.5, 7, "10000 days").writeStream.outputMode("complete").format("memory").queryName("w_out").trigger(availableNow=True).start()
    q.awaitTermination(120)
    want = streaming.windowed_estimate(spark.read.parquet(path), streaming.tumbling(), 0.5, 7)
    assert sorted(map(tuple, spark.table("w_out").collect())) == sorted(map(tuple, want.collect()))


def test_served_queries(spark, lines, tmp_path):
    from batchaqp import streaming

    pool = SamplePool(spark, str(tmp_path / "pool"))
    offline.prepare(pool, lines, LINE_ORDER, 300, samples=4, seed=1)
    spark.createDataFrame([(1, "total"), (2, "total")], "query_id long, name string").write.parquet(str(tmp_path / "q"))
    stream = spark.readStream.schema("query_id long, name string").parquet(str(tmp_path / "q"))
    reply = lambda name: answer(pool, queries.PRICING_TOTAL)
    streaming.serve(stream, reply, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination(180)
    assert spark.read.parquet(str(tmp_path / "out/total")).count() == 2 and pool.catalog()[0]["free"] == 2


def test_fixed_shapes_do_not_depend_on_data(spark):
    from batchaqp import fixed_shape

    dim = spark.createDataFrame([(0, "x"), (1, "y")], "key long, name string")
    shapes = []
    for modulus in (2, 7):
        rows = spark.range(40).select("id", (F.col("id") % modulus).alias("key"), F.lit(True).alias("is_real"))
        joined = fixed_shape.joined(rows, dim, "key")
        slots = fixed_shape.quota_slots(fixed_shape.stratum_slots(joined, ["key"], 8), 8)
        groups = fixed_shape.aggregated(joined, AggregateQuery((Agg("sum", "s", "id"),), "id < 20", ("name",)), 8)
        shapes.append((joined.count(), fixed_shape.filtered(joined, "id < 3").count(), slots.count(), groups.count()))
        assert slots.where("NOT is_real AND (k > 0 OR d > 0)").isEmpty()
        assert groups.where("is_real").count() == 2
    assert shapes[0] == shapes[1] == (40, 40, 8, 8)


def test_sql_text_becomes_a_query(spark, lines):
    from batchaqp.plans import parse

    lines.createOrReplaceTempView("t_lines")
    got = parse(spark, "SELECT returnflag, count(*) AS c, sum(qty * 2) AS s FROM t_lines WHERE qty > 3 AND linestatus = 'F' GROUP BY returnflag ORDER BY c")
    assert got.group_by == ("returnflag",) and [a.kind for a in got.aggs] == ["count", "sum"]
    want = spark.sql("SELECT returnflag, count(*) AS c, sum(qty * 2) AS s FROM t_lines WHERE qty > 3 AND linestatus = 'F' GROUP BY returnflag")
    assert sorted(map(tuple, exact(lines, got).collect())) == sorted(map(tuple, want.collect()))
    for text in ("SELECT max(qty) AS m FROM t_lines", "SELECT count(DISTINCT qty) AS m FROM t_lines", "SELECT qty FROM t_lines"):
        with pytest.raises(Rejected):
            parse(spark, text)


def test_asof_and_range_joins(spark):
    from batchaqp import operators

    left = spark.createDataFrame([("a", 1), ("a", 5), ("b", 9)], "k string, t long")
    right = spark.createDataFrame([("a", 2, 20), ("a", 5, 50), ("a", 6, 60)], "k string, t long, v long")
    got = {(r["k"], r["t"]): r["v"] for r in operators.asof_join(left, right, ["k"], "t", "v").collect()}
    assert got == {("a", 1): None, ("a", 5): 50, ("b", 9): None}
    pairs = operators.range_join(left, right.withColumnRenamed("t", "u"), ["k"], "t", "u", 4).select("t", "u").collect()
    assert sorted(map(tuple, pairs)) == [(1, 2), (1, 5), (5, 6)]


def test_accuracy_theory_is_about_the_given_lines(spark, sf_dir):
    rows = QUERIES["accuracy_theory"](spark, sf_dir).collect()
    sizes = {(r["l_returnflag"], r["l_linestatus"]): r["n"] for r in rows}
    assert len(sizes) == 6 and sum(sizes.values()) == spark.read.parquet(f"{sf_dir}/lineitem.parquet").count()
    assert all(math.isclose(r["without_replacement"], accuracy.sampling_error("without", r["n"], r["s"]), abs_tol=1e-9) for r in rows)


def test_cost_comparators_are_those_of_the_given_events(spark, sf_dir):
    rows = QUERIES["cost_comparators"](spark, sf_dir).collect()
    assert sum(r["n"] for r in rows) == spark.read.parquet(f"{sf_dir}/events.parquet").count()
    assert all(r["comparators"] == comparators(r["n"]) for r in rows) and len({r["user_id"] for r in rows}) == len(rows)


def test_cost_generation_grows_with_the_given_orders(spark, sf_dir):
    rows = QUERIES["cost_generation"](spark, sf_dir).collect()
    sizes = {r["up_to"]: r["n"] for r in rows}
    assert max(sizes.values()) == sizes[max(sizes)] == spark.read.parquet(f"{sf_dir}/orders.parquet").count() and len(rows) == 10 * len(sizes)
    assert all(math.isclose(r["gates"], float(Model(sorter=r["sorter"]).per_sample(r["method"], r["n"], 50).size)) for r in rows)


def test_cost_rates_are_about_the_given_lines(spark, sf_dir):
    rows = QUERIES["cost_rates"](spark, sf_dir).collect()
    sizes = {(r["l_returnflag"], r["l_linestatus"]): r["n"] for r in rows}
    assert sum(sizes.values()) == spark.read.parquet(f"{sf_dir}/lineitem.parquet").count() and len(rows) == 5 * 8 * len(sizes)
    assert all(r["gates"] == float(Model(sorter="two_server").per_sample(r["method"], r["n"], max(2, int(r["n"] * r["rate"]))).size) for r in rows)


def test_cost_ladder_is_about_the_given_orders(spark, sf_dir):
    rows = QUERIES["cost_ladder"](spark, sf_dir).where("rung = 1").collect()
    assert sum(r["n"] for r in rows) == spark.read.parquet(f"{sf_dir}/orders.parquet").count()
    assert all(r["stored"] == r["n"] // 2 * 2 for r in rows)


def test_example_wor20_on_the_given_events(spark, sf_dir):
    users = [r["user_id"] for r in spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("event_id", "user_id").collect()]
    want = set()
    for sid in range(-(-len(users) // 8)):
        mine = [u % (13 + k) + 1 for k, u in enumerate(users[sid * 8 : sid * 8 + 8])]
        want |= {(sid, e) for e in wor.sequential(12 + len(mine), len(mine), mine)}
    got = [tuple(r) for r in QUERIES["example_wor20"](spark, sf_dir).collect()]
    assert len(got) == len(users) and set(got) == want


def test_example_strat_on_the_given_events(spark, sf_dir):
    users = [r["user_id"] for r in spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("event_id", "user_id").collect()]
    want = set()
    for sid in range(len(users) // 5):
        u = users[sid * 5 : sid * 5 + 5]
        want.add((sid, 1))
        for first, p in ((1, 1), (3, 7)):
            want |= {(sid, p + e) for e in wor.sequential(6, 2, [u[first] % 5 + 1, u[first + 1] % 6 + 1])}
    got = [tuple(r) for r in QUERIES["example_strat"](spark, sf_dir).collect()]
    assert len(users) % 5 == 0 and len(got) == len(users) and set(got) == want


def test_free_connex_on_the_given_orders(spark, sf_dir):
    both = {}
    for r in spark.read.parquet(f"{sf_dir}/orders.parquet").collect():
        both.setdefault(r["o_custkey"], {}).setdefault(r["o_orderdate"].year, set()).add(r["o_orderstatus"] == "P")
    want = {(c, sum(len(k) == 2 for k in years.values()) <= 1, all(len(k) == 1 for k in years.values())) for c, years in both.items()}
    got = [tuple(r) for r in QUERIES["free_connex"](spark, sf_dir).collect()]
    assert len(got) == len(both) and set(got) == want and len({r[1:] for r in got}) > 1


def test_jump_counts_of_the_given_suppliers(spark, sf_dir):
    rows = QUERIES["jump_counts"](spark, sf_dir).collect()
    assert sum(r["n"] for r in rows) == spark.read.parquet(f"{sf_dir}/lineitem.parquet").count()
    assert all((r["reduced"], r["exact"]) == (wor.jump_count(r["n"], r["n"]), wor.jump_count(r["n"], r["n"], mode="exact")) for r in rows)


def test_ladder_rungs_of_the_given_customers(spark, sf_dir):
    rows = QUERIES["ladder_rungs"](spark, sf_dir).collect()
    assert sum(r["size"] for r in rows) == spark.read.parquet(f"{sf_dir}/orders.parquet").count()
    assert all(r["rung"] == rung_for(r["size"]) for r in rows)
