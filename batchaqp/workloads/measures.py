"""Cost, accuracy and privacy measures as tables, and the experiments' sweeps over n, rate and size."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import accuracy, fixed_shape
from ..baselines.exact import is_acyclic, is_free_connex
from ..cost.circuit import Model, comparators
from ..cost.meter import ladder_rows
from ..online.estimate import exact
from ..online.spec import Agg, AggregateQuery
from ..primitives.rank import ranked
from ..privacy import amplification as amp
from ..rng import draw_sql, uniform_sql
from ..sampling import batches
from ..sampling import without_replacement as wor
from ..tables import flat_with_ids, lineitem_with_ids, load
from . import queries as q
from . import twins as t
from .registry import query
from .samples import N_LINES, SEED

METHODS = ("shuffle", "with", "without", "stratified", "poisson")
RATES = (0.001, 0.002, 0.005, 0.01, 0.02, 0.05, 0.1, 0.2)


def _by_size(sizes: DataFrame, schema: str, of: Callable[[int], Iterable[tuple]]) -> DataFrame:
    """``sizes`` with the rows that ``of`` gives for n; it is asked once for each size that occurs."""
    names = ["n", *[column.split()[0] for column in schema.split(", ")]]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame([(n, *row) for n in batch["n"].tolist() for row in of(n)], columns=names)

    return sizes.join(sizes.select("n").distinct().mapInPandas(run, f"n long, {schema}"), "n").select(*sizes.columns, *names[1:])


def _counts(table: DataFrame, *keys: str) -> DataFrame:
    """(keys..., n)"""
    return table.groupBy(*keys).agg(F.count("*").alias("n"))


@query("cost_comparators", "SELECT user_id, n, (2 ** k * k * (k + 1) / 4)::BIGINT AS comparators, (k * (k + 1) / 2)::BIGINT AS depth FROM (SELECT user_id, count(*) AS n, greatest(1, ceil(log2(count(*))))::BIGINT AS k FROM events GROUP BY user_id)")
def cost_comparators(spark: SparkSession, d: str) -> DataFrame:
    """Size and depth of the network that sorts each user's events."""
    m = Model()
    return _by_size(_counts(load(spark, d, "events"), "user_id"), "comparators long, depth long", lambda n: [(comparators(n), int(m.sort(n).depth))])


@query("cost_generation")
def cost_generation(spark: SparkSession, d: str) -> DataFrame:
    """Model cost of one sample of each method at s = 50, as n grows: the orders up to the end of each year, from 50 orders on."""
    models = [(sorter, Model(sorter=sorter)) for sorter in ("bitonic", "two_server")]

    def of(n: int) -> list[tuple]:
        costs = [(sorter, method, m, m.per_sample(method, n, 50)) for sorter, m in models for method in METHODS]
        return [(sorter, method, float(c.size), float(c.depth), float(m.bytes(c)), float(m.rounds(c))) for sorter, method, m, c in costs]

    years = _counts(load(spark, d, "orders").select(F.year("o_orderdate").alias("up_to")), "up_to")
    so_far = years.withColumn("n", F.sum("n").over(Window.orderBy("up_to").rowsBetween(Window.unboundedPreceding, 0))).where("n >= 50")  # a row a year
    return _by_size(so_far, "sorter string, method string, gates double, depth double, bytes double, rounds double", of)


@query("cost_rates")
def cost_rates(spark: SparkSession, d: str) -> DataFrame:
    """Model cost of one sample over sampling rates from each stratum of the lines; samples have two rows at least."""
    m = Model(sorter="two_server")

    def of(n: int) -> list[tuple]:
        return [(method, rate, float(m.per_sample(method, n, max(2, int(n * rate))).size)) for method in METHODS for rate in RATES]

    return _by_size(_counts(load(spark, d, "lineitem"), "l_returnflag", "l_linestatus"), "method string, rate double, gates double", of)


@query("cost_queries")
def cost_queries(spark: SparkSession, d: str) -> DataFrame:
    """Model cost of the four queries over rates: ours by s, the others by n; joins online only for the engine on base tables."""
    m, n, rows = Model(sorter="two_server"), load(spark, d, "lineitem").count(), []
    shapes = {"w1": (True, 6, 0, 1), "w2": (False, 6, 0, 1), "w3": (True, 2, 5, 1), "w4": (True, 1, 3, 25)}
    for name, (grouped, aggs, joins, parts) in shapes.items():
        for rate in RATES:
            s = max(2, int(n * rate))
            rows.append((name, "prepared", rate, float(m.query(s, grouped, aggs).size)))
            rows.append((name, "poisson", rate, float(m.per_sample("poisson", n, s).size + m.query(s, grouped, aggs).size)))
            rows.append((name, "exact_flat", rate, float(m.query(n, grouped, aggs).size)))
            rows.append((name, "exact_joins", rate, float(m.query(n, grouped, aggs, joins).size * parts)))
    return spark.createDataFrame(rows, "query string, system string, rate double, gates double")


@query("cost_ladder", "SELECT o_custkey, n, r::INT AS rung, (2 ** r)::BIGINT AS rows_each, (n // (2 ** r)::BIGINT * (2 ** r)::BIGINT)::BIGINT AS stored FROM (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey), range(1, 16) u(r)")
def cost_ladder(spark: SparkSession, d: str) -> DataFrame:
    """Rows that each rung stores of each customer's orders; a rung larger than those stores none."""
    return _by_size(_counts(load(spark, d, "orders"), "o_custkey"), "rung int, rows_each long, stored long", lambda n: [(r, 1 << r, ladder_rows(n, [r])) for r in range(1, 16)])


@query("accuracy_theory", "SELECT l_returnflag, l_linestatus, n, s::BIGINT AS s, round(1 / sqrt(s), 9) AS with_replacement, round(sqrt((n::DOUBLE - s) / n) / sqrt(s), 9) AS without_replacement FROM (SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ALL), (VALUES (60), (300), (1200), (6000), (60000)) u(s) WHERE s <= n")
def accuracy_theory(spark: SparkSession, d: str) -> DataFrame:
    """Error of samples of each size from each stratum of the lines; a stratum has no sample larger than itself."""

    def of(n: int) -> list[tuple]:
        return [(s, round(accuracy.sampling_error("with", n, s), 9), round(accuracy.sampling_error("without", n, s), 9)) for s in (60, 300, 1200, 6000, 60000) if s <= n]

    return _by_size(_counts(load(spark, d, "lineitem"), "l_returnflag", "l_linestatus"), "s long, with_replacement double, without_replacement double", of)


@query("accuracy_observed")
def accuracy_observed(spark: SparkSession, d: str) -> DataFrame:
    """Relative error of a filtered sum over 50 samples of each size, next to the slope of log error over log size."""
    table = lineitem_with_ids(spark, d)
    n, real = table.count(), exact(table, q.PRICING_TOTAL).first()["sum_price"]
    sizes, rows = (60, 300, 1200), []
    for s in sizes:
        sums = wor.batch(table, s, SEED, 50, n).where(q.SHIPPED).groupBy("sid").agg(F.sum("price_cents").alias("y")).collect()
        rows.append((s, accuracy.rmse([r["y"] * n / s for r in sums], real) / real))
    slope = accuracy.log_slope(sizes, [e for _, e in rows])
    return spark.createDataFrame([(s, float(e), float(slope)) for s, e in rows], "s long, relative_rmse double, slope double")


_WR = f"r AS (SELECT x // 200 AS sid, x % 200 + 1 AS pos FROM range(4000) u(x)), w AS (SELECT DISTINCT sid, {draw_sql(['sid', 'pos'], f'({N_LINES})', SEED, 'wr')} AS eid FROM r)"


@query("accuracy_overlap", f"WITH {_WR} SELECT x.sid::BIGINT AS a, y.sid::BIGINT AS b, count(*) AS shared FROM w x JOIN w y ON x.eid = y.eid AND x.sid < y.sid GROUP BY 1, 2")
def accuracy_overlap(spark: SparkSession, d: str) -> DataFrame:
    """Independent samples share rows now and then; slices of a shuffle never do."""
    n = load(spark, d, "lineitem").count()
    return accuracy.overlaps(batches.replacement_ids(spark, n, 200, SEED, 20).select("sid", "eid").distinct())


@query("accuracy_groups", f"WITH RECURSIVE {t.lines()}, {t.sequential_draws(N_LINES, 60, 1, SEED)} SELECT (SELECT count(DISTINCT l_suppkey) FROM kept JOIN l USING (eid))::DOUBLE / (SELECT count(DISTINCT l_suppkey) FROM l) AS covered")
def accuracy_groups(spark: SparkSession, d: str) -> DataFrame:
    """Share of suppliers that a small plain sample sees: why grouped queries want strata."""
    table = lineitem_with_ids(spark, d)
    covered = accuracy.group_coverage(wor.batch(table, 60, SEED, 1), table, ["l_suppkey"])
    return spark.createDataFrame([(float(covered),)], "covered double")


@query("privacy_rates", "SELECT r AS rate, round(ln(1 + r * (exp(1.0::DOUBLE) - 1)), 9) AS amplified, round(ln(1 + (exp(1.0::DOUBLE) - 1) / r), 9) AS base_exact, round(1 / r, 9) AS base_linear FROM (VALUES (0.01::DOUBLE), (0.02), (0.1), (1.0)) u(r)")
def privacy_rates(spark: SparkSession, d: str) -> DataFrame:
    rows = [(r, round(math.log1p(r * math.expm1(1.0)), 9), round(amp.base_eps(1.0, r), 9), round(amp.base_eps(1.0, r, "linear"), 9)) for r in (0.01, 0.02, 0.1, 1.0)]
    return spark.createDataFrame(rows, "rate double, amplified double, base_exact double, base_linear double")


_LOSS = "exp(lgamma(s + 1) - lgamma(k + 1) - lgamma(s - k + 1) - k * ln(60000) + (s - k) * ln(1 - 1.0::DOUBLE / 60000))"


@query(
    "privacy_replacement",
    f"SELECT s::BIGINT AS s, round(ln(1 + (1 - exp(s * ln(1 - 1.0::DOUBLE / 60000))) * (exp(1.0::DOUBLE) - 1)), 9) AS eps, round(sum({_LOSS} * (0.5 - 0.5 / k)) * 1e6, 6) AS delta_printed,"
    f" round(sum({_LOSS} * (1 - exp(-(k - 1) / 2.0::DOUBLE))) * 1e6, 6) AS delta_group FROM (SELECT s::DOUBLE AS s, k::DOUBLE AS k FROM (VALUES (20), (200), (2000)) u(s), range(2, 2001) v(k) WHERE k <= s) GROUP BY s",
)
def privacy_replacement(spark: SparkSession, d: str) -> DataFrame:
    """With replacement a delta remains: both bounds for it, in millionths."""
    rows = []
    for s in (20, 200, 2000):
        eps = amp.amplified("with", 1.0, 60_000, s)[0]
        rows.append((s, round(eps, 9), *(round(1e6 * amp.amplified("with", 1.0, 60_000, s, form)[1], 6) for form in ("printed", "laplace_group"))))
    return spark.createDataFrame(rows, "s long, eps double, delta_printed double, delta_group double")


@query("jump_counts", "SELECT l_suppkey, n, least(CASE WHEN n > 1 THEN ceil(log2(n)) ELSE 0 END, ceil(log2(40 + 2 * exp(1.0::DOUBLE) * ln(greatest(2, n)))))::INT AS reduced, (CASE WHEN n > 1 THEN ceil(log2(n)) ELSE 0 END)::INT AS exact FROM (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey)")
def jump_counts(spark: SparkSession, d: str) -> DataFrame:
    """Rounds of jumping where each supplier's lines are drawn whole."""
    sizes = _counts(load(spark, d, "lineitem"), "l_suppkey")
    return _by_size(sizes, "reduced int, exact int", lambda n: [(wor.jump_count(n, n), wor.jump_count(n, n, mode="exact"))])


@query(
    "free_connex",
    "SELECT o_custkey, count(*) FILTER (kinds = 2) <= 1 AS acyclic, count(*) FILTER (kinds = 2) = 0 AS free_connex"
    " FROM (SELECT o_custkey, year(o_orderdate) AS y, count(DISTINCT coalesce(o_orderstatus = 'P', false)) AS kinds FROM orders GROUP BY ALL) GROUP BY o_custkey",
)
def free_connex(spark: SparkSession, d: str) -> DataFrame:
    """Each customer's orders as a query: a relation for each pair of a state, pending or not, and a year; both states are its output."""

    @F.udf("acyclic boolean, free_connex boolean")
    def tested(pairs: list) -> tuple[bool, bool]:
        relations = [{f"pending {p['pending']}", f"year {p['year']}"} for p in pairs]
        return is_acyclic([frozenset(r) for r in relations]), is_free_connex(relations, {"pending True", "pending False"})

    orders = load(spark, d, "orders").select("o_custkey", F.struct(F.coalesce(F.col("o_orderstatus") == "P", F.lit(False)).alias("pending"), F.year("o_orderdate").alias("year")).alias("pair"))
    return orders.groupBy("o_custkey").agg(tested(F.collect_set("pair")).alias("t")).select("o_custkey", "t.acyclic", "t.free_connex")


_BY_NATION = AggregateQuery((Agg("count", "n"), Agg("sum", "qty", "qty")), "p_type = 'ECONOMY'", ("supp_nation",))


@query("fixed_shape_groups", f"WITH {t.flat()} SELECT supp_nation, count(*) AS n, sum(qty)::BIGINT AS qty, true AS is_real FROM f WHERE p_type = 'ECONOMY' GROUP BY supp_nation UNION ALL SELECT NULL, NULL, NULL, false FROM range(32 - (SELECT count(DISTINCT supp_nation) FROM f WHERE p_type = 'ECONOMY'))")
def fixed_shape_groups(spark: SparkSession, d: str) -> DataFrame:
    """A grouped answer in 32 places, whatever the data."""
    rows = flat_with_ids(spark, d).withColumn("is_real", F.lit(True))
    return fixed_shape.aggregated(rows, _BY_NATION, 32).select("supp_nation", "n", "qty", "is_real")


@query("fixed_shape_quotas", f"WITH {t.strata('events', 'event_type')}, {t.threshold(64)} SELECT j, event_type, d, k, true AS is_real FROM al UNION ALL SELECT x::BIGINT, NULL, 0, 0, false FROM range((SELECT count(*) FROM z) + 1, 65) u(x)")
def fixed_shape_quotas(spark: SparkSession, d: str) -> DataFrame:
    rows = load(spark, d, "events").withColumn("is_real", F.lit(True))
    return fixed_shape.quota_slots(fixed_shape.stratum_slots(rows, ["event_type"], 64), 64).select("j", "event_type", "d", "k", "is_real")


_W5_K = "n AS (SELECT count(*)::BIGINT AS n FROM events), z AS (SELECT count(*)::BIGINT AS d FROM events GROUP BY event_type), k AS (SELECT max(c) AS c FROM range(1, 51) t(c) WHERE (SELECT sum(least(d, c)) FROM z) <= 50)"


@query(
    "w5_generation",
    f"WITH {_W5_K}, i AS (SELECT row_number() OVER (ORDER BY event_id)::BIGINT AS eid FROM events)"
    " SELECT m AS method, (n // 50 * CASE m WHEN 'stratified' THEN (SELECT sum(least(d, c)) FROM z, k) ELSE 50 END)::BIGINT AS rows, (n // 50)::BIGINT AS samples, n FROM n, (VALUES ('shuffle'), ('with'), ('without'), ('stratified')) u(m)"
    f" UNION ALL SELECT 'poisson', count(*) FILTER ({uniform_sql(['eid'], SEED, 'poisson')} < 50.0::DOUBLE / n)::BIGINT, 1::BIGINT, n FROM i, n GROUP BY n",
)
def w5_generation(spark: SparkSession, d: str) -> DataFrame:
    """Rows that each sampler makes from the events for s = 50: the batches hold n/s samples, the sampler per query one."""
    events = ranked(load(spark, d, "events").select("event_id", "event_type"), ["event_id"])
    from ..sampling import poisson, stratified

    n = events.count()
    made = {
        "shuffle": batches.shuffle_batch(events, 50, SEED, n),
        "with": batches.replacement_batch(events, 50, SEED, None, n),
        "without": wor.batch(events, 50, SEED, None, n),
        "stratified": stratified.batch(events, ["event_type"], ["event_id"], 50, SEED)[0],
        "poisson": poisson.sample(events, 50 / n, SEED).withColumn("sid", F.lit(0)),
    }
    out = None
    for method, rows in made.items():
        one = rows.agg(F.count("*").alias("rows"), F.count_distinct("sid").alias("samples")).withColumn("method", F.lit(method)).withColumn("n", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out
