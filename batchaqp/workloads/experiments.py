"""The experiments' queries: prepared samples of each kind, the sampler per query, exact engines, plain SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import offline
from ..baselines import exact as engines
from ..online.answer import answer
from ..online.estimate import estimate, exact
from ..online.spec import Agg, AggregateQuery, OwnerPolicy, grouping_of
from ..plans import answer_sql
from ..pool import SamplePool
from ..primitives.rank import ranked
from ..rng import digest_sql, draw_sql, uniform_sql
from ..sampling import batches, poisson, stratified
from ..sampling import without_replacement as wor
from ..session import shared_folder
from ..tables import LINE_NAME, LINE_ORDER, flat, lineitem_fixed, lineitem_with_ids, visits
from . import queries as q
from . import twins as t
from .registry import query
from .samples import N_LINES, SEED

RATE = 0.02
S2 = 600  # of the ungrouped query
S1 = 1200  # of the grouped ones: 2 % of the smallest experiment


def _rounded(df: DataFrame, wanted: AggregateQuery) -> DataFrame:
    """Totals are one product of exact numbers, equal in every engine; quotients are rounded."""
    return df.select(*wanted.group_by, *[F.col(a.alias) if a.kind in ("sum", "count") else F.round(a.alias, 6).alias(a.alias) for a in wanted.aggs])


# --- pricing summary, grouped ------------------------------------------------------------------------------------
_SQL_SHIPPED = AggregateQuery(q.PRICING_AGGS, q.SHIPPED, q.PRICING.group_by)


@query("w1_exact", f"WITH {t.lines()} {t.exact(_SQL_SHIPPED, 'l')}")
def w1_exact(spark: SparkSession, d: str) -> DataFrame:
    return engines.exact_flat(lineitem_fixed(spark, d), q.PRICING)


_W1 = f"WITH RECURSIVE {t.lines()}, {t.strata('l', 'returnflag, linestatus')}, {t.threshold(S1)}, {t.sequential_strata('al', 1, SEED)}, n AS (SELECT row_number() OVER (ORDER BY returnflag, linestatus, {', '.join(LINE_ORDER)})::BIGINT AS eid, * EXCLUDE (eid) FROM l), x AS (SELECT * FROM kept JOIN n USING (eid))"


def _one_stratified(table: DataFrame, wanted: AggregateQuery, order: list[str], s: int) -> DataFrame:
    rows, _ = stratified.batch(table, list(wanted.group_by), order, s, SEED, samples=1)
    return estimate(rows, wanted, F.col("d"), F.col("k"), ("j", "d", "k"), bounds=False)


@query("w1_strat", f"{_W1} {t.scaled(q.PRICING, 'x', 'd::DOUBLE / k')}")
def w1_strat(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_one_stratified(lineitem_fixed(spark, d), q.PRICING, LINE_ORDER, S1), q.PRICING)


def _poisson_sql(wanted: AggregateQuery, source: str) -> str:
    rows = f"(SELECT * FROM {source} WHERE {uniform_sql(list(LINE_NAME), SEED, 'poisson')} < {RATE})"
    return t.scaled(wanted, rows, f"1.0::DOUBLE / {RATE}::DOUBLE")


def _poisson(table: DataFrame, wanted: AggregateQuery) -> DataFrame:
    """A new sample by a scan, scaled by the inverse rate."""
    rows = poisson.sample(table, RATE, SEED, keys=LINE_NAME)
    return _rounded(estimate(rows, wanted, 1.0, RATE, bounds=False), wanted)


@query("w1_poisson", f"WITH {t.lines()} {_poisson_sql(q.PRICING, 'l')}")
def w1_poisson(spark: SparkSession, d: str) -> DataFrame:
    return _poisson(lineitem_fixed(spark, d), q.PRICING)


_W1_SQL = """SELECT l_returnflag AS returnflag, l_linestatus AS linestatus, count(*) AS n_lines, sum(cast(round(l_extendedprice * 100) AS BIGINT)) AS sum_price
FROM lineitem WHERE l_shipdate <= timestamp '2001-08-03 00:00:00' GROUP BY l_returnflag, l_linestatus"""


def _plain(spark: SparkSession, d: str, sql: str, names: list[str]) -> DataFrame:
    for name in names:
        spark.read.parquet(f"{d}/{name}.parquet").createOrReplaceTempView(f"base_{name}")
        sql = sql.replace(f" {name} ", f" base_{name} {name} ")
    return spark.sql(sql)


@query("w1_sql", _W1_SQL.replace("sum(cast(round(l_extendedprice * 100) AS BIGINT))", "sum(round(l_extendedprice * 100)::BIGINT)::BIGINT"))
def w1_sql(spark: SparkSession, d: str) -> DataFrame:
    return _plain(spark, d, _W1_SQL, ["lineitem"])


# --- pricing summary, ungrouped ----------------------------------------------------------------------------------
@query("w2_exact", f"WITH {t.lines()} {t.exact(q.PRICING_TOTAL, 'l')}")
def w2_exact(spark: SparkSession, d: str) -> DataFrame:
    return exact(lineitem_fixed(spark, d), q.PRICING_TOTAL)


_NS = f"({N_LINES})::DOUBLE / {S2}"


@query("w2_wor", f"WITH RECURSIVE {t.lines()}, {t.sequential_draws(N_LINES, S2, 1, SEED)} {t.scaled(q.PRICING_TOTAL, 'kept JOIN l USING (eid)', _NS)}")
def w2_wor(spark: SparkSession, d: str) -> DataFrame:
    table = lineitem_with_ids(spark, d)
    n = table.count()
    return _rounded(estimate(wor.batch(table, S2, SEED, 1, n), q.PRICING_TOTAL, n, S2, bounds=False), q.PRICING_TOTAL)


@query(
    "w2_wr",
    f"WITH {t.lines()}, r AS (SELECT 0 AS sid, x + 1 AS pos FROM range({S2}) u(x)), w AS (SELECT {draw_sql(['sid', 'pos'], f'({N_LINES})', SEED, 'wr')} AS eid FROM r) {t.scaled(q.PRICING_TOTAL, 'w JOIN l USING (eid)', _NS)}",
)
def w2_wr(spark: SparkSession, d: str) -> DataFrame:
    table = lineitem_with_ids(spark, d)
    n = table.count()
    return _rounded(estimate(batches.replacement_batch(table, S2, SEED, 1, n), q.PRICING_TOTAL, n, S2, replaced=True, bounds=False), q.PRICING_TOTAL)


@query("w2_shuffle", f"WITH {t.lines()}, x AS (SELECT * FROM l ORDER BY {digest_sql(['eid'], SEED, 'shuffle')}, eid LIMIT {S2}) {t.scaled(q.PRICING_TOTAL, 'x', _NS)}")
def w2_shuffle(spark: SparkSession, d: str) -> DataFrame:
    table = lineitem_with_ids(spark, d)
    n = table.count()
    slice0 = batches.shuffle_batch(table, S2, SEED, n).where("sid = 0")
    return _rounded(estimate(slice0, q.PRICING_TOTAL, n, S2, bounds=False), q.PRICING_TOTAL)


@query("w2_poisson", f"WITH {t.lines()} {_poisson_sql(q.PRICING_TOTAL, 'l')}")
def w2_poisson(spark: SparkSession, d: str) -> DataFrame:
    return _poisson(lineitem_fixed(spark, d), q.PRICING_TOTAL)


_BOUNDS = f"""WITH RECURSIVE {t.lines()}, {t.sequential_draws(N_LINES, S2, 1, SEED)}, m AS (SELECT ({N_LINES})::DOUBLE AS n, {S2}::DOUBLE AS s, sum(y)::DOUBLE AS y, sum(y::HUGEINT * y)::DOUBLE AS yy
 FROM (SELECT price_cents AS y FROM kept JOIN l USING (eid) WHERE {q.SHIPPED}))
SELECT round(y * (n / s) / 1e6, 3) AS estimate, round(sqrt(n * n * (1 - s / n) * ((yy - y * y / s) / (s - 1)) / s) / 1e6, 3) AS stderr FROM m"""


@query("estimate_bounds", _BOUNDS)
def estimate_bounds(spark: SparkSession, d: str) -> DataFrame:
    table = lineitem_with_ids(spark, d)
    n = table.count()
    out = estimate(wor.batch(table, S2, SEED, 1, n), q.PRICING_TOTAL, n, S2)
    return out.select(F.round(F.col("sum_price") / 1e6, 3).alias("estimate"), F.round(F.col("sum_price_stderr") / 1e6, 3).alias("stderr"))


@query("estimate_unbiased", f"WITH {t.lines()} SELECT count(*)::DOUBLE AS exact_rows, true AS equal FROM l WHERE {q.SHIPPED}")
def estimate_unbiased(spark: SparkSession, d: str) -> DataFrame:
    """Slices of a shuffle partition the table, so their estimates average to the exact answer (n is a multiple of s)."""
    table = lineitem_with_ids(spark, d)
    n, s = table.count(), 1000
    each = batches.shuffle_batch(table, s, SEED, n).where(q.SHIPPED).groupBy("sid").agg(F.count("*").alias("c"))
    mean = each.agg((F.sum(F.col("c") * F.lit(n / s)) / F.lit(n // s)).alias("mean"))
    real = table.where(q.SHIPPED).agg(F.count("*").cast("double").alias("exact_rows"))
    return real.crossJoin(F.broadcast(mean)).select("exact_rows", (F.abs(F.col("mean") - F.col("exact_rows")) < 1e-6).alias("equal"))


# --- market share and profit -------------------------------------------------------------------------------------
@query("w3_exact", f"WITH {t.flat()} {t.exact(q.MARKET_SHARE, 'f')}")
def w3_exact(spark: SparkSession, d: str) -> DataFrame:
    return engines.exact_flat(flat(spark, d), q.MARKET_SHARE)


def _flat_sample_sql(wanted: AggregateQuery, s: int) -> str:
    key = wanted.group_by[0]
    return f"WITH RECURSIVE {t.flat(key)}, {t.strata('f', key)}, {t.threshold(s)}, {t.sequential_strata('al', 1, SEED)}, x AS (SELECT * FROM kept JOIN f USING (eid)) {t.scaled(wanted, 'x', 'd::DOUBLE / k')}"


@query("w3_strat", _flat_sample_sql(q.MARKET_SHARE, S1))
def w3_strat(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_one_stratified(flat(spark, d), q.MARKET_SHARE, LINE_ORDER, S1), q.MARKET_SHARE)


@query("w3_joins", f"WITH {t.flat()} {t.exact(q.MARKET_SHARE, 'f')}")
def w3_joins(spark: SparkSession, d: str) -> DataFrame:
    return engines.market_share(spark, d)


@query("w3_poisson", f"WITH {t.flat()} {_poisson_sql(q.MARKET_SHARE, 'f')}")
def w3_poisson(spark: SparkSession, d: str) -> DataFrame:
    return _poisson(flat(spark, d), q.MARKET_SHARE)


_W3_SQL = """SELECT year(o_orderdate) AS order_year, sum(cast(round(l_extendedprice * 100) AS BIGINT) * (100 - cast(round(l_discount * 100) AS BIGINT))) AS volume
FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey JOIN part ON p_partkey = l_partkey
WHERE r_name = 'AMERICA' AND p_type = 'ECONOMY' AND year(o_orderdate) IN (1995, 1996) GROUP BY year(o_orderdate)"""


@query("w3_sql", _W3_SQL.replace("year(o_orderdate) AS", "year(o_orderdate)::INT AS"))
def w3_sql(spark: SparkSession, d: str) -> DataFrame:
    return _plain(spark, d, _W3_SQL, ["lineitem", "orders", "customer", "nation", "region", "part"])


_W4 = f"WITH {t.flat()} {t.exact(q.PROFIT_BY_NATION, 'f')}"


@query("w4_exact", _W4)
def w4_exact(spark: SparkSession, d: str) -> DataFrame:
    return engines.exact_flat(flat(spark, d), q.PROFIT_BY_NATION)


@query("w4_strat", _flat_sample_sql(q.PROFIT_BY_NATION, S1))
def w4_strat(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_one_stratified(flat(spark, d), q.PROFIT_BY_NATION, LINE_ORDER, S1), q.PROFIT_BY_NATION)


@query("w4_joins", _W4)
def w4_joins(spark: SparkSession, d: str) -> DataFrame:
    return engines.profit_by_nation(spark, d)


@query("w4_decomposed", _W4)
def w4_decomposed(spark: SparkSession, d: str) -> DataFrame:
    return engines.profit_decomposed(spark, d)


@query("w4_poisson", f"WITH {t.flat()} {_poisson_sql(q.PROFIT_BY_NATION, 'f')}")
def w4_poisson(spark: SparkSession, d: str) -> DataFrame:
    return _poisson(flat(spark, d), q.PROFIT_BY_NATION)


# --- the introductory example ------------------------------------------------------------------------------------
@query("w0_exact", f"WITH {t.VISITS} {t.exact(q.COST_BY_PRIORITY, 'v')}")
def w0_exact(spark: SparkSession, d: str) -> DataFrame:
    return exact(visits(spark, d), q.COST_BY_PRIORITY)


@query(
    "w0_strat",
    f"WITH RECURSIVE {t.VISITS}, {t.strata('v', 'priority')}, {t.threshold(500)}, {t.sequential_strata('al', 1, SEED)}, n AS (SELECT row_number() OVER (ORDER BY priority, o_orderkey)::BIGINT AS eid, * FROM v), x AS (SELECT * FROM kept JOIN n USING (eid)) {t.scaled(q.COST_BY_PRIORITY, 'x', 'd::DOUBLE / k')}",
)
def w0_strat(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_one_stratified(visits(spark, d), q.COST_BY_PRIORITY, ["o_orderkey"], 500), q.COST_BY_PRIORITY)


# --- pool, answers -----------------------------------------------------------------------------------------------
def _pool(spark: SparkSession) -> SamplePool:
    return SamplePool(spark, f"{shared_folder(spark)}/pool-{uuid.uuid4().hex}")


@query("answer_grouped", f"{_W1} {t.scaled(q.PRICING, 'x', 'd::DOUBLE / k')}")
def answer_grouped(spark: SparkSession, d: str) -> DataFrame:
    """Offline: a stratified batch into a pool. Online: a sample claimed and used up, estimates with bounds."""
    pool = _pool(spark)
    offline.prepare(pool, lineitem_fixed(spark, d), LINE_ORDER, S1, [q.PRICING.group_by], samples=1, seed=SEED, kinds=())
    return _rounded(answer(pool, q.PRICING), q.PRICING)


@query("answer_total", f"WITH RECURSIVE {t.lines()}, {t.sequential_draws(N_LINES, S2, 1, SEED)} {t.scaled(q.PRICING_TOTAL, 'kept JOIN l USING (eid)', _NS)}")
def answer_total(spark: SparkSession, d: str) -> DataFrame:
    pool = _pool(spark)
    offline.prepare(pool, lineitem_with_ids(spark, d), LINE_ORDER, S2, samples=1, seed=SEED)
    return _rounded(answer(pool, q.PRICING_TOTAL), q.PRICING_TOTAL)


_COUNT = AggregateQuery((q.PRICING_AGGS[0],), q.SHIPPED)
_EPS = 1.0


def _noise_sql(keys: list[str], alias: str, gs: float, share: float, rate: str) -> str:
    """Laplace noise on the sample's scale, scaled up."""
    u = f"({uniform_sql(keys, SEED, alias)} - 0.5)"
    return f"(-({gs}::DOUBLE / ln(1 + (exp({share}::DOUBLE) - 1) / ({rate}))) * sign({u}) * ln(1 - 2 * abs({u})) / ({rate}))"


_RATE = f"({S2}::DOUBLE / ({N_LINES}))"


@query(
    "answer_noisy",
    f"WITH RECURSIVE {t.lines()}, {t.sequential_draws(N_LINES, S2, 1, SEED)}, c AS (SELECT count(*)::DOUBLE / {_RATE} AS n FROM kept JOIN l USING (eid) WHERE {q.SHIPPED}) SELECT round(n + {_noise_sql([chr(39) + 'all' + chr(39)], 'n_lines', 1.0, _EPS, _RATE)}, 4) AS n_lines, round(sqrt(2) / ln(1 + (exp({_EPS}::DOUBLE) - 1) / {_RATE}) / {_RATE}, 4) AS n_lines_noise FROM c",
)
def answer_noisy(spark: SparkSession, d: str) -> DataFrame:
    """With a privacy budget: noisy totals only. Seeded here; without a seed noise is fresh each time."""
    pool = _pool(spark)
    offline.prepare(pool, lineitem_with_ids(spark, d), LINE_ORDER, S2, samples=1, seed=SEED)
    out = answer(pool, _COUNT, OwnerPolicy(2.0, {"n_lines": 1.0}), eps=_EPS, seed=SEED)
    return out.select(F.round("n_lines", 4).alias("n_lines"), F.round("n_lines_noise", 4).alias("n_lines_noise"))


_PRIVATE = AggregateQuery(tuple(a for a in q.PRICING_AGGS if a.alias in ("n_lines", "sum_qty", "avg_qty")), q.SHIPPED, q.PRICING.group_by)
_KEYS = list(q.PRICING.group_by)


@query(
    "answer_noisy_grouped",
    f"{_W1}, s AS (SELECT returnflag, linestatus, al.k::DOUBLE / al.d AS rate, count(x.eid) AS n, coalesce(sum(x.qty), 0) AS y FROM al LEFT JOIN (SELECT * FROM x WHERE {q.SHIPPED}) x USING (returnflag, linestatus) GROUP BY ALL),"
    f" t AS (SELECT returnflag, linestatus, n / rate + {_noise_sql(_KEYS, 'n_lines', 1.0, 0.25, 'rate')} AS n_lines, y / rate + {_noise_sql(_KEYS, 'sum_qty', 50.0, 0.25, 'rate')} AS sum_qty,"
    f" y / rate + {_noise_sql(_KEYS, 'avg_qty', 50.0, 0.25, 'rate')} AS a, n / rate + {_noise_sql(_KEYS, 'avg_qty_over', 1.0, 0.25, 'rate')} AS b FROM s)"
    " SELECT returnflag, linestatus, round(n_lines, 3) AS n_lines, round(sum_qty, 3) AS sum_qty, round(CASE WHEN b > 0 THEN a / b END, 5) AS avg_qty FROM t",
)
def answer_noisy_grouped(spark: SparkSession, d: str) -> DataFrame:
    """Grouped: a budget of 1 over four totals, each stratum with its own rate; the average is of noisy totals."""
    pool = _pool(spark)
    offline.prepare(pool, lineitem_fixed(spark, d), LINE_ORDER, S1, [q.PRICING.group_by], samples=1, seed=SEED, kinds=())
    out = answer(pool, _PRIVATE, OwnerPolicy(2.0, {"n_lines": 1.0, "sum_qty": 50.0, "avg_qty": 50.0}), eps=_EPS, seed=SEED)
    return out.select(*_KEYS, F.round("n_lines", 3).alias("n_lines"), F.round("sum_qty", 3).alias("sum_qty"), F.round("avg_qty", 5).alias("avg_qty"))


@query("estimate_null_groups", f"WITH labelled AS (SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id)), {t.strata('labelled', 'quality')} SELECT quality, d::DOUBLE AS n, 0.0::DOUBLE AS n_stderr FROM z")
def estimate_null_groups(spark: SparkSession, d: str) -> DataFrame:
    """Unlabelled documents are a group, bounds or not; the whole table as a sample is exact."""
    docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id").join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id", "left")
    n = docs.count()
    return estimate(docs, AggregateQuery((Agg("count", "n"),), "true", ("quality",)), n, n).select("quality", "n", "n_stderr")


@query("answer_sql_grouping", "SELECT 'returnflag' AS key UNION ALL SELECT 'linestatus'")
def answer_sql_grouping(spark: SparkSession, d: str) -> DataFrame:
    """Grouping keys of a SQL text, which decide the kind of sample."""
    lineitem_with_ids(spark, d).createOrReplaceTempView("flat_lines")
    text = "SELECT returnflag, linestatus, sum(qty) AS s FROM flat_lines GROUP BY returnflag, linestatus ORDER BY returnflag"
    return spark.createDataFrame([(k,) for k in grouping_of(spark.sql(text))], "key string")


_SQL = """SELECT returnflag, linestatus, count(*) AS n_lines, sum(qty) AS sum_qty, sum(price_cents * (100 - disc_pct)) AS sum_volume, avg(qty) AS avg_qty
FROM flat_lines WHERE l_shipdate <= timestamp_ntz '2001-08-03 00:00:00' GROUP BY returnflag, linestatus"""
_FROM_SQL = AggregateQuery(tuple(a for a in q.PRICING_AGGS if a.alias in ("n_lines", "sum_qty", "sum_volume", "avg_qty")), q.SHIPPED, q.PRICING.group_by)


@query("answer_sql", f"{_W1} {t.scaled(_FROM_SQL, 'x', 'd::DOUBLE / k')}")
def answer_sql_text(spark: SparkSession, d: str) -> DataFrame:
    """The same as SQL text: the analysed plan gives keys, filter and aggregates, the sample takes the table's place."""
    lines = lineitem_fixed(spark, d)
    lines.createOrReplaceTempView("flat_lines")
    pool = _pool(spark)
    offline.prepare(pool, lines, LINE_ORDER, S1, [q.PRICING.group_by], samples=1, seed=SEED, kinds=())
    return _rounded(answer_sql(spark, pool, _SQL), _FROM_SQL)


@query("pool_claims", "SELECT c::INT AS claim, c::INT AS sid, (4 - c)::INT AS free_after FROM range(0, 5) u(c)")
def pool_claims(spark: SparkSession, d: str) -> DataFrame:
    """Each claim takes a sample that no one has; what is left shrinks by one."""
    pool = _pool(spark)
    events = ranked(spark.read.parquet(f"{d}/events.parquet").select("event_id"), ["event_id"])
    offline.prepare(pool, events, ["event_id"], 50, samples=5, seed=SEED)
    rows = [(c, pool.claim("without").sid, pool.catalog()[0]["free"]) for c in range(5)]
    return spark.createDataFrame(rows, "claim int, sid int, free_after int")


_W12 = 200


@query("w12_answer", f"WITH RECURSIVE {t.lines()}, {t.sequential_draws(N_LINES, 256, 1, SEED + 8)}, x AS (SELECT l.* FROM kept JOIN l USING (eid) ORDER BY {digest_sql(['0', 'eid'], SEED + 8, 'trim')}, eid LIMIT {_W12}) {t.scaled(q.PRICING_TOTAL, 'x', f'({N_LINES})::DOUBLE / {_W12}')}")
def w12_answer(spark: SparkSession, d: str) -> DataFrame:
    """A size chosen at query time: the next rung's sample, cut to the very size, gives the answer."""
    pool = _pool(spark)
    offline.build_ladder(pool, lineitem_with_ids(spark, d), LINE_ORDER, 60, 1000, samples=1, seed=SEED)
    return _rounded(answer(pool, AggregateQuery(q.PRICING_AGGS, q.SHIPPED, size=_W12)), q.PRICING_TOTAL)


@query("w12_drilldown", "SELECT s::INT AS size, least(1024, 2 ** ceil(log2(s)))::INT AS sample_rows FROM (VALUES (60), (64), (200), (1000)) u(s)")
def w12_drilldown(spark: SparkSession, d: str) -> DataFrame:
    """Sizes chosen at query time: the ladder gives the next power of two."""
    pool = _pool(spark)
    offline.build_ladder(pool, lineitem_with_ids(spark, d), LINE_ORDER, 60, 1000, samples=2, seed=SEED)
    rows = [(s, pool.claim("without", (), s).rows) for s in (60, 64, 200, 1000)]
    return spark.createDataFrame(rows, "size int, sample_rows int")
