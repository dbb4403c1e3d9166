"""Building blocks, samplers, policies and their twins as named queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..online.estimate import estimate
from ..pool import rung_for
from ..primitives import movement, networks, scan
from ..primitives.rank import ranked
from ..privacy import shares
from ..privacy.amplification import amplified_column
from ..privacy.laplace import laplace
from ..rng import digest_sql, draw_index, draw_sql, random_key, uniform_sql
from ..sampling import batches, poisson, stratified
from ..sampling import without_replacement as wor
from ..tables import LINE_ORDER, OwnerSource, flat, flat_with_ids, lineitem_with_ids, load
from . import twins as t
from .registry import query

SEED, S = 7, 200
N_LINES = "SELECT count(*) FROM lineitem"
#: A whole batch: n/s samples.
SAMPLES = f"(SELECT count(*) // {S} FROM lineitem)"


# --- building blocks -----------------------------------------------------------------------------------------------
@query("rng_uniform", f"SELECT event_id, {draw_sql(['event_id'], '60000', SEED, 'u')} AS u, {draw_sql(['event_id'], 'event_id + 5000000000', SEED, 'w')} AS wide FROM events")
def rng_uniform(spark: SparkSession, d: str) -> DataFrame:
    key = [F.col("event_id")]
    return load(spark, d, "events").select("event_id", draw_index(key, 60000, SEED, "u").alias("u"), draw_index(key, F.col("event_id") + 5000000000, SEED, "w").alias("wide"))


@query("rng_sort_key", f"SELECT event_id, {digest_sql(['event_id'], SEED, 'key')} AS key FROM events")
def rng_sort_key(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").select("event_id", random_key([F.col("event_id")], SEED).alias("key"))


@query("sort_bitonic", "SELECT (row_number() OVER (ORDER BY n_regionkey * 1000 + n_nationkey) - 1)::BIGINT AS pos, (n_regionkey * 1000 + n_nationkey)::BIGINT AS key FROM nation")
def sort_bitonic(spark: SparkSession, d: str) -> DataFrame:
    nations = load(spark, d, "nation").selectExpr("cast(n_nationkey AS bigint) AS pos", "cast(n_regionkey * 1000 + n_nationkey AS bigint) AS key")
    return networks.bitonic_sort(nations, "key", 32).where("key IS NOT NULL")


_VALUE = "CASE WHEN event_id % 3 = 0 THEN NULL ELSE event_id % 1000 END"


def _events(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").selectExpr("event_id", "user_id", f"cast({_VALUE} AS bigint) AS v")


@query("scan_sum", f"SELECT event_id, sum(coalesce({_VALUE}, 0)) OVER (ORDER BY event_id)::BIGINT AS scan FROM events")
def scan_sum(spark: SparkSession, d: str) -> DataFrame:
    return scan.prefix_scan(_events(spark, d).withColumn("v", F.coalesce("v", F.lit(0))), ["event_id"], "v", "sum", block=1000).select("event_id", "scan")


@query("scan_last", f"SELECT event_id, last_value({_VALUE} IGNORE NULLS) OVER (ORDER BY event_id)::BIGINT AS scan FROM events")
def scan_last(spark: SparkSession, d: str) -> DataFrame:
    return scan.prefix_scan(_events(spark, d), ["event_id"], "v", "last_non_null", block=1000).select("event_id", "scan")


@query("scan_segmented", f"SELECT event_id, user_id, max({_VALUE}) OVER (PARTITION BY user_id ORDER BY event_id)::BIGINT AS scan FROM events")
def scan_segmented(spark: SparkSession, d: str) -> DataFrame:
    return scan.segmented_scan(_events(spark, d), ["event_id"], ["user_id"], "v", "max", block=500).select("event_id", "user_id", "scan")


@query("compact_marked", "SELECT event_id, row_number() OVER (ORDER BY CASE WHEN event_type = 'click' THEN 0 ELSE 1 END, event_id)::BIGINT AS pos FROM events")
def compact_marked(spark: SparkSession, d: str) -> DataFrame:
    return movement.compact(load(spark, d, "events").withColumn("m", F.col("event_type") == "click"), ["event_id"], "m").select("event_id", "pos")


@query("compact_padding", "SELECT doc_id, row_number() OVER (ORDER BY CASE WHEN quality IS NOT NULL THEN 0 ELSE 1 END, doc_id)::BIGINT AS pos FROM documents LEFT JOIN labels USING (doc_id) QUALIFY pos <= 256")
def compact_padding(spark: SparkSession, d: str) -> DataFrame:
    joined = movement.pk_join(load(spark, d, "labels"), load(spark, d, "documents").select("doc_id"), "doc_id")
    return movement.compact(joined, ["doc_id"], "is_real", 256).select("doc_id", "pos")


@query("expand_counts", "SELECT event_id, c::BIGINT AS copy_no, row_number() OVER (ORDER BY event_id, c)::BIGINT AS pos FROM events, unnest(generate_series(1, event_id % 4)) u(c)")
def expand_counts(spark: SparkSession, d: str) -> DataFrame:
    return movement.expand(load(spark, d, "events").selectExpr("event_id", "event_id % 4 AS c"), ["event_id"], "c").select("event_id", F.col("copy_no").cast("long").alias("copy_no"), "pos")


@query("join_pk_padded", "SELECT doc_id, quality, quality IS NOT NULL AS is_real FROM documents LEFT JOIN labels USING (doc_id)")
def join_pk_padded(spark: SparkSession, d: str) -> DataFrame:
    return movement.pk_join(load(spark, d, "labels").select("doc_id", "quality"), load(spark, d, "documents").select("doc_id"), "doc_id")


@query("join_natural", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def join_natural(spark: SparkSession, d: str) -> DataFrame:
    return movement.natural_join(load(spark, d, "nation"), load(spark, d, "region").withColumnRenamed("r_regionkey", "n_regionkey")).select("n_name", "r_name")


@query("assign_eid", f"WITH {t.lines()} SELECT eid, l_orderkey, l_linenumber FROM l")
def assign_eid(spark: SparkSession, d: str) -> DataFrame:
    return lineitem_with_ids(spark, d).select("eid", "l_orderkey", "l_linenumber")


@query("share_roundtrip", f"WITH {t.lines()} SELECT eid, price_cents FROM l")
def share_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    shared = shares.share(lineitem_with_ids(spark, d).select("eid", "price_cents"), ["price_cents"], ["eid"], SEED)
    return shares.reveal(shared, ["price_cents"]).select("eid", "price_cents")


# --- samplers ------------------------------------------------------------------------------------------------------
@query(
    "batch_shuffle",
    f"WITH {t.lines()}, r AS (SELECT eid, row_number() OVER (ORDER BY {digest_sql(['eid'], SEED, 'shuffle')}, eid) - 1 AS x FROM l)"
    f" SELECT eid, (x // {S})::BIGINT AS sid, (x % {S} + 1)::BIGINT AS pos FROM r WHERE x < ({N_LINES}) // {S} * {S}",
)
def batch_shuffle(spark: SparkSession, d: str) -> DataFrame:
    return batches.shuffle_batch(lineitem_with_ids(spark, d), S, SEED).select("eid", "sid", "pos")


_WR = f"r AS (SELECT x // {S} AS sid, x % {S} + 1 AS pos FROM range({S} * {SAMPLES}) u(x)), w AS (SELECT sid, pos, {draw_sql(['sid', 'pos'], f'({N_LINES})', SEED, 'wr')} AS eid FROM r)"


@query("batch_wr", f"WITH {t.lines()}, {_WR} SELECT sid, pos, eid, price_cents FROM w JOIN l USING (eid)")
def batch_wr(spark: SparkSession, d: str) -> DataFrame:
    return batches.replacement_batch(lineitem_with_ids(spark, d), S, SEED).select("sid", "pos", "eid", "price_cents")


@query("wr_single", f"WITH {t.lines()}, {_WR} SELECT pos, eid, price_cents FROM w JOIN l USING (eid) WHERE sid = 0")
def wr_single(spark: SparkSession, d: str) -> DataFrame:
    return batches.replacement_single(lineitem_with_ids(spark, d), S, SEED).select("pos", "eid", "price_cents")


_EDGES = f"r AS (SELECT (x // {S})::BIGINT AS sid, (x % {S} + 1)::BIGINT AS i FROM range({S} * {SAMPLES}) u(x)), e AS (SELECT sid, i, {draw_sql(['sid', 'i'], f'({N_LINES}) - {S} + i', SEED, 'wor')} AS a, (({N_LINES}) - {S} + i)::BIGINT AS b FROM r)"


def _drawn(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    n = load(spark, d, "lineitem").count()
    return wor.edges(spark, n, S, SEED), n


@query("wor_edges", f"WITH {_EDGES} SELECT * FROM e")
def wor_edges(spark: SparkSession, d: str) -> DataFrame:
    return _drawn(spark, d)[0]


_REDUCED = "g AS (SELECT sid, CASE WHEN lag(a) OVER (PARTITION BY sid ORDER BY a, b) = a THEN b ELSE a END AS a, b FROM e)"


@query("wor_reduced", f"WITH {_EDGES}, {_REDUCED} SELECT sid, a, b FROM g")
def wor_reduced(spark: SparkSession, d: str) -> DataFrame:
    return wor.reduced(_drawn(spark, d)[0], ["sid"]).select("sid", "a", "b")


@query(
    "wor_rooted",
    f"WITH RECURSIVE {_EDGES}, {_REDUCED}, up AS (SELECT sid, b, a, a = b AS done FROM g UNION ALL SELECT up.sid, up.b, g.a, g.a = g.b FROM up JOIN g ON g.sid = up.sid AND g.b = up.a WHERE NOT up.done)"
    " SELECT sid, min(a) AS a, b FROM up GROUP BY sid, b",
)
def wor_rooted(spark: SparkSession, d: str) -> DataFrame:
    drawn, n = _drawn(spark, d)
    return wor.jumped(wor.reduced(drawn, ["sid"]), ["sid"], wor.jump_count(n, S)).select("sid", "a", "b")


_WOR = t.sequential_draws(N_LINES, S, SAMPLES, SEED)


@query("wor_indices", f"WITH RECURSIVE {_WOR} SELECT sid, eid FROM kept")
def wor_indices(spark: SparkSession, d: str) -> DataFrame:
    return wor.indices(spark, load(spark, d, "lineitem").count(), S, SEED, variant="joins")


@query("wor_kernel", f"WITH RECURSIVE {_WOR} SELECT sid, eid FROM kept")
def wor_kernel(spark: SparkSession, d: str) -> DataFrame:
    return wor.indices(spark, load(spark, d, "lineitem").count(), S, SEED)


@query("base_full_height", f"WITH RECURSIVE {_WOR} SELECT sid, eid FROM kept")
def base_full_height(spark: SparkSession, d: str) -> DataFrame:
    return wor.indices(spark, load(spark, d, "lineitem").count(), S, SEED, mode="exact")


@query("batch_wor", f"WITH RECURSIVE {t.lines()}, {_WOR} SELECT sid, eid, price_cents FROM kept JOIN l USING (eid)")
def batch_wor(spark: SparkSession, d: str) -> DataFrame:
    return wor.batch(lineitem_with_ids(spark, d), S, SEED).select("sid", "eid", "price_cents")


@query("base_quadratic", f"WITH RECURSIVE {t.sequential_draws(N_LINES, 12, 5, SEED)} SELECT sid, eid FROM kept")
def base_quadratic(spark: SparkSession, d: str) -> DataFrame:
    return wor.quadratic(wor.edges(spark, load(spark, d, "lineitem").count(), 12, SEED, 5), 12)


@query("base_single_scan", f"WITH {t.lines()} SELECT eid, price_cents FROM l ORDER BY {digest_sql(['eid'], SEED, 'scan')}, eid LIMIT {S}")
def base_single_scan(spark: SparkSession, d: str) -> DataFrame:
    return batches.single_scan(lineitem_with_ids(spark, d), S, SEED).select("eid", "price_cents")


# --- strata and quotas ---------------------------------------------------------------------------------------------
def _nations(spark: SparkSession, d: str) -> DataFrame:
    return stratified.stratum_sizes(load(spark, d, "customer"), ["c_nationkey"])


_Z = t.strata("customer", "c_nationkey")


@query("strata_sizes", f"WITH {_Z} SELECT j, c_nationkey, d FROM z")
def strata_sizes(spark: SparkSession, d: str) -> DataFrame:
    return _nations(spark, d)


@query("alloc_custom", f"WITH {_Z} SELECT j, d, ceil(sqrt(d))::BIGINT AS k FROM z")
def alloc_custom(spark: SparkSession, d: str) -> DataFrame:
    return stratified.allocate(_nations(spark, d), 500, "custom", rule=F.ceil(F.sqrt("d"))).select("j", "d", "k")


def _remainders(mass: str, s: int) -> str:
    return f"""WITH {_Z}, m AS (SELECT *, {mass} AS mass FROM z), x AS (SELECT *, mass * {s} / (SELECT sum(mass) FROM m) AS share FROM m),
y AS (SELECT *, greatest(1, least(d, floor(share)))::BIGINT AS k0, share - floor(share) AS rest FROM x),
r AS (SELECT *, row_number() OVER (ORDER BY rest DESC, j) AS turn FROM y WHERE k0 < d)
SELECT y.j, y.d, (y.k0 + CASE WHEN r.turn <= {s} - (SELECT sum(k0) FROM y) THEN 1 ELSE 0 END)::BIGINT AS k FROM y LEFT JOIN r USING (j)"""


@query("alloc_proportional", _remainders("d", 100))
def alloc_proportional(spark: SparkSession, d: str) -> DataFrame:
    return stratified.allocate(_nations(spark, d), 100, "proportional").select("j", "d", "k")


@query("alloc_weighted", _remainders("d * (CASE WHEN c_nationkey < 5 THEN 3 ELSE 1 END)", 120))
def alloc_weighted(spark: SparkSession, d: str) -> DataFrame:
    weight = F.when(F.col("c_nationkey") < 5, 3).otherwise(1)
    return stratified.allocate(_nations(spark, d), 120, "weighted", weight=weight).select("j", "d", "k")


@query("alloc_threshold", f"WITH {_Z}, {t.threshold(700)} SELECT j, d, k FROM al")
def alloc_threshold(spark: SparkSession, d: str) -> DataFrame:
    return stratified.allocate(_nations(spark, d), 700).select("j", "d", "k")


_AL = f"{t.lines()}, {t.strata('l', 'returnflag, linestatus')}, {t.threshold(S)}"
_FLAGS = ["returnflag", "linestatus"]


def _flag_alloc(spark: SparkSession, d: str) -> DataFrame:
    return stratified.offsets(stratified.allocate(stratified.stratum_sizes(lineitem_with_ids(spark, d), _FLAGS), S))


_STRAT = f"WITH RECURSIVE {_AL}, {t.sequential_strata('al', SAMPLES, SEED)}"


@query("strat_indices", f"{_STRAT} SELECT sid, j, eid FROM kept")
def strat_indices(spark: SparkSession, d: str) -> DataFrame:
    return stratified.indices(_flag_alloc(spark, d), S, load(spark, d, "lineitem").count() // S, SEED, variant="joins")


_BY_FLAG = f"n AS (SELECT row_number() OVER (ORDER BY returnflag, linestatus, {', '.join(LINE_ORDER)})::BIGINT AS eid, * EXCLUDE (eid) FROM l)"


@query("batch_stratified", f"{_STRAT}, {_BY_FLAG} SELECT sid, j, eid, returnflag, price_cents FROM kept JOIN n USING (eid)")
def batch_stratified(spark: SparkSession, d: str) -> DataFrame:
    return stratified.batch(lineitem_with_ids(spark, d), _FLAGS, LINE_ORDER, S, SEED)[0].select("sid", "j", "eid", "returnflag", "price_cents")


_PUBLIC = t.sequential_strata("(SELECT j, d, least(d, 20)::BIGINT AS k, (sum(d) OVER (ORDER BY j) - d)::BIGINT AS p FROM z)", SAMPLES, SEED)


@query("strat_public", f"WITH RECURSIVE {t.lines()}, {t.strata('l', 'returnflag, linestatus')}, {_PUBLIC}, {_BY_FLAG} SELECT sid, eid, linestatus FROM kept JOIN n USING (eid)")
def strat_public(spark: SparkSession, d: str) -> DataFrame:
    lines = lineitem_with_ids(spark, d)
    quotas = lines.select(*_FLAGS).distinct().withColumn("k", F.lit(20).cast("long"))
    return stratified.public_batch(lines, _FLAGS, LINE_ORDER, quotas, lines.count() // S, SEED).select("sid", "eid", "linestatus")


# --- sizes at query time, padding ----------------------------------------------------------------------------------
@query("online_prefix", f"WITH {t.lines()}, {_WR} SELECT sid, pos, eid FROM w WHERE pos <= 40")
def online_prefix(spark: SparkSession, d: str) -> DataFrame:
    return batches.prefix(batches.replacement_batch(lineitem_with_ids(spark, d), S, SEED), 40).select("sid", "pos", "eid")


@query("ladder_rungs", "SELECT o_custkey, count(*) AS size, greatest(1, ceil(log2(count(*))))::INT AS rung FROM orders GROUP BY o_custkey")
def ladder_rungs(spark: SparkSession, d: str) -> DataFrame:
    """The rung that holds each customer's orders."""
    sizes = load(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("size"))
    return sizes.withColumn("rung", F.udf(rung_for, "int")("size"))


@query("ladder_trim", f"WITH RECURSIVE {t.sequential_draws(N_LINES, 64, 1, SEED)} SELECT eid FROM kept ORDER BY {digest_sql(['0', 'eid'], SEED, 'trim')}, eid LIMIT 50")
def ladder_trim(spark: SparkSession, d: str) -> DataFrame:
    return batches.trimmed(wor.indices(spark, load(spark, d, "lineitem").count(), 64, SEED, 1), 50, SEED).select("eid")


_PAD = "n AS (SELECT count(*) AS real FROM labels), i AS (SELECT row_number() OVER (ORDER BY doc_id)::BIGINT AS eid, doc_id FROM labels)"


def _padded(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    real = ranked(load(spark, d, "labels").select("doc_id"), ["doc_id"])
    n = real.count()
    return batches.padded(real, 1 << (n - 1).bit_length()), n


@query("wr_padded", f"WITH {_PAD}, r AS (SELECT x // 16 AS sid, x % 16 + 1 AS pos FROM range(64) u(x)), w AS (SELECT sid, pos, {draw_sql(['sid', 'pos'], '(SELECT real FROM n)', SEED, 'wr')} AS eid FROM r) SELECT sid, pos, doc_id FROM w JOIN i USING (eid)")
def wr_padded(spark: SparkSession, d: str) -> DataFrame:
    table, n = _padded(spark, d)
    return batches.replacement_batch(table, 16, SEED, 4, n).where("is_real").select("sid", "pos", "doc_id")


@query("wor_padded", f"WITH RECURSIVE {_PAD}, {t.sequential_draws('SELECT real FROM n', 16, 4, SEED)} SELECT sid, doc_id FROM kept JOIN i USING (eid)")
def wor_padded(spark: SparkSession, d: str) -> DataFrame:
    table, n = _padded(spark, d)
    return wor.batch(table, 16, SEED, 4, n).where("is_real").select("sid", "doc_id")


# --- offline, owners, shares, privacy ------------------------------------------------------------------------------
@query("offline_flat", f"WITH {t.flat()} SELECT count(*) AS n, sum(price_cents)::BIGINT AS cents, sum(retail_cents)::BIGINT AS retail, sum(order_year)::BIGINT AS years FROM f")
def offline_flat(spark: SparkSession, d: str) -> DataFrame:
    return flat(spark, d).agg(F.count("*").alias("n"), F.sum("price_cents").alias("cents"), F.sum("retail_cents").alias("retail"), F.sum("order_year").alias("years"))


@query("flat_table", f"WITH {t.flat()} SELECT eid, qty, order_year, cust_region, supp_nation, p_type, retail_cents FROM f")
def flat_table(spark: SparkSession, d: str) -> DataFrame:
    return flat_with_ids(spark, d).select("eid", "qty", "order_year", "cust_region", "supp_nation", "p_type", "retail_cents")


@query("owners_union", f"WITH {t.lines()} SELECT l_orderkey, price_cents, 'horizontal' AS mode FROM l UNION ALL SELECT o_custkey, o_orderkey, 'vertical' FROM orders UNION ALL SELECT o_custkey, o_orderkey, 'mixed' FROM orders")
def owners_union(spark: SparkSession, d: str) -> DataFrame:
    lines = lineitem_with_ids(spark, d).select("l_orderkey", "price_cents")
    out = OwnerSource(lines, "l_orderkey", 3).united().withColumn("mode", F.lit("horizontal"))
    for mode in ("vertical", "mixed"):
        held = OwnerSource(load(spark, d, "orders"), "o_orderkey", 3, mode).united()
        out = out.union(held.select("o_custkey", "o_orderkey", F.lit(mode)))
    return out


@query("shared_sum", f"WITH {t.lines()} SELECT returnflag, sum(price_cents)::BIGINT AS cents FROM l GROUP BY returnflag")
def shared_sum(spark: SparkSession, d: str) -> DataFrame:
    lines = lineitem_with_ids(spark, d)
    lane = shares.SharedLane.of(lines.select("eid", "price_cents"), ["price_cents"], "eid", SEED)
    return lane.ideal(lambda both: both.join(lines.select("eid", "returnflag"), "eid").groupBy("returnflag").agg(F.sum("price_cents").alias("cents")))


@query("triples_check", "SELECT event_id, true AS holds FROM events")
def triples_check(spark: SparkSession, d: str) -> DataFrame:
    made = shares.reveal(shares.triples(load(spark, d, "events").select("event_id"), ["event_id"], SEED), ["a", "b", "c"])
    return made.select("event_id", (F.col("c") == F.col("a").bitwiseAND(F.col("b"))).alias("holds"))


_U = f"({uniform_sql(['c_nationkey'], SEED, 'noise')} - 0.5)"


@query("dp_laplace", f"SELECT c_nationkey, round(count(*) - 2.5 * sign({_U}) * ln(1 - 2 * abs({_U})), 6) AS noisy FROM customer GROUP BY c_nationkey")
def dp_laplace(spark: SparkSession, d: str) -> DataFrame:
    counts = load(spark, d, "customer").groupBy("c_nationkey").agg(F.count("*").alias("n"))
    return counts.select("c_nationkey", F.round(F.col("n") + laplace(2.5, [F.col("c_nationkey")], SEED), 6).alias("noisy"))


@query("dp_amplification", f"WITH {_Z}, {t.threshold(300)} SELECT j, round(ln(1 + k / d * (exp(1.0::DOUBLE) - 1)), 9) AS eps FROM al")
def dp_amplification(spark: SparkSession, d: str) -> DataFrame:
    alloc = stratified.allocate(_nations(spark, d), 300)
    return alloc.select("j", F.round(amplified_column(1.0, F.col("k"), F.col("d")), 9).alias("eps"))


# --- the sampler made anew for each query --------------------------------------------------------------------------
@query("base_poisson", f"WITH {t.lines()} SELECT eid, price_cents FROM l WHERE {uniform_sql(['eid'], SEED, 'poisson')} < 0.02")
def base_poisson(spark: SparkSession, d: str) -> DataFrame:
    return poisson.sample(lineitem_with_ids(spark, d), 0.02, SEED).select("eid", "price_cents")


@query("base_poisson_capped", f"WITH {t.lines()} SELECT count(*) AS places, least(1500, count(*) FILTER ({uniform_sql(['eid'], SEED, 'poisson')} < 0.02)) AS real FROM l HAVING true")
def base_poisson_capped(spark: SparkSession, d: str) -> DataFrame:
    lines = lineitem_with_ids(spark, d).select("eid")
    capped = poisson.sample(lines, 0.02, SEED, cap=1500)
    return capped.agg(F.sum(F.col("is_real").cast("long")).alias("real")).crossJoin(F.broadcast(lines.agg(F.count("*").alias("places"))))


@query("base_poisson_strat", f"WITH {t.lines()} SELECT eid, returnflag FROM l WHERE {uniform_sql(['eid'], SEED, 'poisson')} < CASE returnflag WHEN 'A' THEN 0.01 WHEN 'N' THEN 0.02 ELSE 0.03 END")
def base_poisson_strat(spark: SparkSession, d: str) -> DataFrame:
    lines = lineitem_with_ids(spark, d)
    rate = F.when(F.col("returnflag") == "A", 0.01).when(F.col("returnflag") == "N", 0.02).otherwise(0.03)
    return poisson.stratified(lines, ["returnflag"], lines.select("returnflag").distinct().withColumn("rate", rate), SEED).select("eid", "returnflag")


# --- literal examples ----------------------------------------------------------------------------------------------
def _numbered_events(spark: SparkSession, d: str, places: int) -> DataFrame:
    """(sid, i, user_id): events in order, dealt to samples of ``places`` draws each; the last may have fewer."""
    at = F.col("eid") - 1
    rows = ranked(load(spark, d, "events").select("event_id", "user_id"), ["event_id", "user_id"])
    return rows.select(F.floor(at / places).alias("sid"), (at % places + 1).alias("i"), "user_id")


def _numbered_events_sql(places: int) -> str:
    return f"e AS (SELECT (r - 1) // {places} AS sid, (r - 1) % {places} + 1 AS i, user_id FROM (SELECT row_number() OVER (ORDER BY event_id, user_id) AS r, user_id FROM events))"


@query(
    "example_wor20",
    f"WITH RECURSIVE {_numbered_events_sql(8)}, seq AS (SELECT sid, 0::BIGINT AS i, []::BIGINT[] AS got FROM e WHERE i = 1"
    " UNION ALL SELECT sid, e.i, list_append(got, CASE WHEN list_contains(got, user_id % (12 + e.i) + 1) THEN 12 + e.i ELSE user_id % (12 + e.i) + 1 END)"
    " FROM seq JOIN e USING (sid) WHERE e.i = seq.i + 1) SELECT sid, got[i]::BIGINT AS eid FROM seq WHERE i > 0",
)
def example_wor20(spark: SparkSession, d: str) -> DataFrame:
    """20 elements, samples of 8; the draws are given, eight events in turn for each sample."""
    drawn = _numbered_events(spark, d, 8).withColumn("b", F.col("i") + 12).withColumn("a", F.pmod("user_id", "b") + 1)
    rooted = wor.jumped(wor.reduced(drawn.select("sid", "a", "b"), ["sid"]), ["sid"], wor.jump_count(20, 8))
    return wor.selected(rooted, ["sid"], "12").select("sid", "eid")


_PLACES = "(VALUES (1, 1, 0, 0, 1), (2, 2, 1, 5, 6), (3, 2, 1, 5, 7), (4, 3, 7, 11, 12), (5, 3, 7, 11, 13)) p(i, j, p, floor, b)"


@query(
    "example_strat",
    f"WITH RECURSIVE {_numbered_events_sql(5)}, s AS (SELECT sid, i, j, b, p + user_id % (b - p) + 1 AS a FROM e JOIN {_PLACES} USING (i)), seq AS (SELECT sid, 0::BIGINT AS i, []::BIGINT[] AS got FROM s WHERE i = 1"
    " UNION ALL SELECT sid, s.i, list_append(got, CASE WHEN list_contains(got, a) THEN b ELSE a END) FROM seq JOIN s USING (sid) WHERE s.i = seq.i + 1) SELECT sid, got[i]::BIGINT AS eid FROM seq WHERE i > 0",
)
def example_strat(spark: SparkSession, d: str) -> DataFrame:
    """Strata of 1, 6 and 6 with quotas 1, 2 and 2; the draws are given, five events in turn for each sample."""
    places = spark.sql(f"SELECT cast(i AS bigint) AS i, cast(j AS bigint) AS j, cast(p AS bigint) AS p, cast(floor AS bigint) AS floor, cast(b AS bigint) AS b FROM {_PLACES}")
    dealt = _numbered_events(spark, d, 5).join(F.broadcast(places), "i")
    drawn = dealt.select("sid", "j", "floor", (F.col("p") + F.pmod("user_id", F.col("b") - F.col("p")) + 1).alias("a"), "b")
    by = ["sid", "j"]
    return wor.selected(wor.jumped(wor.reduced(drawn, by), by, 3), by, "floor").select("sid", "eid")


@query("w9_customers", f"WITH {t.strata('orders', 'o_custkey')}, {t.threshold(6000)} SELECT j, o_custkey, d, k FROM al")
def w9_customers(spark: SparkSession, d: str) -> DataFrame:
    """Customers as strata: very many small ones; with more of them than places the twin sets no limit, and each is taken whole."""
    return stratified.allocate(stratified.stratum_sizes(load(spark, d, "orders"), ["o_custkey"]), 6000, whole=True).select("j", "o_custkey", "d", "k")


@query("w11_epochs", "SELECT vec_id, 1::BIGINT AS times FROM embeddings")
def w11_epochs(spark: SparkSession, d: str) -> DataFrame:
    """Mini-batches of one epoch: slices of a shuffle, the last one shorter, have every vector once. Vectors are counted by row, as ids may repeat."""
    vectors = ranked(load(spark, d, "embeddings").select("vec_id"), ["vec_id"])
    return batches.shuffle_batch(vectors, 50, SEED, rest=True).groupBy("eid", "vec_id").agg(F.count("*").alias("times")).select("vec_id", "times")


_LANGS = f"{t.strata('documents', 'lang')}, {t.threshold(100)}"


@query(
    "w11_quality",
    f"WITH RECURSIVE {_LANGS}, {t.sequential_strata('al', 1, SEED)}, n AS (SELECT row_number() OVER (ORDER BY lang, documents.doc_id)::BIGINT AS eid, lang, quality FROM documents LEFT JOIN labels USING (doc_id))"
    " SELECT lang, round(sum(quality)::DOUBLE * (d::DOUBLE / k), 6) AS good, round(count(*)::DOUBLE * (d::DOUBLE / k), 6) AS labelled FROM kept JOIN n USING (eid) WHERE quality IS NOT NULL GROUP BY lang, d, k",
)
def w11_quality(spark: SparkSession, d: str) -> DataFrame:
    """Labelled good documents by language, from one stratified sample of documents."""
    from ..online.spec import Agg, AggregateQuery

    docs = load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels"), "doc_id", "left")
    rows, _ = stratified.batch(docs, ["lang"], ["doc_id"], 100, SEED, samples=1)
    wanted = AggregateQuery((Agg("sum", "good", "quality"), Agg("count", "labelled")), "quality IS NOT NULL", ("lang",))
    out = estimate(rows, wanted, F.col("d"), F.col("k"), ("j", "d", "k"), bounds=False)
    return out.select("lang", F.round("good", 6).alias("good"), F.round("labelled", 6).alias("labelled"))


