"""Operators, functions, sources and streams around the methods, each with its twin."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import functions, operators, sources, streaming
from ..rng import uniform_sql
from ..session import shared_folder
from ..tables import load
from .registry import query

_SHOWN = "yyyy-MM-dd HH:mm:ss.SSSSSS"
_CENTS = "round(value * 100)::BIGINT"


def _events(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events")


def _cents() -> Column:
    return F.round(F.col("value") * 100).cast("long")


def _scratch(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}"


@query("scan_lineitem", "SELECT l_orderkey, l_returnflag FROM lineitem WHERE l_quantity > 45")
def scan_lineitem(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").where("l_quantity > 45").select("l_orderkey", "l_returnflag")


@query("source_roundtrip", "SELECT r_regionkey, r_name, f AS form FROM region, (VALUES ('parquet'), ('json'), ('csv'), ('orc')) u(f)")
def source_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    region, base, out = load(spark, d, "region"), _scratch(spark), None
    for form in sources.FORMATS:
        sources.write_table(region, f"{base}/{form}", form)
        part = sources.read_table(spark, f"{base}/{form}", form, "r_regionkey int, r_name string").withColumn("form", F.lit(form))
        out = part if out is None else out.unionByName(part)
    return out


@query("sink_roundtrip", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def sink_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    base = _scratch(spark)
    sources.write_table(_events(spark, d).select("event_id", "event_type"), base, partition_by=["event_type"])
    return spark.read.parquet(base).groupBy("event_type").agg(F.count("*").alias("n"))


@query("project_flat", "SELECT o_orderkey, year(o_orderdate)::INT AS y FROM orders")
def project_flat(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"))


@query("filter_flat", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('ECONOMY', 'STANDARD') AND p_name LIKE '%blue%' AND regexp_matches(p_brand, '[0-9]')")
def filter_flat(spark: SparkSession, d: str) -> DataFrame:
    part = load(spark, d, "part")
    return part.where(F.col("p_size").between(5, 20) & F.col("p_type").isin("ECONOMY", "STANDARD") & F.col("p_name").like("%blue%") & F.col("p_brand").rlike("[0-9]")).select("p_partkey")


_JOIN = "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey"


def _joined(spark: SparkSession, d: str, hint: str) -> DataFrame:
    customer = load(spark, d, "customer").hint(hint)
    return load(spark, d, "orders").join(customer, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_nationkey")


@query("join_hash", _JOIN)
def join_hash(spark: SparkSession, d: str) -> DataFrame:
    return _joined(spark, d, "shuffle_hash")


@query("join_smj", _JOIN)
def join_smj(spark: SparkSession, d: str) -> DataFrame:
    return _joined(spark, d, "merge")


@query("join_broadcast", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def join_broadcast(spark: SparkSession, d: str) -> DataFrame:
    nation = load(spark, d, "nation")  # a row for each nation at every scale
    return load(spark, d, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")


@query("join_semi", "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)")
def join_semi(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels"), "doc_id", "left_semi")


@query("join_anti", "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")
def join_anti(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels"), "doc_id", "left_anti")


@query("join_range", "SELECT a.event_id, b.event_id AS other FROM events a JOIN events b ON a.event_type = b.event_type AND b.event_id > a.event_id AND b.event_id <= a.event_id + 10")
def join_range(spark: SparkSession, d: str) -> DataFrame:
    """Ids within a distance: an equi-join on buckets as wide as the distance and their neighbours, then the range."""
    left = _events(spark, d).select("event_id", "event_type")
    right = left.withColumnRenamed("event_id", "other")
    return operators.range_join(left, right, ["event_type"], "event_id", "other", 10).select("event_id", "other")


@query("join_asof", "SELECT a.event_id, max(b.event_id) AS click FROM events a LEFT JOIN events b ON b.user_id = a.user_id AND b.event_type = 'click' AND b.event_id <= a.event_id GROUP BY a.event_id")
def join_asof(spark: SparkSession, d: str) -> DataFrame:
    """The last click of the user at or before each event: a scan in place of a theta join."""
    events = _events(spark, d).select("user_id", "event_id", "event_type")
    clicks = events.where("event_type = 'click'").select("user_id", "event_id", F.col("event_id").alias("click"))
    return operators.asof_join(events, clicks, ["user_id"], "event_id", "click").select("event_id", "click")


@query("join_interval", "SELECT a.event_id, count(*) AS near FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts GROUP BY a.event_id")
def join_interval(spark: SparkSession, d: str) -> DataFrame:
    """Events of the user in the hour up to each event: a range frame over time."""
    timed = _events(spark, d).withColumn("ts", F.col("ts").cast("timestamp"))
    return operators.count_within(timed, ["user_id"], F.unix_micros("ts"), 3_600_000_000, "near").select("event_id", "near")


@query("join_outer", "SELECT n_nationkey, count(s_suppkey) AS n FROM nation FULL JOIN supplier ON s_nationkey = n_nationkey GROUP BY n_nationkey")
def join_outer(spark: SparkSession, d: str) -> DataFrame:
    both = load(spark, d, "nation").join(load(spark, d, "supplier"), F.col("s_nationkey") == F.col("n_nationkey"), "full")
    return both.groupBy("n_nationkey").agg(F.count("s_suppkey").alias("n"))


@query("join_cross", "SELECT sid::BIGINT AS sid, r_name FROM range(3) u(sid), region")
def join_cross(spark: SparkSession, d: str) -> DataFrame:
    return spark.range(3).withColumnRenamed("id", "sid").crossJoin(F.broadcast(load(spark, d, "region").select("r_name")))


@query("agg_group", f"SELECT event_type, count(*) AS n, sum({_CENTS})::BIGINT AS cents, min(event_id) AS lo, max(event_id) AS hi FROM events GROUP BY event_type")
def agg_group(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).groupBy("event_type").agg(F.count("*").alias("n"), F.sum(_cents()).alias("cents"), F.min("event_id").alias("lo"), F.max("event_id").alias("hi"))


@query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def agg_distinct(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@query("agg_quantile", f"SELECT event_type, quantile_disc({_CENTS}, 0.5)::BIGINT AS half, arg_max(event_id, {_CENTS} * 1000000 + event_id) AS top FROM events GROUP BY event_type")
def agg_quantile(spark: SparkSession, d: str) -> DataFrame:
    half = F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY cast(round(value * 100) AS bigint))")
    return _events(spark, d).groupBy("event_type").agg(half.cast("long").alias("half"), F.max_by("event_id", _cents() * 1000000 + F.col("event_id")).alias("top"))


@query("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_linestatus)::INT AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping("l_linestatus").cast("int").alias("g"))


@query("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("agg_conditional", "SELECT event_type, count(*) FILTER (user_id < 50) AS low, count(*) FILTER (user_id >= 50) AS high FROM events GROUP BY event_type")
def agg_conditional(spark: SparkSession, d: str) -> DataFrame:
    side = F.when(F.col("user_id") < 50, "low").otherwise("high")
    return _events(spark, d).withColumn("side", side).groupBy("event_type").pivot("side", ["low", "high"]).count()


@query("win_rank", "SELECT event_id, (rank() OVER w)::INT AS r, (dense_rank() OVER w)::INT AS dr, (ntile(4) OVER (PARTITION BY user_id ORDER BY event_id))::INT AS q FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_type)")
def win_rank(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_type")
    return _events(spark, d).select("event_id", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("user_id").orderBy("event_id")).alias("q"))


@query("win_frames", f"SELECT event_id, sum({_CENTS}) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING)::BIGINT AS s FROM events")
def win_frames(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).select("event_id", F.sum(_cents()).over(Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 1)).alias("s"))


@query("win_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def win_lag(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_id")
    return _events(spark, d).select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"))


@query("sort_topk", f"SELECT event_id, {_CENTS} AS cents FROM events ORDER BY cents DESC, event_id LIMIT 25")
def sort_topk(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).select("event_id", _cents().alias("cents")).orderBy(F.desc("cents"), "event_id").limit(25)


@query("set_union", "SELECT n_name AS name FROM nation UNION ALL SELECT r_name FROM region")
def set_union(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "nation").select(F.col("n_name").alias("name")).unionByName(load(spark, d, "region").select(F.col("r_name").alias("name")))


@query("set_intersect", "SELECT s_nationkey FROM supplier INTERSECT ALL SELECT c_nationkey FROM customer")
def set_intersect(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "supplier").select("s_nationkey").intersectAll(load(spark, d, "customer").select("c_nationkey"))


@query("set_except", "SELECT doc_id FROM documents EXCEPT ALL SELECT doc_id FROM labels")
def set_except(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "documents").select("doc_id").exceptAll(load(spark, d, "labels").select("doc_id"))


@query("fn_math", "SELECT event_id, round(ln(1 + event_id), 9) AS l, (event_id % 7)::BIGINT AS m, ceil(event_id / 7.0::DOUBLE)::BIGINT AS c FROM events")
def fn_math(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).select("event_id", F.round(F.log1p("event_id"), 9).alias("l"), F.pmod("event_id", F.lit(7)).alias("m"), F.ceil(F.col("event_id") / 7.0).alias("c"))


@query("fn_string", "SELECT p_partkey, split_part(p_name, ' ', 1) AS first, upper(substr(p_name, 1, 3)) AS head, concat_ws('-', p_brand, p_type) AS both FROM part")
def fn_string(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").select("p_partkey", F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.upper(F.substring("p_name", 1, 3)).alias("head"), F.concat_ws("-", "p_brand", "p_type").alias("both"))


@query("fn_date", "SELECT o_orderkey, year(o_orderdate)::INT AS y, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days, year(date_trunc('quarter', o_orderdate))::INT AS q FROM orders")
def fn_date(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).alias("days"), F.year(F.date_trunc("quarter", "o_orderdate")).alias("q"))


@query("fn_array", "SELECT vec_id, len(embedding)::INT AS n, list_sum(list_transform(embedding, lambda x: round(x * 1000)::BIGINT))::BIGINT AS s FROM embeddings")
def fn_array(spark: SparkSession, d: str) -> DataFrame:
    """Products in the column's own single precision, as in SQL: in double precision others round up. Null elements don't count."""
    scaled = F.filter(F.transform("embedding", lambda x: F.round(x * F.lit(1000).cast("float")).cast("long")), F.isnotnull)
    total = F.when(F.array_size(scaled) > 0, F.aggregate(scaled, F.lit(0).cast("long"), lambda a, x: a + x))
    return load(spark, d, "embeddings").select("vec_id", F.array_size("embedding").alias("n"), total.alias("s"))


@query("fn_map", "SELECT event_type, count(*) AS d FROM events GROUP BY event_type")
def fn_map(spark: SparkSession, d: str) -> DataFrame:
    """An allocation as one map of strata to sizes, and back."""
    sizes = _events(spark, d).groupBy("event_type").agg(F.count("*").alias("d"))
    whole = sizes.agg(F.map_from_entries(F.collect_list(F.struct("event_type", "d"))).alias("m"))
    return whole.select(F.explode("m").alias("event_type", "d"))


@query("fn_json", "SELECT event_id, json_extract_string(props, '$.' || json_keys(props)[1]) AS first FROM events")
def fn_json(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).select("event_id", F.expr("get_json_object(props, concat('$.', json_object_keys(props)[0]))").alias("first"))


@query("fn_bits", "SELECT event_id, xor(event_id, 21)::BIGINT AS x, (event_id >> 2)::BIGINT AS s, bit_count(event_id)::INT AS c FROM events")
def fn_bits(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).select("event_id", F.col("event_id").bitwiseXOR(F.lit(21)).alias("x"), F.shiftright("event_id", 2).alias("s"), F.bit_count("event_id").alias("c"))


@query("udf_policy", "SELECT event_type, ceil(sqrt(count(*)))::BIGINT AS k FROM events GROUP BY event_type")
def udf_policy(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).groupBy("event_type").agg(F.count("*").alias("d")).select("event_type", functions.root_quota("d").alias("k"))


@query("udaf_moments", "SELECT event_type, round(var_samp(event_id), 3) AS v FROM events GROUP BY event_type")
def udaf_moments(spark: SparkSession, d: str) -> DataFrame:
    return _events(spark, d).groupBy("event_type").agg(F.round(functions.sample_variance(F.col("event_id").cast("double")), 3).alias("v"))


@query("udtf_expand", "SELECT r_name, c::INT AS copy_no FROM region, unnest(generate_series(1, r_regionkey)) u(c)")
def udtf_expand(spark: SparkSession, d: str) -> DataFrame:
    functions.register(spark)
    load(spark, d, "region").createOrReplaceTempView("quota_region")
    return spark.sql("SELECT r_name, copy_no FROM quota_region, LATERAL expand_counts(r_regionkey)")


def _window_sql(start: str, extra: str = "") -> str:
    kept = f"(SELECT * FROM events WHERE {uniform_sql(['event_id'], 7, 'stream')} < 0.5)"
    return f"SELECT {start} AS start, event_type, count(*)::DOUBLE / 0.5 AS n_estimate, sum({_CENTS})::DOUBLE / 0.5 AS cents_estimate FROM {kept}{extra} GROUP BY ALL"


@query("stream_tumbling", _window_sql("strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S.%f')"))
def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    out = streaming.windowed_estimate(_events(spark, d), streaming.tumbling(), 0.5, 7)
    return out.withColumn("start", F.date_format("start", _SHOWN))


@query("stream_sliding", _window_sql("strftime(date_trunc('hour', ts) - to_hours(o::INT), '%Y-%m-%d %H:%M:%S.%f')", ", range(2) u(o)"))
def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    out = streaming.windowed_estimate(_events(spark, d), streaming.sliding(), 0.5, 7)
    return out.withColumn("start", F.date_format("start", _SHOWN))


@query(
    "stream_session",
    "WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),"
    " b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f') AS start, count(*) AS n FROM b GROUP BY user_id, s",
)
def stream_session(spark: SparkSession, d: str) -> DataFrame:
    return streaming.sessions(_events(spark, d)).withColumn("start", F.date_format("start", _SHOWN))
