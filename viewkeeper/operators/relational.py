"""Operators that view definitions are written with, each with a query on the given tables and the same in SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.matching import null_safe_join
from ..sources import tables as t

Query = Callable[[SparkSession, str], DataFrame]
CENTS = "decimal(38,4)"


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Points inside [low, high) of spans, by bins of `width`: an equijoin on the bins that a span covers, then the exact test.

    Every pair is found in the point's own bin, so once. Choose a width of about the usual length of a span."""
    p = points.withColumn("__bin", F.floor(F.col(at) / width))
    s = spans.where(F.col(low) < F.col(high)).withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    return p.join(s, "__bin").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("__bin")


def as_of(left: DataFrame, right: DataFrame, by: list[str], at: str, values: list[str], tie: str) -> DataFrame:
    """For each left row the values of the last right row of its `by` at or before it: one window over both, no pairs.

    At one time the right rows come first, in order of `tie`."""
    a = left.withColumn("__left", F.lit(1)).withColumns({f"__{v}": F.lit(None).cast(right.schema[v].dataType) for v in values})
    b = right.select(*by, at, F.col(tie).alias("__tie"), *[F.col(v).alias(f"__{v}") for v in values]).withColumn("__left", F.lit(0))
    both = a.withColumn("__tie", F.lit(None).cast(right.schema[tie].dataType)).unionByName(b, allowMissingColumns=True)
    before = Window.partitionBy(*by).orderBy(at, "__left", F.col("__tie").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumns({v: F.last(f"__{v}", ignorenulls=True).over(before) for v in values})
    return found.where("__left = 1").select(*left.columns, *values)


def salted_count(df: DataFrame, keys: list[str], salts: int = 64) -> DataFrame:
    """Counts by key in two steps, for collections that do not combine before the shuffle: first by key and salt."""
    return df.withColumn("__salt", (F.rand(7) * salts).cast("int")).groupBy(*keys, "__salt").agg(F.count(F.lit(1)).alias("n")).groupBy(*keys).agg(F.sum("n").alias("n"))


def sessions(events: DataFrame, by: str, at: str, gap_seconds: int) -> DataFrame:
    """Runs of a key's events with no pause of `gap_seconds` or more: key, first, last, n."""
    own = Window.partitionBy(by).orderBy(at, "event_id")
    pause = F.unix_timestamp(F.col(at).cast("timestamp")) - F.unix_timestamp(F.lag(at).over(own).cast("timestamp"))
    marked = events.withColumn("__new", F.coalesce((pause >= gap_seconds).cast("int"), F.lit(1))).withColumn("__session", F.sum("__new").over(own.rowsBetween(Window.unboundedPreceding, 0)))
    return marked.groupBy(by, "__session").agg(F.min(at).alias("first_ts"), F.max(at).alias("last_ts"), F.count(F.lit(1)).alias("n")).drop("__session")


def _tables(*names: str):
    """Query functions that get the named tables."""

    def wrap(f: Callable[..., DataFrame]) -> Query:
        return lambda spark, sf_dir: f(*(t.scan(spark, sf_dir, n) for n in names))

    return wrap


def _money(column: str) -> F.Column:
    return F.col(column).cast("decimal(12,2)")


def _join(hint: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        o, c = t.scan(spark, sf_dir, "orders"), t.scan(spark, sf_dir, "customer")
        return o.join(c.hint(hint), o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))

    return query


def _lines(f: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(t.lines_raw(spark, sf_dir))


@_tables("orders")
def _rank_orders(o):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return o.select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(3).over(w).alias("third"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@_tables("events")
def _lag_events(e):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), F.first("event_id").over(whole).alias("first_id"), F.last("event_id").over(whole).alias("last_id"), F.nth_value("event_id", 2).over(whole).alias("second_id"))


@_tables("orders")
def _running(o):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return o.select("o_orderkey", F.sum(_money("o_totalprice")).over(w).cast(CENTS).alias("running"))


@_tables("events")
def _range_7d(e):
    w = Window.partitionBy("user_id").orderBy(F.unix_timestamp(F.col("ts").cast("timestamp"))).rangeBetween(-7 * 86400, 0)
    return e.select("event_id", F.count(F.lit(1)).over(w).alias("n_7d"))


@_tables("nation")
def _self_nation(n):
    a, b = n.alias("a"), n.alias("b")
    return a.join(b, (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("one"), F.col("b.n_name").alias("other"))


@_tables("part")
def _price_band(p):
    """Parts in price bands. The bands are a fixed table of three rows, so a nested loop over them is one pass."""
    bands = p.sparkSession.createDataFrame([("low", 0.0, 1000.0), ("mid", 1000.0, 1500.0), ("high", 1500.0, 1e9)], "band string, low double, high double")
    return p.join(F.broadcast(bands), (p.p_retailprice >= bands.low) & (p.p_retailprice < bands.high)).select("p_partkey", "band")


@_tables("events", "orders")
def _range_whole(e, o):
    """Events at which an order was under way: from its key's number, for as long as its customer's says, so that the spans cover all events."""
    spans = o.select("o_orderkey", F.col("o_orderkey").alias("low"), (F.col("o_orderkey") + 1 + F.col("o_custkey") % 50).alias("high"))
    return range_join(e.select("event_id"), spans, "event_id", "low", "high", 32).select("event_id", "o_orderkey")


@_lines
def _math_whole(l):
    return l.select("l_orderkey", "l_linenumber", "l_partkey", F.round(F.col("l_extendedprice"), 0).cast(CENTS).alias("r"), F.abs(F.col("l_quantity") - 25).cast(CENTS).alias("a"), F.pmod("l_partkey", F.lit(7)).alias("m"), F.floor(F.col("l_extendedprice") / 100).cast("long").alias("f"), F.expr("try_divide(l_suppkey, l_linenumber - 1)").alias("d"))


@_tables("events")
def _asof_events(e):
    left = e.where("event_id % 3 = 0").select("event_id", "user_id", "ts")
    right = e.where("event_id % 3 <> 0").select(F.col("event_id").alias("prior_id"), "user_id", "ts")
    return as_of(left, right, ["user_id"], "ts", ["prior_id"], "prior_id").select("event_id", "prior_id")


@_tables("events", "orders")
def _full_outer(e, o):
    a = e.groupBy("user_id").agg(F.count(F.lit(1)).alias("n_events"))
    b = o.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n_orders"))
    return a.join(b, a.user_id == b.o_custkey, "full_outer").select(F.coalesce("user_id", "o_custkey").alias("k"), "n_events", "n_orders")


@_tables("orders")
def _nullsafe(o):
    keyed = o.select("o_orderkey", F.when(F.col("o_custkey") % 7 > 0, F.col("o_custkey") % 7).alias("k"))
    keys = keyed.where("o_orderkey % 50 = 0").select("k").distinct()
    return null_safe_join(keyed, keys, ["k"], "left_semi")


@_tables("embeddings")
def _array_norm(e):
    """Squares in thousandths, so that the sum is of whole numbers."""
    square = lambda x: F.floor(x.cast("double") * x.cast("double") * 1000).cast("long")
    return e.select("vec_id", F.size("embedding").alias("width"), F.aggregate(F.transform("embedding", square), F.lit(0).cast("long"), lambda a, b: a + b).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).alias("n_positive"))


@_tables("documents", "labels")
def _label_rates(d, l):
    return d.join(l, "doc_id").groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.sum("quality").alias("n_good"), F.sum("toxic").alias("n_toxic"))


def _hash_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return t.scan(spark, sf_dir, "nation").select("n_nationkey", F.xxhash64("n_name").alias("x"), F.hash("n_name").alias("h"), F.sha2("n_name", 256).alias("s"))


def _udf_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A vectorised function of the user's own."""
    @F.pandas_udf("long")
    def vowels(s: pd.Series) -> pd.Series:
        return s.str.count("[aeiou]").astype("int64")

    return t.scan(spark, sf_dir, "part").select("p_partkey", vowels("p_name").alias("n_vowels"))


def _udaf_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("long")
    def spread(v: pd.Series) -> int:
        return int(v.max() - v.min())

    return t.scan(spark, sf_dir, "part").groupBy("p_brand").agg(spread("p_size").alias("spread"))


def _udtf_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Copies spelled out by a table function instead of an explode."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="nth: int")
    class Copies:
        def eval(self, n: int):
            for i in range(n or 0):
                yield (i,)

    spark.udtf.register("vk_copies", Copies)
    t.scan(spark, sf_dir, "nation").select("n_name", (F.col("n_nationkey") % 4).cast("int").alias("n")).createOrReplaceTempView("vk_counted")
    return spark.sql("SELECT n_name, nth FROM vk_counted, LATERAL vk_copies(n)")


#: name: (query, SQL for DuckDB, or None where engines cannot agree on the values).
CATALOG: dict[str, tuple[Query, str | None]] = {
    "scan_orders": (_tables("orders")(lambda o: o.select("o_orderkey", "o_orderstatus", _money("o_totalprice").alias("price"))), "SELECT o_orderkey, o_orderstatus, o_totalprice::DECIMAL(12,2) AS price FROM orders"),
    "proj_v1": (_lines(lambda l: l.select("l_orderkey", "l_partkey", "l_quantity", "l_extendedprice")), "SELECT l_orderkey, l_partkey, l_quantity::DECIMAL(12,2) AS l_quantity, l_extendedprice::DECIMAL(12,2) AS l_extendedprice FROM lineitem"),
    "filter_date_1998": (_tables("orders")(lambda o: o.where("o_orderdate >= TIMESTAMP_NTZ'1998-01-01' AND o_orderdate < TIMESTAMP_NTZ'1999-01-01'").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_orderdate >= '1998-01-01' AND o_orderdate < '1999-01-01'"),
    "filter_misc": (_tables("part")(lambda p: p.where("p_size BETWEEN 5 AND 20 AND p_brand LIKE 'Brand%' AND p_type IS NOT NULL AND p_partkey IN (1, 2, 3, 5, 8, 13, 21, 34) OR p_name RLIKE '^[a-c]' AND NOT p_size <=> 3").select("p_partkey")), "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand LIKE 'Brand%' AND p_type IS NOT NULL AND p_partkey IN (1, 2, 3, 5, 8, 13, 21, 34) OR regexp_matches(p_name, '^[a-c]') AND p_size IS DISTINCT FROM 3"),
    "join_inner_bhj": (_join("broadcast"), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "join_inner_shj": (_join("shuffle_hash"), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "join_inner_smj": (_join("merge"), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "join_full_outer_delta": (_full_outer, "SELECT coalesce(user_id, o_custkey) AS k, n_events, n_orders FROM (SELECT user_id, count(*) AS n_events FROM events GROUP BY 1) FULL JOIN (SELECT o_custkey, count(*) AS n_orders FROM orders GROUP BY 1) ON user_id = o_custkey"),
    "semi_affected_groups": (_lines(lambda l: null_safe_join(l.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n")), l.where("l_linenumber = 7"), ["l_orderkey"], "left_semi")), "SELECT l_orderkey, count(*) AS n FROM lineitem WHERE l_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_linenumber = 7) GROUP BY 1"),
    "anti_keyed_delete": (_tables("orders")(lambda o: null_safe_join(o, o.where("o_orderkey % 20 = 0"), ["o_orderkey"], "left_anti").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_orderkey % 20 <> 0"),
    "anti_orders_no_lines": (_tables("orders", "lineitem")(lambda o, l: o.join(l, o.o_orderkey == l.l_orderkey, "left_anti").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)"),
    "join_left_right_whole": (_tables("customer", "orders")(lambda c, o: o.join(c, o.o_custkey == c.c_custkey, "right").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))), "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1"),
    "join_nullsafe": (_nullsafe, "WITH k AS (SELECT o_orderkey, nullif(o_custkey % 7, 0) AS k FROM orders) SELECT o_orderkey, k FROM k WHERE EXISTS (SELECT 1 FROM k x WHERE x.o_orderkey % 50 = 0 AND x.k IS NOT DISTINCT FROM k.k)"),
    "join_theta_price_band": (_price_band, "SELECT p_partkey, band FROM part JOIN (VALUES ('low', 0, 1000), ('mid', 1000, 1500), ('high', 1500, 1e9)) b(band, low, high) ON p_retailprice >= low AND p_retailprice < high"),
    "join_range_events_whole": (_range_whole, "SELECT event_id, o_orderkey FROM events JOIN orders ON event_id >= o_orderkey AND event_id < o_orderkey + 1 + o_custkey % 50"),
    "join_asof_events": (_asof_events, "SELECT l.event_id, (SELECT max_by(r.event_id, (r.ts, r.event_id)) FROM events r WHERE r.event_id % 3 <> 0 AND r.user_id = l.user_id AND r.ts <= l.ts) AS prior_id FROM events l WHERE l.event_id % 3 = 0"),
    "join_self_nation": (_self_nation, "SELECT a.n_name AS one, b.n_name AS other FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey"),
    "agg_vlarge": (_lines(lambda l: l.groupBy("l_orderkey").agg(F.sum("l_quantity").cast(CENTS).alias("q"), F.count(F.lit(1)).alias("n"))), "SELECT l_orderkey, sum(l_quantity::DECIMAL(12,2))::DECIMAL(38,4) AS q, count(*) AS n FROM lineitem GROUP BY 1"),
    "agg_vsmall": (_lines(lambda l: l.groupBy("l_linenumber").agg(F.sum("l_quantity").cast(CENTS).alias("q"), F.count(F.lit(1)).alias("n"))), "SELECT l_linenumber, sum(l_quantity::DECIMAL(12,2))::DECIMAL(38,4) AS q, count(*) AS n FROM lineitem GROUP BY 1"),
    "agg_minmax": (_lines(lambda l: l.groupBy("l_suppkey").agg(F.min("l_shipdate").alias("first"), F.max("l_extendedprice").alias("most"))), "SELECT l_suppkey, min(l_shipdate) AS first, max(l_extendedprice::DECIMAL(12,2)) AS most FROM lineitem GROUP BY 1"),
    "agg_collect_sorted": (_tables("orders")(lambda o: o.groupBy("o_custkey").agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list("o_orderkey")), lambda x: x.cast("string"))).alias("orders"), F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest"))), "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderkey) AS orders, max_by(o_orderkey, (o_orderdate, o_orderkey)) AS latest FROM orders GROUP BY 1"),
    "agg_count_distinct": (_tables("orders")(lambda o: o.groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("n"))), "SELECT o_orderpriority, count(DISTINCT o_custkey) AS n FROM orders GROUP BY 1"),
    "agg_having": (_lines(lambda l: l.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n")).where("n > 5")), "SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 5"),
    "agg_salted": (_lines(lambda l: salted_count(l, ["l_returnflag"])), "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY 1"),
    "agg_rollup": (_lines(lambda l: l.rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("level"))), "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus)::INT AS level FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"),
    "agg_cube": (_lines(lambda l: l.cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("level"))), "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus)::INT AS level FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"),
    "agg_grouping_sets": (_lines(lambda l: l.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")]], F.col("l_returnflag"), F.col("l_linestatus")).agg(F.count(F.lit(1)).alias("n"))), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))"),
    "agg_pivot_returnflag": (_lines(lambda l: l.groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).select("l_linenumber", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in "ANR"])), "SELECT l_linenumber, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY 1"),
    "agg_approximate": (_lines(lambda l: l.agg(F.approx_count_distinct("l_orderkey").alias("n"), F.percentile_approx("l_quantity", 0.5).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("parts"))), None),
    "win_rank_orders": (_rank_orders, "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(3) OVER w AS third, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"),
    "win_copy_number": (_lines(lambda l: l.select("l_partkey", "l_suppkey", F.row_number().over(Window.partitionBy("l_partkey", "l_suppkey").orderBy(F.lit(1))).alias("nth"))), "SELECT l_partkey, l_suppkey, row_number() OVER (PARTITION BY l_partkey, l_suppkey) AS nth FROM lineitem"),
    "win_lag_events": (_lag_events, "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_id) OVER x AS first_id, last_value(event_id) OVER x AS last_id, nth_value(event_id, 2) OVER x AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id), x AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    "win_running_sum": (_running, "SELECT o_orderkey, (sum(o_totalprice::DECIMAL(12,2)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING))::DECIMAL(38,4) AS running FROM orders"),
    "win_range_7d": (_range_7d, "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts)) RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS n_7d FROM events"),
    "topk_revenue": (_lines(lambda l: l.groupBy("l_partkey").agg(F.sum(F.col("l_quantity") * F.col("l_extendedprice")).cast(CENTS).alias("revenue")).orderBy(F.desc("revenue"), "l_partkey").limit(25)), "SELECT l_partkey, sum(l_quantity::DECIMAL(12,2) * l_extendedprice::DECIMAL(12,2))::DECIMAL(38,4) AS revenue FROM lineitem GROUP BY 1 ORDER BY revenue DESC, l_partkey LIMIT 25"),
    "topk_per_group": (_tables("part")(lambda p: p.withColumn("rn", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("rn <= 3").select("p_brand", "p_partkey", "rn")), "SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rn FROM part QUALIFY rn <= 3"),
    "set_union_all": (_tables("customer", "supplier")(lambda c, s: c.select("c_nationkey").union(s.select("s_nationkey"))), "SELECT c_nationkey FROM customer UNION ALL SELECT s_nationkey FROM supplier"),
    "set_union": (_tables("customer", "supplier")(lambda c, s: c.select("c_nationkey").union(s.select("s_nationkey")).distinct()), "SELECT c_nationkey FROM customer UNION SELECT s_nationkey FROM supplier"),
    "set_intersect": (_tables("customer", "supplier")(lambda c, s: c.select("c_nationkey").intersect(s.select("s_nationkey"))), "SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier"),
    "set_intersect_all": (_tables("customer", "supplier")(lambda c, s: c.select("c_nationkey").intersectAll(s.select("s_nationkey"))), "SELECT c_nationkey FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier"),
    "set_except": (_tables("orders", "customer")(lambda o, c: c.select("c_custkey").subtract(o.where("o_orderkey % 3 = 0").select("o_custkey"))), "SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders WHERE o_orderkey % 3 = 0"),
    "set_except_all": (_tables("customer", "supplier")(lambda c, s: c.select("c_nationkey").exceptAll(s.select("s_nationkey"))), "SELECT c_nationkey FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier"),
    "sub_exists_delta": (_tables("orders", "lineitem")(lambda o, l: o.join(l.where("l_linenumber = 7"), o.o_orderkey == l.l_orderkey, "left_semi").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_linenumber = 7)"),
    "fn_string": (_tables("part")(lambda p: p.select("p_partkey", F.upper("p_name").alias("up"), F.substring("p_type", 1, 4).alias("head"), F.concat_ws("-", "p_brand", "p_size").alias("both"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.length(F.trim("p_name")).alias("n"), F.split("p_name", " ")[0].alias("first"))), "SELECT p_partkey, upper(p_name) AS up, substring(p_type, 1, 4) AS head, p_brand || '-' || p_size AS both, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, length(trim(p_name)) AS n, split(p_name, ' ')[1] AS first FROM part"),
    "fn_date": (_tables("orders")(lambda o: o.select("o_orderkey", F.year("o_orderdate").alias("y"), F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month"), F.date_add(F.col("o_orderdate").cast("date"), 30).alias("due"), F.datediff(F.lit("2002-01-01").cast("date"), F.col("o_orderdate").cast("date")).alias("age"))), "SELECT o_orderkey, year(o_orderdate)::INT AS y, date_trunc('month', o_orderdate)::TIMESTAMP AS month, (o_orderdate::DATE + 30)::DATE AS due, date_diff('day', o_orderdate::DATE, DATE '2002-01-01')::INT AS age FROM orders"),
    "fn_math_whole": (_math_whole, "SELECT l_orderkey, l_linenumber, l_partkey, round(l_extendedprice::DECIMAL(12,2), 0)::DECIMAL(38,4) AS r, abs(l_quantity::DECIMAL(12,2) - 25)::DECIMAL(38,4) AS a, l_partkey % 7 AS m, floor(l_extendedprice::DECIMAL(12,2) / 100)::BIGINT AS f, l_suppkey / nullif(l_linenumber - 1, 0) AS d FROM lineitem"),
    "fn_null": (_tables("orders")(lambda o: o.select("o_orderkey", F.when(F.col("o_orderstatus") == "F", "done").otherwise("open").alias("s"), F.coalesce(F.nullif("o_orderpriority", F.lit("5-LOW")), F.lit("none")).alias("p"), F.greatest("o_orderkey", "o_custkey").alias("g"), F.least("o_orderkey", "o_custkey").alias("l"))), "SELECT o_orderkey, CASE WHEN o_orderstatus = 'F' THEN 'done' ELSE 'open' END AS s, coalesce(nullif(o_orderpriority, '5-LOW'), 'none') AS p, greatest(o_orderkey, o_custkey) AS g, least(o_orderkey, o_custkey) AS l FROM orders"),
    "fn_array_norm": (_array_norm, "SELECT vec_id, len(embedding)::INT AS width, list_sum(list_transform(embedding, lambda x: floor(x::DOUBLE * x::DOUBLE * 1000)::BIGINT))::BIGINT AS norm, len(list_filter(embedding, lambda x: x > 0))::INT AS n_positive FROM embeddings"),
    "fn_json_props": (_tables("events")(lambda e: e.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2"))), "SELECT event_id, (props->>'k')::INT AS k, (props->>'k')::INT AS k2 FROM events"),
    "fn_hash": (_hash_rows, None),
    "fn_hash_sha2": (_tables("nation")(lambda n: n.select("n_nationkey", F.sha2("n_name", 256).alias("s"), F.md5("n_name").alias("m"))), "SELECT n_nationkey, sha256(n_name) AS s, md5(n_name) AS m FROM nation"),
    "view_events_by_k": (_tables("events")(lambda e: e.groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count(F.lit(1)).alias("n"))), "SELECT (props->>'k')::INT AS k, count(*) AS n FROM events GROUP BY 1"),
    "view_docs_by_lang_source": (_tables("documents")(lambda d: d.groupBy("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))), "SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ALL"),
    "view_label_rates": (_label_rates, "SELECT source, count(*) AS n, sum(quality)::BIGINT AS n_good, sum(toxic)::BIGINT AS n_toxic FROM documents JOIN labels USING (doc_id) GROUP BY 1"),
    "view_pages_by_host": (_tables("pages")(lambda p: p.groupBy(F.regexp_extract("url", "^https?://([^/#?]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))), "SELECT regexp_extract(url, '^https?://([^/#?]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1"),
    "view_turns_by_role": (_tables("conversations")(lambda c: c.groupBy("role").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("chars"))), "SELECT role, count(*) AS n, sum(length(text))::BIGINT AS chars FROM conversations GROUP BY 1"),
    "sessions_events": (_tables("events")(lambda e: sessions(e, "user_id", "ts", 86_400)), "WITH p AS (SELECT *, coalesce((floor(epoch(ts)) - floor(epoch(lag(ts) OVER w)) >= 86400)::INT, 1) AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM p) SELECT user_id, min(ts) AS first_ts, max(ts) AS last_ts, count(*) AS n FROM s GROUP BY user_id, s"),
    "udf_vowels": (_udf_length, "SELECT p_partkey, len(regexp_extract_all(p_name, '[aeiou]'))::BIGINT AS n_vowels FROM part"),
    "udf_spread": (_udaf_spread, "SELECT p_brand, (max(p_size) - min(p_size))::BIGINT AS spread FROM part GROUP BY 1"),
    "udtf_copies": (_udtf_copies, "SELECT n_name, range::INT AS nth FROM nation, range(4) WHERE range < n_nationkey % 4"),
}


def queries() -> dict[str, Query]:
    return {name: q for name, (q, _) in CATALOG.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in CATALOG.items() if sql}


