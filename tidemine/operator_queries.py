"""The surrounding operators, each as a small query over the given tables with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemine.functions.storage import shared_path
from tidemine.sources.tables import load

_ALL: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def _query(sql: str | None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        _ALL[f.__name__] = (f, sql)
        return f

    return add


@_query("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity >= 45 AND l_returnflag = 'R'")
def scan_filter_project(spark, d):
    return load(spark, d, "lineitem").where((F.col("l_quantity") >= 45) & (F.col("l_returnflag") == "R")).select("l_orderkey", "l_partkey")


@_query("SELECT p_brand, p_type, count(*) n FROM part WHERE p_brand IN ('Brand#1', 'Brand#12') AND p_size BETWEEN 5 AND 40 AND p_name LIKE '%e%' AND p_retailprice IS NOT NULL GROUP BY p_brand, p_type")
def filter_predicates(spark, d):
    ok = F.col("p_brand").isin("Brand#1", "Brand#12") & F.col("p_size").between(5, 40) & F.col("p_name").like("%e%") & F.col("p_retailprice").isNotNull()
    return load(spark, d, "part").where(ok).groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))


@_query("SELECT p_brand, count(*) n, sum(l_quantity) quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def join_inner(spark, d):
    rows = load(spark, d, "lineitem", ["l_partkey", "l_quantity"]).join(load(spark, d, "part", ["p_partkey", "p_brand"]), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy("p_brand").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


@_query("SELECT c_mktsegment, count(*) n, count(o_orderkey) orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_mktsegment")
def join_left(spark, d):
    rows = load(spark, d, "customer", ["c_custkey", "c_mktsegment"]).join(load(spark, d, "orders", ["o_orderkey", "o_custkey"]), F.col("c_custkey") == F.col("o_custkey"), "left")
    return rows.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.count("o_orderkey").alias("orders"))


@_query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(spark, d):
    return load(spark, d, "orders", ["o_orderkey"]).join(load(spark, d, "lineitem", ["l_orderkey"]), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@_query("SELECT source, count(*) n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) GROUP BY source")
def join_semi(spark, d):
    good = load(spark, d, "labels", ["doc_id", "quality"]).where("quality = 1")
    return load(spark, d, "documents", ["doc_id", "source"]).join(good, "doc_id", "left_semi").groupBy("source").agg(F.count("*").alias("n"))


@_query("SELECT coalesce(a.k, b.k) k, coalesce(n_orders, 0) n_orders, coalesce(n_lines, 0) n_lines FROM (SELECT o_custkey % 50 k, count(*) n_orders FROM orders GROUP BY 1) a FULL JOIN (SELECT l_suppkey % 60 k, count(*) n_lines FROM lineitem GROUP BY 1) b ON a.k = b.k")
def join_full(spark, d):
    a = load(spark, d, "orders").groupBy((F.col("o_custkey") % 50).alias("k")).agg(F.count("*").alias("n_orders"))
    b = load(spark, d, "lineitem").groupBy((F.col("l_suppkey") % 60).alias("k")).agg(F.count("*").alias("n_lines"))
    return a.join(b, "k", "full").select("k", F.coalesce("n_orders", F.lit(0)).alias("n_orders"), F.coalesce("n_lines", F.lit(0)).alias("n_lines"))


@_query("SELECT r_name, n_name, count(*) n FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY r_name, n_name")
def join_broadcast(spark, d):
    places = load(spark, d, "nation", ["n_nationkey", "n_name", "n_regionkey"]).join(F.broadcast(load(spark, d, "region", ["r_regionkey", "r_name"])), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(spark, d, "customer", ["c_nationkey"]).join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n"))


@_query("SELECT e.event_id, arg_max(p.event_id, p.ts) previous FROM (SELECT * FROM events WHERE event_type = 'purchase') e JOIN (SELECT * FROM events WHERE event_type = 'click') p ON p.user_id = e.user_id AND p.ts < e.ts GROUP BY e.event_id")
def join_asof(spark, d):
    """Each purchase with the user's last click before it: one sort per user, no join."""
    own = load(spark, d, "events", ["event_id", "user_id", "ts", "event_type"]).where(F.col("event_type").isin("purchase", "click"))
    before = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(before)
    return own.withColumn("previous", last).where("event_type = 'purchase' AND previous IS NOT NULL").select("event_id", "previous")


@_query("WITH t AS (SELECT DISTINCT l_orderkey k, p_brand b FROM lineitem JOIN part ON l_partkey = p_partkey) SELECT x.b brand_a, y.b brand_b, count(*) n FROM t x JOIN t y ON x.k = y.k AND x.b < y.b GROUP BY 1, 2")
def join_self_pairs(spark, d):
    rows = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"]).join(load(spark, d, "part", ["p_partkey", "p_brand"]), F.col("l_partkey") == F.col("p_partkey"))
    sets = rows.groupBy("l_orderkey").agg(F.array_sort(F.collect_set("p_brand")).alias("b"))
    pairs = F.flatten(F.transform("b", lambda x, i: F.transform(F.slice("b", i + 2, F.greatest(F.size("b"), F.lit(1))), lambda y: F.struct(x.alias("brand_a"), y.alias("brand_b")))))
    return sets.select(F.explode(pairs).alias("p")).groupBy("p.brand_a", "p.brand_b").agg(F.count("*").alias("n"))


@_query("SELECT l_returnflag, l_linestatus, count(*) n, min(l_tax) least, max(l_tax) most, count(DISTINCT l_suppkey) suppliers, bool_and(l_quantity > 0) positive FROM lineitem GROUP BY l_returnflag, l_linestatus")
def aggregate_basic(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.min("l_tax").alias("least"), F.max("l_tax").alias("most"), F.count_distinct("l_suppkey").alias("suppliers"), F.bool_and(F.col("l_quantity") > 0).alias("positive"))


@_query("SELECT l_returnflag, quantile_cont(l_quantity, 0.5) median_quantity, arg_max(l_orderkey, l_extendedprice * 1000000 + l_linenumber) dearest FROM lineitem GROUP BY l_returnflag")
def aggregate_percentile(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", F.lit(0.5)).alias("median_quantity"), F.max_by("l_orderkey", F.col("l_extendedprice") * 1000000 + F.col("l_linenumber")).alias("dearest"))


@_query("SELECT p_brand, p_type, count(*) n FROM part GROUP BY ROLLUP (p_brand, p_type)")
def aggregate_rollup(spark, d):
    return load(spark, d, "part").rollup("p_brand", "p_type").agg(F.count("*").alias("n"))


@_query("SELECT p_brand, p_type, count(*) n, grouping(p_brand) g FROM part GROUP BY CUBE (p_brand, p_type)")
def aggregate_cube(spark, d):
    return load(spark, d, "part").cube("p_brand", "p_type").agg(F.count("*").alias("n"), F.grouping("p_brand").cast("bigint").alias("g"))


@_query("SELECT event_type, count(*) FILTER (hour(ts) < 12) morning, count(*) FILTER (hour(ts) >= 12) later FROM events GROUP BY event_type")
def aggregate_pivot(spark, d):
    half = F.when(F.hour("ts") < 12, "morning").otherwise("later")
    return load(spark, d, "events", ["event_type", "ts"]).withColumn("half", half).groupBy("event_type").pivot("half", ["morning", "later"]).agg(F.count(F.lit(1))).na.fill(0)


@_query("SELECT o_orderkey, row_number() OVER w rn, CAST(rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS INT) rk, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS INT) dr, CAST(ntile(3) OVER w AS INT) tile, lag(o_orderkey) OVER w before, lead(o_orderkey) OVER w after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def window_ranks(spark, d):
    w, p = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return load(spark, d, "orders").select("o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(3).over(w).alias("tile"), F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"))


@_query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) upto, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) in_day FROM events")
def window_running(spark, d):
    upto = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)
    day = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    return load(spark, d, "events", ["event_id", "user_id", "ts"]).select("event_id", F.count("*").over(upto).alias("upto"), F.count("*").over(day).alias("in_day"))


@_query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20")
def sort_limit(spark, d):
    return load(spark, d, "part", ["p_partkey", "p_retailprice"]).orderBy(F.desc("p_retailprice"), "p_partkey").limit(20)


@_query("SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def topk_per_group(spark, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return load(spark, d, "part", ["p_brand", "p_partkey", "p_retailprice"]).withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("p_brand", "p_partkey")


@_query("(SELECT o_custkey k FROM orders WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM orders WHERE o_orderstatus = 'O') EXCEPT SELECT c_custkey FROM customer WHERE c_acctbal < 0")
def set_operations(spark, d):
    orders = load(spark, d, "orders", ["o_custkey", "o_orderstatus"])
    own = orders.where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k")).intersect(orders.where("o_orderstatus = 'O'").select("o_custkey"))
    return own.subtract(load(spark, d, "customer", ["c_custkey", "c_acctbal"]).where("c_acctbal < 0").select("c_custkey"))


@_query("SELECT event_type v, count(*) n FROM (SELECT event_type FROM events UNION ALL SELECT role FROM conversations) GROUP BY v")
def union_distinct(spark, d):
    both = load(spark, d, "events").select(F.col("event_type").alias("v")).unionByName(load(spark, d, "conversations").select(F.col("role").alias("v")))
    return both.groupBy("v").agg(F.count("*").alias("n"))


@_query("SELECT p_partkey, upper(p_name) upper_name, replace(p_brand, 'Brand#', 'B') short, length(p_type) len, concat_ws('/', p_brand, p_type) path, substring(p_name, 1, 3) head, regexp_extract(p_brand, '([0-9]+)', 1) num FROM part")
def string_functions(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper("p_name").alias("upper_name"), F.regexp_replace("p_brand", "Brand#", "B").alias("short"), F.length("p_type").cast("bigint").alias("len"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.substring("p_name", 1, 3).alias("head"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("num"))


@_query("SELECT year(o_orderdate) y, month(o_orderdate) m, CAST(date_trunc('month', o_orderdate) AS DATE) first_day, count(*) n, max(date_diff('day', CAST('1992-01-01' AS DATE), CAST(o_orderdate AS DATE))) n_days FROM orders GROUP BY ALL")
def date_functions(spark, d):
    t = F.col("o_orderdate")
    return load(spark, d, "orders", ["o_orderdate"]).groupBy(F.year(t).cast("bigint").alias("y"), F.month(t).cast("bigint").alias("m"), F.to_date(F.date_trunc("month", t)).alias("first_day")).agg(F.count("*").alias("n"), F.max(F.datediff(F.to_date(t), F.lit("1992-01-01").cast("date"))).cast("bigint").alias("n_days"))


@_query("SELECT l_orderkey, l_linenumber, greatest(l_tax, l_discount) g, least(l_tax, l_discount) l, CAST(ceil(l_quantity / 7) AS BIGINT) c, CAST(floor(l_quantity / 7) AS BIGINT) f, l_partkey % 7 r, l_partkey // 7 q FROM lineitem")
def math_functions(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.greatest("l_tax", "l_discount").alias("g"), F.least("l_tax", "l_discount").alias("l"), F.ceil(F.col("l_quantity") / 7).alias("c"), F.floor(F.col("l_quantity") / 7).alias("f"), F.pmod("l_partkey", F.lit(7)).alias("r"), F.expr("l_partkey div 7").alias("q"))


@_query("WITH s AS (SELECT l_orderkey k, list_sort(list_distinct(list(l_returnflag))) flags, list_sort(list_distinct(list(CAST(l_linenumber AS VARCHAR)))) nums FROM lineitem GROUP BY k) SELECT k, array_to_string(flags, '|') flags, len(nums) n, list_contains(nums, '3') has3, array_to_string(list_filter(nums, lambda x: x > '2'), '|') above FROM s")
def array_functions(spark, d):
    s = load(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("k")).agg(F.array_sort(F.collect_set("l_returnflag")).alias("flags"), F.array_sort(F.collect_set(F.col("l_linenumber").cast("string"))).alias("nums"))
    return s.select("k", F.array_join("flags", "|").alias("flags"), F.size("nums").cast("bigint").alias("n"), F.array_contains("nums", "3").alias("has3"), F.array_join(F.filter("nums", lambda x: x > "2"), "|").alias("above"))


@_query("SELECT json_extract_string(props, '$.k') k, count(*) n FROM events GROUP BY k")
def json_functions(spark, d):
    return load(spark, d, "events", ["props"]).groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"))


@_query("SELECT conv_id, count(*) n_turns, sum(length(text)) n_chars FROM conversations GROUP BY conv_id")
def map_functions(spark, d):
    """Turn lengths by way of a map from turn to length."""
    rows = load(spark, d, "conversations", ["conv_id", "turn", "text"]).groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("turn", F.length("text")))).alias("m"))
    return rows.select("conv_id", F.size(F.map_keys("m")).cast("bigint").alias("n_turns"), F.aggregate(F.map_values("m"), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("n_chars"))


def _round_trip(fmt: str, **options):
    def query(spark, d):
        rows = load(spark, d, "part", ["p_partkey", "p_brand", "p_size"])
        path = shared_path(spark, fmt)
        rows.write.format(fmt).options(**options).save(path)
        return spark.read.schema(rows.schema).format(fmt).options(**options).load(path)

    query.__name__ = f"source_{fmt}"
    return query


for _fmt, _options in (("csv", {"header": True}), ("json", {}), ("orc", {}), ("parquet", {})):
    _query("SELECT p_partkey, p_brand, p_size FROM part")(_round_trip(_fmt, **_options))


@_query("SELECT word, count(*) n FROM (SELECT DISTINCT tx_id, word FROM (SELECT row_number() OVER () tx_id, unnest(string_split(p_name || ' ' || p_brand || ' ' || p_type, ' ')) word FROM part)) WHERE word <> '' GROUP BY word")
def source_text_baskets(spark, d):
    """Baskets from lines of text, and how many hold each word."""
    from tidemine.sources.tables import baskets_from_text

    path = shared_path(spark, "text")
    load(spark, d, "part").select(F.concat_ws(" ", "p_name", "p_brand", "p_type")).write.text(path)
    return baskets_from_text(spark, path).select(F.explode(F.array_distinct("tokens")).alias("word")).groupBy("word").agg(F.count("*").alias("n"))


@_query("SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) tx_index, o_orderkey FROM orders")
def dense_index_orders(spark, d):
    from tidemine.operators.baskets import dense_index

    return dense_index(load(spark, d, "orders", ["o_orderkey", "o_orderdate"]), ["o_orderdate", "o_orderkey"]).select("tx_index", "o_orderkey")


@_query("WITH s AS (SELECT DISTINCT p_brand item FROM lineitem JOIN part ON l_partkey = p_partkey) SELECT item, row_number() OVER (ORDER BY item) code FROM s")
def item_dictionary(spark, d):
    from tidemine.operators.baskets import dictionary
    from tidemine.sources.workloads import w1

    return dictionary(w1(spark, d))


@_query("WITH s AS (SELECT CAST(l_orderkey AS VARCHAR) k, count(DISTINCT p_brand) c FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY k) SELECT count(*) n, (SELECT count(DISTINCT p_brand) FROM lineitem JOIN part ON l_partkey = p_partkey) n_items, avg(c) mean_size, max(c) max_size FROM s")
def basket_stats(spark, d):
    from tidemine.operators.baskets import stats
    from tidemine.sources.workloads import w1

    return stats(w1(spark, d))


@_query("WITH t AS (SELECT DISTINCT l_orderkey k, p_brand b FROM lineitem JOIN part ON l_partkey = p_partkey) SELECT x.b || '|' || y.b subset_of, count(*) n FROM t x JOIN t y ON x.k = y.k AND x.b < y.b WHERE x.b = 'Brand#1' GROUP BY 1")
def superset_filter(spark, d):
    """Transactions that hold both items of a pair, for the pairs with one brand."""
    from tidemine.plans.sqlapi import contains_all
    from tidemine.sources.workloads import w1

    own = w1(spark, d).where(contains_all("items", ["Brand#1"]))
    return own.select(F.explode(F.filter("items", lambda x: x > "Brand#1")).alias("b")).groupBy(F.concat(F.lit("Brand#1|"), "b").alias("subset_of")).agg(F.count("*").alias("n"))


@_query("WITH d AS (SELECT user_id, CAST(ts AS DATE) o, list_sort(list_distinct(list(event_type))) v FROM events GROUP BY user_id, o), s AS (SELECT v, count(*) n FROM d GROUP BY v), m AS (SELECT *, unnest(range(1, (1 << len(v)) - 1)) mask FROM s) SELECT array_to_string(v, '|') itemset, n, array_to_string(list_filter(v, lambda x, i: (mask >> (i - 1)) & 1 = 1), '|') subset, array_to_string(list_filter(v, lambda x, i: (mask >> (i - 1)) & 1 = 0), '|') rest FROM m")
def udtf_subsets(spark, d):
    """The table function on every itemset that makes up a user's day."""
    from tidemine.plans.sqlapi import register, views
    from tidemine.sources.workloads import w6

    register(spark)
    views(baskets=w6(spark, d))
    days = "SELECT array_join(items, '|') itemset, count(*) n FROM baskets GROUP BY items"
    return spark.sql(f"SELECT d.itemset, d.n, s.subset, s.rest FROM ({days}) d, LATERAL proper_subsets(d.itemset) s")


@_query("WITH s AS (SELECT DISTINCT user_id, CAST(ts AS DATE) d, event_type FROM events) SELECT event_type itemset, count(*) seen FROM s GROUP BY event_type")
def sql_mine_itemsets(spark, d):
    """The first pass from SQL, on a table argument in order; its single items, as the bounds of others are not for SQL."""
    from tidemine.plans.sqlapi import register, views
    from tidemine.sources.workloads import w6

    register(spark)
    views(baskets=w6(spark, d))
    return spark.sql("SELECT itemset, seen FROM mine_itemsets(TABLE(SELECT tx_index, items FROM baskets) WITH SINGLE PARTITION ORDER BY (tx_index), 0.05) WHERE itemset NOT LIKE '%|%'")


@_query(None)
def sql_mine_itemsets_all(spark, d):
    """The first pass from SQL: the sets of all sizes, with their bounds."""
    from tidemine.plans.sqlapi import register, views
    from tidemine.sources.workloads import w6

    register(spark)
    views(baskets=w6(spark, d))
    return spark.sql("SELECT * FROM mine_itemsets(TABLE(SELECT tx_index, items FROM baskets) WITH SINGLE PARTITION ORDER BY (tx_index), 0.05)")


def _stream(spark: SparkSession, d: str, files: int = 4) -> DataFrame:
    """The events as a stream of several files in the order of time, one at a time."""
    events = load(spark, d, "events", ["event_id", "ts", "user_id", "event_type"]).withColumn("ts", F.col("ts").cast("timestamp"))
    path = shared_path(spark, "stream")
    first, last = events.agg(F.min("ts"), F.max("ts")).first()
    for k in range(files):  # one after the other, as a stream reads them by age
        begin, end = (first + (last - first) * j / files for j in (k, k + 1))
        own = (F.col("ts") >= begin) & ((F.col("ts") < end) if k < files - 1 else F.lit(True))
        events.where(own).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def _closed(spark: SparkSession, df: DataFrame) -> DataFrame:
    from tidemine.streaming.online import complete_to_files

    return complete_to_files(spark, df, shared_path(spark, "closed"), shared_path(spark, "checkpoint"))


@_query("SELECT time_bucket(INTERVAL 1 DAY, ts) w, count(*) n FROM events GROUP BY w")
def stream_windows_tumbling(spark, d):
    return _closed(spark, _stream(spark, d).groupBy(F.window("ts", "1 day").alias("o")).agg(F.count("*").alias("n"))).select(F.col("o.start").cast("timestamp_ntz").alias("w"), "n")


@_query("SELECT CAST(time_bucket(INTERVAL 1 DAY, ts) - INTERVAL (k) DAY AS TIMESTAMP) w, count(*) n FROM events, (VALUES (0), (1)) v(k) GROUP BY w")
def stream_windows_sliding(spark, d):
    return _closed(spark, _stream(spark, d).groupBy(F.window("ts", "2 days", "1 day").alias("o")).agg(F.count("*").alias("n"))).select(F.col("o.start").cast("timestamp_ntz").alias("w"), "n")


@_query("WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOUR THEN 0 ELSE 1 END fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) s FROM g) SELECT user_id, min(ts) w, count(*) n FROM s GROUP BY user_id, s")
def stream_windows_session(spark, d):
    return _closed(spark, _stream(spark, d).groupBy(F.session_window("ts", "2 hours").alias("o"), "user_id").agg(F.count("*").alias("n"))).select("user_id", F.col("o.start").cast("timestamp_ntz").alias("w"), "n")


@_query(None)
def stream_first_pass(spark, d):
    """The first pass on a stream of users' days: the newest lattice with its bounds."""
    from tidemine.operators.lattice import bounds
    from tidemine.streaming import online

    control, state = shared_path(spark, "control"), shared_path(spark, "state")
    online.set_threshold(spark, control, 0.05)
    online.first_pass(online.sessions(_stream(spark, d), "user_id", "ts", "event_type"), control, state, shared_path(spark, "checkpoint")).awaitTermination()
    return bounds(online.latest_lattice(spark, state)).drop("items")


@_query(None)
def stream_rules(spark, d):
    """What a user sees of the rules after the stream so far."""
    from tidemine.streaming import online

    control, state = shared_path(spark, "control"), shared_path(spark, "state")
    online.set_threshold(spark, control, 0.05)
    online.first_pass(online.sessions(_stream(spark, d), "user_id", "ts", "event_type"), control, state, shared_path(spark, "checkpoint")).awaitTermination()
    return online.latest_rules(spark, state, 0.05, 0.3)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, (f, _) in _ALL.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in _ALL.items() if s}
