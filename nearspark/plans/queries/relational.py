"""The relational surface that the methods rest on: scans, joins, aggregates, windows, nested types, twins of streams."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ...functions.metrics import l
from ...operators import exact
from ...sources.points import embeddings, read, split

QUERIES, SQL = {}, {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def n(name: str = "n"):
    return F.count(F.lit(1)).alias(name)


def r(col, places: int = 4):
    return F.round(col, places)


@query("SELECT l_returnflag, round(sum(l_quantity), 4) AS qty FROM lineitem WHERE l_quantity > 30 GROUP BY l_returnflag")
def scan_pruned_lineitem(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").where("l_quantity > 30").groupBy("l_returnflag").agg(r(F.sum("l_quantity")).alias("qty"))


@query("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'large' END AS size, round(coalesce(try_cast(substr(p_brand, 7) AS INTEGER), 0) * 1.5, 4) AS brand, round(p_retailprice / 1000, 4) AS price FROM part")
def proj_part_features(spark, sf_dir):
    size = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "mid").otherwise("large")
    brand = F.coalesce(F.substring("p_brand", 7, 10).try_cast("int"), F.lit(0)) * 1.5
    return read(spark, sf_dir, "part").select("p_partkey", size.alias("size"), r(brand).alias("brand"), r(F.col("p_retailprice") / 1000).alias("price"))


@query("SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND NOT l_linestatus LIKE 'F%' AND l_shipdate IS NOT NULL")
def filter_lineitem(spark, sf_dir):
    keep = F.col("l_quantity").between(10, 12) & F.col("l_returnflag").isin("A", "R") & ~F.col("l_linestatus").like("F%") & F.col("l_shipdate").isNotNull()
    return read(spark, sf_dir, "lineitem").where(keep).select("l_orderkey", "l_partkey", "l_quantity")


@query("SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_orders_customer(spark, sf_dir):
    both = read(spark, sf_dir, "orders").join(read(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return both.groupBy("c_mktsegment").agg(n(), r(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT p_partkey FROM part LEFT JOIN lineitem ON p_partkey = l_partkey WHERE l_partkey IS NULL")
def join_left_part_unsold(spark, sf_dir):
    return read(spark, sf_dir, "part").join(read(spark, sf_dir, "lineitem"), F.col("p_partkey") == F.col("l_partkey"), "left").where("l_partkey IS NULL").select("p_partkey")


@query("SELECT coalesce(c_nationkey, s_nationkey) AS nation, coalesce(c, 0) AS customers, coalesce(s, 0) AS suppliers FROM (SELECT c_nationkey, count(*) AS c FROM customer GROUP BY 1) x FULL JOIN (SELECT s_nationkey, count(*) AS s FROM supplier GROUP BY 1) y ON c_nationkey = s_nationkey")
def join_full_nations(spark, sf_dir):
    x = read(spark, sf_dir, "customer").groupBy("c_nationkey").agg(n("c"))
    y = read(spark, sf_dir, "supplier").groupBy("s_nationkey").agg(n("s"))
    return x.join(y, F.col("c_nationkey") == F.col("s_nationkey"), "full").select(F.coalesce("c_nationkey", "s_nationkey").alias("nation"), F.coalesce("c", F.lit(0)).alias("customers"), F.coalesce("s", F.lit(0)).alias("suppliers"))


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def semi_customer_orders(spark, sf_dir):
    return read(spark, sf_dir, "customer").join(read(spark, sf_dir, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def anti_customer_orders(spark, sf_dir):
    return read(spark, sf_dir, "customer").join(read(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 50")
def theta_supplier_acctbal(spark, sf_dir):
    """A distance condition as an equi-join of bins."""
    points = read(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"), F.array("s_acctbal").alias("v"))
    return exact.within_pairs(points, 50.0, l(1), 1).select("a", "b")


@query("SELECT a.c_custkey AS a, b.c_custkey AS b FROM customer a JOIN customer b ON a.c_custkey < b.c_custkey AND b.c_acctbal BETWEEN a.c_acctbal - 1 AND a.c_acctbal + 1")
def range_customer_acctbal(spark, sf_dir):
    rows = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("x"), F.floor(F.col("c_acctbal")).alias("bin"))
    near = rows.select(F.col("id").alias("a"), F.col("x").alias("xa"), F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1)).alias("bin"))
    return near.join(rows.select(F.col("id").alias("b"), F.col("x").alias("xb"), "bin"), "bin").where("a < b AND xb BETWEEN xa - 1 AND xa + 1").select("a", "b")


@query("SELECT p.event_id, max_by(c.event_id, c.ts) AS click FROM events p LEFT JOIN events c ON p.user_id = c.user_id AND c.event_type = 'click' AND c.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def asof_events_purchase(spark, sf_dir):
    """Each purchase with its user's last click before it: one window over the union, no join."""
    rows = read(spark, sf_dir, "events").where("event_type IN ('click', 'purchase')")
    past = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(past)
    return rows.select("event_id", "event_type", last.alias("click")).where("event_type = 'purchase'").select("event_id", "click")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def interval_events(spark, sf_dir):
    """Clicks with purchases in the next hour: hours as bins, then the exact condition."""
    rows = read(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "ts", F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 3600).alias("hour"))
    a = rows.where("event_type = 'click'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.explode(F.array("hour", F.col("hour") + 1)).alias("hour"))
    b = rows.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"), "hour")
    return a.join(b, ["user_id", "hour"]).where("tb >= ta AND tb <= ta + INTERVAL 1 HOUR").select("a", "b")


@query("SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM customer JOIN orders ON c_custkey = o_custkey) WHERE k <= 2")
def lateral_topk_orders(spark, sf_dir):
    both = read(spark, sf_dir, "customer").join(read(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"))
    k = F.row_number().over(Window.partitionBy("c_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return both.withColumn("k", k).where("k <= 2").select("c_custkey", "o_orderkey")


@query("SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 4) AS price, round(sum(l_extendedprice * (1 - l_discount)), 2) AS net, count(*) AS n FROM lineitem GROUP BY ALL")
def agg_lineitem_flags(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(r(F.sum("l_quantity"), 2).alias("qty"), r(F.avg("l_extendedprice")).alias("price"), r(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("net"), n())


@query("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY l_suppkey")
def agg_distinct_parts(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_orderkey").alias("orders"))


@query()
def agg_sketches(spark, sf_dir):
    """Approximate distinct counts and quantiles beside the exact ones."""
    rows = read(spark, sf_dir, "lineitem")
    return rows.agg(F.approx_count_distinct("l_partkey").alias("approx_parts"), F.count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("approx_median"), F.percentile("l_extendedprice", 0.5).alias("median"))


@query("SELECT event_type, CAST(user_id % 5 AS BIGINT) AS grp, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id % 5)")
def cube_events(spark, sf_dir):
    return read(spark, sf_dir, "events").withColumn("grp", F.col("user_id") % 5).cube("event_type", "grp").agg(n())


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_geo(spark, sf_dir):
    rows = read(spark, sf_dir, "customer").join(read(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.rollup("r_name", "n_name").agg(n())


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def gsets_orders(spark, sf_dir):
    rows = read(spark, sf_dir, "orders")
    return rows.groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(n())


_KINDS = ("click", "error", "purchase", "signup", "view")


@query("SELECT CAST(user_id AS BIGINT) AS user_id, " + ", ".join(f"CAST(count_if(event_type = '{k}') AS BIGINT) AS {k}" for k in _KINDS) + " FROM events GROUP BY user_id")
def pivot_events(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", list(_KINDS)).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT p_partkey, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS INTEGER) AS quart FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def win_rank_parts(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return read(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).alias("quart"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 4) AS five FROM events")
def win_running_value(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return read(spark, sf_dir, "events").select("event_id", r(F.sum("value").over(w)).alias("five"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_events(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return read(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"), F.first("event_id").over(w).alias("first"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_orders(spark, sf_dir):
    return read(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


def _nations(spark, sf_dir):
    return read(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), read(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"))


@query("SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k")
def setop_union(spark, sf_dir):
    a, b = _nations(spark, sf_dir)
    return a.unionAll(b).groupBy("k").agg(n())


@query("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def setop_intersect(spark, sf_dir):
    a, b = _nations(spark, sf_dir)
    return a.intersect(b)


@query("SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier) GROUP BY k")
def setop_except(spark, sf_dir):
    a, b = _nations(spark, sf_dir)
    return a.exceptAll(b).groupBy("k").agg(n())


@query("SELECT lang, count(*) AS words, count(DISTINCT w) AS distinct_words, CAST(sum(length(w)) AS BIGINT) AS chars FROM (SELECT lang, unnest(regexp_split_to_array(lower(text), '\\s+')) AS w FROM documents) WHERE w <> '' GROUP BY lang")
def str_doc_tokens(spark, sf_dir):
    words = read(spark, sf_dir, "documents").select("lang", F.explode(F.split(F.lower("text"), r"\s+")).alias("w")).where("w <> ''")
    return words.groupBy("lang").agg(n("words"), F.count_distinct("w").alias("distinct_words"), F.sum(F.length("w")).alias("chars"))


@query("SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, count(*) AS n, CAST(max(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS INTEGER) AS last FROM orders GROUP BY ALL")
def date_orders_month(spark, sf_dir):
    rows = read(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"))
    return rows.agg(n(), F.max(F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date"))).alias("last"))


@query("SELECT CAST(floor(p_retailprice / 100) AS BIGINT) AS bin, count(*) AS n, round(sum(ln(p_size + 1)), 4) AS logs, round(sum(sqrt(p_size)), 4) AS roots, CAST(bit_xor(p_partkey) AS BIGINT) AS x FROM part GROUP BY 1")
def math_part_bins(spark, sf_dir):
    rows = read(spark, sf_dir, "part").groupBy(F.floor(F.col("p_retailprice") / 100).alias("bin"))
    return rows.agg(n(), r(F.sum(F.ln(F.col("p_size") + 1))).alias("logs"), r(F.sum(F.sqrt("p_size"))).alias("roots"), F.bit_xor("p_partkey").alias("x"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS plus FROM embeddings")
def arr_embedding_stats(spark, sf_dir):
    v = F.col("embedding").cast("array<double>")
    return read(spark, sf_dir, "embeddings").select("vec_id", r(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)).alias("norm"), r(F.array_max(v), 6).alias("top"), F.size(F.filter(v, lambda x: x > 0)).alias("plus"))


@query("SELECT CAST(user_id AS BIGINT) AS user_id, count(*) FILTER (event_type = 'click') + 2 * count(*) FILTER (event_type = 'purchase') AS score FROM events GROUP BY user_id")
def map_event_counts(spark, sf_dir):
    """Counts as a map, weighted and summed over its values."""
    counts = read(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(n()).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    get = lambda k: F.coalesce(F.col("m")[k], F.lit(0))
    return counts.select("user_id", (get("click") + 2 * get("purchase")).alias("score"))


@query("SELECT CAST(json_extract(props, '$.k') AS INTEGER) % 10 AS k, count(*) AS n FROM events GROUP BY 1")
def json_events_k(spark, sf_dir):
    return read(spark, sf_dir, "events").select((F.from_json("props", "k int")["k"] % 10).alias("k")).groupBy("k").agg(n())


@query("SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49) AND o_totalprice > (SELECT avg(o_totalprice) FROM orders)")
def sub_exists_orders(spark, sf_dir):
    orders = read(spark, sf_dir, "orders")
    mean = orders.agg(F.avg("o_totalprice").alias("mean"))
    large = read(spark, sf_dir, "lineitem").where("l_quantity > 49")
    return orders.join(large, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").join(F.broadcast(mean), F.col("o_totalprice") > F.col("mean")).select("o_orderkey")


@query("SELECT CAST(n_nationkey AS INTEGER) AS id, CAST(min(n_nationkey) OVER (PARTITION BY n_regionkey) AS INTEGER) AS comp FROM nation")
def cte_components(spark, sf_dir):
    """Components of nations chained within regions, by a recursive query."""
    read(spark, sf_dir, "nation").createOrReplaceTempView("nation_nodes")
    return spark.sql("""
        WITH RECURSIVE edge AS (SELECT n_nationkey AS b, lag(n_nationkey) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) AS a FROM nation_nodes),
        walk(id, comp) AS (SELECT b, b FROM edge WHERE a IS NULL UNION ALL SELECT edge.b, walk.comp FROM walk JOIN edge ON edge.a = walk.id)
        SELECT id, comp FROM walk""")


@query("SELECT CAST(doc_id % 7 AS BIGINT) AS part, count(*) AS n FROM documents WHERE ascii(substr(md5(CAST(doc_id AS VARCHAR)), 1, 1)) < 52 GROUP BY 1")
def sample_hash_docs(spark, sf_dir):
    """A sample by hash: the sampling operator."""
    rows = read(spark, sf_dir, "documents").where(F.ascii(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 1)) < 52)
    return rows.groupBy((F.col("doc_id") % 7).alias("part")).agg(n())


@query("SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def win_tumble_events(spark, sf_dir):
    rows = read(spark, sf_dir, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(n())
    return rows.select(F.unix_seconds(F.col("w.start").cast("timestamp")).alias("start"), "event_type", "n")


@query("SELECT epoch(time_bucket(INTERVAL 30 MINUTE, ts) - s * INTERVAL 30 MINUTE)::BIGINT AS start, count(*) AS n FROM events, (VALUES (0), (1)) t(s) GROUP BY 1")
def win_slide_events(spark, sf_dir):
    rows = read(spark, sf_dir, "events").groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(n())
    return rows.select(F.unix_seconds(F.col("w.start").cast("timestamp")).alias("start"), "n")


@query("SELECT CAST(user_id AS BIGINT) AS user_id, count(*) AS sessions, CAST(max(n) AS BIGINT) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY ALL) GROUP BY user_id")
def win_session_events(spark, sf_dir):
    sessions = read(spark, sf_dir, "events").groupBy("user_id", F.session_window("ts", "2 hours")).agg(n())
    return sessions.groupBy("user_id").agg(n("sessions"), F.max("n").alias("longest"))


@query("SELECT q.vec_id AS qid, count(*) AS n FROM embeddings q JOIN embeddings p ON q.vec_id % 20 = 0 AND q.vec_id <> p.vec_id WHERE list_inner_product(CAST(q.embedding AS DOUBLE[]), CAST(p.embedding AS DOUBLE[])) > 0.2 GROUP BY q.vec_id")
def udf_block_dot(spark, sf_dir):
    """Points of unit length with an inner product above 0.2: a ball of radius sqrt(1.6), in the block kernel."""
    queries, points = split(embeddings(spark, sf_dir))
    q = exact.within(queries, points, 10.0, l(2)).join(points, "id").join(queries, "qid")
    dot = F.aggregate(F.zip_with("v", "qv", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return q.where(dot > 0.2).groupBy("qid").agg(n())


@query()
def udtf_cells(spark, sf_dir):
    """Cells of a ball as a table function, for two coordinates."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="cx: bigint, cy: bigint")
    class Cells:
        def eval(self, x: float, y: float, r: float, side: float):
            import math

            for cx in range(math.floor((x - r) / side), math.floor((x + r) / side) + 1):
                for cy in range(math.floor((y - r) / side), math.floor((y + r) / side) + 1):
                    gx, gy = max(cx * side - x, 0.0, x - (cx + 1) * side), max(cy * side - y, 0.0, y - (cy + 1) * side)
                    if gx * gx + gy * gy <= r * r:
                        yield cx, cy

    spark.udtf.register("ball_cells", Cells)
    read(spark, sf_dir, "part").createOrReplaceTempView("part_points")
    return spark.sql("SELECT p_partkey, count(*) AS n FROM part_points, LATERAL ball_cells(p_size / 50D, (p_retailprice - 900) / 1000D, 0.02D, 0.007D) GROUP BY p_partkey")
