"""The relational surface that prepares keyed input and reads results, on the given tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.keying import words
from ..registry import query
from ..sources.tables import table, views


@query("scan_prune", "SELECT l_suppkey, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_shipdate >= TIMESTAMP '1996-01-01'")
def scan_prune(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").where("l_quantity >= 45 and l_shipdate >= timestamp '1996-01-01'").select("l_suppkey", "l_quantity")


@query("project_expr", "SELECT l_orderkey AS order_key, round(l_extendedprice * (1 - l_discount), 4) AS net, l_quantity > 25 AS bulk FROM lineitem")
def project_expr(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("order_key"), F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net"), (F.col("l_quantity") > 25).alias("bulk"))


@query("filter_predicates", """SELECT o_orderkey FROM orders WHERE (o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus IN ('O', 'F') AND o_orderpriority LIKE '%U%')
OR (NOT o_orderstatus = 'P' AND regexp_matches(o_orderpriority, '^[12]')) OR o_custkey IS NULL""")
def filter_predicates(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    a = F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").isin("O", "F") & F.col("o_orderpriority").like("%U%")
    b = ~(F.col("o_orderstatus") == "P") & F.col("o_orderpriority").rlike("^[12]")
    return o.where(a | b | F.col("o_custkey").isNull()).select("o_orderkey")


@query("tokenise", "SELECT doc_id, count(*) AS n, count(DISTINCT w) AS different FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z0-9]+')) AS w FROM documents) GROUP BY doc_id")
def tokenise(spark, sf_dir):
    found = table(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", F.explode(words(F.col("text"))).alias("w"))
    return found.groupBy("doc_id").agg(F.count("*").alias("n"), F.countDistinct("w").alias("different"))


_ORDERS = "SELECT o_orderkey, o_custkey, l_linenumber, l_quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey"


@query("join_inner", f"SELECT o_custkey, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM ({_ORDERS}) GROUP BY o_custkey")
def join_inner(spark, sf_dir):
    o, li = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey"), table(spark, sf_dir, "lineitem", "l_orderkey", "l_quantity")
    return o.hint("shuffle_hash").join(li, o.o_orderkey == li.l_orderkey).groupBy("o_custkey").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("join_merge", "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS price FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_merge(spark, sf_dir):
    o, c = table(spark, sf_dir, "orders", "o_custkey", "o_totalprice"), table(spark, sf_dir, "customer", "c_custkey", "c_mktsegment")
    return o.hint("merge").join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("price"))


@query("join_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def join_broadcast(spark, sf_dir):
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    return n.join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("n_name", "r_name")


@query("join_outer", "SELECT coalesce(c_custkey, -1) AS c_custkey, count(o_orderkey) AS orders, coalesce(max(o_orderkey), -1) AS last_order FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def join_outer(spark, sf_dir):
    c, o = table(spark, sf_dir, "customer", "c_custkey"), table(spark, sf_dir, "orders", "o_custkey", "o_orderkey")
    return c.join(o, c.c_custkey == o.o_custkey, "full").groupBy(F.coalesce("c_custkey", F.lit(-1)).alias("c_custkey")).agg(F.count("o_orderkey").alias("orders"), F.coalesce(F.max("o_orderkey"), F.lit(-1)).alias("last_order"))


@query("join_semi", "SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(spark, sf_dir):
    return table(spark, sf_dir, "documents", "doc_id", "source").join(table(spark, sf_dir, "labels").where("quality = 1"), "doc_id", "left_semi")


@query("join_anti", "SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, sf_dir):
    return table(spark, sf_dir, "documents", "doc_id", "source").join(table(spark, sf_dir, "labels", "doc_id"), "doc_id", "left_anti")


_CUTS = [(0, -1, 20_000), (1, 20_000, 50_000), (2, 50_000, 80_000), (3, 80_000, 1_000_000)]


@query("join_range", f"SELECT part, count(*) AS n FROM lineitem JOIN (VALUES {', '.join(map(str, _CUTS))}) v(part, lo, hi) ON l_extendedprice >= lo AND l_extendedprice < hi GROUP BY part")
def join_range(spark, sf_dir):
    cuts = spark.createDataFrame(_CUTS, "part int, lo int, hi int")
    li = table(spark, sf_dir, "lineitem", "l_extendedprice")
    return li.join(F.broadcast(cuts), (li.l_extendedprice >= cuts.lo) & (li.l_extendedprice < cuts.hi)).groupBy("part").agg(F.count("*").alias("n"))


@query("join_cross", "SELECT r_name, slot FROM region, (SELECT unnest(range(4))::INT AS slot)")
def join_cross(spark, sf_dir):
    return table(spark, sf_dir, "region", "r_name").crossJoin(spark.range(4).select(F.col("id").cast("int").alias("slot")))


@query("join_asof", """SELECT e.event_id, coalesce(max(c.event_id), -1) AS before FROM (SELECT * FROM events WHERE event_type = 'purchase') e LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c
ON c.user_id = e.user_id AND c.ts <= e.ts AND c.event_id < e.event_id GROUP BY e.event_id""")
def join_asof(spark, sf_dir):
    """The last click of the user before each purchase, by one window and no join."""
    e = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type").where("event_type in ('purchase', 'click')")
    last = F.max(F.when(F.col("event_type") == "click", F.col("event_id"))).over(Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    return e.withColumn("before", F.coalesce(last, F.lit(-1))).where("event_type = 'purchase'").select("event_id", "before")


@query("join_interval", """SELECT c.event_id AS click, e.event_id AS error FROM events c JOIN events e ON c.user_id = e.user_id AND e.ts >= c.ts AND e.ts <= c.ts + INTERVAL 10 HOUR WHERE c.event_type = 'click' AND e.event_type = 'error'""")
def join_interval(spark, sf_dir):
    """Errors within ten hours of a click of the same user: an equi join on user and ten-hour cell, each error in two cells."""
    e = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    cell = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 36_000)
    c = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t0"), cell.alias("cell"))
    r = e.where("event_type = 'error'").select(F.col("event_id").alias("error"), "user_id", "ts", F.explode(F.array(cell, cell - 1)).alias("cell"))
    return c.join(r, ["user_id", "cell"]).where("ts >= t0 and ts <= t0 + interval 10 hours").select("click", "error")


@query("agg_keys", "SELECT l_suppkey, count(*) AS n, round(sum(l_extendedprice), 2) AS price, min(l_quantity) AS least, max(l_quantity) AS most FROM lineitem GROUP BY l_suppkey")
def agg_keys(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"))


@query("agg_postings", "SELECT conv_id, string_agg(role, '>' ORDER BY turn, role) AS roles FROM conversations GROUP BY conv_id")
def agg_postings(spark, sf_dir):
    rows = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role"))).alias("t"))
    return rows.select("conv_id", F.array_join(F.transform("t", lambda x: x["role"]), ">").alias("roles"))


@query("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts, count(*) AS n FROM lineitem GROUP BY l_returnflag")
def agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_partkey").alias("parts"), F.count("*").alias("n"))


def _grouped(kind: str) -> str:
    return f"SELECT coalesce(l_returnflag, 'all') AS flag, coalesce(l_linestatus, 'all') AS status, count(*) AS n FROM lineitem GROUP BY {kind}"


def _named(df: DataFrame) -> DataFrame:
    return df.select(F.coalesce("l_returnflag", F.lit("all")).alias("flag"), F.coalesce("l_linestatus", F.lit("all")).alias("status"), "n")


@query("agg_cube", _grouped("CUBE (l_returnflag, l_linestatus)"))
def agg_cube(spark, sf_dir):
    return _named(table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))


@query("agg_rollup", _grouped("ROLLUP (l_returnflag, l_linestatus)"))
def agg_rollup(spark, sf_dir):
    return _named(table(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))


@query("agg_grouping_sets", _grouped("GROUPING SETS ((l_returnflag), (l_linestatus))"))
def agg_grouping_sets(spark, sf_dir):
    views(spark, sf_dir, "lineitem")
    return _named(spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))"))


@query("agg_pivot", "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linestatus")
def agg_pivot(spark, sf_dir):
    out = table(spark, sf_dir, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("l_linestatus"))
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long"))
    return out.select("l_linestatus", zero("A").alias("a"), zero("N").alias("n"), zero("R").alias("r"))


@query("agg_stats", "SELECT l_returnflag, round(var_samp(l_quantity), 6) AS variance, round(stddev_samp(l_quantity), 6) AS deviation, round(corr(l_quantity, l_extendedprice), 6) AS correlation, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY l_returnflag")
def agg_stats(spark, sf_dir):
    q, p = "l_quantity", "l_extendedprice"
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.var_samp(q), 6).alias("variance"), F.round(F.stddev_samp(q), 6).alias("deviation"), F.round(F.corr(q, p), 6).alias("correlation"), F.round(F.regr_slope(p, q), 4).alias("slope"))


@query("win_rank", "SELECT o_orderkey, (row_number() OVER w)::INT AS n, (rank() OVER w)::INT AS r, (dense_rank() OVER w)::INT AS d, (ntile(4) OVER w)::INT AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)")
def win_rank(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).alias("n"), F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.ntile(4).over(w).alias("q"))


@query("win_running", """SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey), 2) AS upto, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS three,
count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near FROM orders""")
def win_running(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    price = "o_totalprice"
    return table(spark, sf_dir, "orders").select("o_orderkey", F.round(F.sum(price).over(w), 2).alias("upto"), F.round(F.avg(price).over(w.rowsBetween(-2, 0)), 4).alias("three"), F.count("*").over(w.rangeBetween(-1000, 0)).alias("near"))


@query("win_analytic", """SELECT event_id, coalesce(lag(event_id) OVER w, -1) AS before, coalesce(lead(event_id) OVER w, -1) AS after, first_value(event_id) OVER w AS first, coalesce(nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), -1) AS second
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)""")
def win_analytic(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    none = lambda c: F.coalesce(c, F.lit(-1))
    e = "event_id"
    return table(spark, sf_dir, "events").select(e, none(F.lag(e).over(w)).alias("before"), none(F.lead(e).over(w)).alias("after"), F.first(e).over(w).alias("first"), none(F.nth_value(e, 2).over(whole)).alias("second"))


@query("topk_keys", "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_suppkey LIMIT 10")
def topk_keys(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_suppkey").limit(10)


@query("topk_per_group", "SELECT l_suppkey, l_orderkey, l_linenumber, l_partkey FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey) AS r FROM lineitem) WHERE r <= 3")
def topk_per_group(spark, sf_dir):
    w = Window.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber", "l_partkey")
    return table(spark, sf_dir, "lineitem").withColumn("r", F.row_number().over(w)).where("r <= 3").select("l_suppkey", "l_orderkey", "l_linenumber", "l_partkey")


_CUST = "SELECT c_nationkey AS k FROM customer"
_SUPP = "SELECT s_nationkey AS k FROM supplier"


def _keys(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"))


@query("set_union", f"SELECT k, 'all' AS kind FROM ({_CUST} UNION ALL {_SUPP}) UNION ALL SELECT k, 'distinct' FROM ({_CUST} UNION {_SUPP})")
def set_union(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.unionByName(b).withColumn("kind", F.lit("all")).union(a.union(b).distinct().withColumn("kind", F.lit("distinct")))


@query("set_intersect", f"SELECT k, 'all' AS kind FROM ({_CUST} INTERSECT ALL {_SUPP}) UNION ALL SELECT k, 'distinct' FROM ({_CUST} INTERSECT {_SUPP})")
def set_intersect(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.intersectAll(b).withColumn("kind", F.lit("all")).union(a.intersect(b).withColumn("kind", F.lit("distinct")))


@query("set_except", f"SELECT k, 'all' AS kind FROM ({_CUST} EXCEPT ALL {_SUPP}) UNION ALL SELECT k, 'distinct' FROM ({_CUST} EXCEPT {_SUPP})")
def set_except(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.exceptAll(b).withColumn("kind", F.lit("all")).union(a.subtract(b).withColumn("kind", F.lit("distinct")))


@query("fn_string", """SELECT p_partkey, upper(p_name) AS u, length(p_name)::INT AS n, substr(p_type, 1, 3) AS s, replace(p_brand, '#', '-') AS b, md5(p_name) AS m, concat_ws('/', p_brand, p_type) AS c, lpad(p_size::VARCHAR, 4, '0') AS l, strlen(p_type)::INT AS o FROM part""")
def fn_string(spark, sf_dir):
    return table(spark, sf_dir, "part").select(
        "p_partkey", F.upper("p_name").alias("u"), F.length("p_name").alias("n"), F.substring("p_type", 1, 3).alias("s"), F.replace(F.col("p_brand"), F.lit("#"), F.lit("-")).alias("b"),
        F.md5(F.col("p_name").cast("binary")).alias("m"), F.concat_ws("/", "p_brand", "p_type").alias("c"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("l"), F.octet_length("p_type").alias("o"),
    )


@query("fn_date", "SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n, min(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::INT AS first_day, strftime(max(o_orderdate + INTERVAL 1 DAY), '%Y-%m-%d') AS last FROM orders GROUP BY 1, 2")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    out = table(spark, sf_dir, "orders").groupBy(F.year(d).alias("y"), F.month(d).alias("m"))
    return out.agg(F.count("*").alias("n"), F.min(F.datediff(d, F.lit("1992-01-01").cast("date"))).alias("first_day"), F.date_format(F.max(d + F.expr("interval 1 day")), "yyyy-MM-dd").alias("last"))


@query("fn_math", "SELECT l_orderkey, l_linenumber, l_partkey, ceil(l_quantity / 7)::BIGINT AS c, floor(l_extendedprice / 1000)::BIGINT AS f, l_partkey % 7 AS p, round(sqrt(l_quantity), 6) AS s, round(power(l_discount, 2), 6) AS w, abs(l_quantity - 25) AS a FROM lineitem")
def fn_math(spark, sf_dir):
    q = F.col("l_quantity")
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.ceil(q / 7).alias("c"), F.floor(F.col("l_extendedprice") / 1000).alias("f"), F.pmod("l_partkey", F.lit(7)).alias("p"), F.round(F.sqrt(q), 6).alias("s"), F.round(F.pow("l_discount", F.lit(2.0)), 6).alias("w"), F.abs(q - 25).alias("a"))


@query("fn_array", "SELECT vec_id, len(embedding)::INT AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm, round(list_max(embedding)::DOUBLE, 5) AS top FROM embeddings")
def fn_array(spark, sf_dir):
    e = F.col("embedding")
    squares = F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size(e).alias("n"), F.round(squares, 6).alias("norm"), F.round(F.array_max(e).cast("double"), 5).alias("top"))


@query("fn_map", "SELECT conv_id, count(DISTINCT role) AS roles, coalesce(max(text) FILTER (turn = 0), '') AS opening FROM conversations GROUP BY conv_id")
def fn_map(spark, sf_dir):
    turns = table(spark, sf_dir, "conversations").groupBy("conv_id", "turn").agg(F.max("text").alias("text"), F.collect_set("role").alias("roles"))
    c = turns.groupBy("conv_id").agg(F.collect_list(F.struct("turn", "text")).alias("pairs"), F.array_distinct(F.flatten(F.collect_list("roles"))).alias("r"))
    m = c.withColumn("m", F.map_from_entries("pairs"))
    return m.select("conv_id", F.size("r").cast("long").alias("roles"), F.coalesce(F.try_element_at("m", F.lit(0).cast("long")), F.lit("")).alias("opening"))


@query("fn_json", "SELECT (props::JSON ->> '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json(spark, sf_dir):
    parsed = F.from_json("props", "k bigint")
    return table(spark, sf_dir, "events", "props").groupBy(parsed["k"].alias("k")).agg(F.count("*").alias("n"))


@query("sql_surface", "SELECT n_name, count(*) AS customers, round(avg(c_acctbal), 4) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_acctbal > 1000 GROUP BY n_name")
def sql_surface(spark, sf_dir):
    views(spark, sf_dir, "customer", "nation")
    return spark.sql("SELECT n_name, count(*) AS customers, round(avg(c_acctbal), 4) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_acctbal > :least GROUP BY n_name", args={"least": 1000})


@query("approx_sketches")
def approx_sketches(spark, sf_dir):
    """Cheap key profiles, each beside its exact value."""
    li = table(spark, sf_dir, "lineitem")
    return li.agg(
        F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.countDistinct("l_partkey").alias("parts_exact"),
        F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("suppliers"), F.countDistinct("l_suppkey").alias("suppliers_exact"),
        F.percentile_approx("l_extendedprice", 0.5, 10_000).alias("median"), F.percentile("l_extendedprice", 0.5).alias("median_exact"),
        F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("l_extendedprice"), F.lit(0.9)).alias("kll_p90"),
    )


@query("vectorised_map")
def vectorised_map(spark, sf_dir):
    """A user's load that no Column can say, as a vectorised function."""
    @F.pandas_udf("double")
    def weight(n: pd.Series, b: pd.Series) -> pd.Series:
        return n * 0.5 + b.pow(0.9)

    li = table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("b"))
    return li.select("l_suppkey", weight(F.col("n").cast("double"), "b").alias("load"))


@query("grouped_reduce", "SELECT l_suppkey, round(median(l_extendedprice), 4) AS middle FROM lineitem GROUP BY l_suppkey")
def grouped_reduce(spark, sf_dir):
    """A reducer of class none: the exact median, in pandas by key."""
    @F.pandas_udf("double")
    def middle(v: pd.Series) -> float:
        return float(v.median())

    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.round(middle("l_extendedprice"), 4).alias("middle"))


@query("custom_tokeniser", "SELECT word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z0-9]+')) AS word FROM documents) GROUP BY word")
def custom_tokeniser(spark, sf_dir):
    """A user's record parser as a table function."""
    import re

    @F.udtf(returnType="word string")
    class Split:
        def eval(self, text: str):
            for w in re.findall("[a-z0-9]+", (text or "").lower()):
                yield (w,)

    spark.udtf.register("evenload_words", Split)
    table(spark, sf_dir, "documents", "text").createOrReplaceTempView("evenload_texts")
    return spark.sql("SELECT word, count(*) AS n FROM evenload_texts, LATERAL evenload_words(text) GROUP BY word")
