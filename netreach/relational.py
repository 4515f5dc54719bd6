"""Relational operators around the methods, one function for each, as (spark, sf_dir) -> DataFrame with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import functions as fn
from . import sources
from .session import shared_folder
from .sources import SCHEMAS, table

OPS: dict[str, tuple] = {}


def op(sql: str | None):
    def register(f):
        OPS[f"op_{f.__name__}"] = (f, sql)
        return f

    return register


def range_join(left: DataFrame, right: DataFrame, value: str, low: str, high: str, width: int) -> DataFrame:
    """left rows with low <= value < high of right, by buckets of `width`: each interval is copied to the buckets that it
    touches, so the join has an equi-key, and the exact bounds are checked after."""
    cells = right.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    return left.withColumn("_cell", F.floor(F.col(value) / width)).join(cells, "_cell").filter((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_cell")


def interval_join(left: DataFrame, right: DataFrame, key: str, time: str, seconds: int, suffix: str = "_2") -> DataFrame:
    """Rows of right no more than `seconds` after a row of left with the same key."""
    renamed = right.select(*[F.col(c).alias(c if c == key else c + suffix) for c in right.columns])
    return left.join(renamed, key).filter((F.col(time + suffix) > F.col(time)) & (F.col(time + suffix) <= F.col(time) + F.expr(f"interval {seconds} seconds")))


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """left with the last value of right at or before its time under the same key: one sort of the union, no pairs."""
    l = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side"))  # noqa: E741
    r = right.select(*[F.col(c) if c in (key, time) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.col(value).alias("_v"), F.lit(0).alias("_side"))
    upto = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return l.unionByName(r).withColumn(f"asof_{value}", F.last("_v", ignorenulls=True).over(upto)).filter("_side = 1").drop("_v", "_side")


def top_per_group(df: DataFrame, group: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("k", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).filter(F.col("k") <= k)


# scans

for _name in SCHEMAS:
    _key = SCHEMAS[_name].split()[0]
    OPS[f"op_scan_{_name}"] = ((lambda n, k: lambda s, d: table(s, d, n).agg(F.count("*").alias("n"), F.sum(k).cast("bigint").alias("key_sum")))(_name, _key), f"SELECT count(*) AS n, CAST(sum({_key}) AS BIGINT) AS key_sum FROM {_name}")


@op("SELECT count(*) AS edges, CAST(sum(abs(l_orderkey - l_partkey) + 1) AS BIGINT) AS total, 1 AS corrupt FROM lineitem WHERE l_linenumber = 1")
def edge_list(s: SparkSession, d: str):
    path = shared_folder(s, "edges")
    rows = table(s, d, "lineitem").filter("l_linenumber = 1").select(F.concat_ws(" ", "l_orderkey", "l_partkey", F.abs(F.col("l_orderkey") - F.col("l_partkey")) + 1).alias("value"))
    rows.unionAll(s.createDataFrame([("# a comment",), ("1 two 3",)], "value string")).write.text(path)
    return sources.edge_list(s, path).agg(F.count("a").alias("edges"), F.sum("w").alias("total"), F.count("_corrupt").cast("int").alias("corrupt"))


@op("SELECT event_id AS query_id, event_type AS keyword, CAST(1000 + floor(value * 20) AS BIGINT) AS r FROM events")
def json_requests(s, d):
    path = shared_folder(s, "requests")
    table(s, d, "events").select(F.col("event_id").alias("query_id"), F.array("event_type").alias("keywords"), (1000 + F.floor(F.col("value") * 20)).alias("r")).write.json(path)
    return sources.json_requests(s, path).select("query_id", F.col("keywords")[0].alias("keyword"), "r")


@op("SELECT n_nationkey, n_name FROM nation")
def sink_formats(s, d):
    df = table(s, d, "nation").select("n_nationkey", "n_name")
    for fmt in ("csv", "json", "orc"):
        df = s.read.schema("n_nationkey int, n_name string").format(fmt).option("header", True).load(sources.write(df, shared_folder(s, fmt), fmt))
    return df


# projections and filters


@op("SELECT c_custkey AS id, upper(c_mktsegment) AS segment, c_acctbal * 2 AS doubled, CAST(c_nationkey AS BIGINT) AS nation FROM customer")
def project(s, d):
    return table(s, d, "customer").select(F.col("c_custkey").alias("id"), F.upper("c_mktsegment").alias("segment"), (F.col("c_acctbal") * 2).alias("doubled"), F.col("c_nationkey").cast("bigint").alias("nation"))


@op("SELECT l_orderkey, l_linenumber FROM lineitem WHERE (l_quantity > 45 AND l_discount < 0.03) OR NOT l_returnflag <> 'R' AND l_tax > 0.07")
def filter(s, d):
    return table(s, d, "lineitem").filter(((F.col("l_quantity") > 45) & (F.col("l_discount") < 0.03)) | (~(F.col("l_returnflag") != "R") & (F.col("l_tax") > 0.07))).select("l_orderkey", "l_linenumber")


@op("SELECT c_custkey FROM customer WHERE c_mktsegment IN ('HOUSEHOLD', 'BUILDING')")
def in_list(s, d):
    return table(s, d, "customer").filter(F.col("c_mktsegment").isin("HOUSEHOLD", "BUILDING")).select("c_custkey")


@op("SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20")
def between(s, d):
    return table(s, d, "part").filter(F.col("p_size").between(10, 20)).select("p_partkey")


@op("SELECT p_partkey FROM part WHERE p_brand LIKE 'Brand#1%' AND regexp_matches(p_name, 'e') AND p_type IS NOT NULL")
def like(s, d):
    return table(s, d, "part").filter(F.col("p_brand").like("Brand#1%") & F.col("p_name").rlike("e") & F.col("p_type").isNotNull()).select("p_partkey")


@op("SELECT d.doc_id FROM documents d LEFT JOIN labels l USING (doc_id) WHERE l.quality IS NOT DISTINCT FROM NULL")
def null_safe(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left").filter(F.col("quality").eqNullSafe(F.lit(None))).select("doc_id")


@op("SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS band, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS segment FROM customer")
def case(s, d):
    return table(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "low").otherwise("high").alias("band"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("segment"))


@op("SELECT c_custkey FROM customer WHERE substr(md5('7:' || c_custkey), 1, 2) < '40'")
def md5_sample(s, d):
    return table(s, d, "customer").filter(F.substring(F.md5(F.concat(F.lit("7:"), "c_custkey").cast("binary")), 1, 2) < "40").select("c_custkey")


@op("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c.c_custkey AND o_orderpriority = '1-URGENT')")
def semi_exists(s, d):
    urgent = table(s, d, "orders").filter("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"))
    return table(s, d, "customer").join(urgent, "c_custkey", "left_semi").select("c_custkey")


# joins


@op("SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def join_broadcast(s, d):
    n = F.broadcast(table(s, d, "nation"))  # 25 rows by the schema's definition, as are 5 regions
    return table(s, d, "customer").join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "n_name", "r_name")


@op("SELECT o_orderkey, count(*) AS items FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_merge(s, d):
    o, l = table(s, d, "orders").select("o_orderkey"), table(s, d, "lineitem").select("l_orderkey")  # noqa: E741
    return o.hint("merge").join(l, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("items"))


@op("SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_shuffle_hash(s, d):
    p = table(s, d, "part").select("p_partkey", "p_brand").hint("shuffle_hash")
    return table(s, d, "lineitem").select("l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@op("SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey")
def join_left(s, d):
    return table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", "o_orderkey")


@op("SELECT c_custkey, o_orderkey FROM orders RIGHT JOIN customer ON c_custkey = o_custkey")
def join_right(s, d):
    return table(s, d, "orders").join(table(s, d, "customer"), F.col("c_custkey") == F.col("o_custkey"), "right").select("c_custkey", "o_orderkey")


@op("SELECT a.c_custkey AS a, b.c_custkey AS b FROM (SELECT * FROM customer WHERE c_acctbal > 0) a FULL JOIN (SELECT * FROM customer WHERE c_acctbal < 3000) b ON a.c_custkey = b.c_custkey")
def join_full(s, d):
    c = table(s, d, "customer")
    a, b = c.filter("c_acctbal > 0").select(F.col("c_custkey").alias("a")), c.filter("c_acctbal < 3000").select(F.col("c_custkey").alias("b"))
    return a.join(b, F.col("a") == F.col("b"), "full")


@op("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def join_semi(s, d):
    return table(s, d, "documents").select("doc_id").join(table(s, d, "labels").filter("toxic = 1"), "doc_id", "left_semi")


@op("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def join_anti(s, d):
    return table(s, d, "customer").select("c_custkey").join(table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@op("SELECT n_name, r_name FROM nation CROSS JOIN region")
def join_cross(s, d):
    return table(s, d, "nation").select("n_name").crossJoin(table(s, d, "region").select("r_name"))


@op("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey AND a.s_acctbal + b.s_acctbal <= 5000")
def join_theta(s, d):
    one = table(s, d, "supplier").select("s_nationkey", F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("x"))
    two = table(s, d, "supplier").select("s_nationkey", F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("y"))
    return one.join(two, "s_nationkey").filter("a < b and x + y <= 5000").select("a", "b")


@op("SELECT p_partkey, i AS band FROM part JOIN (SELECT i, i * 7 AS lo, i * 7 + 10 AS hi FROM range(0, 7) t(i)) ON p_size >= lo AND p_size < hi")
def join_range(s, d):
    bands = s.range(7).select(F.col("id").alias("band"), (F.col("id") * 7).alias("lo"), (F.col("id") * 7 + 10).alias("hi"))
    return range_join(table(s, d, "part").select("p_partkey", "p_size"), bands, "p_size", "lo", "hi", 10).select("p_partkey", "band")


@op("SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 600 SECOND")
def join_interval(s, d):
    e = table(s, d, "events").select("user_id", "event_id", "ts")
    return interval_join(e, e, "user_id", "ts", 600).select(F.col("event_id").alias("first"), F.col("event_id_2").alias("second"))


@op("SELECT v.event_id, p.value AS asof_value FROM (SELECT * FROM events WHERE event_type = 'click') v ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) p ON v.user_id = p.user_id AND v.ts >= p.ts")
def join_asof(s, d):
    e = table(s, d, "events")
    left = e.filter("event_type = 'click'").select("user_id", "ts", "event_id")
    right = e.filter("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return asof_join(left, right, "user_id", "ts", "value").select("event_id", "asof_value")


@op("SELECT r_name, n_name FROM (SELECT r_name, n_name, row_number() OVER (PARTITION BY r_name ORDER BY n_nationkey DESC) AS k FROM region JOIN nation ON n_regionkey = r_regionkey) WHERE k <= 2")
def join_lateral(s, d):
    r, n = table(s, d, "region"), table(s, d, "nation")
    near = n.where(F.col("n_regionkey") == F.col("r_regionkey").outer()).orderBy(F.desc("n_nationkey")).limit(2)
    return r.lateralJoin(near).select("r_name", "n_name")


@op("SELECT r_name, count(*) AS orders, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def join_star(s, d):
    o, c, n, r = (table(s, d, t) for t in ("orders", "customer", "nation", "region"))
    joined = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(F.count("*").alias("orders"), F.sum("o_orderkey").alias("keys"))


# aggregations


@op("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity, max(l_partkey) AS top FROM lineitem GROUP BY 1, 2")
def agg_hash(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("quantity"), F.max("l_partkey").alias("top"))


@op("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def agg_distinct(s, d):
    return table(s, d, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


@op("SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS done, count(*) FILTER (o_totalprice > 100000) AS large FROM orders GROUP BY 1")
def agg_conditional(s, d):
    return table(s, d, "orders").groupBy("o_custkey").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.count_if(F.col("o_totalprice") > 100000).alias("large"))


@op("SELECT c_nationkey, max(c_acctbal) AS best, arg_max(c_custkey, c_acctbal) AS who FROM customer GROUP BY 1")
def agg_argmax(s, d):
    return table(s, d, "customer").groupBy("c_nationkey").agg(F.max("c_acctbal").alias("best"), F.max_by("c_custkey", "c_acctbal").alias("who"))


_TAGGED = "(SELECT r_name, c_mktsegment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _tagged(s, d):
    return join_broadcast(s, d).join(table(s, d, "customer").select("c_custkey", "c_mktsegment"), "c_custkey").select("r_name", "c_mktsegment")


@op(f"SELECT r_name, c_mktsegment, count(*) AS n, CAST(grouping(r_name) * 2 + grouping(c_mktsegment) AS BIGINT) AS g FROM {_TAGGED} GROUP BY GROUPING SETS ((r_name), (c_mktsegment))")
def grouping_sets(s, d):
    return _tagged(s, d).groupingSets([["r_name"], ["c_mktsegment"]], "r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@op(f"SELECT r_name, c_mktsegment, count(*) AS n FROM {_TAGGED} GROUP BY CUBE (r_name, c_mktsegment)")
def cube(s, d):
    return _tagged(s, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@op(f"SELECT r_name, c_mktsegment, count(*) AS n FROM {_TAGGED} GROUP BY ROLLUP (r_name, c_mktsegment)")
def rollup(s, d):
    return _tagged(s, d).rollup("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


_STATUS = ["F", "O", "P"]


@op("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def pivot(s, d):
    return table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", _STATUS).agg(F.count(F.lit(1))).na.fill(0)


@op("SELECT o_orderpriority, o_orderstatus AS status, count(*) AS n FROM orders GROUP BY 1, 2")
def unpivot(s, d):
    return pivot(s, d).unpivot(["o_orderpriority"], _STATUS, "status", "n").filter("n > 0")


@op("SELECT o_custkey FROM orders GROUP BY 1 HAVING count(*) >= 12")
def having(s, d):
    return table(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n >= 12").select("o_custkey")


@op("SELECT p_brand, quantile_cont(p_size, 0.5) AS median, quantile_cont(p_size, 0.9) AS p90 FROM part GROUP BY 1")
def percentile(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(F.percentile("p_size", F.lit(0.5)).alias("median"), F.percentile("p_size", F.lit(0.9)).alias("p90"))


@op(None)
def approx_distinct(s, d):
    return table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"))


@op("SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def collect(s, d):
    return table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_set("n_name")), ",").alias("names"))


@op("SELECT o_custkey, bit_or(CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 ELSE 4 END) AS mask, bool_or(o_orderpriority = '1-URGENT') AS urgent FROM orders GROUP BY 1")
def agg_bitmask(s, d):
    bit = F.when(F.col("o_orderstatus") == "F", 1).when(F.col("o_orderstatus") == "O", 2).otherwise(4)
    return table(s, d, "orders").groupBy("o_custkey").agg(F.bit_or(bit).alias("mask"), F.bool_or(F.col("o_orderpriority") == "1-URGENT").alias("urgent"))


# windows, sorts, sets


@op("SELECT p_partkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), v AS (PARTITION BY p_brand ORDER BY p_size)")
def window_rank(s, d):
    w, v = Window.partitionBy("p_brand").orderBy("p_size", "p_partkey"), Window.partitionBy("p_brand").orderBy("p_size")
    return table(s, d, "part").select("p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@op("SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, text)")
def window_lag(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn", "text")
    return table(s, d, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@op("SELECT conv_id, turn, first_value(turn) OVER w AS f, last_value(turn) OVER w AS l, nth_value(turn, 2) OVER w AS second FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, text ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def window_values(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn", "text").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(s, d, "conversations").select("conv_id", "turn", F.first_value("turn").over(w).alias("f"), F.last_value("turn").over(w).alias("l"), F.nth_value("turn", 2).over(w).alias("second"))


@op("SELECT l_orderkey, l_linenumber, CAST(sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM lineitem")
def window_rows(s, d):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity").rowsBetween(-2, 0)
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.sum("l_quantity").over(w).cast("bigint").alias("moving"))


@op("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM part")
def window_range(s, d):
    w = Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)
    return table(s, d, "part").select("p_partkey", F.count("*").over(w).alias("near"))


@op("SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id) ORDER BY quality DESC NULLS LAST, doc_id LIMIT 50 OFFSET 10")
def sort(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left").select("doc_id", "quality").orderBy(F.desc_nulls_last("quality"), "doc_id").offset(10).limit(50)


@op("SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 2")
def topk_group(s, d):
    return top_per_group(table(s, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 2).select("o_custkey", "o_orderkey")


def _two(s, d):
    o = table(s, d, "orders")
    return o.filter("o_orderstatus = 'F'").select("o_custkey"), o.filter("o_orderpriority = '5-LOW'").select("o_custkey")


for _how, _f in {"intersect": "intersect", "union": "union", "union_all": "unionAll", "except": "subtract", "intersect_all": "intersectAll", "except_all": "exceptAll"}.items():
    OPS[f"op_{_how}"] = (
        (lambda how, f: lambda s, d: (lambda out: out.distinct() if how == "union" else out)(getattr(_two(s, d)[0], f)(_two(s, d)[1])))(_how, _f),
        f"SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' {_how.replace('_', ' ').upper()} SELECT o_custkey FROM orders WHERE o_orderpriority = '5-LOW'",
    )


# scalar functions


@op("SELECT p_partkey, lower(p_name) AS low, upper(p_type) AS up, length(p_name) AS n, substr(p_brand, 7) AS code, replace(p_name, ' ', '_') AS joined, md5(p_name) AS h FROM part")
def string(s, d):
    return table(s, d, "part").select("p_partkey", F.lower("p_name").alias("low"), F.upper("p_type").alias("up"), F.length("p_name").alias("n"), F.substring("p_brand", 7, 99).alias("code"), F.regexp_replace("p_name", " ", "_").alias("joined"), F.md5("p_name").alias("h"))


@op("SELECT keyword FROM (SELECT DISTINCT p_type AS keyword FROM part) WHERE levenshtein(lower(keyword), 'econom') <= 2")
def suggest(s, d):
    return table(s, d, "part").select(F.col("p_type").alias("keyword")).distinct().filter(fn.suggest(F.col("keyword"), "ECONOM"))


@op("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS dd, CAST(date_trunc('month', o_orderdate) AS DATE) AS first, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def datetime(s, d):
    o = table(s, d, "orders").withColumn("t", F.col("o_orderdate").cast("timestamp"))
    return o.select("o_orderkey", F.year("t").alias("y"), F.month("t").alias("m"), F.dayofmonth("t").alias("dd"), F.date_trunc("month", "t").cast("date").alias("first"), F.date_diff("t", F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"))


@op("SELECT c_custkey, CAST(floor(abs(c_acctbal)) AS BIGINT) AS whole, CAST(floor(sqrt(abs(c_acctbal))) AS BIGINT) AS root, ((c_custkey - 700) % 7 + 7) % 7 AS m, least(c_custkey, 99) AS low, greatest(c_custkey, 99) AS high FROM customer")
def math(s, d):
    return table(s, d, "customer").select("c_custkey", F.floor(F.abs("c_acctbal")).alias("whole"), F.floor(F.sqrt(F.abs("c_acctbal"))).alias("root"), F.pmod(F.col("c_custkey") - 700, F.lit(7)).alias("m"), F.least("c_custkey", F.lit(99)).alias("low"), F.greatest("c_custkey", F.lit(99)).alias("high"))


@op("SELECT vec_id, len(embedding) AS n, CAST(floor(embedding[1] * 1000) AS BIGINT) AS first, list_contains([1, 2, 3], label) AS small, len(list_distinct([label, 1, 1])) AS kinds FROM embeddings")
def array(s, d):
    return table(s, d, "embeddings").select("vec_id", F.size("embedding").cast("bigint").alias("n"), F.floor(F.get("embedding", F.lit(0)) * F.lit(1000).cast("float")).alias("first"), F.array_contains(F.array(F.lit(1), F.lit(2), F.lit(3)), F.col("label")).alias("small"), F.size(F.array_distinct(F.array("label", F.lit(1), F.lit(1)))).cast("bigint").alias("kinds"))


@op("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, CAST(list_sum(list_transform(embedding, lambda x: floor(CAST(x AS DOUBLE) * 1000))) AS BIGINT) AS total FROM embeddings")
def higher_order(s, d):
    q = F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000))
    return table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.aggregate(q, F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"))


@op("SELECT n_regionkey, count(*) AS n, max(n_nationkey) AS last FROM nation GROUP BY 1")
def map(s, d):
    m = table(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("n_name", "n_nationkey")))).alias("m"))
    return m.select("n_regionkey", F.size(F.map_keys("m")).cast("bigint").alias("n"), F.array_max(F.map_values("m")).alias("last"))


@op("SELECT c_nationkey, min(c_acctbal) AS least_balance, arg_min(c_custkey, (c_acctbal, c_custkey)) AS who FROM customer GROUP BY 1")
def struct(s, d):
    m = table(s, d, "customer").groupBy("c_nationkey").agg(F.min(F.struct("c_acctbal", "c_custkey")).alias("m"))
    return m.select("c_nationkey", F.col("m.c_acctbal").alias("least_balance"), F.col("m.c_custkey").alias("who"))


@op("SELECT event_id, CAST(props ->> '$.k' AS BIGINT) AS k FROM events")
def json(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))


@op("SELECT page_id, nullif(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1), '') AS host, length(trim(regexp_replace(html, '<[^>]*>', ' ', 'g'))) AS n FROM pages")
def url(s, d):
    return table(s, d, "pages").select("page_id", fn.url_host(F.col("url")).alias("host"), F.length(fn.tag_strip(F.col("html"))).cast("bigint").alias("n"))
