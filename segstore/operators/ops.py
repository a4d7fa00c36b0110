"""Surrounding relational operators on the given tables: each a DataFrame plan, with the SQL that checks it.

``OPS[name] = (build, sql)``: ``build(t)`` makes the DataFrame, t(name) opening a table; sql is None where a plan is
approximate or random and an invariant is returned instead.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .codec import shared_dir

US = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {})"
cents = lambda c: F.sum(F.round(F.col(c) * 100).cast("long"))
CENTS = "cast(sum(cast(round({} * 100) AS bigint)) AS bigint)"


def us(c: str):
    return F.expr(US.format(c))


OPS: dict[str, tuple] = {}


def op(name: str, sql: str | None):
    def keep(f):
        OPS[f"op_{name}"] = (f, sql)
        return f

    return keep


@op("scan_parquet", "SELECT event_id, value FROM events")
def _(t):
    return t("events").select("event_id", "value")


@op("scan_csv", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def _(t):
    n = t("nation").select("n_nationkey", "n_name", "n_regionkey")
    path = f"{shared_dir(n.sparkSession)}/csv-{uuid.uuid4().hex}"
    n.write.option("header", True).csv(path)
    return n.sparkSession.read.schema(n.schema).option("header", True).csv(path)


@op("scan_json", "SELECT event_id, cast(json_extract(props, '$.k') AS bigint) AS k FROM events WHERE event_id < 500")
def _(t):
    e = t("events").where("event_id < 500").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    path = f"{shared_dir(e.sparkSession)}/json-{uuid.uuid4().hex}"
    e.write.json(path)
    return e.sparkSession.read.schema("event_id bigint, k bigint").json(path)


@op("sink_parquet", "SELECT r_regionkey, r_name FROM region")
def _(t):
    r = t("region").select("r_regionkey", "r_name")
    path = f"{shared_dir(r.sparkSession)}/pq-{uuid.uuid4().hex}"
    r.write.partitionBy("r_name").parquet(path)
    r.write.format("noop").mode("overwrite").save()
    return r.sparkSession.read.parquet(path).select("r_regionkey", "r_name")


@op("project", "SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) AS net FROM lineitem")
def _(t):
    return t("lineitem").select("l_orderkey", "l_linenumber", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net"))


@op("filter", "SELECT event_id, value FROM events WHERE value > 150 AND event_type IN ('view', 'click') AND value BETWEEN 10 AND 400 AND event_type LIKE '%i%' AND props IS NOT NULL")
def _(t):
    e = t("events")
    return e.where((F.col("value") > 150) & F.col("event_type").isin("view", "click") & F.col("value").between(10, 400) & F.col("event_type").like("%i%") & F.col("props").isNotNull()).select("event_id", "value")


@op("case", "SELECT band, cast(count(*) AS bigint) AS n FROM (SELECT CASE WHEN value < 20 THEN 'low' WHEN value < 100 THEN 'mid' ELSE 'high' END AS band FROM events) GROUP BY band")
def _(t):
    return t("events").groupBy(F.when(F.col("value") < 20, "low").when(F.col("value") < 100, "mid").otherwise("high").alias("band")).agg(F.count("*").alias("n"))


@op("join_inner", "SELECT c_mktsegment, cast(count(*) AS bigint) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def _(t):
    return t("orders").join(t("customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@op("join_merge", f"SELECT o_orderpriority, {CENTS.format('l_extendedprice')} AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
def _(t):
    return t("lineitem").join(t("orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(cents("l_extendedprice").alias("cents"))


@op("join_broadcast", f"SELECT r_name, n_name, {CENTS.format('o_totalprice')} AS cents FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def _(t):
    dims = F.broadcast(t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")))  # 25 and 5 rows by definition
    return t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(dims, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name", "n_name").agg(cents("o_totalprice").alias("cents"))


@op("join_left", "SELECT c_custkey, cast(count(o_orderkey) AS bigint) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def _(t):
    return t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@op("join_full", "SELECT c_nationkey, s_nationkey, coalesce(nc, 0) AS nc, coalesce(ns, 0) AS ns FROM (SELECT c_nationkey, cast(count(*) AS bigint) AS nc FROM customer WHERE c_acctbal > 5000 GROUP BY 1) c FULL JOIN (SELECT s_nationkey, cast(count(*) AS bigint) AS ns FROM supplier WHERE s_acctbal > 5000 GROUP BY 1) s ON c_nationkey = s_nationkey")
def _(t):
    c = t("customer").where("c_acctbal > 5000").groupBy("c_nationkey").agg(F.count("*").alias("nc"))
    s = t("supplier").where("s_acctbal > 5000").groupBy("s_nationkey").agg(F.count("*").alias("ns"))
    return c.join(s, F.col("c_nationkey") == F.col("s_nationkey"), "full").select("c_nationkey", "s_nationkey", F.coalesce("nc", F.lit(0)).alias("nc"), F.coalesce("ns", F.lit(0)).alias("ns"))


@op("join_right", "SELECT s_suppkey, n_name FROM nation RIGHT JOIN supplier ON n_nationkey = s_nationkey AND n_regionkey = 1")
def _(t):
    return t("nation").where("n_regionkey = 1").join(t("supplier"), F.col("n_nationkey") == F.col("s_nationkey"), "right").select("s_suppkey", "n_name")


@op("join_semi", "SELECT DISTINCT user_id FROM events e WHERE EXISTS (SELECT 1 FROM events p WHERE p.user_id = e.user_id AND p.value > 300)")
def _(t):
    e = t("events")
    return e.join(e.where("value > 300").select("user_id"), "user_id", "left_semi").select("user_id").distinct()


@op("join_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def _(t):
    return t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@op("join_theta", "SELECT s_suppkey, cast(count(*) AS bigint) AS n FROM supplier s JOIN (SELECT s_nationkey, avg(s_acctbal) AS m FROM supplier GROUP BY s_nationkey) a ON s.s_acctbal > a.m GROUP BY s_suppkey")
def _(t):
    s = t("supplier")
    a = s.groupBy("s_nationkey").agg(F.avg("s_acctbal").alias("m")).select("m")
    return s.join(F.broadcast(a), F.col("s_acctbal") > F.col("m")).groupBy("s_suppkey").agg(F.count("*").alias("n"))  # one row a nation


@op("join_range", "SELECT w, cast(count(*) AS bigint) AS n FROM events JOIN (SELECT unnest(range(0, 60)) AS w) x ON epoch_us(ts) >= 1704067200000000 + w * 43200000000 AND epoch_us(ts) < 1704067200000000 + w * 43200000000 + 43200000000 GROUP BY w")
def _(t):
    e = t("events").select(us("ts").alias("u"))
    w = e.sparkSession.range(60).select(F.col("id").alias("w"), (F.lit(1704067200000000) + F.col("id") * 43200000000).alias("lo")).withColumn("b", F.expr("lo div 43200000000"))
    # the window's own bucket is the equality part; a row can be in it or in the one before
    rows = e.withColumn("b", F.explode(F.array(F.expr("u div 43200000000"), F.expr("u div 43200000000 - 1"))))
    return rows.join(w, "b").where("u >= lo AND u < lo + 43200000000").groupBy("w").agg(F.count("*").alias("n"))


@op("join_interval", "SELECT p.p_partkey, cast(count(*) AS bigint) AS n FROM part p JOIN (SELECT p_partkey AS k, p_size AS len FROM part) s ON p.p_partkey >= s.k AND p.p_partkey < s.k + s.len GROUP BY p.p_partkey")
def _(t):
    p = t("part")
    s = p.select(F.col("p_partkey").alias("k"), F.col("p_size").alias("len")).withColumn("b", F.explode(F.expr("sequence(k div 64, (k + len) div 64)")))
    return p.withColumn("b", F.expr("p_partkey div 64")).join(s, "b").where("p_partkey >= k AND p_partkey < k + len").groupBy("p_partkey").agg(F.count("*").alias("n"))


@op("join_asof", "SELECT c.event_id, max(p.event_id) AS before FROM events c LEFT JOIN events p ON p.user_id = c.user_id AND p.event_id < c.event_id WHERE c.event_type = 'click' GROUP BY c.event_id")
def _(t):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    return t("events").select("event_id", "event_type", F.last("event_id", True).over(w).alias("before")).where("event_type = 'click'").select("event_id", "before")


@op("join_cross", "SELECT r_name, k FROM region CROSS JOIN (SELECT unnest(range(1, 4)) AS k) x")
def _(t):
    r = t("region")
    return r.select("r_name").withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(3).cast("long"))))  # five regions by three trials


@op("lateral", "SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) o WHERE c_nationkey = 3")
def _(t):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    top = t("orders").withColumn("r", F.row_number().over(w)).where("r <= 2")
    return t("customer").where("c_nationkey = 3").join(top, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@op("agg_hash", f"SELECT event_type, {CENTS.format('value')} AS cents, cast(count(*) AS bigint) AS n, min(value) AS lo, max(value) AS hi FROM events GROUP BY event_type")
def _(t):
    return t("events").groupBy("event_type").agg(cents("value").alias("cents"), F.count("*").alias("n"), F.min("value").alias("lo"), F.max("value").alias("hi"))


@op("agg_distinct", "SELECT event_type, cast(count(DISTINCT user_id) AS bigint) AS users FROM events GROUP BY event_type")
def _(t):
    return t("events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@op("agg_filter", "SELECT user_id, cast(count(*) FILTER (WHERE event_type = 'click') AS bigint) AS clicks, cast(count(*) FILTER (WHERE value > 100) AS bigint) AS big FROM events GROUP BY user_id")
def _(t):
    return t("events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(F.col("value") > 100).alias("big"))


@op("agg_approx", "SELECT event_type, true AS close FROM events GROUP BY event_type")
def _(t):
    g = t("events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("d"), F.percentile_approx("value", 0.95, 10000).alias("p"), F.percentile("value", 0.95).alias("x"))
    return g.select("event_type", ((F.abs(F.col("a") - F.col("d")) <= 0.1 * F.col("d")) & (F.abs(F.col("p") - F.col("x")) <= 0.05 * F.col("x"))).alias("close"))


@op("agg_percentile", "SELECT event_type, quantile_cont(value, 0.5) AS median FROM events GROUP BY event_type")
def _(t):
    return t("events").groupBy("event_type").agg(F.percentile("value", 0.5).alias("median"))


@op("agg_regr", "SELECT b, round(regr_slope(y, x), 9) AS slope, round(regr_intercept(y, x), 9) AS intercept FROM (SELECT p_partkey // 50 AS b, cast(p_partkey % 50 AS double) AS x, round(p_retailprice * 10) / 10 AS y FROM part) t GROUP BY b HAVING count(*) > 1")
def _(t):
    p = t("part").select(F.expr("p_partkey div 50").alias("b"), (F.col("p_partkey") % 50).cast("double").alias("x"), (F.round(F.col("p_retailprice") * 10) / 10).alias("y"))
    g = p.groupBy("b").agg(F.regr_slope("y", "x").alias("s"), F.regr_intercept("y", "x").alias("i"), F.count("*").alias("n")).where("n > 1")
    return g.select("b", F.round("s", 9).alias("slope"), F.round("i", 9).alias("intercept"))


@op("agg_sort", "SELECT user_id, arg_max(value, event_id) AS last_value FROM events GROUP BY user_id")
def _(t):
    return t("events").groupBy("user_id").agg(F.max_by("value", "event_id").alias("last_value"))


_ROLL = f"SELECT r_name, n_name, {CENTS.format('o_totalprice')} AS cents FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY "


def _geo(t):
    return t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))


@op("rollup", _ROLL + "ROLLUP (r_name, n_name)")
def _(t):
    return _geo(t).rollup("r_name", "n_name").agg(cents("o_totalprice").alias("cents"))


@op("cube", "SELECT l_returnflag, l_linestatus, cast(count(*) AS bigint) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _(t):
    return t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@op("grouping_sets", "SELECT l_returnflag, l_linestatus, cast(grouping(l_returnflag, l_linestatus) AS bigint) AS g, cast(count(*) AS bigint) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def _(t):
    li = t("lineitem")
    return li.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.grouping_id().alias("g"), F.count("*").alias("n"))


@op("pivot", "SELECT user_id, cast(count(*) FILTER (WHERE event_type = 'click') AS bigint) AS click, cast(count(*) FILTER (WHERE event_type = 'view') AS bigint) AS \"view\" FROM events GROUP BY user_id")
def _(t):
    return t("events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).fillna(0)


@op("unpivot", "SELECT p_partkey, 'size' AS m, cast(p_size AS double) AS x FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def _(t):
    p = t("part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "m", "x")


@op("win_rank", "SELECT o_orderkey, cast(row_number() OVER w AS bigint) AS rn, cast(rank() OVER v AS bigint) AS rk, cast(dense_rank() OVER v AS bigint) AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def _(t):
    w, v = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t("orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"))


@op("win_ntile", "SELECT o_orderkey, cast(ntile(4) OVER (PARTITION BY o_orderpriority ORDER BY o_orderkey) AS bigint) AS q FROM orders")
def _(t):
    return t("orders").select("o_orderkey", F.ntile(4).over(Window.partitionBy("o_orderpriority").orderBy("o_orderkey")).cast("long").alias("q"))


@op("win_lag", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def _(t):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return t("events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first("value").over(w).alias("f"))


@op("win_running", "SELECT event_id, cast(sum(cast(round(value * 100) AS bigint)) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS bigint) AS c FROM events")
def _(t):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return t("events").select("event_id", F.sum(F.round(F.col("value") * 100).cast("long")).over(w).alias("c"))


@op("win_range", "SELECT event_id, cast(count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS bigint) AS n FROM events")
def _(t):
    w = Window.partitionBy("user_id").orderBy("u").rangeBetween(-86400000000, 0)
    return t("events").withColumn("u", us("ts")).select("event_id", F.count("*").over(w).alias("n"))


@op("win_moving", "SELECT event_id, cast(sum(cast(round(value * 100) AS bigint)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) AS bigint) AS c FROM events")
def _(t):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-7, 0)
    return t("events").select("event_id", F.sum(F.round(F.col("value") * 100).cast("long")).over(w).alias("c"))


@op("win_fill", "SELECT event_id, last_value(CASE WHEN value > 100 THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS held FROM events")
def _(t):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return t("events").select("event_id", F.last(F.when(F.col("value") > 100, F.col("value")), True).over(w).alias("held"))


@op("sort", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
def _(t):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey")


@op("limit_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
def _(t):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20)


@op("topk_tag", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) t WHERE r <= 2")
def _(t):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t("orders").withColumn("r", F.row_number().over(w)).where("r <= 2").select("o_custkey", "o_orderkey")


_SETS = {"union": ("unionAll", "UNION ALL"), "union_distinct": (None, "UNION"), "intersect": ("intersect", "INTERSECT"), "intersect_all": ("intersectAll", "INTERSECT ALL"), "except": ("subtract", "EXCEPT"), "except_all": ("exceptAll", "EXCEPT ALL")}


def _set_op(method):
    def build(t):
        a = t("customer").where("c_acctbal > 0").select(F.col("c_nationkey").alias("k"))
        b = t("supplier").where("s_acctbal > 3000").select(F.col("s_nationkey").alias("k"))
        return a.union(b).distinct() if method is None else getattr(a, method)(b)

    return build


for _name, (_method, _sql) in _SETS.items():
    OPS[f"op_{_name}"] = (_set_op(_method), f"SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 0 {_sql} SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 3000")


@op("distinct", "SELECT DISTINCT event_type, user_id % 7 AS m FROM events")
def _(t):
    return t("events").select("event_type", (F.col("user_id") % 7).alias("m")).distinct()


@op("string", "SELECT p_partkey, upper(p_name) AS u, substr(p_type, 1, 4) AS s, concat_ws('-', p_brand, p_type) AS c, cast(length(p_name) AS bigint) AS n, regexp_extract(p_brand, '([0-9]+)', 1) AS d, split_part(p_type, ' ', 1) AS w FROM part")
def _(t):
    return t("part").select(
        "p_partkey", F.upper("p_name").alias("u"), F.substring("p_type", 1, 4).alias("s"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.length("p_name").cast("long").alias("n"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("d"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("w")
    )


@op("date", "SELECT cast(year(o_orderdate) AS bigint) AS y, cast(month(o_orderdate) AS bigint) AS m, cast(isodow(o_orderdate) AS bigint) AS d, cast(count(*) AS bigint) AS n, max(strftime(date_trunc('month', o_orderdate), '%Y-%m-%d')) AS s, cast(max(datediff('day', date '1995-01-01', cast(o_orderdate AS date))) AS bigint) AS k FROM orders GROUP BY 1, 2, 3")
def _(t):
    d = F.col("o_orderdate")
    o = t("orders").select(F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), (F.weekday(d) + 1).cast("long").alias("d"), F.trunc(d.cast("date"), "month").cast("string").alias("s"), F.datediff(d.cast("date"), F.lit("1995-01-01").cast("date")).cast("long").alias("k"))
    return o.groupBy("y", "m", "d").agg(F.count("*").alias("n"), F.max("s").alias("s"), F.max("k").alias("k"))


@op("math", "SELECT event_id, round(ln(value), 9) AS l, round(exp(value / 1000), 9) AS e, floor(value) AS f, ceil(value) AS c, round_even(value, 0) AS r, sign(value - 50) AS s, cast(event_id % 7 AS bigint) AS m, greatest(value, 50.0) AS g, least(value, 50.0) AS q FROM events")
def _(t):
    v = F.col("value")
    ln = F.when(v == 0, float("-inf")).when(v < 0, float("nan")).otherwise(F.ln(v))  # Spark's own is null there
    return t("events").select(
        "event_id", F.round(ln, 9).alias("l"), F.round(F.exp(v / 1000), 9).alias("e"), F.floor(v).cast("double").alias("f"), F.ceil(v).cast("double").alias("c"), F.rint(v).alias("r"), F.signum(v - 50).cast("int").alias("s"), (F.col("event_id") % 7).alias("m"), F.greatest(v, F.lit(50.0)).alias("g"), F.least(v, F.lit(50.0)).alias("q")
    )


@op("bits", "SELECT event_id, c << 1 AS l, c >> 3 AS r, xor(c, event_id) AS x, cast(bit_count(c) AS bigint) AS b, c & 255 AS a, c | 1 AS o FROM (SELECT event_id, cast(round(value * 100) AS bigint) AS c FROM events) t")
def _(t):
    c = F.round(F.col("value") * 100).cast("long")
    return t("events").select("event_id", F.shiftleft(c, 1).alias("l"), F.shiftright(c, 3).alias("r"), c.bitwiseXOR(F.col("event_id")).alias("x"), F.bit_count(c).cast("long").alias("b"), c.bitwiseAND(F.lit(255)).alias("a"), c.bitwiseOR(F.lit(1)).alias("o"))


@op("array", "SELECT vec_id, cast(len(list_filter(embedding, lambda x: x > 0)) AS bigint) AS pos, list_max(embedding) AS top, cast(len(list_distinct(list_transform(embedding, lambda x: cast(floor(x * 10) AS integer)))) AS bigint) AS k, list_slice(embedding, 1, 3) AS head FROM embeddings")
def _(t):
    e = F.col("embedding")
    return t("embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"), F.array_max(e).alias("top"), F.size(F.array_distinct(F.transform(e, lambda x: F.floor(x.cast("double") * 10).cast("int")))).cast("long").alias("k"), F.slice(e, 1, 3).alias("head"))


@op("explode", "SELECT vec_id, cast(i - 1 AS bigint) AS i, x FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings WHERE vec_id < 20) t")
def _(t):
    return t("embeddings").where("vec_id < 20").select("vec_id", F.posexplode("embedding").alias("i", "x")).withColumn("i", F.col("i").cast("long"))


@op("map", "SELECT user_id, event_type AS k, cast(count(*) * 2 AS bigint) AS v FROM events GROUP BY user_id, event_type")
def _(t):
    g = t("events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return g.select("user_id", F.explode(F.transform_values("m", lambda k, v: v * 2)).alias("k", "v"))


@op("json", "SELECT event_type, cast(sum(cast(json_extract(props, '$.k') AS bigint)) AS bigint) AS k FROM events GROUP BY event_type")
def _(t):
    k = F.from_json("props", "k bigint")["k"]
    return t("events").groupBy("event_type").agg(F.sum(k).alias("k"))


@op("time_tumbling", "SELECT epoch_us(ts) // 21600000000 AS w, cast(count(*) AS bigint) AS n FROM events GROUP BY 1")
def _(t):
    g = t("events").groupBy(F.window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return g.select(F.expr(US.format("window.start") + " div 21600000000").alias("w"), "n")


@op("time_sliding", "SELECT s * 7200000000 AS w, cast(count(*) AS bigint) AS n FROM (SELECT unnest(range(epoch_us(ts) // 7200000000 - 2, epoch_us(ts) // 7200000000 + 1)) AS s FROM events) t GROUP BY s")
def _(t):
    g = t("events").groupBy(F.window("ts", "6 hours", "2 hours")).agg(F.count("*").alias("n"))
    return g.select(F.expr(US.format("window.start")).alias("w"), "n")


@op("time_session", "SELECT user_id, min(u) AS w, cast(count(*) AS bigint) AS n FROM (SELECT user_id, u, sum(b) OVER (PARTITION BY user_id ORDER BY u, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, event_id, epoch_us(ts) AS u, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts), event_id) < 43200000000 THEN 0 ELSE 1 END AS b FROM events) t) s GROUP BY user_id, g")
def _(t):
    g = t("events").groupBy("user_id", F.session_window("ts", "12 hours").alias("sw")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.expr(US.format("sw.start")).alias("w"), "n")


@op("sample", "SELECT true AS plausible")
def _(t):
    e = t("events")
    n, k = e.count(), e.sample(0.1, seed=3).count()
    return e.sparkSession.range(1).select(F.lit(0.05 * n < k < 0.15 * n).alias("plausible"))


@op("observe", "SELECT cast(count(*) AS bigint) AS n FROM events")
def _(t):
    from pyspark.sql import Observation

    e, seen = t("events"), Observation("rows")
    e.observe(seen, F.count(F.lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
    return e.sparkSession.range(1).select(F.lit(int(seen.get["n"])).cast("long").alias("n"))


@op("udf_arrow", "SELECT event_id, cast(greatest(1, ceil(length(bin(cast(round(value * 100) AS bigint))) / 7.0)) AS integer) AS n FROM events")
def _(t):
    import pandas as pd

    def count_bytes(x):
        return x.map(lambda q: max(1, -(-int(q).bit_length() // 7))).astype("int32")

    count_bytes.__annotations__ = {"x": pd.Series, "return": pd.Series}
    varint_bytes = F.pandas_udf(count_bytes, "int")
    return t("events").select("event_id", varint_bytes(F.round(F.col("value") * 100).cast("long")).alias("n"))


@op("udaf", "SELECT event_type, cast(sum(cast(round(value) AS bigint) * cast(round(value) AS bigint)) AS bigint) AS ss FROM events GROUP BY event_type")
def _(t):
    import pandas as pd

    def add_squares(x):
        return int((x * x).sum())

    add_squares.__annotations__ = {"x": pd.Series, "return": int}
    squares = F.pandas_udf(add_squares, "bigint")
    return t("events").withColumn("r", F.round("value").cast("long")).groupBy("event_type").agg(squares("r").alias("ss"))


@op("udtf", "SELECT cast(j AS bigint) AS j, cast(900.0 AS double) + cast(0.10009765625 AS double) * j AS f FROM (SELECT unnest(range(0, 100)) AS j) t")
def _(t):
    spark = t("region").sparkSession

    @F.udtf(returnType="j bigint, f double")
    class ExpandSegment:
        def eval(self, a: float, b: float, n: int):
            for j in range(n):
                yield j, a + b * j

    spark.udtf.register("expand_segment", ExpandSegment)
    return spark.sql("SELECT * FROM expand_segment(900.0D, 0.10009765625D, 100)")


def build(name: str):
    f = OPS[name][0]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return f(lambda table: spark.read.parquet(f"{sf_dir}/{table}.parquet"))

    return run


QUERIES = {name: build(name) for name in OPS}
ORACLE = {name: sql for name, (_, sql) in OPS.items() if sql}
