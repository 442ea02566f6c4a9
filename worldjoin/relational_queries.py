"""Named queries of the operators, functions, sources and sinks around the methods."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from worldjoin import sources
from worldjoin import streaming as st
from worldjoin.functions.similarity import CLIENT_SIM, CLIENT_T1, CLIENT_T2, cosine_vec
from worldjoin.operators import blocking, kbest, synth
from worldjoin.operators.kbest import Search
from worldjoin.oracle import sql
from worldjoin.plans.resolve import ResolutionQuery, clients
from worldjoin.runtime import shared_dir, table

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def keep(f):
        Q[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return keep


def t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def simple(name: str, oracle: str, f) -> None:
    """f(read) with read(table name)."""
    query(name, oracle)(lambda spark, sf: f(lambda n: t(spark, sf, n)))


# sources and sinks

simple("scan_parquet", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45", lambda r: r("lineitem").where("l_quantity > 45").select("l_orderkey", "l_quantity"))


def _round_trip(fmt: str, **options):
    def f(spark, sf):
        part = t(spark, sf, "part")
        where = f"{shared_dir(spark)}/worldjoin/io-{uuid.uuid4().hex}"
        sources.write(part, f"{where}/part.{fmt}", fmt, **options)
        return sources.read(spark, where, "part", fmt, part.schema, **options)

    return f


for _fmt, _opt in (("csv", {"header": True, "nullValue": "NA"}), ("json", {}), ("orc", {})):
    query(f"scan_{_fmt}", "SELECT * FROM part")(_round_trip(_fmt, **_opt))


@query("scan_inline", "SELECT o_orderkey AS id, o_orderkey * o_orderkey AS square FROM orders")
def scan_inline(spark, sf):
    """A scan of a view that the session holds by name."""
    t(spark, sf, "orders").select("o_orderkey").createOrReplaceTempView("worldjoin_numbers")
    return spark.sql("SELECT o_orderkey AS id, o_orderkey * o_orderkey AS square FROM worldjoin_numbers")


@query("sink_parquet", "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY 1")
def sink_parquet(spark, sf):
    where = f"{shared_dir(spark)}/worldjoin/io-{uuid.uuid4().hex}"
    o = t(spark, sf, "orders")
    sources.write(o, where, by=("o_orderstatus",))
    sources.write(o.where("o_orderstatus = 'F'"), where, by=("o_orderstatus",), partitionOverwriteMode="dynamic")
    return spark.read.parquet(where).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


# projection and predicates

simple("proj_basic", "SELECT c_custkey AS id, upper(c_name) AS name, round(c_acctbal * 2, 2) AS twice FROM customer", lambda r: r("customer").select(F.col("c_custkey").alias("id"), F.upper("c_name").alias("name"), F.round(F.col("c_acctbal") * 2, 2).alias("twice")))
simple("pred_compare", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus <> 'F'", lambda r: r("orders").where("o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus <> 'F'").select("o_orderkey"))
simple("pred_like", "SELECT p_partkey FROM part WHERE p_name LIKE 'b%' OR p_type LIKE '%E' OR regexp_matches(p_brand, '[13]$')", lambda r: r("part").where(F.col("p_name").like("b%") | F.col("p_type").like("%E") | F.col("p_brand").rlike("[13]$")).select("p_partkey"))
simple("pred_in", "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_nationkey NOT IN (1, 2, 3)", lambda r: r("customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY") & ~F.col("c_nationkey").isin(1, 2, 3)).select("c_custkey"))
simple("pred_null", "SELECT event_id, nullif(event_type, 'click') IS NULL AS gone FROM events WHERE coalesce(nullif(event_type, 'view'), 'none') <> 'none'", lambda r: r("events").where(F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("none")) != "none").select("event_id", F.nullif("event_type", F.lit("click")).isNull().alias("gone")))

# joins

_OC = "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey"
for _name, _hint in (("join_inner", "merge"), ("join_hash", "shuffle_hash")):
    simple(_name, _OC, lambda r, h=_hint: r("orders").join(r("customer").hint(h), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name"))
simple("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", lambda r: r("customer").join(F.broadcast(r("nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
simple("join_theta", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 100", lambda r: r("supplier").alias("a").join(r("supplier").alias("b"), F.expr("a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 100")).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b")))


def range_join(df: DataFrame, key: str, value: str, delta: float) -> DataFrame:
    """(a, b) of rows whose values differ by at most delta: equi-join on the bucket and its neighbours, then the exact test."""
    cell = F.floor(F.col(value) / delta).cast("long")
    a = df.select(F.col(key).alias("a"), F.col(value).alias("x"), cell.alias("cell"))
    b = df.select(F.col(key).alias("b"), F.col(value).alias("y"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell"))
    return a.join(b, "cell").where((F.col("a") < F.col("b")) & (F.abs(F.col("x") - F.col("y")) <= delta)).select("a", "b")


simple("join_range", "SELECT a.c_custkey AS a, b.c_custkey AS b FROM customer a JOIN customer b ON a.c_custkey < b.c_custkey AND abs(a.c_acctbal - b.c_acctbal) <= 5", lambda r: range_join(r("customer"), "c_custkey", "c_acctbal", 5.0))


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, since: str, value: str) -> DataFrame:
    """left with the right value in force at its time: union in time order, last known value."""
    rows = left.select(by, F.col(at).alias("w"), F.lit(1).alias("side"), F.struct(*left.columns).alias("l"), F.lit(None).cast(dict(right.dtypes)[value]).alias("v"))
    rows = rows.unionByName(right.select(by, F.col(since).alias("w"), F.lit(0).alias("side"), F.col(value).alias("v")), allowMissingColumns=True)
    last = F.last("v", ignorenulls=True).over(Window.partitionBy(by).orderBy("w", "side").rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("in_force", last).where("side = 1").select("l.*", "in_force")


@query("join_asof", """SELECT e.event_id, (SELECT max(p.event_id) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts <= e.ts
 AND p.ts = (SELECT max(q.ts) FROM events q WHERE q.user_id = e.user_id AND q.event_type = 'purchase' AND q.ts <= e.ts)) AS in_force FROM events e WHERE event_type = 'click'""")
def join_asof(spark, sf):
    e = t(spark, sf, "events")
    bought = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("bought"))
    return asof_join(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), bought, "user_id", "ts", "ts", "bought").select("event_id", "in_force")


simple("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 7 DAY", lambda r: r("events").alias("a").join(r("events").alias("b"), F.expr("a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 7 DAY")).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b")))
simple("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')", lambda r: r("customer").join(r("orders").where("o_orderstatus = 'F'"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"))
simple("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '5-LOW')", lambda r: r("customer").join(r("orders").where("o_orderpriority = '5-LOW'"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey"))
simple("join_outer", "SELECT d.doc_id AS d, l.doc_id AS l FROM (SELECT doc_id FROM documents WHERE lang = 'en') d FULL JOIN (SELECT doc_id FROM labels WHERE quality = 1) l ON d.doc_id = l.doc_id", lambda r: r("documents").where("lang = 'en'").select(F.col("doc_id").alias("d")).join(r("labels").where("quality = 1").select(F.col("doc_id").alias("l")), F.col("d") == F.col("l"), "full_outer"))
simple("join_self", "SELECT a.conv_id, avg(abs(length(a.text) - length(b.text))) AS gap FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn GROUP BY 1", lambda r: r("conversations").alias("a").join(r("conversations").alias("b"), F.expr("a.conv_id = b.conv_id AND a.turn < b.turn")).groupBy("a.conv_id").agg(F.avg(F.abs(F.char_length("a.text") - F.char_length("b.text"))).alias("gap")))
simple("join_cross", "SELECT r_name, s FROM region, (VALUES ('a'), ('b')) v(s)", lambda r: r("region").select("r_name").withColumn("s", F.explode(F.array(F.lit("a"), F.lit("b")))))

# aggregation

simple("agg_stats", "SELECT l_returnflag, count(*) AS n, avg(l_quantity) AS mean, max(l_quantity) AS top, min(l_quantity) AS low, count(*) FILTER (l_quantity > 25) AS above FROM lineitem GROUP BY 1", lambda r: r("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.avg("l_quantity").alias("mean"), F.max("l_quantity").alias("top"), F.min("l_quantity").alias("low"), F.count_if(F.col("l_quantity") > 25).alias("above")))
simple("agg_bool", "SELECT o_custkey, avg(CAST(o_orderstatus = 'F' AS INT)) >= 0.5 AS most, bool_or(o_orderstatus = 'P') AS some, bool_and(o_orderstatus <> 'P') AS none FROM orders GROUP BY 1", lambda r: r("orders").groupBy("o_custkey").agg((F.avg((F.col("o_orderstatus") == "F").cast("int")) >= 0.5).alias("most"), F.bool_or(F.col("o_orderstatus") == "P").alias("some"), F.bool_and(F.col("o_orderstatus") != "P").alias("none")))
simple("agg_distinct", "SELECT count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM orders", lambda r: r("orders").agg(F.countDistinct("o_custkey").alias("customers"), F.countDistinct("o_orderpriority").alias("priorities")))
query("agg_approx")(lambda spark, sf: t(spark, sf, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers")))
simple("agg_product", "SELECT l_orderkey, round(product(1 - l_discount), 6) AS p, round(ln(sum(exp(l_discount))), 6) AS lse FROM lineitem GROUP BY 1", lambda r: r("lineitem").groupBy("l_orderkey").agg(F.round(F.product(1 - F.col("l_discount")), 6).alias("p"), F.round(F.ln(F.sum(F.exp("l_discount"))), 6).alias("lse")))
simple("agg_collect", "SELECT o_custkey, list_sort(list(DISTINCT o_orderstatus)) AS states FROM orders GROUP BY 1", lambda r: r("orders").groupBy("o_custkey").agg(F.array_sort(F.collect_set("o_orderstatus")).alias("states")))
simple("agg_maxby", "SELECT o_custkey, arg_max(o_orderkey, {'d': o_orderdate, 'k': o_orderkey}) AS latest FROM orders GROUP BY 1", lambda r: r("orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest")))
simple("agg_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", lambda r: r("orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
simple("agg_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)", lambda r: r("documents").cube("lang", "source").agg(F.count("*").alias("n")))


@query("agg_gsets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_gsets(spark, sf):
    return t(spark, sf, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


simple("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o FROM orders GROUP BY 1", lambda r: r("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count("o_orderkey")).select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o")))
simple("agg_percentile", "SELECT l_returnflag, quantile_cont(l_extendedprice, 0.5) AS mid, quantile_cont(l_extendedprice, 0.9) AS high FROM lineitem GROUP BY 1", lambda r: r("lineitem").groupBy("l_returnflag").agg(F.percentile("l_extendedprice", F.lit(0.5)).alias("mid"), F.percentile("l_extendedprice", F.lit(0.9)).alias("high")))

# windows

def _w():
    return Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")


_OW = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey"
simple("win_rank", f"SELECT o_orderkey, row_number() {_OW}) AS rn, rank() {_OW}) AS rk, dense_rank() {_OW}) AS dr, ntile(3) {_OW}) AS nt, round(percent_rank() {_OW}), 6) AS pr FROM orders", lambda r: r("orders").select("o_orderkey", F.row_number().over(_w()).alias("rn"), F.rank().over(_w()).alias("rk"), F.dense_rank().over(_w()).alias("dr"), F.ntile(3).over(_w()).alias("nt"), F.round(F.percent_rank().over(_w()), 6).alias("pr")))
simple("win_rows", f"SELECT o_orderkey, round(sum(o_totalprice) {_OW} ROWS UNBOUNDED PRECEDING), 2) AS run, round(avg(o_totalprice) {_OW} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 3) AS near FROM orders", lambda r: r("orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(_w().rowsBetween(Window.unboundedPreceding, 0)), 2).alias("run"), F.round(F.avg("o_totalprice").over(_w().rowsBetween(-2, 0)), 3).alias("near")))
simple("win_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_totalprice RANGE BETWEEN 20000 PRECEDING AND 20000 FOLLOWING) AS n FROM orders", lambda r: r("orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_totalprice").rangeBetween(-20000, 20000)).alias("n")))
simple("win_lag", f"SELECT o_orderkey, lag(o_orderkey) {_OW}) AS before, lead(o_orderkey, 2) {_OW}) AS later, first_value(o_orderkey) {_OW}) AS first, nth_value(o_orderkey, 2) {_OW}) AS second FROM orders", lambda r: r("orders").select("o_orderkey", F.lag("o_orderkey").over(_w()).alias("before"), F.lead("o_orderkey", 2).over(_w()).alias("later"), F.first("o_orderkey").over(_w()).alias("first"), F.nth_value("o_orderkey", 2).over(_w()).alias("second")))
simple("win_softmax", "SELECT l_orderkey, l_linenumber, round(exp(l_discount) / sum(exp(l_discount)) OVER (PARTITION BY l_orderkey), 6) AS p FROM lineitem", lambda r: r("lineitem").select("l_orderkey", "l_linenumber", F.round(F.exp("l_discount") / F.sum(F.exp("l_discount")).over(Window.partitionBy("l_orderkey")), 6).alias("p")))

# sorting, limits, sets

simple("sort_multi", "SELECT * FROM (SELECT c_custkey, c_mktsegment, c_acctbal FROM customer ORDER BY c_mktsegment DESC NULLS LAST, c_acctbal ASC, c_custkey LIMIT 20 OFFSET 5)", lambda r: r("customer").select("c_custkey", "c_mktsegment", "c_acctbal").orderBy(F.desc_nulls_last("c_mktsegment"), "c_acctbal", "c_custkey").offset(5).limit(20))
simple("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10", lambda r: r("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice"))
simple("topk_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 3", lambda r: r("orders").withColumn("k", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("k <= 3").select("o_custkey", "o_orderkey"))
_A, _B = "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'", "SELECT o_custkey AS k FROM orders WHERE o_orderpriority = '5-LOW'"
_two = lambda r: (r("orders").where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k")), r("orders").where("o_orderpriority = '5-LOW'").select(F.col("o_custkey").alias("k")))
simple("set_union", f"{_A} UNION ALL {_B}", lambda r: _two(r)[0].unionByName(_two(r)[1]))
simple("set_intersect", f"{_A} INTERSECT {_B}", lambda r: _two(r)[0].intersect(_two(r)[1]))
simple("set_except", f"{_A} EXCEPT ALL {_B}", lambda r: _two(r)[0].exceptAll(_two(r)[1]))

# functions

simple("fn_string", "SELECT p_partkey, string_split(p_name, ' ') AS words, upper(substr(p_name, 1, 1)) AS initial, regexp_replace(lower(p_type), '[^a-z]', '', 'g') AS folded, translate(p_brand, '#', '-') AS brand, levenshtein(p_name, p_type) AS dist, md5(p_name) AS h FROM part", lambda r: r("part").select("p_partkey", F.split("p_name", " ").alias("words"), F.upper(F.substring("p_name", 1, 1)).alias("initial"), F.regexp_replace(F.lower("p_type"), "[^a-z]", "").alias("folded"), F.translate("p_brand", "#", "-").alias("brand"), F.levenshtein("p_name", "p_type").alias("dist"), F.md5("p_name").alias("h")))
simple("fn_qgram", "SELECT s_suppkey, list_sort(list_distinct(list_transform(generate_series(1, length(s_name) - 2), lambda i: substr(s_name, i, 3)))) AS grams FROM supplier", lambda r: r("supplier").select("s_suppkey", F.array_sort(F.array_distinct(F.transform(F.sequence(F.lit(1), F.char_length("s_name") - 2), lambda i: F.substring("s_name", i, F.lit(3))))).alias("grams")))
query("fn_soundex")(lambda spark, sf: clients(spark, sf).instances.groupBy(F.soundex("family").alias("code")).agg(F.count("*").alias("n")))
simple("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS month, CAST(year(o_orderdate) AS INT) AS y, CAST(date_diff('day', TIMESTAMP '1992-01-01', o_orderdate) AS INT) AS days, o_orderdate + INTERVAL 3 DAY AS later FROM orders", lambda r: r("orders").select("o_orderkey", F.expr("CAST(date_trunc('month', o_orderdate) AS TIMESTAMP_NTZ)").alias("month"), F.year("o_orderdate").alias("y"), F.datediff("o_orderdate", F.expr("DATE '1992-01-01'")).alias("days"), F.expr("o_orderdate + INTERVAL 3 DAY").alias("later")))
simple("fn_math", "SELECT p_partkey, round(ln(1000.0 / p_size), 6) AS idf, round(1 / (1 + exp(-p_size / 10.0)), 6) AS logistic, greatest(p_size, 25) AS g FROM part", lambda r: r("part").select("p_partkey", F.round(F.ln(1000.0 / F.col("p_size")), 6).alias("idf"), F.round(1 / (1 + F.exp(-F.col("p_size") / 10.0)), 6).alias("logistic"), F.greatest("p_size", F.lit(25)).alias("g")))
simple("fn_array", "SELECT n_nationkey, list_filter([1, 2, 3, 4, 5], lambda x: x > n_regionkey) AS above, list_sort(list_transform([3, 1, 2], lambda x: x * n_nationkey)) AS scaled FROM nation", lambda r: r("nation").select("n_nationkey", F.filter(F.array(*map(F.lit, range(1, 6))), lambda x: x > F.col("n_regionkey")).alias("above"), F.array_sort(F.transform(F.array(F.lit(3), F.lit(1), F.lit(2)), lambda x: x * F.col("n_nationkey"))).alias("scaled")))
simple("fn_vector", "SELECT vec_id, round(list_sum(list_transform(CAST(embedding AS DOUBLE[]), lambda x: x * x)), 4) AS norm, len(embedding) AS dims FROM embeddings", lambda r: r("embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("norm"), F.size("embedding").cast("long").alias("dims")))
simple("fn_map", "SELECT n_nationkey, n_name AS v FROM nation", lambda r: r("nation").select("n_nationkey", F.map_from_arrays(F.array(F.lit("name")), F.array("n_name")).alias("m")).select("n_nationkey", F.element_at("m", "name").alias("v")))
simple("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events", lambda r: r("events").select("event_id", F.from_json("props", "k int").getField("k").alias("k")))
simple("fn_html", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages", lambda r: r("pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.coalesce(F.regexp_extract("url", "^[a-z]+://([^/:?#]+)", 1), F.lit("")).alias("host")))
simple("fn_contains", "SELECT count(*) AS pairs, count(DISTINCT doc_id) AS docs FROM documents d JOIN benchmark b ON contains(d.text, b.text)", lambda r: r("documents").join(F.broadcast(r("benchmark").select("item_id", F.col("text").alias("needle"))), F.contains("text", "needle")).agg(F.count("*").alias("pairs"), F.countDistinct("doc_id").alias("docs")))
simple("fn_text_filter", "SELECT conv_id, turn FROM conversations WHERE role = 'user' AND regexp_matches(lower(text), '\\bthe\\b')", lambda r: r("conversations").where((F.col("role") == "user") & F.lower("text").rlike(r"\bthe\b")).select("conv_id", "turn"))

# user functions


@query("udf_scalar")
def udf_scalar(spark, sf):
    """A similarity without a built-in: shared prefix over the longer length, by Arrow batches."""

    @F.pandas_udf("double")
    def prefix(a: pd.Series, b: pd.Series) -> pd.Series:
        def one(x, y):
            n = 0
            while n < min(len(x), len(y)) and x[n] == y[n]:
                n += 1
            return n / max(len(x), len(y), 1)

        return pd.Series([one(x or "", y or "") for x, y in zip(a, b)])

    i = clients(spark, sf).instances
    return clients(spark, sf).candidates.join(i.alias("l"), F.col("src") == F.col("l.instance_id")).join(i.alias("r"), F.col("dst") == F.col("r.instance_id")).select("src", "dst", prefix("l.family", "r.family").alias("s"))


@query("udf_agg")
def udf_agg(spark, sf):
    """The generic choice of one attribute as a grouped aggregate."""

    @F.pandas_udf("string")
    def choose(v: pd.Series) -> str:
        v = v.dropna().tolist()
        return max(sorted(set(v), reverse=True), key=lambda x: v.count(x)) if v else ""

    rd = clients(spark, sf)
    return rd.members.where("role = 'core'").join(rd.instances, "instance_id").groupBy("canopy_id").agg(choose("segment").alias("segment"))


@query("udtf_resolve")
def udtf_resolve(spark, sf):
    """Sets of each part's most probable world, from SQL."""

    @F.udtf(returnType="partition_id: bigint, groups: string")
    class Best:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["partition_id"], row["lit_id"], row["left_group"], row["right_group"], row["score"], row["together"], row["kind"]))

        def terminate(self):
            if self.rows:
                part = kbest.Part([kbest.Literal(a, b, p, tg, k == "absorb") for _, _, a, b, p, tg, k in sorted(self.rows)])
                for s in kbest.run(part, Search(k=1))[0][0][1]:
                    yield self.rows[0][0], "|".join(s)

    spark.udtf.register("worldjoin_best", Best)
    clients(spark, sf).literals.createOrReplaceTempView("worldjoin_literals")
    return spark.sql("SELECT * FROM worldjoin_best(TABLE(worldjoin_literals) PARTITION BY partition_id)")


# streams, each with its batch twin as SQL

query("stream_scan", "SELECT event_id, user_id FROM events")(lambda spark, sf: st.finish(st.source(spark, sf).select("event_id", "user_id")))
query("stream_tumbling", "SELECT time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY ALL")(lambda spark, sf: _ntz(st.finish(st.tumbling(st.source(spark, sf)), "complete")))
query("stream_sliding", "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL 7 DAY]) AS start FROM events) GROUP BY 1")(lambda spark, sf: _ntz(st.finish(st.sliding(st.source(spark, sf)), "complete")))
query("stream_session", """WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 2 DAY THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT min(ts) AS start, max(ts) + INTERVAL 2 DAY AS stop, user_id, count(*) AS n FROM s GROUP BY user_id, k""")(lambda spark, sf: _ntz(st.finish(st.sessions(st.source(spark, sf)), "complete")))
query("stream_dedup", "SELECT count(*) AS n FROM events")(lambda spark, sf: st.finish(st.deduplicated(st.source(spark, sf, repeated=5)).select("event_id")).agg(F.count("*").alias("n")))
query("stream_late", f"""WITH e AS (SELECT *, CAST(epoch(date_trunc('second', ts)) AS BIGINT) AS s FROM events), b AS (SELECT min(s) AS lo, max(s) AS hi FROM e),
a AS (SELECT event_type, value, ts, least({st.ARRIVALS - 1}, (s - lo) * {st.ARRIVALS} // (hi - lo + 1) + CASE WHEN event_id % 11 = 0 THEN 2 ELSE 0 END) AS file, time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start FROM e, b),
m AS (SELECT file, max(ts) - INTERVAL 1 HOUR AS top FROM a GROUP BY 1), w AS (SELECT f.file, max(m.top) AS mark FROM (SELECT DISTINCT file FROM a) f LEFT JOIN m ON m.file < f.file - 1 GROUP BY 1)
SELECT start, event_type, count(*) AS n, round(sum(value), 2) AS total FROM a JOIN w USING (file) WHERE (mark IS NULL OR start + INTERVAL 7 DAY > mark) AND start + INTERVAL 7 DAY <= (SELECT max(top) FROM m) GROUP BY 1, 2""")(lambda spark, sf: _ntz(st.finish(st.tumbling(st.source(spark, sf, late=11).withWatermark("ts", "1 hour")))))
query("stream_static_join", "SELECT event_id, c_name FROM events JOIN customer ON user_id = c_custkey")(lambda spark, sf: st.finish(st.with_entities(st.source(spark, sf), t(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_name")).select("event_id", "c_name")))
query("stream_stream_join", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(lambda spark, sf: st.finish(st.interval_join(st.source(spark, sf))))
query("stream_state", "SELECT user_id, count(*) AS n FROM events GROUP BY 1")(lambda spark, sf: st.finish(st.running_counts(st.source(spark, sf)), "update").groupBy("user_id").agg(F.max("n").alias("n")))


def _ntz(df: DataFrame) -> DataFrame:
    return df.select(*[F.col(f.name).cast("timestamp_ntz").alias(f.name) if isinstance(f.dataType, T.TimestampType) else F.col(f.name) for f in df.schema.fields])


@query("stream_sink", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_sink(spark, sf):
    """A sink written twice for each batch stays right: batches overwrite their own folder."""
    where = f"{shared_dir(spark)}/worldjoin/sink-{uuid.uuid4().hex}"

    def put(df, batch):
        for _ in range(2):
            df.write.mode("overwrite").parquet(f"{where}/batch={batch}")

    st.finish(st.source(spark, sf).select("event_type"), each=put)
    return spark.read.parquet(where).groupBy("event_type").agg(F.count("*").alias("n"))


def _arrived(batches: int) -> str:
    """Canopy roles where instances are drawn by arrival, then hash."""
    return sql("SELECT instance_id, canopy_id, role, sim FROM mem", "mem", more={"draw": (("inst",), f"SELECT instance_id AS id, row_number() OVER (ORDER BY added % {batches}, md5('7:' || instance_id), instance_id) AS n FROM inst")})


@query("canopy_incremental", _arrived(3))
def canopy_incremental(spark, sf):
    """Canopy roles after three arriving batches of clients."""
    rows = synth.duplicates(spark, sf)
    store = st.CanopyStore(spark, CLIENT_SIM, CLIENT_T1, CLIENT_T2, blocking.gram_keys)
    for k in range(3):
        store.add(rows.where(F.pmod(F.col("added"), F.lit(3)) == k), k)
    store.add(rows.where(F.pmod(F.col("added"), F.lit(3)) == 1), 1)  # a replayed batch changes nothing
    return store.members().select("instance_id", "canopy_id", "role", "sim")


@query("stream_upkeep", _arrived(2))
def stream_upkeep(spark, sf):
    """The same store fed by a file stream of client batches."""
    where = f"{shared_dir(spark)}/worldjoin/arrivals-{uuid.uuid4().hex}"
    rows = table(synth.duplicates(spark, sf), "clients")
    for k in range(2):
        rows.where(F.pmod(F.col("added"), F.lit(2)) == k).coalesce(1).write.mode("append").parquet(where)
    store = st.CanopyStore(spark, CLIENT_SIM, CLIENT_T1, CLIENT_T2, blocking.gram_keys)
    st.finish(sources.stream(spark, where, rows.schema), each=store.add)
    return store.members().select("instance_id", "canopy_id", "role", "sim")


@query("join_lineage")
def join_lineage(spark, sf):
    """Orders of every entity through any of its members."""
    rd = clients(spark, sf)
    return ResolutionQuery(rd).join(synth.orders_of(spark, sf, rd.instances)).select("set_id", "o_orderkey", "prob").plan()


@query("vec_cosine_top", """SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 5) DESC, b.vec_id) AS k
 FROM embeddings a JOIN embeddings b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id) WHERE k <= 3""")
def vec_cosine_top(spark, sf):
    """A stated query set, one in a hundred vectors, against all: a bounded set is broadcast."""
    e = t(spark, sf, "embeddings")
    asked = e.where("vec_id % 100 = 0").select(F.col("vec_id").alias("src"), F.col("embedding").alias("x"))
    met = e.join(F.broadcast(asked), F.col("vec_id") != F.col("src")).select("src", F.col("vec_id").alias("dst"), F.round(cosine_vec(F.col("x"), F.col("embedding")), 5).alias("c"))
    return met.withColumn("k", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("c"), "dst"))).where("k <= 3").select("src", "dst")


__all__ = ["Q", "SQL"]
