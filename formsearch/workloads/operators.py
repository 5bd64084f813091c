"""Contract queries of the operators around the methods: name -> (run, SQL)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import relational as X
from ..sources import tables as S
from ..sources.shared import fresh_path
from ..sources.tables import Tables
from ..streaming import views as V

ALL: dict = {}


def _op(name: str, run, sql: str | None = None) -> None:
    ALL[name] = (run, sql)


def _co(t: Tables, how: str, hint: str | None = None) -> DataFrame:
    c, o = t["customer"], t["orders"]
    if hint == "broadcast":
        return X.broadcast_join(o.select("o_custkey", "o_orderkey"), c.select("c_custkey"), F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")
    o = o.hint(hint) if hint else o
    return c.join(o, F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey", "o_orderkey")


def _outer(t: Tables, how: str) -> DataFrame:
    """Brands of small parts and types of large ones by size class: both sides have classes that the other lacks."""
    a = t["part"].where("p_size <= 30").groupBy((F.col("p_size") % 37).alias("a")).agg(F.count("*").alias("n"))
    b = t["part"].where("p_size >= 20").groupBy((F.col("p_size") % 41).alias("b")).agg(F.count("*").alias("m"))
    return a.join(b, F.col("a") == F.col("b"), how).select(*[F.coalesce(F.col(x).cast("long"), F.lit(-1)).alias(x) for x in ("a", "n", "b", "m")])


_CO = "SELECT c_custkey, o_orderkey FROM customer JOIN orders ON c_custkey = o_custkey"
_OUTER = "SELECT coalesce(a, -1) AS a, coalesce(n, -1) AS n, coalesce(b, -1) AS b, coalesce(m, -1) AS m FROM (SELECT CAST(p_size % 37 AS BIGINT) AS a, count(*) AS n FROM part WHERE p_size <= 30 GROUP BY 1) x {} JOIN (SELECT CAST(p_size % 41 AS BIGINT) AS b, count(*) AS m FROM part WHERE p_size >= 20 GROUP BY 1) y ON a = b"
for _h in ("broadcast", "merge", "shuffle_hash"):
    _op(f"op_join_{_h}", lambda t, h=_h: _co(t, "inner", h), _CO)
for _h in ("left", "right", "full"):
    _op(f"op_join_{_h}", lambda t, h=_h: _outer(t, h), _OUTER.format(_h.upper()))
_op("op_semi", lambda t: t["customer"].join(t["orders"].where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
_op("op_anti", lambda t: t["orders"].join(t["lineitem"], F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
_op("op_not_in", lambda t: t.sql("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '5-LOW')"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '5-LOW')")
_op("op_cross", lambda t: t["region"].select("r_name").crossJoin(F.broadcast(t["nation"].select("n_name"))), "SELECT r_name, n_name FROM region, nation")
_op("op_theta", lambda t: t["supplier"].alias("a").join(F.broadcast(t["nation"].alias("b")), F.expr("s_nationkey < n_nationkey AND s_suppkey > n_nationkey * 2")).select("s_suppkey", "n_nationkey"), "SELECT s_suppkey, n_nationkey FROM supplier JOIN nation ON s_nationkey < n_nationkey AND s_suppkey > n_nationkey * 2")
_op("op_salted_join", lambda t: X.salted_join(t["lineitem"].select("l_orderkey", "l_linenumber", F.col("l_partkey").alias("p_partkey")), t["part"].select("p_partkey", "p_brand"), ["p_partkey"]).groupBy("p_brand").count().withColumnRenamed("count", "n"), "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
_op("op_range_join", lambda t: X.range_join(t["events"].where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta")), t["events"].select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb")), "user_id", "ta", "tb", 86400).select("a", "b"), "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = 'purchase' AND date_diff('second', date_trunc('second', x.ts), date_trunc('second', y.ts)) > 0 AND date_diff('second', date_trunc('second', x.ts), date_trunc('second', y.ts)) <= 86400")
_op("op_asof", lambda t: X.as_of_join(t["events"].where("event_type = 'purchase'").select("event_id", "user_id", "ts"), t["events"].where("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("click_id")), "user_id", "ts", "ts", ["click_id"]).select("event_id", F.coalesce("click_id", F.lit(-1)).alias("click_id")), "SELECT p.event_id, coalesce(c.event_id, -1) AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts")
_op("op_lateral", lambda t: t.sql("SELECT n_name, c_name FROM nation, LATERAL (SELECT c_name FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_custkey LIMIT 1) x"), "SELECT n_name, c_name FROM nation, LATERAL (SELECT c_name FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_custkey LIMIT 1) x")
_op("op_agg_basic", lambda t: t["part"].groupBy("p_brand").agg(F.count("*").alias("n"), F.sum("p_size").alias("total"), F.min("p_name").alias("lo"), F.max("p_name").alias("hi"), F.round(F.avg("p_size"), 6).alias("mean"), F.round(F.stddev("p_size"), 6).alias("dev")), "SELECT p_brand, count(*) AS n, CAST(sum(p_size) AS BIGINT) AS total, min(p_name) AS lo, max(p_name) AS hi, round(avg(p_size), 6) AS mean, round(stddev(p_size), 6) AS dev FROM part GROUP BY 1")
_op("op_agg_distinct", lambda t: t["orders"].groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("n"), F.bool_or(F.col("o_orderstatus") == "F").alias("any_f"), F.bit_or((F.col("o_orderkey") % 16)).alias("bits")), "SELECT o_orderpriority, count(DISTINCT o_custkey) AS n, bool_or(o_orderstatus = 'F') AS any_f, bit_or(o_orderkey % 16) AS bits FROM orders GROUP BY 1")
_op("op_agg_lists", lambda t: t["nation"].groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), "|").alias("names"), F.max_by("n_name", "n_nationkey").alias("last")), "SELECT n_regionkey, array_to_string(list_sort(list(n_name)), '|') AS names, max_by(n_name, n_nationkey) AS last FROM nation GROUP BY 1")
_op("op_agg_filter", lambda t: t["orders"].groupBy("o_orderstatus").agg(F.expr("count(*) FILTER (WHERE o_orderpriority = '1-URGENT')").alias("n"), F.expr("percentile(o_orderkey, 0.5)").alias("mid")), "SELECT o_orderstatus, count(*) FILTER (WHERE o_orderpriority = '1-URGENT') AS n, quantile_cont(o_orderkey, 0.5) AS mid FROM orders GROUP BY 1")
_op("op_agg_approx", lambda t: t["orders"].groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("n"), (F.abs(F.approx_count_distinct("o_custkey", 0.02) / F.count_distinct("o_custkey") - 1) < 0.1).alias("close")), "SELECT o_orderpriority, count(DISTINCT o_custkey) AS n, TRUE AS close FROM orders GROUP BY 1")
_SETS = "SELECT coalesce(p_brand, '-') AS brand, coalesce(p_type, '-') AS type, count(*) AS n FROM part GROUP BY {}"
_op("op_cube", lambda t: t["part"].cube("p_brand", "p_type").count().select(F.coalesce("p_brand", F.lit("-")).alias("brand"), F.coalesce("p_type", F.lit("-")).alias("type"), F.col("count").alias("n")), _SETS.format("CUBE (p_brand, p_type)"))
_op("op_rollup", lambda t: t["part"].rollup("p_brand", "p_type").count().select(F.coalesce("p_brand", F.lit("-")).alias("brand"), F.coalesce("p_type", F.lit("-")).alias("type"), F.col("count").alias("n")), _SETS.format("ROLLUP (p_brand, p_type)"))
_op("op_grouping_sets", lambda t: t.sql(_SETS.format("GROUPING SETS ((p_brand), (p_type))")), _SETS.format("GROUPING SETS ((p_brand), (p_type))"))
_op("op_pivot", lambda t: t["orders"].groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().select("o_orderpriority", *[F.coalesce(F.col(s), F.lit(0)).alias(f"n_{s.lower()}") for s in "FOP"]), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS n_f, count(*) FILTER (WHERE o_orderstatus = 'O') AS n_o, count(*) FILTER (WHERE o_orderstatus = 'P') AS n_p FROM orders GROUP BY 1")
_op("op_unpivot", lambda t: t["nation"].select("n_nationkey", "n_name", F.col("n_regionkey").cast("string").alias("n_regionkey")).unpivot("n_nationkey", ["n_name", "n_regionkey"], "col", "val"), "SELECT n_nationkey, 'n_name' AS col, n_name AS val FROM nation UNION ALL SELECT n_nationkey, 'n_regionkey', CAST(n_regionkey AS VARCHAR) FROM nation")


def _windows(t: Tables) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t["orders"].select(
        "o_orderkey",
        F.row_number().over(w).alias("rn"),
        F.coalesce(F.lag("o_orderkey").over(w), F.lit(-1)).alias("prev"),
        F.first("o_orderkey").over(w).alias("first"),
        F.sum("o_orderkey").over(w.rowsBetween(-2, 0)).alias("run"),
        F.ntile(3).over(w).alias("third"),
        F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("dr"),
    )


_op("op_windows", _windows, "SELECT o_orderkey, row_number() OVER w AS rn, coalesce(lag(o_orderkey) OVER w, -1) AS prev, first_value(o_orderkey) OVER w AS first, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS run, ntile(3) OVER w AS third, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
_op("op_topk", lambda t: t["orders"].orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
for _k in ("union", "intersect", "except"):
    for _a in ("", " ALL"):
        _q = f"SELECT c_nationkey AS k FROM customer {_k.upper()}{_a} SELECT s_nationkey FROM supplier WHERE s_suppkey <= 12"
        _op(f"op_{_k}{'_all' if _a else ''}", lambda t, q=_q: t.sql(q), _q)
_op("op_filters", lambda t: t["part"].where((F.col("p_size").between(5, 20)) & F.col("p_name").ilike("%RED%") & ~F.col("p_brand").isin("Brand#11") & F.col("p_type").isNotNull() & F.col("p_name").rlike("^[a-z]")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_name ILIKE '%RED%' AND p_brand <> 'Brand#11' AND p_type IS NOT NULL AND regexp_matches(p_name, '^[a-z]')")
_op("op_null_logic", lambda t: t["nation"].select("n_nationkey", F.nullif(F.col("n_regionkey"), F.lit(1)).isNull().alias("is_one"), F.nullif(F.col("n_regionkey"), F.lit(1)).eqNullSafe(F.lit(None)).alias("same"), F.when(F.col("n_regionkey") > 2, "hi").otherwise("lo").alias("side")), "SELECT n_nationkey, nullif(n_regionkey, 1) IS NULL AS is_one, nullif(n_regionkey, 1) IS NOT DISTINCT FROM NULL AS same, CASE WHEN n_regionkey > 2 THEN 'hi' ELSE 'lo' END AS side FROM nation")
_op("op_strings", lambda t: t["customer"].select("c_custkey", F.lower("c_name").alias("low"), F.concat_ws("-", "c_mktsegment", F.col("c_nationkey").cast("string")).alias("cat"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).alias("lev"), F.regexp_extract("c_name", "([0-9]+)", 1).alias("num"), F.translate("c_mktsegment", "AB", "ab").alias("tr")), "SELECT c_custkey, lower(c_name) AS low, concat_ws('-', c_mktsegment, CAST(c_nationkey AS VARCHAR)) AS cat, levenshtein(c_mktsegment, 'BUILDING') AS lev, regexp_extract(c_name, '([0-9]+)', 1) AS num, translate(c_mktsegment, 'AB', 'ab') AS tr FROM customer")
_op("op_dates", lambda t: t["orders"].select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.month("o_orderdate").alias("m"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).alias("days")), "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
_op("op_math_bits", lambda t: t["part"].select("p_partkey", F.bit_count("p_partkey").alias("ones"), F.col("p_partkey").bitwiseAND(F.lit(7)).alias("low"), F.shiftleft("p_size", 2).alias("sh"), F.round(F.log(F.col("p_size") + 1), 6).alias("ln")), "SELECT p_partkey, bit_count(p_partkey) AS ones, p_partkey & 7 AS low, p_size << 2 AS sh, round(ln(p_size + 1), 6) AS ln FROM part")
_op("op_arrays", lambda t: t["part"].select("p_partkey", F.explode(F.array_distinct(F.split("p_name", " "))).alias("w")), "SELECT p_partkey, unnest(list_distinct(string_split(p_name, ' '))) AS w FROM part")
_op("op_json", lambda t: t["events"].select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_op("op_html_text", lambda t: t["pages"].select("page_id", F.length(X.html_text(F.col("html"))).alias("n")), r"""SELECT page_id, length(trim(regexp_replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&'), '\s+', ' ', 'g'))) AS n FROM pages""")
_op("op_subquery", lambda t: t.sql("SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)"), "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
_op("op_cte", lambda t: t.sql("WITH c AS (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) SELECT n_name, n FROM c JOIN nation ON k = n_nationkey"), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
_op("op_sample", lambda t: X.repeatable_sample(t["orders"], "o_orderkey", 0.2).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8) < '33333333'")
_op("op_tokenizer_table", lambda t: X.words_table(t["part"], "p_partkey", "p_name").groupBy("term").agg(F.count("*").alias("n")), "SELECT term, count(*) AS n FROM (SELECT unnest(regexp_split_to_array(lower(p_name), '[^\\p{L}\\p{N}]+')) AS term FROM part) x WHERE term <> '' GROUP BY 1")
_op("op_stemmer_udf", lambda t: t["part"].select("p_partkey", X.stem(F.col("p_name")).alias("stem")))
_op("op_scan_parquet", lambda t: t["lineitem"].where("l_shipdate >= '1995-01-01'").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01'")


def _scratch(t: Tables) -> str:
    return fresh_path(t.spark, "scratch")


def _round_trip(kind: str):
    def run(t: Tables) -> DataFrame:
        path, df = _scratch(t), t["nation"].select("n_nationkey", "n_name", "n_regionkey")
        S.write(df, path, kind=kind, cluster=["n_nationkey"])
        schema = "n_nationkey int, n_name string, n_regionkey int"
        return {"csv": S.read_csv, "json": S.read_json}[kind](t.spark, path, schema) if kind in ("csv", "json") else S.read_orc(t.spark, path) if kind == "orc" else t.spark.read.parquet(path)

    return run


for _k in ("csv", "json", "orc", "parquet"):
    _op(f"op_sink_{_k}", _round_trip(_k), "SELECT n_nationkey, n_name, n_regionkey FROM nation")


def _partitioned(t: Tables) -> DataFrame:
    path = _scratch(t)
    S.write(t["customer"].select("c_custkey", "c_mktsegment"), path, partition=["c_mktsegment"])
    return t.spark.read.parquet(path).where("c_mktsegment = 'BUILDING'").select("c_custkey")


_op("op_sink_partitioned", _partitioned, "SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'")

# -- functions of one's own ------------------------------------------------------------------------
_op("op_udaf", lambda t: t["orders"].groupBy("o_custkey").agg(X.spread(F.col("o_totalprice")).alias("spread")).select("o_custkey", F.round("spread", 4).alias("spread")), "SELECT o_custkey, round(max(o_totalprice) - min(o_totalprice), 4) AS spread FROM orders GROUP BY 1")


def _udtf(t: Tables) -> DataFrame:
    X.register_word_places(t.spark)
    t["part"].createOrReplaceTempView("part")
    return t.spark.sql("SELECT p_partkey, w.place, w.word FROM part, LATERAL word_places(p_name) w")


_op("op_udtf", _udtf, "SELECT p_partkey, CAST(i AS INTEGER) AS place, string_split(p_name, ' ')[i + 1] AS word FROM part, LATERAL (SELECT unnest(range(0, len(string_split(p_name, ' ')))) AS i) x")
_op("op_null_safe_join", lambda t: t["nation"].select(F.nullif("n_regionkey", F.lit(0)).alias("a"), "n_name").join(t["region"].select(F.nullif("r_regionkey", F.lit(0)).alias("b"), "r_name"), F.col("a").eqNullSafe(F.col("b"))).select("n_name", "r_name"), "SELECT n_name, r_name FROM nation JOIN region ON nullif(n_regionkey, 0) IS NOT DISTINCT FROM nullif(r_regionkey, 0)")

# -- streams --------------------------------------------------------------------------------------
_op("stream_tumbling", lambda t: V.run_complete(V.tumbling(V.event_stream(t.spark, t.sf_dir))).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
_op("stream_sliding", lambda t: V.run_complete(V.sliding(V.event_stream(t.spark, t.sf_dir))).select(F.date_format("start", "yyyy-MM-dd HH").alias("start"), "event_type", "n"), "SELECT strftime(time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 12 HOUR * back, '%Y-%m-%d %H') AS start, event_type, count(*) AS n FROM events, (VALUES (0), (1)) v(back) GROUP BY 1, 2")
_op("stream_session", lambda t: V.run_complete(V.sessions(V.event_stream(t.spark, t.sf_dir))).select("user_id", "n"), "WITH e AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER u + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS first FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS no FROM e) SELECT user_id, count(*) AS n FROM s GROUP BY user_id, no")
_op("stream_dedup", lambda t: V.run_once(V.deduplicated(V.event_stream(t.spark, t.sf_dir))).select("event_id"), "SELECT event_id FROM events")
_op("stream_enrich", lambda t: V.run_once(V.enriched(V.event_stream(t.spark, t.sf_dir), t["customer"])).select("event_id", "c_name"), "SELECT event_id, c_name FROM events LEFT JOIN customer ON user_id = c_custkey")
_op("stream_standing_query", lambda t: V.run_once(V.standing_query(V.event_stream(t.spark, t.sf_dir), ["error", "purchase"])).select("user_id"), "SELECT user_id FROM events GROUP BY 1 HAVING bool_or(event_type = 'error') AND bool_or(event_type = 'purchase')")
_op("stream_stream_join", lambda t: V.run_once(V.purchases_after_clicks(V.event_stream(t.spark, t.sf_dir), "6 hours", "2 days")), "SELECT p.event_id, c.event_id AS click_id FROM events p JOIN events c ON p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 6 HOUR")
_op("stream_late", lambda t: V.late_report(t.spark, t["events"]), f"""WITH e AS (SELECT *, CASE WHEN event_id % 50 = 0 THEN 1 ELSE 0 END AS late FROM events),
d AS (SELECT max(ts) AS latest FROM e WHERE event_id % 50 > 1)
SELECT date_trunc('day', ts) AS day, count(*) FILTER (WHERE late = 0 OR date_trunc('day', ts) + INTERVAL 1 DAY > latest - INTERVAL 2 HOUR) AS n FROM e, d GROUP BY 1 HAVING count(*) FILTER (WHERE late = 0 OR date_trunc('day', ts) + INTERVAL 1 DAY > latest - INTERVAL 2 HOUR) > 0""")
