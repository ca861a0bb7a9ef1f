"""Operators that users of the graph methods need around them, each with the SQL that says the same."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..operators import layout, partition
from ..sources.graphs import SQL as GRAPH
from ..sources.tables import load, read_edges, scratch, write_edges
from .graph_queries import edges_of, grid_of, vertices_of

QUERIES: dict = {}
SQL: dict[str, str] = {}


def q(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


TRADE4 = partition.sql(GRAPH["trade"], "ratiofirst", 4)
CO4 = partition.sql(GRAPH["copurchase"], "ratiofirst", 4)
HAND = f"h AS ({GRAPH['handoff']})"


def li(s, d):
    return load(s, d, "lineitem")


def matrix(s, d):
    return layout.with_chunks(edges_of(s, d, "trade"), vertices_of(s, d, "trade")).groupBy("src_chunk", "dst_chunk").agg(F.count("*").alias("n"))


# --- scans, filters, projections
q("op_scan_prune", "SELECT l_suppkey AS src, l_partkey AS dst FROM lineitem WHERE l_quantity > 45")(lambda s, d: li(s, d).where("l_quantity > 45").select(F.col("l_suppkey").alias("src"), F.col("l_partkey").alias("dst")))
q("op_scan_block", f"WITH {TRADE4} SELECT src, dst FROM x WHERE dc = 1 AND sc IN (0, 2)")(lambda s, d: grid_of(s, d, "trade", "bsp").block(0, 1, [0, 2]).select("src", "dst"))


def _roundtrip(s, d, kind):
    path = scratch(s, f"edges_{kind}")
    write_edges(edges_of(s, d, "handoff"), path, kind)
    return read_edges(s, path, kind).select("src", "dst", F.round("w", 6).alias("w"))


for _k, _n in (("csv", "op_csv_roundtrip"), ("json", "op_json_source"), ("parquet", "op_parquet_roundtrip")):
    q(_n, f"WITH {HAND} SELECT src, dst, round(w, 6) AS w FROM h")(lambda s, d, k=_k: _roundtrip(s, d, k))
q("op_filter_pred", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus IS NOT DISTINCT FROM 'F' AND l_discount > 0.05")(
    lambda s, d: li(s, d).where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").eqNullSafe("F") & (F.col("l_discount") > 0.05)).select("l_orderkey", "l_linenumber", "l_quantity")
)
q("op_project_case", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS size_class FROM part")(lambda s, d: load(s, d, "part").select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "medium").otherwise("large").alias("size_class")))
q("op_degrees", f"WITH {TRADE4} SELECT id, out_deg, in_deg FROM v")(lambda s, d: partition.degrees(edges_of(s, d, "trade")).select("id", "out_deg", "in_deg"))
q("op_degree_hist", f"WITH {TRADE4}, c AS (SELECT out_deg, count(*) AS n FROM v GROUP BY 1) SELECT out_deg, n, round(sum(n) OVER (ORDER BY out_deg) / sum(n) OVER (), 6) AS share FROM c")(
    lambda s, d: partition.degrees(edges_of(s, d, "trade")).groupBy("out_deg").agg(F.count("*").alias("n")).withColumn("share", F.round(F.sum("n").over(W.orderBy("out_deg").rowsBetween(W.unboundedPreceding, 0)) / F.sum("n").over(W.partitionBy()), 6))
)
# --- joins
q("op_join_inner", "SELECT o_custkey, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey GROUP BY 1")(
    lambda s, d: li(s, d).join(load(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(load(s, d, "customer"), F.col("c_custkey") == F.col("o_custkey")).groupBy("o_custkey").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))
)
q("op_join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")(lambda s, d: load(s, d, "customer").join(load(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")))
q("op_join_right", "SELECT s_suppkey, count(l_orderkey) AS n FROM lineitem RIGHT JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")(lambda s, d: li(s, d).join(load(s, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"), "right").groupBy("s_suppkey").agg(F.count("l_orderkey").alias("n")))
q("op_join_full", "SELECT coalesce(c, s) AS nation, c IS NOT NULL AS has_customers, s IS NOT NULL AS has_suppliers FROM (SELECT DISTINCT c_nationkey AS c FROM customer WHERE c_custkey % 3 = 0) FULL JOIN (SELECT DISTINCT s_nationkey AS s FROM supplier WHERE s_suppkey % 2 = 0) ON c = s")(
    lambda s, d: load(s, d, "customer").where("c_custkey % 3 = 0").select(F.col("c_nationkey").alias("c")).distinct().join(load(s, d, "supplier").where("s_suppkey % 2 = 0").select(F.col("s_nationkey").alias("s")).distinct(), F.col("c") == F.col("s"), "full").select(F.coalesce("c", "s").alias("nation"), F.col("c").isNotNull().alias("has_customers"), F.col("s").isNotNull().alias("has_suppliers"))
)
q("op_join_broadcast", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")(
    lambda s, d: load(s, d, "customer").join(F.broadcast(load(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n"))
)
q("op_join_semi", f"WITH {TRADE4} SELECT DISTINCT dst AS id FROM e WHERE src IN (SELECT id FROM v WHERE rank < 100)")(lambda s, d: edges_of(s, d, "trade").join(vertices_of(s, d, "trade").where("rank < 100").select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id")).distinct())
q("op_join_anti", f"WITH g AS ({GRAPH['pagelinks']}) SELECT DISTINCT src AS id FROM g WHERE src NOT IN (SELECT dst FROM g)")(lambda s, d: (lambda e: e.select(F.col("src").alias("id")).distinct().join(e.select(F.col("dst").alias("id")), "id", "left_anti"))(edges_of(s, d, "pagelinks")))
q("op_join_range", f"WITH {TRADE4}, b AS (SELECT i AS chunk, ceil(i * n / 4.0) AS lo, ceil((i + 1) * n / 4.0) AS hi FROM range(4) t(i), (SELECT count(*) AS n FROM v)) SELECT v.id, b.chunk::INT AS chunk FROM v JOIN b ON v.rank >= lo AND v.rank < hi")(
    lambda s, d: (lambda v: v.join(F.broadcast(s.range(4).crossJoin(v.agg(F.count("*").alias("n"))).select(F.col("id").cast("int").alias("b"), F.ceil(F.col("id") * F.col("n") / 4.0).alias("lo"), F.ceil((F.col("id") + 1) * F.col("n") / 4.0).alias("hi"))), (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).select("id", F.col("b").alias("chunk")))(vertices_of(s, d, "trade"))
)
q("op_join_theta", "SELECT a.l_partkey AS a, b.l_partkey AS b, count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_quantity < b.l_quantity GROUP BY 1, 2 HAVING count(*) > 1")(
    lambda s, d: li(s, d).alias("a").join(li(s, d).alias("b"), (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_quantity") < F.col("b.l_quantity"))).groupBy(F.col("a.l_partkey").alias("a"), F.col("b.l_partkey").alias("b")).agg(F.count("*").alias("n")).where("n > 1")
)


def _micros(c):
    return F.unix_micros(F.col(c).cast("timestamp"))


q("op_join_interval", "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")(
    lambda s, d: load(s, d, "events").where("event_type = 'click'").alias("c").join(load(s, d, "events").where("event_type = 'purchase'").alias("p"), F.expr("c.user_id = p.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")).select(F.col("c.event_id").alias("click"), F.col("p.event_id").alias("purchase"))
)
q("op_join_asof", "WITH a AS (SELECT * FROM events WHERE event_type = 'error'), b AS (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type <> 'error' GROUP BY 1, 2) SELECT a.event_id, b.event_id AS prev FROM a ASOF LEFT JOIN b ON a.user_id = b.user_id AND a.ts >= b.ts")(
    lambda s, d: load(s, d, "events").withColumn("e", (F.col("event_type") == "error").cast("int")).withColumn("prev", F.last(F.when(F.col("e") == 0, F.col("event_id")), True).over(W.partitionBy("user_id").orderBy("ts", "e", "event_id").rowsBetween(W.unboundedPreceding, 0))).where("e = 1").select("event_id", "prev")
)
q("op_cross_small", "WITH c AS (SELECT DISTINCT (l_suppkey % 4)::INT AS chunk FROM lineitem) SELECT a.chunk AS dst_chunk, b.chunk AS src_chunk FROM c a, c b")(
    lambda s, d: (lambda c: c.select(F.col("chunk").alias("dst_chunk")).crossJoin(F.broadcast(c.select(F.col("chunk").alias("src_chunk")))))(li(s, d).select(F.expr("l_suppkey % 4").cast("int").alias("chunk")).distinct())
)
# --- aggregation
q("op_agg_hash", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS s, round(avg(l_extendedprice), 4) AS a, min(l_tax) AS lo, max(l_tax) AS hi, count(*) AS n FROM lineitem GROUP BY 1, 2")(
    lambda s, d: li(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("s"), F.round(F.avg("l_extendedprice"), 4).alias("a"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"), F.count("*").alias("n"))
)
q("op_agg_sort", "SELECT p_brand, max(p_name) AS m FROM part GROUP BY 1")(lambda s, d: load(s, d, "part").groupBy("p_brand").agg(F.max("p_name").alias("m")))
q("op_agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY 1")(lambda s, d: li(s, d).groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_orderkey").alias("orders")))
q("op_agg_conditional", f"WITH {CO4} SELECT dst, count(*) AS now, count(*) FILTER (sc < dc) AS ahead FROM x GROUP BY 1")(lambda s, d: layout.with_chunks(edges_of(s, d, "copurchase"), vertices_of(s, d, "copurchase")).groupBy("dst").agg(F.count("*").alias("now"), F.count_if(F.col("src_chunk") < F.col("dst_chunk")).alias("ahead")))
q("op_agg_stats", "SELECT l_returnflag, round(var_samp(l_quantity), 4) AS v, round(corr(l_quantity, l_extendedprice), 6) AS c FROM lineitem GROUP BY 1")(lambda s, d: li(s, d).groupBy("l_returnflag").agg(F.round(F.var_samp("l_quantity"), 4).alias("v"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c")))
q("op_agg_argmax", f"WITH {CO4} SELECT dst, first(src ORDER BY w DESC, src) AS src FROM e GROUP BY 1")(lambda s, d: edges_of(s, d, "copurchase").groupBy("dst").agg(F.max_by("src", F.struct("w", -F.col("src"))).alias("src")))
q("op_agg_bool", f"WITH {TRADE4} SELECT dst, bool_and(sc < dc) AS strict FROM x GROUP BY 1")(lambda s, d: layout.with_chunks(edges_of(s, d, "trade"), vertices_of(s, d, "trade")).groupBy("dst").agg(F.bool_and(F.col("src_chunk") < F.col("dst_chunk")).alias("strict")))
q("op_agg_approx")(lambda s, d: edges_of(s, d, "wordflow").groupBy("src").agg(F.count("*").alias("n"), F.approx_count_distinct("dst").alias("a")).agg(F.percentile_approx("n", F.array(F.lit(0.5), F.lit(0.9), F.lit(0.99)), 10000).alias("p"), F.max("a").alias("most")))
q("op_collect_sorted", f"WITH {HAND} SELECT src, array_to_string(list_sort(list(DISTINCT dst)), ',') AS neighbours FROM h GROUP BY 1")(lambda s, d: edges_of(s, d, "handoff").groupBy("src").agg(F.array_join(F.sort_array(F.collect_set("dst")), ",").alias("neighbours")))
for _n, _sql in (("op_rollup", "ROLLUP (sc, dc)"), ("op_cube", "CUBE (sc, dc)"), ("op_grouping_sets", "GROUPING SETS ((sc), (dc), ())")):
    def _f(s, d, n=_n):
        layout.with_chunks(edges_of(s, d, "trade"), vertices_of(s, d, "trade")).select(F.col("src_chunk").alias("sc"), F.col("dst_chunk").alias("dc")).createOrReplaceTempView("foresweep_blocks")
        how = {"op_rollup": "ROLLUP (sc, dc)", "op_cube": "CUBE (sc, dc)", "op_grouping_sets": "GROUPING SETS ((sc), (dc), ())"}[n]
        return s.sql(f"SELECT sc, dc, count(*) AS n, CAST(grouping(sc) AS INT) AS g_sc, CAST(grouping(dc) AS INT) AS g_dc FROM foresweep_blocks GROUP BY {how}")

    q(_n, f"WITH {TRADE4} SELECT sc, dc, count(*) AS n, grouping(sc)::INT AS g_sc, grouping(dc)::INT AS g_dc FROM x GROUP BY {_sql}")(_f)
q("op_pivot", f"WITH {TRADE4} SELECT dc AS dst_chunk, " + ", ".join(f"count(*) FILTER (sc = {i}) AS c{i}" for i in range(4)) + " FROM x GROUP BY 1")(lambda s, d: matrix(s, d).groupBy("dst_chunk").pivot("src_chunk", [0, 1, 2, 3]).agg(F.sum("n")).select("dst_chunk", *(F.coalesce(F.col(str(i)), F.lit(0)).alias(f"c{i}") for i in range(4))))
q("op_unpivot", f"WITH {TRADE4} SELECT sc AS src_chunk, k, n FROM (SELECT sc, count(*) FILTER (dc <= sc) AS low, count(*) FILTER (dc > sc) AS high FROM x GROUP BY 1) UNPIVOT (n FOR k IN (low, high))")(
    lambda s, d: matrix(s, d).groupBy("src_chunk").agg(F.coalesce(F.sum(F.when(F.col("dst_chunk") <= F.col("src_chunk"), F.col("n"))), F.lit(0)).alias("low"), F.coalesce(F.sum(F.when(F.col("dst_chunk") > F.col("src_chunk"), F.col("n"))), F.lit(0)).alias("high")).unpivot("src_chunk", ["low", "high"], "k", "n")
)
# --- windows, sorts, limits


def _byp():
    return W.partitionBy("chunk").orderBy(F.desc("out_deg"), "id")


q("op_win_rank", f"WITH {TRADE4} SELECT id, (row_number() OVER w)::INT AS rn, (rank() OVER p)::INT AS rk, (dense_rank() OVER p)::INT AS dr, (ntile(5) OVER w)::INT AS nt, round(percent_rank() OVER p, 6) AS pr FROM v WINDOW w AS (PARTITION BY chunk ORDER BY out_deg DESC, id), p AS (PARTITION BY chunk ORDER BY out_deg DESC)")(
    lambda s, d: (lambda p: vertices_of(s, d, "trade").select("id", F.row_number().over(_byp()).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(5).over(_byp()).alias("nt"), F.round(F.percent_rank().over(p), 6).alias("pr")))(W.partitionBy("chunk").orderBy(F.desc("out_deg")))
)
q("op_win_lag", "SELECT event_id, lag(user_id) OVER w AS prev_user, lead(user_id) OVER w AS next_user FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id)")(lambda s, d: (lambda w: load(s, d, "events").select("event_id", F.lag("user_id").over(w).alias("prev_user"), F.lead("user_id").over(w).alias("next_user")))(W.partitionBy("event_type").orderBy("ts", "event_id")))
q("op_win_running", f"WITH {TRADE4} SELECT id, sum(in_deg) OVER (PARTITION BY chunk ORDER BY rank)::BIGINT AS load FROM v")(lambda s, d: vertices_of(s, d, "trade").select("id", F.sum("in_deg").over(W.partitionBy("chunk").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)).alias("load")))
q("op_win_range_frame", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW), 4) AS v FROM events")(lambda s, d: load(s, d, "events").select("event_id", F.round(F.sum("value").over(W.partitionBy("user_id").orderBy(_micros("ts")).rangeBetween(-3_600_000_000, 0)), 4).alias("v")))
q("op_win_first_last", "SELECT DISTINCT o_custkey, first_value(o_orderkey) OVER w AS f, last_value(o_orderkey) OVER w AS l, nth_value(o_orderkey, 2) OVER w AS s FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda s, d: (lambda w: load(s, d, "orders").select("o_custkey", F.first("o_orderkey").over(w).alias("f"), F.last("o_orderkey").over(w).alias("l"), F.nth_value("o_orderkey", 2).over(w).alias("s")).distinct())(W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, W.unboundedFollowing))
)
q("op_sort_global", f"WITH {TRADE4} SELECT id, rank FROM v ORDER BY rank")(lambda s, d: vertices_of(s, d, "trade").select("id", "rank").orderBy("rank"))
q("op_topk", f"WITH {TRADE4} SELECT id, in_deg FROM v ORDER BY in_deg DESC, id LIMIT 20")(lambda s, d: vertices_of(s, d, "trade").select("id", "in_deg").orderBy(F.desc("in_deg"), "id").limit(20))
q("op_topk_per_chunk", f"WITH {TRADE4} SELECT chunk, id FROM v QUALIFY row_number() OVER (PARTITION BY chunk ORDER BY out_deg DESC, id) <= 5")(lambda s, d: vertices_of(s, d, "trade").withColumn("r", F.row_number().over(_byp())).where("r <= 5").select("chunk", "id"))
q("op_limit_offset", "SELECT p_partkey, p_name FROM part ORDER BY p_partkey LIMIT 15 OFFSET 30")(lambda s, d: load(s, d, "part").select("p_partkey", "p_name").orderBy("p_partkey").offset(30).limit(15))
# --- sets
_A, _B = "SELECT src, dst FROM x WHERE sc < dc", "SELECT src, dst FROM x WHERE sc <= 1"
for _n, _op, _m in (("op_union", "UNION ALL", "unionAll"), ("op_intersect", "INTERSECT", "intersect"), ("op_except", "EXCEPT", "subtract"), ("op_except_all", "EXCEPT ALL", "exceptAll"), ("op_intersect_all", "INTERSECT ALL", "intersectAll"), ("op_union_distinct", "UNION", "")):
    q(_n, f"WITH {CO4} {_A} {_op} {_B}")(
        lambda s, d, m=_m: (lambda x: (lambda a, b: getattr(a, m)(b) if m else a.union(b).distinct())(x.where("src_chunk < dst_chunk").select("src", "dst"), x.where("src_chunk <= 1").select("src", "dst")))(layout.with_chunks(edges_of(s, d, "copurchase"), vertices_of(s, d, "copurchase")))
    )
# --- strings, dates, numbers, nested values
q("op_string", "SELECT doc_id, len(string_split(lower(text), ' ')) AS words, regexp_extract(text, '[A-Z][a-z]+') AS w, substr(text, 1, 5) AS s, md5(text) AS h FROM documents")(lambda s, d: load(s, d, "documents").select("doc_id", F.size(F.split(F.lower("text"), " ")).cast("long").alias("words"), F.regexp_extract("text", "[A-Z][a-z]+", 0).alias("w"), F.substring("text", 1, 5).alias("s"), F.md5(F.col("text").cast("binary")).alias("h")))
q("op_href", "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")(lambda s, d: load(s, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'))).alias("href")))
q("op_date", "SELECT date_trunc('month', o_orderdate)::DATE AS m, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE)) AS days, max((o_orderdate + INTERVAL 3 MONTH)::DATE) AS due FROM orders GROUP BY 1")(lambda s, d: load(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))).cast("long").alias("days"), F.max(F.add_months(F.col("o_orderdate").cast("date"), 3)).alias("due")))
q("op_math", "SELECT l_orderkey, l_linenumber, l_partkey, round(ln(l_quantity) + exp(l_discount) + pow(l_tax, 2), 6) AS v, (l_partkey % 7)::BIGINT AS m FROM lineitem")(lambda s, d: li(s, d).select("l_orderkey", "l_linenumber", "l_partkey", F.round(F.log("l_quantity") + F.exp("l_discount") + F.pow("l_tax", F.lit(2)), 6).alias("v"), F.pmod("l_partkey", F.lit(7)).cast("long").alias("m")))
q("op_array", "SELECT vec_id, round(list_sum([x::DOUBLE * x FOR x IN embedding]), 5) AS norm2, len([x FOR x IN embedding IF x > 0]) AS pos, round(embedding[3]::DOUBLE, 6) AS third, round(list_sum([embedding[i]::DOUBLE * embedding[i + 1] FOR i IN range(1, len(embedding))]) / list_sum([x::DOUBLE * x FOR x IN embedding]), 6) AS turn FROM embeddings")(
    lambda s, d: load(s, d, "embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x), 5).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"), F.round(F.element_at("embedding", 3).cast("double"), 6).alias("third"), F.round(F.aggregate(F.zip_with(F.expr("slice(embedding, 1, size(embedding) - 1)"), F.expr("slice(embedding, 2, size(embedding) - 1)"), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda a, x: a + x) / F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x), 6).alias("turn"))
)
q("op_map", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks FROM events GROUP BY 1")(lambda s, d: load(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).cast("long").alias("clicks")))
q("op_json", "SELECT event_type, count(json_extract_string(props, '$.k')) AS n, sum(try_cast(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS total FROM events GROUP BY 1")(
    lambda s, d: load(s, d, "events").groupBy("event_type").agg(F.count(F.get_json_object("props", "$.k")).alias("n"), F.sum(F.expr("try_cast(get_json_object(props, '$.k') AS BIGINT)")).alias("total"))
)
q("op_struct", f"WITH {HAND} SELECT src, dst, round(0.5 + 0.4 * w / (w + 1), 6) AS p00, round(0.5 - 0.4 * w / (w + 1), 6) AS p01 FROM h")(lambda s, d: edges_of(s, d, "handoff").select("src", "dst", F.struct((0.5 + 0.4 * F.col("w") / (F.col("w") + 1)).alias("p00"), (0.5 - 0.4 * F.col("w") / (F.col("w") + 1)).alias("p01")).alias("pot")).select("src", "dst", F.round("pot.p00", 6).alias("p00"), F.round("pot.p01", 6).alias("p01")))
q("op_null_semantics", f"WITH g AS ({GRAPH['pagelinks']}), v AS (SELECT src AS id FROM g UNION SELECT dst FROM g) SELECT v.id, coalesce(s, 0) AS s, nullif(coalesce(s, 0), 0) IS NULL AS nothing FROM v LEFT JOIN (SELECT dst AS id, round(sum(w), 6) AS s FROM g GROUP BY 1) USING (id)")(
    lambda s, d: (lambda e: e.select(F.col("src").alias("id")).union(e.select("dst")).distinct().join(e.groupBy(F.col("dst").alias("id")).agg(F.round(F.sum("w"), 6).alias("s")), "id", "left").select("id", F.coalesce("s", F.lit(0.0)).alias("s"), F.nullif(F.coalesce("s", F.lit(0.0)), F.lit(0.0)).isNull().alias("nothing")))(edges_of(s, d, "pagelinks"))
)


def _reach(s, d):
    e, now = edges_of(s, d, "handoff").select("src", "dst"), s.createDataFrame([(0,)], "id long")
    for _ in range(3):
        now = now.union(now.join(e, F.col("id") == F.col("src")).select("dst")).distinct()
    return now


q("op_recursive_reach", f"WITH RECURSIVE {HAND}, r AS (SELECT 0::BIGINT AS id, 0 AS k UNION SELECT dst, k + 1 FROM r JOIN h ON h.src = r.id WHERE k < 3) SELECT DISTINCT id FROM r")(_reach)
q("op_sample")(lambda s, d: edges_of(s, d, "copurchase").withColumn("k", (F.col("w") > 50).cast("int")).sampleBy("k", {0: 0.1, 1: 0.5}, seed=7))


def _sql_views(s, d):
    edges_of(s, d, "copurchase").createOrReplaceTempView("foresweep_e")
    vertices_of(s, d, "copurchase").createOrReplaceTempView("foresweep_v")
    return s.sql("SELECT v.id, round(0.15 + 0.85 * coalesce(a.s, 0), 6) AS x FROM foresweep_v v LEFT JOIN (SELECT e.dst, sum(1.0D / u.out_deg) AS s FROM foresweep_e e JOIN foresweep_v u ON u.id = e.src GROUP BY e.dst) a ON a.dst = v.id")


q("op_sql_views", f"WITH {CO4} SELECT v.id, round(0.15 + 0.85 * coalesce(s, 0), 6) AS x FROM v LEFT JOIN (SELECT e.dst, sum(1.0 / u.out_deg) AS s FROM e JOIN v u ON u.id = e.src GROUP BY 1) a ON a.dst = v.id")(_sql_views)

from ..functions import udfs  # noqa: E402
from ..streaming import edges as streams  # noqa: E402

q("udf_pandas", SQL["op_sql_views"])(lambda s, d: udfs.udf_pandas(s, d, edges_of(s, d, "copurchase")))
q("udf_grouped", "SELECT event_type, count(*) FILTER (p IS DISTINCT FROM user_id) AS runs FROM (SELECT event_type, user_id, lag(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS p FROM events) GROUP BY 1")(udfs.udf_grouped)
q("udf_datasource", f"WITH {HAND} SELECT src, dst, round(w, 6) AS w FROM h")(lambda s, d: udfs.udf_datasource(s, d, edges_of(s, d, "handoff")).select("src", "dst", F.round("w", 6).alias("w")))
q("udf_udtf", SQL["op_href"])(udfs.udf_udtf)
q("udf_sql", "SELECT o_orderkey AS id, floor(o_orderkey * 8 / n)::INT AS chunk FROM orders, (SELECT max(o_orderkey) + 1 AS n FROM orders)")(udfs.udf_sql)
QUERIES.update(streams.QUERIES)
SQL.update(streams.SQL)
