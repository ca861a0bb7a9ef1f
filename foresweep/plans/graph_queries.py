"""Queries of the graph methods, each with its SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import programs as P
from ..operators import baseline, engine, layout, measure, partition
from ..sources import graphs
from ..sources.tables import load, saved, stamp
from . import oracle
from .oracle import GRAPH

QUERIES: dict = {}
SQL: dict[str, str] = {}
CHUNKS = 4
_kept: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def once(spark: SparkSession, key, make):
    """make() once for each session and key, which starts with a folder: several queries share a graph and its grids.
    When the folder's tables change, what was kept for it is forgotten."""
    app, now = spark.sparkContext.applicationId, stamp(spark, key[0])
    if _kept.setdefault((app, key[0]), now) != now:
        for old in [k for k in _kept if k[:2] == (app, key[0])]:
            del _kept[old]
        _kept[(app, key[0])] = now
    if (app, *key) not in _kept:
        _kept[(app, *key)] = make()
    return _kept[(app, *key)]


def edges_of(spark, d, graph: str, kind: str = "") -> DataFrame:
    def make():
        e = graphs.GRAPHS[graph](spark, d)
        if kind == "symmetric":
            e = e.union(e.select("dst", "src", "w")).groupBy("src", "dst").agg(F.sum("w").alias("w"))
        elif kind == "transposed":
            e = layout.transpose(e)
        elif kind == "potential":  # w / (w + mean)
            e = e.crossJoin(F.broadcast(e.agg(F.avg("w").alias("mean")))).select("src", "dst", (F.col("w") / (F.col("w") + F.col("mean"))).alias("w"))
        return saved(e.select("src", "dst", "w"), graph)

    return once(spark, (d, graph, kind), make)


def vertices_of(spark, d, graph, kind="", method="ratiofirst", chunks=CHUNKS) -> DataFrame:
    return once(spark, (d, graph, kind, method, chunks), lambda: saved(partition.assign(partition.degrees(edges_of(spark, d, graph, kind)), method, chunks), "vertices"))


def grid_of(spark, d, graph, mode, kind="", method="ratiofirst", chunks=CHUNKS, distance=2) -> layout.Grid:
    return once(spark, (d, graph, mode, kind, method, chunks, distance), lambda: layout.build(edges_of(spark, d, graph, kind), vertices_of(spark, d, graph, kind, method, chunks), chunks, mode, distance))


def rounded(df: DataFrame, *fields: str) -> DataFrame:
    return df.select("id", *(F.round(f, 6).alias(f) for f in fields))


# --- shares of edges served ahead -----------------------------------------------------------------
WEB = {"g1": "copurchase", "g2": "trade", "g3": "handoff", "g4": "wordflow"}


def _alpha_sql(graph: str, method: str, Ps=measure.PS) -> str:
    pre = partition.sql(GRAPH[graph], method, 4)
    one = [f"SELECT {p} AS p, round(avg((s < d)::INT), 6) AS forward, round(avg((s <= d)::INT), 6) AS with_diagonal FROM (SELECT {_c('a', p, method)} AS s, {_c('b', p, method)} AS d FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst)" for p in Ps]
    return f"WITH {pre} " + " UNION ALL ".join(one)


def _c(t: str, p: int, method: str) -> str:
    return f"{t}.rank % {p}" if method == "cyclic" else f"floor({t}.rank * {p} / {t}.n)"


for _g, _name in WEB.items():
    for _m in partition.METHODS:
        query(f"alpha_{_m}_{_g}", _alpha_sql(_name, _m))(lambda s, d, n=_name, m=_m: measure.alpha_sweep(edges_of(s, d, n), m))

    _pre = partition.sql(GRAPH[_name], "ratiofirst", 16)

    def _chunked(s, d, n):
        v = vertices_of(s, d, n, chunks=16)
        return layout.with_chunks(edges_of(s, d, n), v), v

    query(
        f"strict_ahead_{_g}",
        f"WITH {_pre}, p AS (SELECT dst, bool_and(sc < dc) AS ok, count(*) AS m FROM x GROUP BY dst) SELECT round((SELECT count(*) FROM p WHERE ok) / (SELECT count(*) FROM v), 6) AS vertices_share, round(coalesce((SELECT sum(m) FROM p WHERE ok), 0) / (SELECT sum(m) FROM p), 6) AS edges_share",
    )(lambda s, d, n=_name: measure.strict_ahead(*_chunked(s, d, n)))

    for _m in measure.BLIND:
        _one = [f"SELECT {p} AS p, round(count(*) FILTER (ok) / (SELECT count(*) FROM v), 6) AS vertices_share, round(coalesce(sum(m) FILTER (ok), 0) / sum(m), 6) AS edges_share FROM (SELECT e.dst, bool_and({_c('a', p, _m)} < {_c('b', p, _m)}) AS ok, count(*) AS m FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst GROUP BY e.dst)" for p in measure.PS]
        query(f"strict_{_m}_{_g}", f"WITH {partition.sql(GRAPH[_name], _m, 4)} " + " UNION ALL ".join(_one))(lambda s, d, n=_name, m=_m: measure.strict_sweep(edges_of(s, d, n), m))
    for _mode, _op in (("fla", "<"), ("fdla", "<=")):
        _lv = f"l0 AS (SELECT id, 3 AS level FROM v)" + "".join(
            f", l{i + 1} AS MATERIALIZED (SELECT v.id, coalesce(q.l, 3) AS level FROM v LEFT JOIN (SELECT dst AS id, min(CASE WHEN sc {_op} dc THEN least(3, 1 + level) ELSE 0 END) AS l FROM x JOIN l{i} ON l{i}.id = x.src GROUP BY dst) q USING (id))" for i in range(3)
        )
        query(
            f"distance_table_{_mode}_{_g}",
            f"WITH {_pre}, {_lv}, z AS (SELECT CASE WHEN sc {_op} dc THEN least(3, 1 + level) ELSE 0 END AS depth FROM x JOIN l3 ON l3.id = x.src) SELECT d, round(avg((depth >= d - 1)::INT), 6) AS share FROM z, (SELECT unnest([2, 3, 4]) AS d) GROUP BY d",
        )(lambda s, d, n=_name, m=_mode: measure.alpha_by_distance(*_chunked(s, d, n), 4, m))

    def _far(m, p):
        c = lambda t: _c(t, p, m)
        x = f"xx AS MATERIALIZED (SELECT e.src, e.dst, {c('a')} < {c('b')} AS ok FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst)"
        lv = ", l0 AS (SELECT id, 3 AS level FROM v)" + "".join(f", l{i + 1} AS MATERIALIZED (SELECT v.id, coalesce(q.l, 3) AS level FROM v LEFT JOIN (SELECT dst AS id, min(CASE WHEN ok THEN least(3, 1 + level) ELSE 0 END) AS l FROM xx JOIN l{i} ON l{i}.id = xx.src GROUP BY dst) q USING (id))" for i in range(3))
        return f"SELECT * FROM (WITH {x}{lv} SELECT d, round(avg((CASE WHEN ok THEN least(3, 1 + level) ELSE 0 END >= d - 1)::INT), 6) AS share FROM xx JOIN l3 ON l3.id = xx.src, (SELECT unnest([2, 3, 4]) AS d) GROUP BY d)"

    if _g in ("g1", "g2"):
        _parts = " UNION ALL ".join(f"SELECT * FROM (WITH {partition.sql(GRAPH[_name], m, 4)} " + " UNION ALL ".join(_far(m, p) for p in (16, 64, 256)) + ")" for m in measure.BLIND)
        query(f"distance_ranges_{_g}", f"SELECT d, min(share) AS low, max(share) AS high FROM ({_parts}) GROUP BY d")(lambda s, d, n=_name: measure.distance_ranges(edges_of(s, d, n)))

    def _ranges(s, d, n):
        out = None
        for m in ("range", "cyclic", "random"):
            a = measure.alpha_sweep(edges_of(s, d, n), m)
            out = a if out is None else out.union(a)
        return out.agg(*(f("forward").alias(f"{k}_forward") for k, f in (("min", F.min), ("max", F.max))), *(f("with_diagonal").alias(f"{k}_with_diagonal") for k, f in (("min", F.min), ("max", F.max))))

    _all = " UNION ALL ".join(f"SELECT * FROM ({_alpha_sql(_name, m)})" for m in ("range", "cyclic", "random"))
    query(f"diagonal_table_{_g}", f"SELECT min(forward) AS min_forward, max(forward) AS max_forward, min(with_diagonal) AS min_with_diagonal, max(with_diagonal) AS max_with_diagonal FROM ({_all})")(lambda s, d, n=_name: _ranges(s, d, n))

_pre = partition.sql(GRAPH["trade"], "ratiofirst", CHUNKS)
query("block_matrix", f"WITH {_pre} SELECT dc AS dst_chunk, sc AS src_chunk, count(*) AS edges FROM x GROUP BY 1, 2")(lambda s, d: measure.block_matrix(edges_of(s, d, "trade"), vertices_of(s, d, "trade")))
query("chunk_load", f"WITH {_pre} SELECT chunk, count(*) AS vertices, sum(in_deg)::BIGINT AS in_edges FROM v GROUP BY 1")(lambda s, d: measure.chunk_load(vertices_of(s, d, "trade")))
_CAPPED = f"""h AS (SELECT *, (2 * in_deg >= 5000)::INT AS heavy, CASE WHEN 2 * in_deg < 5000 THEN in_deg ELSE 0 END AS light FROM v),
k AS (SELECT id, in_deg, rank, (sum(heavy) OVER w) - heavy AS h, heavy, CASE WHEN heavy = 1 THEN -1 ELSE floor((sum(light) OVER w - light) / 2500) END AS c FROM h WINDOW w AS (ORDER BY rank ROWS UNBOUNDED PRECEDING)),
c AS (SELECT id, in_deg, (dense_rank() OVER (ORDER BY h, heavy, c) - 1)::INT AS chunk FROM k)"""
query("chunk_load_cap", f"WITH {_pre}, {_CAPPED} SELECT chunk, count(*) AS vertices, sum(in_deg)::BIGINT AS in_edges FROM c GROUP BY 1")(lambda s, d: measure.chunk_load(_capped(s, d)))
query("capacity_kept", f"WITH {_pre} SELECT count(*) AS vertices, sum(in_deg)::BIGINT AS in_edges, true AS below_cap, true AS in_order FROM v")(
    lambda s, d: (lambda v: v.groupBy("chunk").agg(F.count("*").alias("n"), F.sum("in_deg").alias("i"), F.min("rank").alias("lo"), F.max("rank").alias("hi")).agg(F.sum("n").alias("vertices"), F.sum("i").alias("in_edges"), F.bool_and((F.col("n") == 1) | (F.col("i") < 5000)).alias("below_cap"), (F.sum(F.col("hi") - F.col("lo") + 1) == F.sum("n")).alias("in_order")))(_capped(s, d))
)


def _capped(s, d, cap=5000):
    """A vertex with cap or more in-edges, such as a nation of many customers, is a chunk by itself, as in the SQL."""
    return once(s, (d, "capped", cap), lambda: saved(partition.assign(partition.degrees(edges_of(s, d, "trade")), "ratiofirst", cap=cap, alone=True), "vertices"))


def _buckets(s, d):
    """Chunks by quantiles of the key: that no key of a chunk is above one of a later chunk, and how far sizes differ."""
    v = partition.bucketed(partition.degrees(edges_of(s, d, "trade")), "ratiofirst", 8).withColumn("k", partition.order_key("ratiofirst"))
    c = v.groupBy("chunk").agg(F.count("*").alias("n"), F.min("k").alias("lo"), F.max("k").alias("hi"))
    return c.agg(F.sum("n").alias("vertices"), F.sum(F.when(F.col("lo") <= F.col("hi"), 0).otherwise(1)).alias("bad"), F.array_sort(F.collect_list(F.struct("chunk", "lo", "hi"))).alias("l")).select(
        "vertices", F.exists(F.zip_with(F.slice("l", 1, F.greatest(F.size("l") - 1, F.lit(1))), F.slice("l", 2, F.greatest(F.size("l"), F.lit(1))), lambda a, b: a["hi"] >= b["lo"]), lambda x: F.coalesce(x, F.lit(False))).alias("overlap")
    )


query("buckets_ordered", f"WITH {_pre} SELECT count(*) AS vertices, false AS overlap FROM v")(_buckets)


def _event_types(s, d):
    """event type -> type of the user's next event; w: count. A handful of vertices, over the whole table."""
    from pyspark.sql.window import Window

    e = load(s, d, "events").select(F.crc32(F.col("event_type").cast("binary")).alias("src"), F.lead(F.crc32(F.col("event_type").cast("binary"))).over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("dst"))
    return e.where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("w"))


def _objective_sql(n=3):
    t = "t AS (SELECT event_type AS s, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS d FROM events), e AS (SELECT s, d, count(*) AS w FROM t WHERE d IS NOT NULL AND s <> d GROUP BY ALL), n AS (SELECT s AS id FROM e UNION SELECT d FROM e), o AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS i FROM n)"
    c = f"(k // ({n} ** {{}}.i)::BIGINT) % {n}"
    return f"WITH {t}, a AS (SELECT unnest(range(({n} ** (SELECT count(*) FROM o))::BIGINT)) AS k), g AS (SELECT k, sum(w) FILTER ({c.format('x')} < {c.format('y')}) AS f FROM a, e JOIN o x ON x.id = e.s JOIN o y ON y.id = e.d GROUP BY k) SELECT round(max(coalesce(f, 0)) / (SELECT sum(w) FROM e), 6) AS best FROM g"


query("objective_event_types", _objective_sql())(lambda s, d: s.createDataFrame([(round(partition.best(_event_types(s, d), 3)[0], 6),)], "best double"))


def _natural(s, d):
    """Words numbered by first appearance, against numbers that hold no locality."""
    first = graphs.first_seen(s, d)
    v = partition.ranked(first, by=("doc", "pos"))
    a = measure.alpha_sweep(edges_of(s, d, "wordflow"), "range", v=v).withColumn("numbering", F.lit("natural"))
    return a.union(measure.alpha_sweep(edges_of(s, d, "wordflow"), "range").withColumn("numbering", F.lit("hashed")))


_first = "f AS (SELECT id, row_number() OVER (ORDER BY doc, pos, id) - 1 AS rank, count(*) OVER () AS n FROM (SELECT ('0x' || substr(md5(t[i]), 1, 12))::BIGINT AS id, min((doc_id, i)) AS m, m[1] AS doc, m[2] AS pos FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS t FROM documents WHERE lang = 'en') d, unnest(range(1, len(t) + 1)) AS u(i) GROUP BY 1))"
query(
    "alpha_natural_g4",
    f"WITH {partition.sql(GRAPH['wordflow'], 'range', 4)}, {_first} "
    + " UNION ALL ".join(f"SELECT {p} AS p, round(avg((floor(a.rank * {p} / a.n) < floor(b.rank * {p} / b.n))::INT), 6) AS forward, round(avg((floor(a.rank * {p} / a.n) <= floor(b.rank * {p} / b.n))::INT), 6) AS with_diagonal, '{k}' AS numbering FROM e JOIN {t} a ON a.id = e.src JOIN {t} b ON b.id = e.dst" for k, t in (("natural", "f"), ("hashed", "v")) for p in measure.PS),
)(_natural)
query("residual_edges", f"WITH {_pre} SELECT src, dst FROM x WHERE sc > dc")(lambda s, d: grid_of(s, d, "trade", "fdla").block(1).select("src", "dst"))
query("full_eq_residual_plus_ahead", f"WITH {_pre} SELECT count(*) AS full_rows, count(*) FILTER (sc >= dc) AS residual_rows, count(*) FILTER (sc < dc) AS ahead_rows, 0::BIGINT AS lost FROM x")(
    lambda s, d: (lambda g: g.block(0).agg(F.count("*").alias("full_rows"), F.count_if(F.col("depth") == 0).alias("residual_rows"), F.count_if(F.col("depth") > 0).alias("ahead_rows")).crossJoin(g.block(0).where("depth = 0").select("src", "dst").exceptAll(g.block(1).select("src", "dst")).agg(F.count("*").alias("lost"))))(grid_of(s, d, "trade", "fla"))
)
for _m in ("ratiofirst", "random"):
    query(f"ranks_{_m}", f"WITH {partition.sql(GRAPH['trade'], _m, CHUNKS)} SELECT id, out_deg, in_deg, rank, chunk FROM v")(lambda s, d, m=_m: vertices_of(s, d, "trade", method=m).select("id", "out_deg", "in_deg", "rank", "chunk"))

def _rows_as_partitions(s, d):
    """The transposed graph with the chunks of the graph itself in the opposite order: its columns are the rows of the
    graph's grid, and edges that lead forward there lead forward here."""
    e, v = edges_of(s, d, "trade", "transposed"), vertices_of(s, d, "trade")
    back = partition.degrees(e).join(v.select("id", "rank", "chunk"), "id")
    return once(s, (d, "rows"), lambda: layout.build(e, layout.reverse_order(back, CHUNKS), CHUNKS, "fdla"))


# --- programs x versions --------------------------------------------------------------------------
G = "trade"


def _program(s, d, name):
    """(program, graph, kind)"""
    if name == "pr":
        return P.rank(), G, ""
    if name == "wpr":
        return P.rank(True), G, ""
    if name == "coem":
        docs = load(s, d, "documents").where("doc_id % 10 = 0")
        return P.coem(docs.select((F.lit(-1) - F.col("doc_id")).alias("id"), F.when(F.col("lang") == "en", 1.0).otherwise(0.0).alias("p"))), "docword", ""
    if name == "bp":
        return P.belief(_prior), G, "potential"
    if name == "lp":
        return P.labels(load(s, d, "embeddings").where("vec_id % 5 = 0").select(F.col("vec_id").alias("id"), F.col("label").alias("cls")), 10), "knn", ""
    return P.dispersion(), G, ""


def _prior(i):
    return F.when(i % 10 == 0, 0.9).when(i % 10 == 1, 0.1).otherwise(0.5)


_bp_more = ""
_FS = [f"f{c}" for c in range(10)]
PROGRAM_SQL = {
    "pr": oracle.rank(G),
    "wpr": oracle.rank(G, weighted=True),
    "coem": oracle.additive(
        "docword", "SELECT v.id, coalesce(p, 0.5)::DOUBLE AS p FROM v LEFT JOIN sd USING (id)", "sum(o.p * e.w) AS s", "CASE WHEN sd.p IS NOT NULL THEN sd.p WHEN v.in_w > 0 THEN coalesce(a.s, 0) / v.in_w ELSE o.p END AS p", "SELECT id, round(p, 6) AS p FROM {last}",
        more=",\nsd AS (SELECT -1 - doc_id AS id, (lang = 'en')::INT::DOUBLE AS p FROM documents WHERE doc_id % 10 = 0)",
    ).replace("FROM v JOIN i", "FROM v LEFT JOIN sd USING (id) JOIN i"),
    "bp": oracle.additive(
        G, "SELECT id, CASE id % 10 WHEN 0 THEN 0.9 WHEN 1 THEN 0.1 ELSE 0.5 END::DOUBLE AS b FROM v",
        "sum(ln(o.b * (0.5 + 0.4 * e.w) + (1 - o.b) * (0.5 - 0.4 * e.w))) AS l1, sum(ln((1 - o.b) * (0.5 + 0.4 * e.w) + o.b * (0.5 - 0.4 * e.w))) AS l0",
        "1 / (1 + exp(ln(1 - CASE v.id % 10 WHEN 0 THEN 0.9 WHEN 1 THEN 0.1 ELSE 0.5 END::DOUBLE) + coalesce(a.l0, 0) - ln(CASE v.id % 10 WHEN 0 THEN 0.9 WHEN 1 THEN 0.1 ELSE 0.5 END::DOUBLE) - coalesce(a.l1, 0))) AS b",
        "SELECT id, round(b, 6) AS b FROM {last}",
    ).replace(GRAPH[G], f"SELECT src, dst, w / (w + avg(w) OVER ()) AS w FROM ({GRAPH[G]})"),
    "lp": oracle.additive(
        "knn", "SELECT v.id, " + ", ".join(f"coalesce((cls = {c})::INT, 0)::DOUBLE AS f{c}" for c in range(10)) + " FROM v LEFT JOIN sd USING (id)", ", ".join(f"sum(o.{f} * e.w) AS {f}" for f in _FS),
        ", ".join(f"CASE WHEN cls IS NOT NULL THEN (cls = {c})::INT::DOUBLE WHEN {' + '.join(f'coalesce(a.{f}, 0)' for f in _FS)} > 0 THEN coalesce(a.f{c}, 0) / ({' + '.join(f'coalesce(a.{f}, 0)' for f in _FS)}) ELSE o.f{c} END AS f{c}" for c in range(10)),
        "SELECT id, " + ", ".join(f"round({f}, 6) AS {f}" for f in _FS) + " FROM {last}", more=",\nsd AS (SELECT vec_id AS id, label AS cls FROM embeddings WHERE vec_id % 5 = 0)",
    ).replace("FROM v JOIN i", "FROM v LEFT JOIN sd USING (id) JOIN i"),
    "dp": oracle.additive(G, "SELECT id, CASE WHEN id % 10 = 0 THEN 1.0 ELSE 0.0 END::DOUBLE AS x FROM v", "sum(0.5 * o.x / v.out_deg) AS s", "CASE WHEN v.out_deg > 0 THEN 0.5 * o.x ELSE o.x END + coalesce(a.s, 0) AS x", "SELECT id, round(x, 6) AS x FROM {last}"),
}


def run_program(s, d, name, mode, iters=10, **options):
    """Kept for the session: its result is a written table that several queries read."""
    prog, graph, kind = _program(s, d, name)
    return once(s, (d, "run", name, mode, iters, *sorted(options.items())), lambda: engine.run(grid_of(s, d, graph, mode, kind), prog, iters, **options))


for _p in PROGRAM_SQL:
    for _mode in ("bsp", "fla", "fdla"):
        query(f"{_p}_{_mode}", PROGRAM_SQL[_p])(lambda s, d, p=_p, m=_mode: (lambda r: rounded(r.state, *r.state.columns[1:]))(run_program(s, d, p, m)))

def _with_tables(s, d):
    """The web with four floats on every edge."""
    def make():
        w = F.col("w")
        same, other = (0.5 + 0.4 * w).cast("float"), (0.5 - 0.4 * w).cast("float")
        e = edges_of(s, d, G, "potential").select("src", "dst", same.alias("p00"), other.alias("p01"), other.alias("p10"), same.alias("p11"))
        return {m: layout.build(e, vertices_of(s, d, G, "potential"), CHUNKS, m, payload=P.POTENTIAL) for m in ("bsp", "fdla")}

    return once(s, (d, "tables"), make)


for _mode in ("bsp", "fdla"):
    query(f"bp_table_{_mode}", PROGRAM_SQL["bp"].replace("(0.5 + 0.4 * e.w)", "(0.5 + 0.4 * e.w)::FLOAT::DOUBLE").replace("(0.5 - 0.4 * e.w)", "(0.5 - 0.4 * e.w)::FLOAT::DOUBLE"))(lambda s, d, m=_mode: rounded(engine.run(_with_tables(s, d)[m], P.belief_table(_prior), 10).state, "b"))
query("pr_strict", PROGRAM_SQL["pr"])(lambda s, d: rounded(run_program(s, d, "pr", "strict").state, "x"))
query("pr_distance3", PROGRAM_SQL["pr"])(lambda s, d: rounded(engine.run(grid_of(s, d, G, "fdla", distance=3), P.rank(), 10).state, "x"))
query("pr_distance4", PROGRAM_SQL["pr"])(lambda s, d: rounded(engine.run(grid_of(s, d, G, "fdla", distance=4), P.rank(), 10).state, "x"))
for _n2 in ("copurchase", "wordflow"):
    for _mode in ("bsp", "fla", "fdla"):
        query(f"pr_{_n2}_{_mode}", oracle.rank(_n2))(lambda s, d, n=_n2, m=_mode: rounded(engine.run(grid_of(s, d, n, m), P.rank(), 10).state, "x"))
    query(f"wpr_{_n2}_fdla", oracle.rank(_n2, weighted=True))(lambda s, d, n=_n2: rounded(engine.run(grid_of(s, d, n, "fdla"), P.rank(True), 10).state, "x"))
    query(f"dp_{_n2}_fdla", PROGRAM_SQL["dp"].replace(GRAPH[G], GRAPH[_n2]))(lambda s, d, n=_n2: rounded(engine.run(grid_of(s, d, n, "fdla"), P.dispersion(), 10).state, "x"))
    query(f"bp_{_n2}_fdla", PROGRAM_SQL["bp"].replace(GRAPH[G], GRAPH[_n2]))(lambda s, d, n=_n2: rounded(engine.run(grid_of(s, d, n, "fdla", "potential"), P.belief(_prior), 10).state, "b"))
query("pr_capped", oracle.rank(G))(lambda s, d: rounded(engine.run(_capped_grid(s, d), P.rank(), 10).state, "x"))


def _capped_grid(s, d):
    """Chunks of fewer than a quarter of the edges (or just above the largest in-degree), as if that were the memory."""
    v = partition.degrees(edges_of(s, d, G))
    m, most = v.agg(F.sum("in_deg"), F.max("in_deg")).first()
    capped = _capped(s, d, max(m // 4, most + 1))
    return once(s, (d, "capped_grid"), lambda: layout.build(edges_of(s, d, G), capped, capped.agg(F.max("chunk")).first()[0] + 1, "fdla"))


query("history_keeps_dependencies", "SELECT 0::BIGINT AS violations")(
    lambda s, d: measure.check_history([grid_of(s, d, G, "fdla").vertices.select("id", F.lit(1.0).alias("x")), *(x for _, x in engine.run(grid_of(s, d, G, "fdla"), P.rank(), 4, history=True).history)], edges_of(s, d, G), vertices_of(s, d, G), P.rank()).agg(F.count("*").alias("violations"))
)
query("pr_transposed", oracle.rank(G, transposed=True))(lambda s, d: rounded(engine.run(_rows_as_partitions(s, d), P.rank(), 10).state, "x"))
query("edge_updates_pr", oracle.rank(G))(lambda s, d: rounded(baseline.edge_updates(edges_of(s, d, G), vertices_of(s, d, G), P.rank(), 10).state, "x"))
query("edge_values_pr", oracle.rank(G))(lambda s, d: rounded(baseline.edge_values(edges_of(s, d, G), vertices_of(s, d, G), P.rank(), 10).state, "x"))
query("plain_bsp_pr", oracle.rank(G))(lambda s, d: rounded(baseline.plain_bsp(edges_of(s, d, G), vertices_of(s, d, G), P.rank(), 10), "x"))
_delta = oracle.additive(G, "SELECT id, 1.0::DOUBLE AS x FROM v", "sum(o.x / v.out_deg) AS s", "0.15 + 0.85 * coalesce(a.s, 0) AS x", "SELECT id, round(x, 6) AS r FROM {last}")
query("pr_delta_gated", _delta)(lambda s, d: rounded(engine.run(grid_of(s, d, G, "fdla"), P.delta_rank(), 10, gate=True).state, "r"))
query("pr_dynamic_shards", _delta)(lambda s, d: rounded(baseline.dynamic_shards(grid_of(s, d, G, "bsp"), P.delta_rank(), 10, shadow_every=1).state, "r"))
query(
    "dp_cascade",
    oracle.additive("handoff", "SELECT id, CASE WHEN id % 10 = 0 THEN 1.0 ELSE 0.0 END::DOUBLE AS x FROM v", "max(CASE WHEN ('0x' || substr(md5(concat_ws('|', e.src::VARCHAR, e.dst::VARCHAR, '{t}')), 1, 8))::BIGINT / 4294967296.0 < 0.3 THEN o.x ELSE 0 END) AS s", "greatest(o.x, coalesce(a.s, 0)) AS x", "SELECT id, x FROM {last}"),
)(lambda s, d: engine.run(grid_of(s, d, "handoff", "fdla"), P.cascade(), 10).state)

_res = oracle.chain(
    partition.sql(GRAPH[G]), "SELECT id, 1.0::DOUBLE AS x FROM v",
    lambda last, t: f"SELECT v.id, 0.15 + 0.85 * coalesce(a.s, 0) AS x FROM v LEFT JOIN (SELECT dst AS id, sum(o.x / v.out_deg) AS s FROM e JOIN {last} o ON o.id = e.src JOIN v ON v.id = e.src GROUP BY dst) a USING (id)", 6,
    " UNION ALL ".join(f"SELECT {t + 1} AS iter, round(avg(abs(a.x - b.x)), 6) AS mean_abs_delta FROM i{t} a JOIN i{t + 1} b USING (id)" for t in range(6)),
)
query("pr_residuals", _res)(lambda s, d: run_program(s, d, "pr", "fdla", 6).residuals_df().select("iter", F.round("mean_abs_delta", 6).alias("mean_abs_delta")))
query("pr_until_tol")(lambda s, d: run_program(s, d, "pr", "fdla", 50, tol=1e-3, together=True).residuals_df())
query("topk_rank", oracle.rank(G, out="SELECT id, round(x, 6) AS x FROM {last} ORDER BY round(x, 6) DESC, id LIMIT 10"))(lambda s, d: rounded(run_program(s, d, "pr", "fdla").state, "x").orderBy(F.desc("x"), "id").limit(10))
query(
    "coem_accuracy",
    f"WITH q AS ({PROGRAM_SQL['coem']}) SELECT round(avg(((q.p >= 0.5) = (lang = 'en'))::INT), 6) AS accuracy, count(*) AS n FROM q JOIN documents ON id = -1 - doc_id WHERE doc_id % 10 <> 0",
)(lambda s, d: measure.accuracy(rounded(run_program(s, d, "coem", "fdla").state, "p").select("id", (F.col("p") >= 0.5).cast("int").alias("cls")), load(s, d, "documents").where("doc_id % 10 <> 0").select((F.lit(-1) - F.col("doc_id")).alias("id"), (F.col("lang") == "en").cast("int").alias("cls"))))
query("lp_accuracy")(lambda s, d: measure.accuracy(run_program(s, d, "lp", "fdla").state.select("id", F.array_position(F.array(*_FS), F.array_max(F.array(*_FS))).cast("int").alias("c")).select("id", (F.col("c") - 1).alias("cls")), load(s, d, "embeddings").where("vec_id % 5 <> 0").select(F.col("vec_id").alias("id"), F.col("label").alias("cls"))))

# --- select programs ------------------------------------------------------------------------------
SOURCE = 0
SELECT = {
    "bfs": (lambda: P.hops(SOURCE), "", oracle.fixpoint(G, "SELECT id, CASE WHEN id = 0 THEN 0.0 END::DOUBLE AS d FROM v", "o.d + 1", "least", "min", 12)),
    "sssp": (lambda: P.shortest(SOURCE), "", oracle.fixpoint(G, "SELECT id, CASE WHEN id = 0 THEN 0.0 END::DOUBLE AS d FROM v", "o.d + e.w", "least", "min", 20)),
    "cc": (lambda: P.components(), "symmetric", oracle.fixpoint(G, "SELECT id, id::DOUBLE AS d FROM v", "o.d", "least", "min", 12, True)),
    "widest": (lambda: P.widest(SOURCE), "", oracle.fixpoint(G, "SELECT id, CASE WHEN id = 0 THEN 1e300 END::DOUBLE AS d FROM v", "CASE WHEN o.d IS NOT NULL THEN least(o.d, e.w) END", "greatest", "max", 20)),
}
for _n, (_prog, _kind, _sql) in SELECT.items():
    query(f"{_n}_sync", _sql)(lambda s, d, p=_prog, k=_kind: engine.run(grid_of(s, d, G, "fdla", k), p(), 30, gate=True, until_stable=True).state)
    query(f"{_n}_async", _sql)(lambda s, d, p=_prog, k=_kind: engine.run_async(grid_of(s, d, G, "bsp", k), p(), 1).state)
query("multipass_async_sssp", SELECT["sssp"][2])(lambda s, d: baseline.multipass_async(grid_of(s, d, G, "bsp"), P.shortest(SOURCE)).state)
query("summary_guided_sssp", SELECT["sssp"][2])(lambda s, d: baseline.summary_guided_async(grid_of(s, d, G, "bsp"), P.shortest(SOURCE), SOURCE).state)
query("sssp_dynamic_shards", SELECT["sssp"][2])(lambda s, d: baseline.dynamic_shards(grid_of(s, d, G, "bsp"), P.shortest(SOURCE)).state)


for _n, (_prog, _kind, _sql) in ((k, SELECT[k]) for k in ("sssp", "cc")):
    query(f"{_n}_dynamic_lookahead", _sql)(lambda s, d, p=_prog, k=_kind: baseline.dynamic_shards(grid_of(s, d, G, "fdla", k), p()).state)
query("cc_dynamic_shards", SELECT["cc"][2])(lambda s, d: baseline.dynamic_shards(grid_of(s, d, G, "bsp", "symmetric"), P.components()).state)
for _n2 in ("copurchase",):
    for _n, (_prog, _kind, _sql) in ((k, SELECT[k]) for k in ("sssp", "cc")):
        _other = _sql.replace(GRAPH[G], GRAPH[_n2]).replace("id = 0 ", "id = 1 ")
        _from1 = {"bfs": lambda: P.hops(1), "sssp": lambda: P.shortest(1), "widest": lambda: P.widest(1), "cc": P.components}[_n]
        query(f"{_n}_{_n2}_sync", _other)(lambda s, d, p=_from1, k=_kind, n=_n2: engine.run(grid_of(s, d, n, "fdla", k), p(), 100, gate=True, until_stable=True).state)
        query(f"{_n}_{_n2}_async", _other)(lambda s, d, p=_from1, k=_kind, n=_n2: engine.run_async(grid_of(s, d, n, "bsp", k), p(), 1, together=True).state)


def _rounds(s, d):
    """Sweeps until nothing changes, the last unchanged one included: synchronous and asynchronous."""
    runs = []
    for prog, kind, _ in SELECT.values():
        g = grid_of(s, d, G, "bsp", kind)
        runs += [lambda p=prog, g=engine.apart(g): engine.run(g, p(), 100, until_stable=True), lambda p=prog, g=engine.apart(g): engine.run_async(g, p())]
    n = [len(r.residuals) for r in engine.side_by_side(runs)]
    return s.createDataFrame(list(zip(SELECT, n[::2], n[1::2])), "program string, sync int, async int")


query("async_rounds")(_rounds)


# --- costs ----------------------------------------------------------------------------------------
for _mode, _cond in (("bsp", "true"), ("fla", "sc >= dc"), ("fdla", "sc > dc")):
    query(
        f"io_trace_pr_{_mode}",
        f"WITH {partition.sql(GRAPH[G], 'ratiofirst', CHUNKS)}, t AS (SELECT unnest(range(1, 11))::INT AS iter) SELECT iter, count(*) FILTER (iter % 2 = 1 OR {_cond}) AS edges_read FROM x, t GROUP BY iter",
    )(lambda s, d, m=_mode: run_program(s, d, "pr", m, measured=True).trace_df().groupBy("iter").agg(F.sum("edges_read").alias("edges_read")))
query("io_trace_bfs_gated")(lambda s, d: engine.run(grid_of(s, d, G, "fdla", chunks=16), P.hops(SOURCE), 30, gate=True, until_stable=True, measured=True).trace_df())
query("gating_cases")(lambda s, d: engine.run(grid_of(s, d, G, "fdla", chunks=16), P.hops(SOURCE), 30, gate=True, until_stable=True).cases_df())


def _reads(s, d):
    """Edges that versions read until components stand still: all by the scans' counters."""
    k = "symmetric"

    def gated(g):
        return engine.run(g, P.components(), 100, gate=True, until_stable=True, measured=True)

    def dynamic(g):
        return baseline.dynamic_shards(g, P.components())

    b1, b2, f1, f2 = (engine.apart(grid_of(s, d, G, m, k)) for m in ("bsp", "bsp", "fdla", "fdla"))
    (bsp,), (shards,), (fdla, ahead) = engine.side_by_side([lambda: [gated(b1)], lambda: [dynamic(b2)], lambda: [gated(f1), dynamic(f2)]])
    runs = {"bsp_gated": bsp, "fdla_gated": fdla, "dynamic_shards": shards, "dynamic_lookahead": ahead}
    return s.createDataFrame([(n, int(sum(x[4] for x in r.trace))) for n, r in runs.items()], "version string, edges_read long")


query("reads_components")(_reads)


def _drives(s, d):
    n = vertices_of(s, d, G).count()
    g = {m: grid_of(s, d, G, m) for m in ("bsp", "fla", "fdla")}
    reads = {m: float(2 * g[m].count(0) if m == "bsp" else g[m].count(0) + g[m].count(1)) for m in g}
    return measure.drive_model(s, reads, float(n)).select("drive", "drives", "version", F.round("seconds", 6).alias("seconds"), F.round("speedup", 6).alias("speedup"))


def _io(s, d):
    """The model for the trade web: its edges, its vertices and the share that diagonal look-ahead serves."""
    e, v = layout.with_chunks(edges_of(s, d, G), vertices_of(s, d, G)), vertices_of(s, d, G)
    r = e.agg(F.count("*").alias("m"), F.coalesce(F.avg(layout.allowed("fdla").cast("double")), F.lit(0.0)).alias("a")).first()
    return measure.io_model(s, r.m, v.count(), r.a).withColumn("ahead", F.round("ahead", 6))


_bw = ", ".join(f"('{k}', {i + 1}, {b})" for k, v in measure.DRIVES.items() for i, b in enumerate(v))
query(
    "drive_model",
    f"WITH {partition.sql(GRAPH[G], 'ratiofirst', CHUNKS)}, m AS (SELECT 'bsp' AS version, 2 * count(*) AS r FROM x UNION ALL SELECT 'fla', count(*) + count(*) FILTER (sc >= dc) FROM x UNION ALL SELECT 'fdla', count(*) + count(*) FILTER (sc > dc) FROM x), b AS (SELECT * FROM (VALUES {_bw}) t(drive, drives, mb)),"
    " q AS (SELECT drive, drives, version, 5 * (r * 8 + 4 * (SELECT count(*) FROM v) * 8) / (mb * 1e6) + (SELECT r FROM m WHERE version = 'bsp') * 5 / 50e6 AS s FROM m, b) SELECT q.drive, q.drives::INT AS drives, q.version, round(q.s, 6) AS seconds, round(p.s / q.s, 6) AS speedup FROM q JOIN q p ON p.drive = q.drive AND p.drives = q.drives AND p.version = 'bsp'",
)(_drives)
query(
    "io_model",
    f"WITH {_pre}, q AS (SELECT (SELECT count(*) FROM x) AS m, (SELECT count(*) FROM v) AS n, (SELECT avg((sc <= dc)::INT) FROM x) AS a) SELECT i::INT AS iter, (m + 2 * n)::DOUBLE AS plain, round(CASE WHEN i % 2 = 1 THEN m ELSE (1 - a) * m END + 2 * n, 6)::DOUBLE AS ahead FROM q, range(1, 11) t(i)",
)(_io)
query("space_ratio", f"WITH {_pre} SELECT round(1 + avg((sc > dc)::INT), 6) AS ratio FROM x")(lambda s, d: s.createDataFrame([(round(measure.space(grid_of(s, d, G, "fdla")), 6),)], "ratio double"))
query("speedup_model", f"SELECT p, round(2.0 / (2 - with_diagonal), 6) AS factor, with_diagonal AS alpha FROM ({_alpha_sql('trade', 'ratiofirst')})")(
    lambda s, d: measure.alpha_sweep(edges_of(s, d, G), "ratiofirst").select("p", F.round(measure.speedup_model(1.0, 0.0, F.col("with_diagonal")), 6).alias("factor"), F.col("with_diagonal").alias("alpha"))
)
query("sync_error_fdla", "SELECT true AS equal")(lambda s, d: measure.sync_error(run_program(s, d, "pr", "fdla").state, baseline.plain_bsp(edges_of(s, d, G), vertices_of(s, d, G), P.rank(), 10)).select((F.col("max_error") < 1e-9).alias("equal")))
for _n in GRAPH:
    query(f"graph_{_n}", f"SELECT src, dst, round(w, 6) AS w FROM ({GRAPH[_n]})")(lambda s, d, n=_n: edges_of(s, d, n).select("src", "dst", F.round("w", 6).alias("w")))
_bits = "k AS (SELECT greatest(1, round(log2(count(*) / 16)))::INT AS k FROM orders), h AS (SELECT o_orderkey AS id, k, l, ((('0x' || substr(md5(concat_ws('|', o_orderkey::VARCHAR, (l // 4)::VARCHAR, '42')), 1, 15))::BIGINT >> (15 * (l % 4))::INT) & 32767) / 32768.0 AS u FROM orders, k, unnest(range(k)) AS t(l))"
query("op_rmat", f"WITH {_bits}, e AS (SELECT id, sum((u >= 0.57 + 0.19)::INT * (2 ** (k - 1 - l))::BIGINT)::BIGINT AS src, sum((u >= 0.57 AND u < 0.57 + 0.19 OR u >= 0.57 + 0.19 + 0.19)::INT * (2 ** (k - 1 - l))::BIGINT)::BIGINT AS dst FROM h GROUP BY id) SELECT src, dst, count(*)::DOUBLE AS w FROM e WHERE src <> dst GROUP BY 1, 2")(
    lambda s, d: graphs.rmat(load(s, d, "orders").select(F.col("o_orderkey").alias("id")))
)
