"""Queries over the relational operators, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ngraph.functions import similarity as S
from ngraph.operators import exact
from ngraph.operators import relational as R
from ngraph.operators.graph import to_lists
from ngraph.plans import oracles as O
from ngraph.plans.graph_queries import ORACLES, QUERIES, query
from ngraph.runtime import materialise
from ngraph.sources import points as P
from ngraph.sources.points import table

EMB = [O.points("emb64"), O.knn("e", "p", "p", "euclidean", 10)]
__all__ = ["ORACLES", "QUERIES"]


def g(spark, d):
    return exact.build_blocked(P.emb64(spark, d), 10, S.euclidean())


def long(*names):
    return [F.col(n).cast("long").alias(n) for n in names]


def r6(name, alias=None):
    return F.round(name, 6).alias(alias or name)


@query("scan_project_filter", "SELECT l_orderkey, l_quantity, l_shipmode_like FROM (SELECT l_orderkey, l_quantity, l_returnflag || l_linestatus AS l_shipmode_like FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_returnflag IN ('A', 'R') AND l_quantity BETWEEN 10 AND 20 AND l_linestatus LIKE 'F%' AND l_orderkey IS NOT NULL)")
def scan_project_filter(spark, d):
    t = table(spark, d, "lineitem")
    good = (F.col("l_shipdate") >= F.to_timestamp_ntz(F.lit("1995-01-01 00:00:00"))) & (F.col("l_shipdate") < F.to_timestamp_ntz(F.lit("1996-01-01 00:00:00"))) & F.col("l_returnflag").isin("A", "R") & F.col("l_quantity").between(10, 20) & F.col("l_linestatus").like("F%") & F.col("l_orderkey").isNotNull()
    return t.where(good).select("l_orderkey", "l_quantity", F.concat("l_returnflag", "l_linestatus").alias("l_shipmode_like"))


DEGREE = [*EMB, "deg AS (SELECT p.node_id, count(e.src) AS in_degree FROM p LEFT JOIN e ON e.dst = p.node_id GROUP BY 1)"]


@query("in_degree", O.sql(DEGREE, "SELECT node_id, in_degree FROM deg"))
def in_degree(spark, d):
    return R.in_degree(g(spark, d), P.emb64(spark, d))


@query("degree_histogram", O.sql(DEGREE, "SELECT in_degree, count(*) AS nodes FROM deg GROUP BY 1"))
def degree_histogram(spark, d):
    return R.histogram(R.in_degree(g(spark, d), P.emb64(spark, d)))


@query("sort_agg_lists", O.sql(EMB, "SELECT src AS node_id, CAST(rank AS BIGINT) AS place, dst AS id, round(sim, 6) AS sim FROM e"))
def sort_agg_lists(spark, d):
    lists = to_lists(g(spark, d), 10)
    each = lists.select("node_id", F.posexplode("nbrs").alias("at", "x"))
    return each.select("node_id", (F.col("at") + 1).cast("long").alias("place"), F.col("x.id").alias("id"), F.round("x.sim", 6).alias("sim"))


DOCS = "x AS (SELECT e.*, l.lang, l.source FROM e JOIN (SELECT doc_id, lang, source FROM documents) l ON l.doc_id = e.src)"


def with_docs(spark, d):
    return g(spark, d).join(table(spark, d, "documents").select(F.col("doc_id").alias("src"), "lang", "source"), "src")


@query("distinct_neighbours", O.sql([*EMB, DOCS], "SELECT lang, count(DISTINCT dst) AS neighbours FROM x GROUP BY lang"))
def distinct_neighbours(spark, d):
    return with_docs(spark, d).groupBy("lang").agg(F.count_distinct("dst").alias("neighbours"))


@query("distinct_neighbours_sketch")
def distinct_neighbours_sketch(spark, d):
    return with_docs(spark, d).groupBy("lang").agg(F.approx_count_distinct("dst").alias("neighbours"))


@query("edges_rollup", O.sql([*EMB, DOCS], "SELECT lang, source, count(*) AS edges, round(avg(sim), 6) AS mean_sim, CAST(grouping(lang) * 2 + grouping(source) AS BIGINT) AS gid FROM x GROUP BY ROLLUP (lang, source)"))
def edges_rollup(spark, d):
    return with_docs(spark, d).rollup("lang", "source").agg(F.count("*").alias("edges"), F.round(F.avg("sim"), 6).alias("mean_sim"), F.grouping_id().cast("long").alias("gid"))


@query("edges_lang_cube", O.sql([*EMB, DOCS], "SELECT lang, source, count(*) AS edges, CAST(grouping(lang) * 2 + grouping(source) AS BIGINT) AS gid FROM x GROUP BY CUBE (lang, source)"))
def edges_lang_cube(spark, d):
    return with_docs(spark, d).cube("lang", "source").agg(F.count("*").alias("edges"), F.grouping_id().cast("long").alias("gid"))


@query("edges_grouping_sets", O.sql([*EMB, DOCS], "SELECT lang, source, count(*) AS edges, round(max(sim), 6) AS best FROM x GROUP BY GROUPING SETS ((lang), (source), ())"))
def edges_grouping_sets(spark, d):
    x = with_docs(spark, d)
    return x.groupingSets([[F.col("lang")], [F.col("source")], []], "lang", "source").agg(F.count("*").alias("edges"), F.round(F.max("sim"), 6).alias("best"))


@query("kth_similarity", O.sql(EMB, "SELECT src, round(min(sim), 6) AS kth, arg_min(dst, sim) AS kth_id FROM e GROUP BY src"))
def kth_similarity(spark, d):
    return g(spark, d).groupBy("src").agg(F.round(F.min("sim"), 6).alias("kth"), F.min_by("dst", "sim").alias("kth_id"))


@query("percentile_sims", O.sql(EMB, "SELECT round(quantile_cont(sim, 0.1), 6) AS p10, round(quantile_cont(sim, 0.5), 6) AS p50, round(quantile_cont(sim, 0.9), 6) AS p90 FROM e"))
def percentile_sims(spark, d):
    return g(spark, d).agg(*(F.round(F.percentile("sim", F.lit(q)), 6).alias(f"p{int(q * 100)}") for q in (0.1, 0.5, 0.9)))


@query("percentile_sims_sketch")
def percentile_sims_sketch(spark, d):
    s = g(spark, d).agg(F.kll_sketch_agg_double("sim", F.lit(400)).alias("s"))
    return s.select(*(F.kll_sketch_get_quantile_double("s", F.lit(q)).alias(f"p{int(q * 100)}") for q in (0.1, 0.5, 0.9)))


@query("filtered_aggs", "SELECT event_type, count(*) AS n, count(*) FILTER (WHERE value > 100) AS large, round(sum(value) FILTER (WHERE value <= 100), 6) AS small_sum FROM events GROUP BY event_type HAVING count(*) > 10")
def filtered_aggs(spark, d):
    big = F.col("value") > 100
    return table(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.count_if(big).alias("large"), F.round(F.sum(F.when(F.col("value") <= 100, F.col("value"))), 6).alias("small_sum")).where("n > 10")


@query("rank_functions", O.sql(EMB, "SELECT src, dst, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(3) OVER w AS nt FROM e WINDOW w AS (PARTITION BY src ORDER BY sim DESC, dst)"))
def rank_functions(spark, d):
    w = Window.partitionBy("src").orderBy(F.desc("sim"), "dst")
    whole = {"rn": F.row_number(), "rk": F.rank(), "dr": F.dense_rank(), "nt": F.ntile(3)}
    part = {"pr": F.percent_rank(), "cd": F.cume_dist()}
    return g(spark, d).select("src", "dst", *(f.over(w).cast("long").alias(n) for n, f in whole.items()), *(F.round(f.over(w), 6).alias(n) for n, f in part.items()))


@query("lag_lead_frames", "SELECT event_id, round(lag(value) OVER w, 6) AS before, round(lead(value) OVER w, 6) AS after, round(first_value(value) OVER w, 6) AS first, round(last_value(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), 6) AS last, round(nth_value(value, 2) OVER w, 6) AS second, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 6) AS mean4, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS hour_count FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def lag_lead_frames(spark, d):
    e = table(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    every = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    hour = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    v = F.col("value")
    return e.select("event_id", F.round(F.lag(v).over(w), 6).alias("before"), F.round(F.lead(v).over(w), 6).alias("after"), F.round(F.first(v).over(w), 6).alias("first"), F.round(F.last(v).over(every), 6).alias("last"), F.round(F.nth_value(v, 2).over(w), 6).alias("second"), F.round(F.avg(v).over(w.rowsBetween(-3, 0)), 6).alias("mean4"), F.count("*").over(hour).alias("hour_count"))


@query("topk_global", O.sql(EMB, "SELECT src, dst, round(sim, 6) AS sim FROM e ORDER BY e.sim DESC, src, dst LIMIT 25"))
def topk_global(spark, d):
    return g(spark, d).orderBy(F.desc("sim"), "src", "dst").limit(25).select("src", "dst", r6("sim"))


@query("topk_per_group", "SELECT o_custkey, o_orderkey, CAST(rn AS BIGINT) AS rn FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")
def topk_per_group(spark, d):
    from ngraph.operators.graph import top_k

    rows = top_k(table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice"), "o_custkey", 3, "o_totalprice", "o_orderkey")
    return rows.select("o_custkey", "o_orderkey", F.col("rank").cast("long").alias("rn"))


@query("sort_offset", "SELECT d.doc_id, coalesce(l.quality, -1) AS quality FROM documents d LEFT JOIN labels l USING (doc_id) ORDER BY l.quality ASC NULLS LAST, d.doc_id LIMIT 50 OFFSET 100")
def sort_offset(spark, d):
    rows = table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return R.page(rows, [F.asc_nulls_last("quality"), "doc_id"], 100, 50).fillna(-1, ["quality"])


@query("join_inner_hash", O.sql([*EMB, DOCS], "SELECT src, dst, lang, source FROM x"))
def join_inner_hash(spark, d):
    docs = table(spark, d, "documents").select(F.col("doc_id").alias("src"), "lang", "source")
    return g(spark, d).join(docs.hint("shuffle_hash"), "src").select("src", "dst", "lang", "source")


@query("join_sort_merge", "SELECT o_orderkey, l_linenumber, round(sum(l_extendedprice), 2) AS price, min(o_orderdate) AS o_orderdate FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2")
def join_sort_merge(spark, d):
    line = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_linenumber", "l_extendedprice")
    rows = line.join(table(spark, d, "orders").select("o_orderkey", "o_orderdate").hint("merge"), "o_orderkey")
    return rows.groupBy("o_orderkey", "l_linenumber").agg(F.round(F.sum("l_extendedprice"), 2).alias("price"), F.min("o_orderdate").alias("o_orderdate"))


@query("join_broadcast", "SELECT r_name, n_name, count(*) AS customers, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def join_broadcast(spark, d):
    nation = table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = table(spark, d, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.groupBy("r_name", "n_name").agg(F.count("*").alias("customers"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


@query("join_left", "SELECT d.doc_id, coalesce(l.quality, -1) AS quality, coalesce(l.toxic, -1) AS toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def join_left(spark, d):
    return table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels").select("doc_id", "quality", "toxic"), "doc_id", "left").fillna(-1, ["quality", "toxic"])


@query("join_right", "SELECT p.part, count(x.node_id) AS size FROM (SELECT CAST(node_id % 3 AS BIGINT) AS part, node_id FROM (SELECT CAST(vec_id AS BIGINT) AS node_id FROM embeddings)) x RIGHT JOIN (SELECT unnest(range(0, 5)) AS part) p ON p.part = x.part GROUP BY 1")
def join_right(spark, d):
    """Sizes of parts, empty ones included."""
    nodes = P.emb64(spark, d).select((F.col("node_id") % 3).alias("part"), "node_id")
    parts = spark.range(5).withColumnRenamed("id", "part")
    return nodes.join(parts, "part", "right").groupBy("part").agg(F.count("node_id").alias("size"))


@query("join_full", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS documents, coalesce(b.n, 0) AS pages FROM (SELECT doc_id % 400 AS k, count(*) AS n FROM documents GROUP BY 1) a FULL JOIN (SELECT page_id % 1000 AS k, count(*) AS n FROM pages GROUP BY 1) b ON a.k = b.k")
def join_full(spark, d):
    a = table(spark, d, "documents").groupBy((F.col("doc_id") % 400).alias("k")).agg(F.count("*").alias("documents"))
    b = table(spark, d, "pages").groupBy((F.col("page_id") % 1000).alias("k")).agg(F.count("*").alias("pages"))
    return a.join(b, "k", "full").fillna(0)


@query("join_semi", "SELECT doc_id, lang FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.toxic = 1)")
def join_semi(spark, d):
    return table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels").where("toxic = 1").select("doc_id"), "doc_id", "left_semi")


@query("join_anti", O.sql(EMB, "SELECT node_id FROM p WHERE node_id NOT IN (SELECT dst FROM e WHERE rank <= 3)"))
def join_anti(spark, d):
    """Nodes that no list of three names."""
    edges = g(spark, d).where("rank <= 3").select(F.col("dst").alias("node_id"))
    return P.emb64(spark, d).select("node_id").join(edges, "node_id", "left_anti")


@query("join_cross", "SELECT r.r_name, n.n_name FROM region r, nation n")
def join_cross(spark, d):
    return table(spark, d, "region").select("r_name").crossJoin(F.broadcast(table(spark, d, "nation").select("n_name")))


RADIUS = "SELECT a.node_id AS a, b.node_id AS b, round(1.0 / ({}) - 1.0, 6) AS distance FROM p a JOIN p b ON a.node_id < b.node_id WHERE list_distance(a.point, b.point) <= 2.0".format("1.0 / (1.0 + list_distance(a.point, b.point))")


@query("join_theta", O.sql([O.points("part3")], RADIUS))
def join_theta(spark, d):
    return R.radius_graph(P.part3(spark, d), 2.0).select("a", "b", r6("distance"))


@query("join_theta_nested", O.sql([O.points("part3")], RADIUS))
def join_theta_nested(spark, d):
    p = P.part3(spark, d)
    a, b = p.select(F.col("node_id").alias("a"), F.col("point").alias("pa")), p.select(F.col("node_id").alias("b"), F.col("point").alias("pb"))
    dist = F.sqrt(S.squared_distance(F.col("pa"), F.col("pb")))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", dist.alias("distance")).where("distance <= 2.0").select("a", "b", r6("distance"))


@query("join_range", O.sql([*EMB, "bands(band, low, high) AS (VALUES ('far', 0.0, 0.45), ('mid', 0.45, 0.5), ('near', 0.5, 1.01))"], "SELECT band, count(*) AS edges FROM e JOIN bands ON sim >= low AND sim < high GROUP BY band"))
def join_range(spark, d):
    bands = spark.createDataFrame([("far", 0.0, 0.45), ("mid", 0.45, 0.5), ("near", 0.5, 1.01)], "band string, low double, high double")
    return R.range_join(g(spark, d), F.col("sim"), bands).groupBy("band").agg(F.count("*").alias("edges"))


@query("join_asof", "SELECT e.event_id, coalesce(c.event_id, -1) AS r_event_id, round(coalesce(c.value, -1), 6) AS r_value FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON e.user_id = c.user_id AND e.ts >= c.ts")
def join_asof(spark, d):
    e = table(spark, d, "events")
    left = e.where("event_type = 'error'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'click'").select("event_id", "user_id", "ts", "value")
    return R.asof(left, right, "user_id", "ts", ["event_id", "value"]).fillna(-1, ["r_event_id", "r_value"]).select("event_id", "r_event_id", r6("r_value"))


@query("join_interval", "SELECT a.user_id, a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE AND a.event_id <> b.event_id AND (b.ts > a.ts OR a.event_id < b.event_id)")
def join_interval(spark, d):
    return R.interval_join(table(spark, d, "events"), "user_id", "event_id", "ts", 600)


@query("join_lateral", O.sql([*EMB], "SELECT p.node_id, t.dst, round(t.sim, 6) AS sim FROM p, LATERAL (SELECT dst, sim FROM e WHERE e.src = p.node_id ORDER BY e.sim DESC, dst LIMIT 3) t"))
def join_lateral(spark, d):
    p, e = P.emb64(spark, d).select("node_id"), materialise(g(spark, d), "lateral-edges")
    top = e.where(F.col("src") == F.col("node_id").outer()).orderBy(F.desc("sim"), "dst").limit(3).select("dst", "sim")
    return p.lateralJoin(top).select("node_id", "dst", r6("sim"))


@query("join_skewed", "SELECT l_returnflag, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_skewed(spark, d):
    line = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_returnflag")
    return R.salted_join(line, table(spark, d, "orders").select("o_orderkey", "o_totalprice"), "o_orderkey").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("subquery_exists", O.sql([*EMB], "SELECT d.doc_id FROM documents d WHERE EXISTS (SELECT 1 FROM e JOIN documents o ON o.doc_id = e.dst WHERE e.src = d.doc_id AND o.lang <> d.lang)"))
def subquery_exists(spark, d):
    docs = table(spark, d, "documents").select("doc_id", "lang")
    far = g(spark, d).join(docs.select(F.col("doc_id").alias("dst"), F.col("lang").alias("other")), "dst").select(F.col("src").alias("doc_id"), "other")
    return docs.alias("d").join(far.alias("f"), (F.col("d.doc_id") == F.col("f.doc_id")) & (F.col("d.lang") != F.col("f.other")), "left_semi").select("doc_id")


@query("subquery_scalar", O.sql([*EMB], "SELECT src, dst FROM e WHERE sim > (SELECT avg(sim) FROM e)"))
def subquery_scalar(spark, d):
    edges = g(spark, d)
    return edges.where(F.col("sim") > edges.agg(F.avg("sim")).scalar()).select("src", "dst")


@query("cte_recursive_reach", O.sql([*EMB, "st AS (SELECT CAST(0 AS BIGINT) AS group_id, CAST(0 AS BIGINT) AS node_id)", O.reach("w", "e", "st", 3)], "SELECT node_id, CAST(depth AS BIGINT) AS depth FROM w"))
def cte_recursive_reach(spark, d):
    materialise(g(spark, d).select("src", "dst"), "reach-edges").createOrReplaceTempView("reach_edges")
    return spark.sql("WITH RECURSIVE walk(node_id, depth) AS (SELECT CAST(0 AS BIGINT), 0 UNION ALL SELECT e.dst, w.depth + 1 FROM walk w JOIN reach_edges e ON e.src = w.node_id WHERE w.depth < 3) SELECT node_id, CAST(min(depth) AS BIGINT) AS depth FROM walk GROUP BY node_id")


@query("mutual_edges", O.sql(EMB, "SELECT src, dst FROM e INTERSECT SELECT dst, src FROM e"))
def mutual_edges(spark, d):
    return R.mutual(g(spark, d))


@query("symmetric_edges", O.sql(EMB, "SELECT src, dst FROM e UNION SELECT dst, src FROM e"))
def symmetric_edges(spark, d):
    return R.symmetrise(g(spark, d))


DIFF = [*EMB, "h AS (SELECT * FROM e WHERE rank <= 5)", "k AS (SELECT * FROM e WHERE rank BETWEEN 3 AND 8)"]


@query("graph_diff", O.sql(DIFF, "SELECT 'added' AS change, src, dst FROM (SELECT src, dst FROM k EXCEPT SELECT src, dst FROM h) UNION ALL SELECT 'dropped', src, dst FROM (SELECT src, dst FROM h EXCEPT SELECT src, dst FROM k)"))
def graph_diff(spark, d):
    edges = g(spark, d)
    return R.diff(edges.where("rank <= 5"), edges.where("rank BETWEEN 3 AND 8"))


@query("set_operations_all", "SELECT 'except' AS op, v, count(*) AS n FROM (SELECT c_nationkey AS v FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier) GROUP BY v UNION ALL SELECT 'intersect', v, count(*) FROM (SELECT c_nationkey AS v FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier) GROUP BY v")
def set_operations_all(spark, d):
    c, s = table(spark, d, "customer").select(F.col("c_nationkey").alias("v")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("v"))
    count = lambda rows, op: rows.groupBy("v").agg(F.count("*").alias("n")).select(F.lit(op).alias("op"), "v", "n")
    return count(c.exceptAll(s), "except").unionByName(count(c.intersectAll(s), "intersect"))


@query("scalar_string", "SELECT doc_id, substring(split_part(text, chr(10), 1), 1, 60) AS line, lower(substring(text, 1, 10)) AS low, length(trim(substring(text, 1, 12))) AS size, concat_ws('-', lang, source) AS tag, regexp_replace(source, '[0-9]+', '#') AS masked, md5(text) AS digest FROM documents")
def scalar_string(spark, d):
    t = F.col("text")
    return table(spark, d, "documents").select("doc_id", P.first_line(t).alias("line"), F.lower(F.substring(t, 1, 10)).alias("low"), F.length(F.trim(F.substring(t, 1, 12))).cast("long").alias("size"), F.concat_ws("-", "lang", "source").alias("tag"), F.regexp_replace("source", "[0-9]+", "#").alias("masked"), F.md5(t.cast("binary")).alias("digest"))


@query("scalar_math", O.sql([O.points("emb64")], "SELECT node_id, round(sqrt(list_sum(list_transform(point, lambda x: x * x))), 6) AS norm, round(pow(point[1], 2), 6) AS square, round(abs(point[2]), 6) AS magnitude, CAST(floor(point[3] * 100) AS BIGINT) AS hundredths, round(least(point[1], point[2]), 6) AS low, round(greatest(point[1], point[2]), 6) AS high FROM p"))
def scalar_math(spark, d):
    p = lambda k: F.col("point")[k]
    norm = F.sqrt(F.aggregate("point", F.lit(0.0), lambda s, x: s + x * x))
    return P.emb64(spark, d).select("node_id", F.round(norm, 6).alias("norm"), F.round(F.pow(p(0), 2), 6).alias("square"), F.round(F.abs(p(1)), 6).alias("magnitude"), F.floor(p(2) * 100).alias("hundredths"), F.round(F.least(p(0), p(1)), 6).alias("low"), F.round(F.greatest(p(0), p(1)), 6).alias("high"))


@query("scalar_date", "SELECT event_id, hour(ts) AS h, minute(ts) AS m, isodow(ts) AS dow, CAST(date_trunc('hour', ts) AS TIMESTAMP) AS hour_start, date_diff('day', CAST(TIMESTAMP '2024-01-01' AS DATE), CAST(ts AS DATE)) AS days, CAST(ts + INTERVAL 90 MINUTE AS TIMESTAMP) AS later, CAST(floor(epoch(ts)) AS BIGINT) AS unix FROM events")
def scalar_date(spark, d):
    ts = F.col("ts")
    utc = ts.cast("timestamp")
    return table(spark, d, "events").select("event_id", F.hour(ts).cast("long").alias("h"), F.minute(ts).cast("long").alias("m"), (F.weekday(ts) + 1).cast("long").alias("dow"), F.date_trunc("hour", utc).cast("timestamp_ntz").alias("hour_start"), F.datediff(ts, F.lit("2024-01-01")).cast("long").alias("days"), (ts + F.expr("INTERVAL 90 MINUTE")).alias("later"), F.floor(F.unix_micros(utc) / 1000000).alias("unix"))


@query("scalar_array", O.sql([O.points("emb64")], "SELECT node_id, round(list_sum(list_transform(point[1:8], lambda x: x * x)), 6) AS head_square, len(list_filter(point, lambda x: x > 0)) AS positive, round(list_sort(point)[1], 6) AS least, len(list_distinct(list_transform(point, lambda x: sign(x)))) AS signs, round(list_dot_product(point[1:4], point[5:8]), 6) AS dot, len(flatten([point, point])) AS twice FROM p"))
def scalar_array(spark, d):
    head = F.slice("point", 1, 8)
    dot = F.aggregate(F.zip_with(F.slice("point", 1, 4), F.slice("point", 5, 4), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return P.emb64(spark, d).select("node_id", F.round(F.aggregate(F.transform(head, lambda x: x * x), F.lit(0.0), lambda s, x: s + x), 6).alias("head_square"), F.size(F.filter("point", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.array_sort("point")[0], 6).alias("least"), F.size(F.array_distinct(F.transform("point", lambda x: F.signum(x)))).cast("long").alias("signs"), F.round(dot, 6).alias("dot"), F.size(F.flatten(F.array("point", "point"))).cast("long").alias("twice"))


@query("scalar_map", O.sql(EMB, "SELECT src, count(*) AS keys, round(sum(sim), 6) AS total, count(*) FILTER (WHERE sim >= 0.45) AS strong, round(max(CASE WHEN rank = 1 THEN sim END), 6) AS first FROM e GROUP BY src"))
def scalar_map(spark, d):
    m = g(spark, d).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "sim"))).alias("m"), F.min_by("dst", "rank").alias("top"))
    total = F.aggregate(F.map_values("m"), F.lit(0.0), lambda s, x: s + x)
    return m.select("src", F.size(F.map_keys("m")).cast("long").alias("keys"), F.round(total, 6).alias("total"), F.size(F.map_filter("m", lambda k, v: v >= 0.45)).cast("long").alias("strong"), F.round(F.element_at("m", F.col("top")), 6).alias("first"))


@query("scalar_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 AS doubled, json_extract_string(props, '$.missing') AS missing FROM events")
def scalar_json(spark, d):
    k = F.get_json_object("props", "$.k").cast("long")
    parsed = F.from_json("props", "k long")["k"]
    return table(spark, d, "events").select("event_id", k.alias("k"), (parsed * 2).alias("doubled"), F.get_json_object("props", "$.missing").alias("missing"))


@query("scalar_cond_cast", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS band, CAST(CAST(c_acctbal AS DECIMAL(12, 2)) AS VARCHAR) AS money, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS segment, coalesce(TRY_CAST(c_name AS INTEGER), -1) AS number FROM customer")
def scalar_cond_cast(spark, d):
    b = F.col("c_acctbal")
    band = F.when(b < 0, "debt").when(b < 5000, "some").otherwise("much")
    return table(spark, d, "customer").select("c_custkey", band.alias("band"), b.cast("decimal(12,2)").cast("string").alias("money"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("segment"), F.coalesce(F.col("c_name").try_cast("int"), F.lit(-1)).alias("number"))


@query("pivot_depth", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'error') AS error, count(*) FILTER (WHERE event_type = 'purchase') AS purchase FROM events GROUP BY user_id")
def pivot_depth(spark, d):
    names = ["click", "error", "purchase"]
    wide = table(spark, d, "events").groupBy("user_id").pivot("event_type", names).agg(F.count(F.lit(1)))
    return wide.select("user_id", *(F.coalesce(n, F.lit(0)).alias(n) for n in names))


@query("unpivot_measures", "SELECT p_partkey, measure, round(amount, 6) AS amount FROM (SELECT p_partkey, CAST(p_size AS DOUBLE) AS size, p_retailprice AS price FROM part) UNPIVOT (amount FOR measure IN (size, price))")
def unpivot_measures(spark, d):
    rows = table(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return rows.unpivot("p_partkey", ["size", "price"], "measure", "amount").select("p_partkey", "measure", r6("amount"))


@query("sample_hash", f"SELECT node_id FROM ({O.POINTS['gm3']}) WHERE {O.u(chr(39) + 'smp:' + chr(39), 'CAST(node_id AS VARCHAR)')} < 0.1")
def sample_hash(spark, d):
    return R.hash_sample(P.gm3(spark, d), "node_id", 0.1).select("node_id")


@query("sample_strata")
def sample_strata(spark, d):
    return table(spark, d, "documents").sampleBy("lang", {"en": 0.1, "fr": 0.5}, seed=1).select("doc_id", "lang")


TUMBLE = "SELECT {start} AS start, event_type, count(*) AS n, round(sum(value), 6) AS total FROM events GROUP BY 1, 2"


@query("windowed_events_tumble", TUMBLE.format(start="CAST(time_bucket(INTERVAL 1 HOUR, ts) AS TIMESTAMP)"))
def windowed_events_tumble(spark, d):
    rows = table(spark, d, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 6).alias("total"))
    return rows.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "total")


@query("windowed_events_slide", "SELECT CAST(b - INTERVAL 30 MINUTE * i AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS b FROM events), (SELECT unnest([0, 1]) AS i) GROUP BY 1")
def windowed_events_slide(spark, d):
    rows = table(spark, d, "events").groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return rows.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("windowed_events_session", "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, s")
def windowed_events_session(spark, d):
    rows = table(spark, d, "events").groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count("*").alias("n"))
    return rows.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("point_set_mixture", f"SELECT node_id, round(point[1], 6) AS x, round(point[2], 6) AS y, round(point[3], 6) AS z FROM ({O.POINTS['ord3']})")
def point_set_mixture(spark, d):
    return P.ord3(spark, d).select("node_id", *(F.round(F.col("point")[i], 6).alias(n) for i, n in enumerate("xyz")))


@query("point_set_events", f"SELECT node_id, round(point[1], 6) AS x, round(point[2], 6) AS y, round(point[3], 6) AS z FROM ({O.POINTS['ev3']})")
def point_set_events(spark, d):
    return P.ev3(spark, d).select("node_id", *(F.round(F.col("point")[i], 6).alias(n) for i, n in enumerate("xyz")))
