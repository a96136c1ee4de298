"""Queries of the relational, SQL and streaming operators, and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import oracle as O
from . import sql as surface
from .functions import candidates
from .functions.scoring import space_of
from .operators import relational as R
from .operators import topk
from .registry import P, _bench, _plain, query
from .sources.tables import corpus, corpus_sql, table
from .streaming import streams
from .types import SpatialQuery

PARTS, ORDERS = corpus_sql("parts"), corpus_sql("orders")


@query("op_where_keywords", f"SELECT obj_id, 'any' AS mode FROM ({PARTS}) WHERE list_has_any(doc, ['red', 'hot']) UNION ALL SELECT obj_id, 'all' FROM ({PARTS}) WHERE list_has_all(doc, ['red', 'widget']) UNION ALL SELECT obj_id, 'none' FROM ({PARTS}) WHERE NOT list_has_any(doc, ['red', 'hot'])")
def _where(spark, d):
    o = corpus("parts", spark, d)
    rows = [R.where_keywords(o, w, m).select("obj_id", F.lit(m).alias("mode")) for w, m in ((["red", "hot"], "any"), (["red", "widget"], "all"), (["red", "hot"], "none"))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@query("op_in_radius", f"WITH {O.space('parts')} SELECT obj_id FROM placed WHERE d <= 0.2")
def _radius(spark, d):
    c, q = _plain(spark, d, "parts", P)
    return R.in_radius(c.objects, q, 0.2, c.space).select("obj_id")


@query("op_semi", f"SELECT obj_id FROM ({ORDERS}) WHERE obj_id IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')")
def _semi(spark, d):
    r = table(spark, d, "lineitem").where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("obj_id"))
    return corpus("orders", spark, d).join(r, "obj_id", "left_semi").select("obj_id")


@query("op_anti", f"WITH {O.space('parts')}, {O.scored(P, 0.5)}, {O.ranked()} SELECT obj_id FROM ranked WHERE pos > 10")
def _anti(spark, d):
    c, q = _plain(spark, d, "parts", P)
    return c.objects.select("obj_id").join(topk.topk_scan(c, q).select("obj_id"), "obj_id", "left_anti")


@query("op_theta", f"WITH {O.space('parts')}, {O.scored(P, 0.5)}, {O.ranked()}, m AS (SELECT obj_id, st FROM ranked WHERE pos IN (20, 51)) SELECT m.obj_id, count(*) AS dominators FROM m JOIN scored s ON s.st > m.st GROUP BY m.obj_id")
def _theta(spark, d):
    c, q = _plain(spark, d, "parts", P)
    return topk.rank_of(c, q, topk.at_position(c, q, [20, 51])).select("obj_id", (F.col("rank") - 1).alias("dominators"))


@query("op_range_join", f"SELECT a.obj_id AS a_id, b.obj_id AS b_id FROM ({corpus_sql('suppliers')}) a JOIN ({corpus_sql('suppliers')}) b ON (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 90000.0")
def _range(spark, d):
    s = corpus("suppliers", spark, d)
    return R.within(s, s, 300.0)


@query("op_asof", "SELECT event_id, epoch_us(ts) AS at, (SELECT max_by(value, epoch_us(s.ts)) FROM (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) s WHERE s.user_id = e.user_id AND s.ts <= e.ts) AS last_value FROM events e WHERE event_type <> 'purchase'")
def _asof(spark, d):
    e = table(spark, d, "events")
    right = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    left = e.where("event_type <> 'purchase'").select("event_id", "user_id", "ts")
    return R.asof(left, right, ["user_id"], "ts", "value").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "last_value")


@query("op_interval_join", "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND abs(floor(epoch(a.ts)) - floor(epoch(b.ts))) <= 600 AND a.event_id < b.event_id")
def _interval(spark, d):
    e = table(spark, d, "events")
    a, b = e.select("user_id", F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts")), e.select("user_id", F.col("event_id").alias("b_id"), F.col("ts").alias("b_ts"))
    return R.interval_join(a, b, "user_id", "a_ts", "b_ts", 600).where("a_id < b_id").select("a_id", "b_id")


@query("op_keyword_match", f"SELECT obj_id, count(*) AS hits FROM (SELECT obj_id, unnest(doc) AS w FROM ({PARTS})) WHERE list_contains({O.lit(P)}, w) GROUP BY obj_id")
def _match(spark, d):
    return R.keyword_match(corpus("parts", spark, d), P)


@query("op_tie_groups", f"WITH {O.space('parts')}, {O.scored(P, 0.5)} SELECT round(st, 6) AS st, count(*) AS n, min(obj_id) AS first_id FROM scored GROUP BY round(st, 6) HAVING count(*) > 1")
def _ties(spark, d):
    c, q = _plain(spark, d, "parts", P)
    return R.tie_pairs(topk.scored(c, q), 6)


@query("op_lateral", "SELECT k, j, count(*) AS n FROM (SELECT l_linenumber::BIGINT AS k, unnest(range(l_linenumber + 1))::BIGINT AS j FROM lineitem) GROUP BY k, j")
def _lateral(spark, d):
    table(spark, d, "lineitem").select(F.col("l_linenumber").cast("long").alias("k")).createOrReplaceTempView("_ks")
    return spark.sql("SELECT k, j, count(*) AS n FROM _ks LATERAL VIEW explode(sequence(0L, k)) AS j GROUP BY k, j")


@query("op_full_outer", f"WITH {O.space('parts')}, {O.scored(P, 0.5)}, {O.ranked()}, {O.scored(P, 0.9, name='s2')}, {O.ranked('r2', 's2')} SELECT coalesce(a.obj_id, b.obj_id) AS obj_id, a.obj_id IS NOT NULL AS first, b.obj_id IS NOT NULL AS second FROM (SELECT * FROM ranked WHERE pos <= 10) a FULL JOIN (SELECT * FROM r2 WHERE pos <= 10) b ON a.obj_id = b.obj_id")
def _outer(spark, d):
    c, q = _plain(spark, d, "parts", P)
    a, b = topk.topk_scan(c, q).select("obj_id", F.lit(True).alias("first")), topk.topk_scan(c, SpatialQuery(q.x, q.y, q.keywords, 10, 0.9)).select("obj_id", F.lit(True).alias("second"))
    return a.join(b, "obj_id", "full_outer").select("obj_id", F.coalesce("first", F.lit(False)).alias("first"), F.coalesce("second", F.lit(False)).alias("second"))


_FACTS = "(SELECT p_brand, p_type, p_size, p_retailprice FROM part)"


@query("op_cube", f"SELECT p_brand, p_type, count(*) AS n, round(avg(p_size), 6) AS size, grouping(p_brand) * 2 + grouping(p_type) AS level FROM {_FACTS} GROUP BY CUBE (p_brand, p_type)")
def _cube(spark, d):
    return table(spark, d, "part").cube("p_brand", "p_type").agg(F.count("*").alias("n"), F.round(F.avg("p_size"), 6).alias("size"), F.grouping_id().alias("level"))


@query("op_rollup", f"SELECT place, keyword, count(*) AS n, grouping(place) * 2 + grouping(keyword) AS level FROM (SELECT x::BIGINT AS place, unnest(doc) AS keyword FROM ({corpus_sql('customers')})) GROUP BY ROLLUP (place, keyword)")
def _rollup(spark, d):
    return R.keyword_report(corpus("customers", spark, d), F.col("x").cast("long"))


@query("op_grouping_sets", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
def _sets(spark, d):
    return table(spark, d, "part").groupingSets([["p_brand"], ["p_type"], []], "p_brand", "p_type").agg(F.count("*").alias("n"))


@query("op_pivot", "SELECT p_brand, count(*) FILTER (WHERE p_type = 'PROMO') AS promo, count(*) FILTER (WHERE p_type = 'SMALL') AS small FROM part GROUP BY p_brand")
def _pivot(spark, d):
    p = table(spark, d, "part").groupBy("p_brand").pivot("p_type", ["PROMO", "SMALL"]).count()
    return p.select("p_brand", F.coalesce("PROMO", F.lit(0)).alias("promo"), F.coalesce("SMALL", F.lit(0)).alias("small"))


@query("op_unpivot", "SELECT p_partkey, 'p_size' AS name, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'p_retailprice', p_retailprice FROM part")
def _unpivot(spark, d):
    p = table(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("p_size"), "p_retailprice")
    return p.unpivot("p_partkey", ["p_size", "p_retailprice"], "name", "value")


@query("op_vocabulary", f"SELECT count(DISTINCT k) AS exact FROM (SELECT unnest(doc) AS k FROM ({ORDERS}))")
def _vocabulary(spark, d):
    return R.vocabulary(corpus("orders", spark, d)).select("exact")


@query("op_percentiles", "SELECT p_type, round(quantile_cont(p_retailprice, 0.5), 4) AS p50, round(quantile_cont(p_retailprice, 0.95), 4) AS p95 FROM part GROUP BY p_type")
def _percentiles(spark, d):
    return table(spark, d, "part").groupBy("p_type").agg(F.round(F.percentile("p_retailprice", 0.5), 4).alias("p50"), F.round(F.percentile("p_retailprice", 0.95), 4).alias("p95"))


@query("op_node_masks", f"SELECT g, bit_or(b) AS union_mask, bit_and(b) AS inter_mask FROM (SELECT obj_id // 100 AS g, CASE WHEN list_contains(doc, 'red') THEN 1 ELSE 0 END + CASE WHEN list_contains(doc, 'widget') THEN 2 ELSE 0 END + CASE WHEN list_contains(doc, 'PROMO') THEN 4 ELSE 0 END + CASE WHEN list_contains(doc, 'small') THEN 8 ELSE 0 END AS b FROM ({PARTS})) GROUP BY g")
def _masks(spark, d):
    return R.node_masks(corpus("parts", spark, d), candidates.bits(F.col("doc"), P), F.floor(F.col("obj_id") / 100).cast("long")).select("g", "union_mask", "inter_mask")


@query("op_distinct_filter", "SELECT lang, count(DISTINCT source) AS sources, count(DISTINCT source) FILTER (WHERE n_chars > 2000) AS long_sources FROM documents GROUP BY lang")
def _distinct(spark, d):
    return table(spark, d, "documents").groupBy("lang").agg(F.count_distinct("source").alias("sources"), F.count_distinct(F.when(F.col("n_chars") > 2000, F.col("source"))).alias("long_sources"))


@query("op_window_rank", "SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS rn, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def _window(spark, d):
    w, full = Window.partitionBy("p_brand").orderBy("p_size"), Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    return table(spark, d, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(full).alias("rn"), F.ntile(4).over(full).alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query(
    "op_window_frame",
    """SELECT p_partkey, lag(p_size) OVER w AS before, lead(p_size) OVER w AS after, first_value(p_partkey) OVER w AS first, nth_value(p_partkey, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second,
 sum(p_size) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS running, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS band FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey)""",
)
def _frame(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    whole, running = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing), w.rowsBetween(Window.unboundedPreceding, 0)
    band = Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-2, 2)
    return table(spark, d, "part").select("p_partkey", F.lag("p_size").over(w).alias("before"), F.lead("p_size").over(w).alias("after"), F.first("p_partkey").over(w).alias("first"), F.nth_value("p_partkey", 2).over(whole).alias("second"), F.sum("p_size").over(running).alias("running"), F.count("*").over(band).alias("band"))


@query("op_top_per_group", "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS n FROM part) WHERE n <= 3")
def _top(spark, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, d, "part").withColumn("n", F.row_number().over(w)).where("n <= 3").select("p_brand", "p_partkey")


@query("op_best_per_group", "SELECT p_brand, min_by(p_partkey, struct_pack(a := p_size, b := p_partkey)) AS best FROM part GROUP BY p_brand")
def _best(spark, d):
    return table(spark, d, "part").groupBy("p_brand").agg(F.min_by("p_partkey", F.struct("p_size", "p_partkey")).alias("best"))


@query("op_setops", "SELECT 'union' AS op, count(*) AS n FROM (SELECT p_size FROM part UNION SELECT p_partkey FROM part) UNION ALL SELECT 'intersect', count(*) FROM (SELECT p_size FROM part INTERSECT SELECT p_partkey FROM part) UNION ALL SELECT 'except_all', count(*) FROM (SELECT p_size FROM part EXCEPT ALL SELECT p_partkey FROM part) UNION ALL SELECT 'distinct', count(*) FROM (SELECT DISTINCT p_brand, p_type FROM part)")
def _setops(spark, d):
    p = table(spark, d, "part")
    a, b = p.select(F.col("p_size").cast("long").alias("v")), p.select(F.col("p_partkey").alias("v"))
    parts = [("union", a.union(b).distinct()), ("intersect", a.intersect(b)), ("except_all", a.exceptAll(b)), ("distinct", p.dropDuplicates(["p_brand", "p_type"]))]
    out = None
    for name, df in parts:
        row = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = row if out is None else out.unionByName(row)
    return out


@query("op_sample_hash", f"SELECT obj_id FROM ({corpus_sql('lineitems')}) WHERE obj_id * 2654435761 % 1000 < 333")
def _sample(spark, d):
    from .plans.workloads import subset

    return subset(corpus("lineitems", spark, d), 333, -1).select("obj_id")


@query("op_offset", "SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 5 OFFSET 50")
def _offset(spark, d):
    return table(spark, d, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(50).limit(5).select("p_partkey")


@query("op_map_fn", f"SELECT g, string_agg(k || ':' || n, ',' ORDER BY k) AS counts FROM (SELECT obj_id // 500 AS g, k, count(*) AS n FROM (SELECT obj_id, unnest(doc) AS k FROM ({PARTS})) GROUP BY ALL) GROUP BY g")
def _maps(spark, d):
    kw = corpus("parts", spark, d).select(F.floor(F.col("obj_id") / 500).cast("long").alias("g"), F.explode("doc").alias("k")).groupBy("g", "k").count()
    m = kw.groupBy("g").agg(F.map_from_entries(F.collect_list(F.struct("k", "count"))).alias("m"))
    flat = F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit(":"), F.element_at("m", k).cast("string"))), ",")
    return m.select("g", flat.alias("counts"))


@query("op_array_fn", f"SELECT obj_id, len(list_intersect(doc, {O.lit(P)})) AS common, array_to_string(list_sort(list_filter(doc, lambda w: NOT list_contains({O.lit(P)}, w))), ',') AS missing, array_to_string(list_transform(doc, lambda w: upper(w)), ',') AS loud FROM ({PARTS})")
def _arrays(spark, d):
    asked = F.array(*[F.lit(w) for w in P])
    return corpus("parts", spark, d).select("obj_id", F.size(F.array_intersect("doc", asked)).cast("long").alias("common"), F.array_join(F.array_sort(F.array_except("doc", asked)), ",").alias("missing"), F.array_join(F.transform("doc", lambda w: F.upper(w)), ",").alias("loud"))


@query("op_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def _json(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("op_string", "SELECT page_id, lower(regexp_extract(url, 'https?://([^/]+)', 1)) AS host, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS bare FROM pages")
def _strings(spark, d):
    return table(spark, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "https?://([^/]+)", 1)).alias("host"), F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("bare"))


@query("op_date", "SELECT year(o_orderdate) AS y, count(*) AS n, min(date_diff('day', DATE '1970-01-01', o_orderdate::DATE)) AS first_day FROM orders GROUP BY 1")
def _dates(spark, d):
    o = table(spark, d, "orders")
    return o.groupBy(F.year("o_orderdate").cast("long").alias("y")).agg(F.count("*").alias("n"), F.min(F.datediff(F.col("o_orderdate").cast("date"), F.lit("1970-01-01").cast("date"))).cast("long").alias("first_day"))


# ---------------------------------------------------------------- SQL surface


@query("sql_topk", f"WITH {O.space('parts')}, {O.scored(P, 0.5)}, {O.ranked()} SELECT obj_id, round(st, 6) AS st FROM ranked WHERE pos <= 10")
def _sql_topk(spark, d):
    surface.views(spark, d, ("parts",))
    s = space_of(spark.table("objects_parts"))
    return surface.topk_sql(spark, "objects_parts", *s.centre, list(P), 10, 0.5, s.scale).select("obj_id", F.round("st", 6).alias("st"))


@query("sql_candidates", f"SELECT obj_id, mask, bit_count(xor(mask, 3::BIGINT))::INTEGER AS delta_doc FROM (SELECT obj_id, unnest(range(0, 1::BIGINT << (2 + len(list_filter(doc, lambda w: w NOT IN ('red', 'widget'))))::BIGINT)) AS mask FROM ({PARTS})) WHERE bit_count(xor(mask, 3::BIGINT)) = 1")
def _sql_candidates(spark, d):
    surface.register(spark)
    corpus("parts", spark, d).createOrReplaceTempView("objects_parts")
    return spark.sql("SELECT o.obj_id, c.mask, c.delta_doc FROM objects_parts o, LATERAL candidates(array('red', 'widget'), o.doc, 1) c")


@query("sql_why_not", f"WITH {O.question('parts', P, (51,))}, {O.ranks(P)} SELECT row_number() OVER (ORDER BY penalty, dd, parti DESC, mask)::INTEGER AS place, rank, round(penalty, 6) AS penalty FROM cost")
def _sql_why_not(spark, d):
    c = _bench(spark, d, "parts").question(P)
    spark.udtf.register("why_not", surface.why_not_udtf(c))
    return spark.sql("SELECT place, rank, round(penalty, 6) AS penalty FROM why_not(10, 0.5D)")


@query("udf_scores", f"WITH {O.space('parts')}, {O.scored(P, 0.5)} SELECT obj_id, round(st, 6) AS st FROM scored")
def _udfs(spark, d):
    c, q = _plain(spark, d, "parts", P)
    s = topk.scored(c, q)
    inter = F.size(F.array_intersect("doc", F.array(*[F.lit(w) for w in P])))
    return s.select("obj_id", F.round(surface.st_udf(F.col("sdist"), surface.tsim_udf(inter, F.col("doc_len"), F.lit(len(P))), F.lit(0.5)), 6).alias("st"))


@query("topk_per_question", f"WITH o AS (SELECT * FROM ({PARTS})), q AS (SELECT * FROM (VALUES (1, 10.0, 900.0), (2, 40.0, 1500.0)) t(qid, qx, qy)), s AS (SELECT qid, obj_id, 0.5 * (1.0 - sqrt((x - qx) ** 2 + (y - qy) ** 2) / sqrt(2.0)) + 0.5 * len(list_intersect(doc, {O.lit(P)}))::DOUBLE / (doc_len + 4 - len(list_intersect(doc, {O.lit(P)}))) AS st FROM o, q) SELECT qid::BIGINT AS qid, obj_id, round(st, 6) AS st FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY st DESC, obj_id) AS n FROM s) WHERE n <= 5")
def _per_question(spark, d):
    q = spark.createDataFrame([(1, 10.0, 900.0, list(P), 0.5), (2, 40.0, 1500.0, list(P), 0.5)], "qid long, x double, y double, keywords array<string>, alpha double")
    return surface.per_question(corpus("parts", spark, d), q, 5).withColumn("st", F.round("st", 6))


# ---------------------------------------------------------------- streams (final state of a run over all files)

_POSTINGS = "(SELECT ts, user_id, event_id, unnest([event_type, 'u:' || (user_id % 10)::VARCHAR]) AS keyword FROM events)"


@query("stream_kw_tumbling", f"SELECT epoch_us(date_trunc('day', ts)) AS start, keyword, count(*) AS n FROM {_POSTINGS} GROUP BY ALL")
def _tumbling(spark, d):
    return streams.final_state(streams.keyword_counts(streams.events(spark, d))).select(F.unix_micros("start").alias("start"), "keyword", "n")


@query("stream_kw_sliding", f"SELECT epoch_us(date_trunc('hour', ts) - to_hours(h)) AS start, keyword, count(*) AS n FROM {_POSTINGS}, (SELECT unnest([0, 1]) AS h) GROUP BY ALL")
def _sliding(spark, d):
    return streams.final_state(streams.keyword_counts(streams.events(spark, d), "2 hours", "1 hour")).select(F.unix_micros("start").alias("start"), "keyword", "n")


@query(
    "stream_kw_session",
    """WITH e AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e)
SELECT epoch_us(min(ts)) AS start, user_id, count(*) AS n, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS keywords FROM s GROUP BY user_id, g""",
)
def _session(spark, d):
    return streams.final_state(streams.sessions(streams.events(spark, d))).select(F.unix_micros("start").alias("start"), "user_id", "n", "keywords")


@query("stream_dedup", "SELECT DISTINCT event_id FROM events")
def _dedup(spark, d):
    return streams.final_state(streams.deduplicated(streams.events(spark, d)).select("event_id"), "append")


@query("stream_kw_late", "SELECT count(*) FILTER (WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR)::BIGINT AS emitted, 0::BIGINT AS dropped FROM events")
def _late(spark, d):
    counts, dropped = streams.late_rows(streams.events(spark, d))
    return counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("emitted")).withColumn("dropped", F.lit(dropped).cast("long"))


@query(
    "stream_rank_state",
    f"""WITH o AS (SELECT * FROM ({corpus_sql('events')})), b AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, (min(x) + max(x)) / 2.0 AS qx, (min(y) + max(y)) / 2.0 AS qy FROM o),
s AS (SELECT 0.5 * (1.0 - sqrt(((x - qx) / (x1 - x0)) * ((x - qx) / (x1 - x0)) + ((y - qy) / (y1 - y0)) * ((y - qy) / (y1 - y0))) / 1.4142135623730951::DOUBLE) + 0.5 * (len(list_intersect(doc, ['purchase', 'u:1']))::DOUBLE / (doc_len + 2 - len(list_intersect(doc, ['purchase', 'u:1'])))) AS st FROM o, b)
SELECT 1::BIGINT AS qid, count(*) AS seen, count(*) FILTER (WHERE st > 0.6) AS dominators, count(*) FILTER (WHERE st > 0.6) + 1 AS rank, count(*) FILTER (WHERE st > 0.6) + 1 > 10 AS alarm FROM s""",
)
def _standing(spark, d):
    s = space_of(corpus("events", spark, d))
    q = SpatialQuery(*s.centre, ("purchase", "u:1"), 10, 0.5)
    state = streams.final_state(streams.standing_questions(streams.events(spark, d), [(1, q, 0.6)], s), "update")
    return state.groupBy("qid").agg(F.max_by(F.struct("seen", "dominators", "rank", "alarm"), "seen").alias("r")).select("qid", "r.*")
