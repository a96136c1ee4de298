"""The given tables, and the corpora of spatial keyword objects built from them (with the same in SQL)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

TOKEN = "[a-zà-ÿ]+"
WEB_TOKEN = "[a-zà-ÿ0-9]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the schema is that of the Parquet footer, so only the columns used are read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _objects(df: DataFrame, obj_id: Column, x: Column, y: Column, doc: Column) -> DataFrame:
    doc = F.array_sort(F.array_distinct(F.filter(doc, lambda w: w.isNotNull() & (w != ""))))
    out = df.select(obj_id.cast("long").alias("obj_id"), x.cast("double").alias("x"), y.cast("double").alias("y"), doc.alias("doc"))
    return out.withColumn("doc_len", F.size("doc"))


def _day(c: str) -> Column:
    return F.datediff(F.col(c).cast("date"), F.lit("1970-01-01").cast("date"))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C1: parts by size and price; name words, brand, type."""
    p = table(spark, sf_dir, "part")
    return _objects(p, F.col("p_partkey"), F.col("p_size"), F.col("p_retailprice"), F.concat(F.split("p_name", " "), F.array("p_brand", "p_type")))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C2: orders that have a line, by day and total price; name words of their parts, segment, priority.

    Words are collected as a set per order, after the lines carry them, so partial sets are merged before
    and after the one shuffle by order.
    """
    p = table(spark, sf_dir, "part").select("p_partkey", F.split("p_name", " ").alias("w"))
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey"))
    words = lines.select("l_orderkey", F.explode("w").alias("w")).groupBy("l_orderkey").agg(F.collect_set("w").alias("w"))
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate", "o_orderpriority")
    j = o.join(words, o.o_orderkey == words.l_orderkey).join(c, F.col("o_custkey") == F.col("c_custkey"))
    return _objects(j, F.col("o_orderkey"), _day("o_orderdate"), F.col("o_totalprice"), F.concat("w", F.array("c_mktsegment", "o_orderpriority")))


def lineitems(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C3: order lines by price and ship day; name words, brand, type, flag and status of the line."""
    p = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate", "l_returnflag", "l_linestatus")
    nth = F.row_number().over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"))
    j = line.withColumn("nth", nth).join(p, F.col("l_partkey") == F.col("p_partkey"))
    extra = F.array("p_brand", "p_type", F.concat(F.lit("flag:"), "l_returnflag"), F.concat(F.lit("status:"), "l_linestatus"))
    return _objects(j, F.col("l_orderkey") * 1000 + F.col("nth"), F.col("l_extendedprice"), _day("l_shipdate"), F.concat(F.split("p_name", " "), extra))


def _hashed(c: str, factor: int) -> Column:
    return (F.col(c) * factor % 65536) / F.lit(65536.0)


def rare_tokens(docs: DataFrame, id_col: str, text: Column, pattern: str, top: int, min_df: int) -> DataFrame:
    """(id, doc): the ``top`` tokens of lowest document frequency (at least min_df), ties by word."""
    tokens = docs.select(F.col(id_col).alias("id"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(f"({pattern})"), 1))).alias("w")).where(F.length("w") >= 3)
    n = tokens.groupBy("w").count().where(F.col("count") >= min_df)
    kept = tokens.join(n, "w").groupBy("id").agg(F.collect_list(F.struct("count", "w")).alias("l"))
    return kept.select("id", F.transform(F.slice(F.array_sort("l"), 1, top), lambda s: s["w"]).alias("doc"))


def documents(spark: SparkSession, sf_dir: str, top: int = 8, min_df: int = 5) -> DataFrame:
    """C4: documents at hashed points; their rarest tokens."""
    d = rare_tokens(table(spark, sf_dir, "documents"), "doc_id", F.col("text"), TOKEN, top, min_df)
    return _objects(d, F.col("id"), _hashed("id", 40503), _hashed("id", 30011), F.col("doc"))


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C5: two components of a document's vector as its point; keywords as in C4."""
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.element_at("embedding", 1).alias("ex"), F.element_at("embedding", 2).alias("ey"))
    d = documents(spark, sf_dir)
    return d.join(e, d.obj_id == e.vec_id).select("obj_id", F.col("ex").cast("double").alias("x"), F.col("ey").cast("double").alias("y"), "doc", "doc_len")


def _places(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    return table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey").join(r, F.col("n_regionkey") == F.col("r_regionkey"))


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C6a: suppliers by nation and balance; nation, region, and the types of parts they supplied."""
    p = table(spark, sf_dir, "part").select("p_partkey", "p_type")
    kinds = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_suppkey").agg(F.collect_set("p_type").alias("t"))
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey", "s_acctbal")
    j = s.join(_places(spark, sf_dir), F.col("s_nationkey") == F.col("n_nationkey")).join(kinds, F.col("s_suppkey") == F.col("l_suppkey"), "left")
    return _objects(j, F.col("s_suppkey"), F.col("s_nationkey"), F.col("s_acctbal"), F.concat(F.array("n_name", "r_name"), F.coalesce("t", F.array().cast("array<string>"))))


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C6b: customers by nation and balance; nation, region, segment."""
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal", "c_mktsegment")
    j = c.join(_places(spark, sf_dir), F.col("c_nationkey") == F.col("n_nationkey"))
    return _objects(j, F.col("c_custkey"), F.col("c_nationkey"), F.col("c_acctbal"), F.array("n_name", "r_name", "c_mktsegment"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C7: web pages at hashed points; tokens of title, host and path."""
    p = table(spark, sf_dir, "pages")
    text = F.lower(F.concat_ws(" ", F.regexp_extract("html", "<title>([^<]*)</title>", 1), "url"))
    doc = F.regexp_extract_all(text, F.lit(f"({WEB_TOKEN})"), 1)
    return _objects(p, F.col("page_id"), _hashed("page_id", 40503), _hashed("page_id", 30011), doc)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C8: events by second of day and value."""
    return event_objects(table(spark, sf_dir, "events"))


def event_objects(e: DataFrame) -> DataFrame:
    k = F.from_json("props", "k int")["k"]
    doc = F.array("event_type", F.concat(F.lit("u:"), (F.col("user_id") % 10).cast("string")), F.concat(F.lit("k:"), F.floor(k / 10).cast("string")))
    second = F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")
    return _objects(e, F.col("event_id"), second, F.col("value"), doc)


CORPORA: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "parts": parts, "orders": orders, "lineitems": lineitems, "documents": documents, "embeddings": embeddings, "suppliers": suppliers, "customers": customers, "pages": pages, "events": events,
}


def corpus(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return CORPORA[name](spark, sf_dir)


# ---------------------------------------------------------------- the same corpora for a SQL engine


def _doc(expr: str) -> str:
    return f"list_sort(list_distinct(list_filter({expr}, lambda w: w IS NOT NULL AND w <> '')))"


_PLACES = "nation JOIN region ON n_regionkey = r_regionkey"
_RARE = f"""(WITH t AS (SELECT doc_id AS id, unnest(list_distinct(regexp_extract_all(lower(text), '{TOKEN}'))) AS w FROM documents),
 t3 AS (SELECT * FROM t WHERE length(w) >= 3), n AS (SELECT w, count(*) AS c FROM t3 GROUP BY w HAVING count(*) >= 5)
 SELECT id, list(w ORDER BY c, w)[1:8] AS d FROM t3 JOIN n USING (w) GROUP BY id)"""

CORPUS_SQL = {
    "parts": f"SELECT p_partkey AS obj_id, p_size::DOUBLE AS x, p_retailprice::DOUBLE AS y, {_doc('list_concat(string_split(p_name, chr(32)), [p_brand, p_type])')} AS doc FROM part",
    "orders": f"""SELECT o_orderkey AS obj_id, date_diff('day', DATE '1970-01-01', o_orderdate::DATE)::DOUBLE AS x, o_totalprice::DOUBLE AS y, {_doc('list_concat(w, [c_mktsegment, o_orderpriority])')} AS doc
 FROM orders JOIN (SELECT l_orderkey, list(DISTINCT u) AS w FROM (SELECT l_orderkey, unnest(string_split(p_name, ' ')) AS u FROM lineitem JOIN part ON l_partkey = p_partkey) GROUP BY l_orderkey) ON l_orderkey = o_orderkey
 JOIN customer ON c_custkey = o_custkey""",
    "lineitems": f"""SELECT l_orderkey * 1000 + nth AS obj_id, l_extendedprice::DOUBLE AS x, date_diff('day', DATE '1970-01-01', l_shipdate::DATE)::DOUBLE AS y,
 {_doc("list_concat(string_split(p_name, ' '), [p_brand, p_type, 'flag:' || l_returnflag, 'status:' || l_linestatus])")} AS doc
 FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS nth FROM lineitem) JOIN part ON l_partkey = p_partkey""",
    "documents": f"SELECT id AS obj_id, (id * 40503 % 65536) / 65536.0::DOUBLE AS x, (id * 30011 % 65536) / 65536.0::DOUBLE AS y, {_doc('d')} AS doc FROM {_RARE}",
    "embeddings": f"SELECT id AS obj_id, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y, {_doc('d')} AS doc FROM {_RARE} JOIN embeddings ON vec_id = id",
    "suppliers": f"""SELECT s_suppkey AS obj_id, s_nationkey::DOUBLE AS x, s_acctbal::DOUBLE AS y, {_doc('list_concat([n_name, r_name], coalesce(t, []))')} AS doc FROM supplier JOIN {_PLACES} ON n_nationkey = s_nationkey
 LEFT JOIN (SELECT l_suppkey, list(DISTINCT p_type) AS t FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_suppkey) ON l_suppkey = s_suppkey""",
    "customers": f"SELECT c_custkey AS obj_id, c_nationkey::DOUBLE AS x, c_acctbal::DOUBLE AS y, {_doc('[n_name, r_name, c_mktsegment]')} AS doc FROM customer JOIN {_PLACES} ON n_nationkey = c_nationkey",
    "pages": f"""SELECT page_id AS obj_id, (page_id * 40503 % 65536) / 65536.0::DOUBLE AS x, (page_id * 30011 % 65536) / 65536.0::DOUBLE AS y,
 {_doc(f"regexp_extract_all(lower(concat_ws(' ', regexp_extract(html, '<title>([^<]*)</title>', 1), url)), '{WEB_TOKEN}')")} AS doc FROM pages""",
    "events": f"""SELECT event_id AS obj_id, (hour(ts) * 3600 + minute(ts) * 60 + second(ts))::DOUBLE AS x, value::DOUBLE AS y,
 {_doc("[event_type, 'u:' || (user_id % 10)::VARCHAR, 'k:' || floor(CAST(json_extract(props, '$.k') AS INTEGER) / 10)::BIGINT::VARCHAR]")} AS doc FROM events""",
}


def corpus_sql(name: str) -> str:
    """CTE body with obj_id, x, y, doc, doc_len."""
    return f"SELECT *, len(doc)::INTEGER AS doc_len FROM ({CORPUS_SQL[name]})"
