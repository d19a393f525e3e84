"""Profiles from the given tables: pages (semi-structured), noisy mirrors of relational tables, and graphs.

A profile is a row with pid, eid (the entity, where known), type and one column per item. Text that meets an edit
distance is folded to printable ASCII first, so that characters and bytes are the same thing in every engine.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def folded(text: Column) -> Column:
    return F.regexp_replace(text, "[^ -~]", "?")


def page_profiles(spark: SparkSession, sf_dir: str, canonical: bool = True) -> DataFrame:
    """pid, eid, type, title, length, paragraphs, lang, host, domain of each page.

    The entity is the document that the url names; `canonical` takes the least document with the same text instead.
    """
    pages, docs = table(spark, sf_dir, "pages"), table(spark, sf_dir, "documents")
    begin, end = F.instr("html", "<article>"), F.instr("html", "</article>")
    rows = pages.select(
        F.col("page_id").alias("pid"),
        F.regexp_extract("url", r"/[a-z]+/([0-9]+)", 1).cast("long").alias("number"),
        F.lit("page").alias("type"),
        folded(F.regexp_extract("html", "(?s)<title>(.*?)</title>", 1)).alias("title"),
        F.when((begin > 0) & (end > 0), end - begin - 9).cast("int").alias("length"),
        F.regexp_count("html", F.lit("<p>")).alias("paragraphs"),
        F.regexp_extract("url", r"://[^/]*/([a-z]+)/", 1).alias("lang"),
        F.regexp_extract("url", r"://([^/]*)", 1).alias("host"),
    ).withColumn("domain", F.regexp_replace("host", r"^(www|m|blog)\.", ""))
    if not canonical:
        return rows.withColumnRenamed("number", "eid")
    same = docs.groupBy("text").agg(F.min("doc_id").alias("least")).join(docs, "text").select("doc_id", "least")
    return rows.join(same, rows["number"] == same["doc_id"], "left").select("pid", F.coalesce("least", "number").alias("eid"), *rows.columns[2:])


PAGES_SQL = r"""
pg AS (
  SELECT page_id AS pid, CAST(regexp_extract(url, '/[a-z]+/([0-9]+)', 1) AS BIGINT) AS number,
    regexp_replace(regexp_extract(html, '(?s)<title>(.*?)</title>', 1), '[^ -~]', '?', 'g') AS title,
    CASE WHEN instr(html, '<article>') > 0 AND instr(html, '</article>') > 0 THEN instr(html, '</article>') - instr(html, '<article>') - 9 END AS length,
    len(regexp_extract_all(html, '<p>')) AS paragraphs,
    regexp_extract(url, '://[^/]*/([a-z]+)/', 1) AS lang,
    regexp_extract(url, '://([^/]*)', 1) AS host,
    regexp_replace(regexp_extract(url, '://([^/]*)', 1), '^(www|m|blog)\.', '') AS domain
  FROM pages),
same AS (SELECT d.doc_id, t.least FROM documents d JOIN (SELECT text, min(doc_id) AS least FROM documents GROUP BY text) t USING (text)),
p AS (
  SELECT pg.pid, coalesce(same.least, pg.number) AS eid, title, length, paragraphs, lang, host, domain
  FROM pg LEFT JOIN same ON pg.number = same.doc_id)
"""


def customer_profiles(spark: SparkSession, sf_dir: str, extra_null: int = 0) -> DataFrame:
    """Customers and a noisy copy of every third: pid, eid, type, source, name, balance, nation, segment.

    extra_null raises the copies' share of missing balances and names by so many twentieths.
    """
    c = table(spark, sf_dir, "customer")
    k = F.col("c_custkey")
    own = c.select(k.alias("pid"), k.alias("eid"), F.lit("customer").alias("type"), F.lit("A").alias("source"), F.col("c_name").alias("name"), F.col("c_acctbal").alias("balance"), F.col("c_nationkey").cast("long").alias("nation"), F.col("c_mktsegment").alias("segment"))
    name = F.when(k % 5 == 0, F.expr("substring(c_name, 1, length(c_name) - 1)")).when(k % 5 == 1, F.replace("c_name", F.lit("Customer#"), F.lit("Cust.#"))).when(k % 5 == 2, F.replace("c_name", F.lit("#"), F.lit(""))).otherwise(F.col("c_name"))
    lost = k % 20 < extra_null
    noisy = c.where(k % 3 == 0).select(
        (k + 1000000).alias("pid"), k.alias("eid"), F.lit("customer").alias("type"), F.lit("B").alias("source"),
        F.when(~lost, name).alias("name"),
        F.when((k % 11 != 0) & ~lost, F.round(F.col("c_acctbal") + 0.25 * (k % 4), 2)).alias("balance"),
        F.when(k % 7 != 0, F.col("c_nationkey").cast("long")).alias("nation"),
        F.when(k % 4 != 0, F.col("c_mktsegment")).alias("segment"),
    )
    return own.unionByName(noisy)


CUSTOMERS_SQL = """
p AS (
  SELECT c_custkey AS pid, c_custkey AS eid, 'A' AS source, c_name AS name, c_acctbal AS balance, CAST(c_nationkey AS BIGINT) AS nation, c_mktsegment AS segment FROM customer
  UNION ALL
  SELECT c_custkey + 1000000, c_custkey, 'B',
    CASE c_custkey % 5 WHEN 0 THEN substr(c_name, 1, length(c_name) - 1) WHEN 1 THEN replace(c_name, 'Customer#', 'Cust.#') WHEN 2 THEN replace(c_name, '#', '') ELSE c_name END,
    CASE WHEN c_custkey % 11 <> 0 THEN round(c_acctbal + 0.25 * (c_custkey % 4), 2) END,
    CASE WHEN c_custkey % 7 <> 0 THEN CAST(c_nationkey AS BIGINT) END,
    CASE WHEN c_custkey % 4 <> 0 THEN c_mktsegment END
  FROM customer WHERE c_custkey % 3 = 0)
"""


def supplier_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = table(spark, sf_dir, "supplier")
    k = F.col("s_suppkey")
    own = s.select(k.alias("pid"), k.alias("eid"), F.lit("supplier").alias("type"), F.col("s_name").alias("name"), F.col("s_acctbal").alias("balance"), F.col("s_nationkey").cast("long").alias("nation"))
    name = F.when(k % 6 == 0, F.replace("s_name", F.lit("Supplier"), F.lit("Supp"))).when(k % 6 == 2, F.expr("substring(s_name, 1, length(s_name) - 1)")).otherwise(F.col("s_name"))
    return own.unionByName(s.where(k % 2 == 0).select((k + 1000000).alias("pid"), k.alias("eid"), F.lit("supplier").alias("type"), name.alias("name"), F.round(F.col("s_acctbal") + 0.25 * (k % 4), 2).alias("balance"), F.col("s_nationkey").cast("long").alias("nation")))


SUPPLIERS_SQL = """
p AS (
  SELECT s_suppkey AS pid, s_suppkey AS eid, s_name AS name, s_acctbal AS balance, CAST(s_nationkey AS BIGINT) AS nation FROM supplier
  UNION ALL
  SELECT s_suppkey + 1000000, s_suppkey, CASE s_suppkey % 6 WHEN 0 THEN replace(s_name, 'Supplier', 'Supp') WHEN 2 THEN substr(s_name, 1, length(s_name) - 1) ELSE s_name END,
    round(s_acctbal + 0.25 * (s_suppkey % 4), 2), CAST(s_nationkey AS BIGINT)
  FROM supplier WHERE s_suppkey % 2 = 0)
"""


def part_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "part")
    k = F.col("p_partkey")
    own = t.select(k.alias("pid"), k.alias("eid"), F.lit("part").alias("type"), F.col("p_name").alias("name"), F.col("p_brand").alias("brand"), F.col("p_type").alias("kind"), F.col("p_size").alias("size"), F.col("p_retailprice").alias("price"))
    name = F.when(k % 3 == 0, F.expr("substring(p_name, 1, length(p_name) - 1)")).when(k % 3 == 1, F.replace("p_name", F.lit(" "), F.lit("-"))).otherwise(F.col("p_name"))
    noisy = t.where(k % 4 == 0).select(
        (k + 1000000).alias("pid"), k.alias("eid"), F.lit("part").alias("type"), name.alias("name"),
        F.when(k % 5 == 0, F.replace("p_brand", F.lit("Brand"), F.lit("Br"))).otherwise(F.col("p_brand")).alias("brand"),
        F.when(k % 7 != 0, F.col("p_type")).alias("kind"), (F.col("p_size") + k % 2).cast("int").alias("size"),
        F.when(k % 11 != 0, F.round(F.col("p_retailprice") + 0.05 * (k % 3), 2)).alias("price"),
    )
    return own.unionByName(noisy)


PARTS_SQL = """
p AS (
  SELECT p_partkey AS pid, p_partkey AS eid, p_name AS name, p_brand AS brand, p_type AS kind, p_size AS size, p_retailprice AS price FROM part
  UNION ALL
  SELECT p_partkey + 1000000, p_partkey, CASE p_partkey % 3 WHEN 0 THEN substr(p_name, 1, length(p_name) - 1) WHEN 1 THEN replace(p_name, ' ', '-') ELSE p_name END,
    CASE WHEN p_partkey % 5 = 0 THEN replace(p_brand, 'Brand', 'Br') ELSE p_brand END, CASE WHEN p_partkey % 7 <> 0 THEN p_type END,
    CAST(p_size + p_partkey % 2 AS INTEGER), CASE WHEN p_partkey % 11 <> 0 THEN round(p_retailprice + 0.05 * (p_partkey % 3), 2) END
  FROM part WHERE p_partkey % 4 = 0)
"""


@dataclass(frozen=True)
class ProfileGraph:
    """nodes (pid, type), attrs (pid, rho, val) with one value per name, edges (src, dst, rela)."""

    nodes: DataFrame
    attrs: DataFrame
    edges: DataFrame


def customer_graph(spark: SparkSession, sf_dir: str) -> ProfileGraph:
    """Customers that live in nations that are part of regions. Node numbers: nations from -1 down, regions from -1001."""
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    nation, region = lambda x: -1 - F.col(x).cast("long"), lambda x: -1001 - F.col(x).cast("long")
    nodes = (
        c.select(F.col("c_custkey").alias("pid"), F.lit("customer").alias("type"))
        .unionAll(n.select(nation("n_nationkey"), F.lit("nation")))
        .unionAll(r.select(region("r_regionkey"), F.lit("region")))
    )
    attrs = (
        c.select(F.col("c_custkey").alias("pid"), F.stack(F.lit(3), F.lit("name"), F.col("c_name"), F.lit("segment"), F.col("c_mktsegment"), F.lit("balance"), F.col("c_acctbal").cast("decimal(14,2)").cast("string")).alias("rho", "val"))
        .unionAll(n.select(nation("n_nationkey"), F.lit("name"), "n_name"))
        .unionAll(r.select(region("r_regionkey"), F.lit("name"), "r_name"))
    )
    edges = c.select(F.col("c_custkey").alias("src"), nation("c_nationkey").alias("dst"), F.lit("lives_in").alias("rela")).unionAll(
        n.select(nation("n_nationkey"), region("n_regionkey"), F.lit("part_of"))
    )
    return ProfileGraph(nodes, attrs, edges)


def event_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id and the typed field of the JSON properties of each event."""
    return table(spark, sf_dir, "events").select("event_id", "user_id", F.from_json("props", "k long")["k"].alias("k"))


def from_map(rows: DataFrame, pid: str, attributes: str) -> DataFrame:
    """(pid, rho, val): the attributes of profiles that come as a map; null values are missing attributes."""
    return rows.select(F.col(pid).cast("long").alias("pid"), F.explode(attributes).alias("rho", "val")).where("val IS NOT NULL")


def order_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders and a noisy copy of every third: pid, eid, type, customer, price, day, priority."""
    o = table(spark, sf_dir, "orders")
    k = F.col("o_orderkey")
    day = F.col("o_orderdate").cast("date")
    own = o.select(k.alias("pid"), k.alias("eid"), F.lit("order").alias("type"), F.col("o_custkey").alias("customer"), F.col("o_totalprice").alias("price"), day.alias("day"), F.col("o_orderpriority").alias("priority"))
    noisy = o.where(k % 3 == 0).select(
        (k + 1_000_000_000).alias("pid"), k.alias("eid"), F.lit("order").alias("type"),
        F.when(k % 7 != 0, F.col("o_custkey")).alias("customer"), F.round(F.col("o_totalprice") + 0.25 * (k % 4), 2).alias("price"),
        F.date_add(day, (k % 2).cast("int")).alias("day"), F.when(k % 5 != 0, F.regexp_replace("o_orderpriority", "^[0-9]-", "")).alias("priority"),
    )
    return own.unionByName(noisy)


ORDERS_SQL = """
p AS (
  SELECT o_orderkey AS pid, o_orderkey AS eid, o_custkey AS customer, o_totalprice AS price, o_orderdate::DATE AS day, o_orderpriority AS priority FROM orders
  UNION ALL
  SELECT o_orderkey + 1000000000, o_orderkey, CASE WHEN o_orderkey % 7 <> 0 THEN o_custkey END, round(o_totalprice + 0.25 * (o_orderkey % 4), 2),
    o_orderdate::DATE + CAST(o_orderkey % 2 AS INTEGER), CASE WHEN o_orderkey % 5 <> 0 THEN regexp_replace(o_orderpriority, '^[0-9]-', '') END
  FROM orders WHERE o_orderkey % 3 = 0)
"""


def document_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as profiles: pid, eid (the least document with the same text), type, lang, source, size, first_line, quality.

    quality comes from the labels, which cover a part of the documents.
    """
    d = table(spark, sf_dir, "documents")
    same = d.groupBy("text").agg(F.min("doc_id").alias("eid"))
    labels = table(spark, sf_dir, "labels").select("doc_id", "quality")
    rows = d.join(same, "text").join(labels, "doc_id", "left")
    line = folded(F.substring(F.regexp_extract("text", r"^([^\n]*)", 1), 1, 60))
    return rows.select(F.col("doc_id").alias("pid"), "eid", F.lit("document").alias("type"), "lang", "source", F.col("n_chars").alias("size"), line.alias("first_line"), "quality")


DOCUMENTS_SQL = r"""
p AS (
  SELECT d.doc_id AS pid, s.eid, d.lang, d.source, d.n_chars AS size, regexp_replace(substr(regexp_extract(d.text, '^([^\n]*)', 1), 1, 60), '[^ -~]', '?', 'g') AS first_line, l.quality
  FROM documents d JOIN (SELECT text, min(doc_id) AS eid FROM documents GROUP BY text) s ON s.text = d.text LEFT JOIN labels l ON l.doc_id = d.doc_id)
"""
