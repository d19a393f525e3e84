"""Set and vector joins, functions for SQL, Python table functions, semi-structured values and sinks, as queries with SQL."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as ty

from linkrules.functions import distances as D
from linkrules.plans.scratch import Scratch
from linkrules.sources import tables as T


def set_join(sets: DataFrame, least: float) -> DataFrame:
    """(u, v, sim): pairs of sets (pid, w: distinct tokens) whose overlap is at least `least` of their union.

    Two such sets share one of the first n - ceil(least * n) + 1 tokens of each in the order of rarity, so only these
    are join keys; sizes and the exact overlap decide. Empty sets join with nothing.
    """
    each = sets.select("pid", F.explode("w").alias("x"))
    often = each.groupBy("x").agg(F.count("*").alias("n"))
    ranked = each.join(often, "x").groupBy("pid").agg(F.sort_array(F.collect_list(F.struct("n", "x"))).alias("s"))
    n = F.size("s")
    first = ranked.select("pid", F.transform("s", lambda t: t["x"]).alias("w"), F.explode(F.slice("s", F.lit(1), (n - F.ceil(n * least - D.EPS) + 1).cast("int"))).alias("k"))
    first = first.select("pid", "w", F.col("k.x").alias("x"))
    a, b = first.select(F.col("pid").alias("u"), F.col("w").alias("p"), "x"), first.select(F.col("pid").alias("v"), F.col("w").alias("q"), "x")
    fits = (F.col("u") < F.col("v")) & (F.least(F.size("p"), F.size("q")) >= least * F.greatest(F.size("p"), F.size("q")) - D.EPS)
    both = a.join(b, "x").where(fits).select("u", "v", "p", "q").dropDuplicates(["u", "v"])
    return both.withColumn("sim", 1 - D.jaccard(F.col("p"), F.col("q"))).where(F.col("sim") >= least - D.EPS).select("u", "v", "sim")


def vector_join(vectors: DataFrame, least: float, rows: int = 2048) -> DataFrame:
    """(u, v, sim): pairs of vectors (pid, x) with a cosine of at least `least`, exactly, block by block.

    Every pair of blocks of about `rows` vectors is one product of matrices, and only pairs above the threshold leave
    it. The work is quadratic: for large tables use an index.
    """
    n = vectors.count()
    parts = max(1, -(-n // rows))
    dealt = vectors.select("pid", "x", F.pmod(F.xxhash64("pid"), F.lit(parts)).cast("int").alias("b"))
    left = dealt.select("pid", "x", F.col("b").alias("i"), F.explode(F.sequence(F.col("b"), F.lit(parts - 1))).alias("j"))
    right = dealt.select(F.col("pid").alias("q"), F.col("x").alias("y"), F.col("b").alias("n"), F.explode(F.sequence(F.lit(0), F.col("b"))).alias("m"))

    def near(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        unit = lambda x: (lambda m: m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-300))(np.stack(x.to_numpy()).astype(float))
        if not len(a) or not len(b):
            return pd.DataFrame({"u": np.zeros(0, np.int64), "v": np.zeros(0, np.int64), "sim": np.zeros(0)})
        s = unit(a["x"]) @ unit(b["y"]).T
        r, c = np.nonzero(s >= least)
        u, v = a["pid"].to_numpy()[r], b["q"].to_numpy()[c]
        once = (u < v) if key[0] == key[1] else (u != v)
        return pd.DataFrame({"u": np.minimum(u, v)[once], "v": np.maximum(u, v)[once], "sim": s[r, c][once]})

    return left.groupBy("i", "j").cogroup(right.groupBy("m", "n")).applyInPandas(near, "u long, v long, sim double")


@F.pandas_udf(ty.DoubleType())
def harmonic(x: pd.Series) -> float:
    """The harmonic mean of a group's positive numbers."""
    return float(len(x) / (1.0 / x).sum()) if len(x) else float("nan")


@F.udtf(returnType=ty.StructType([ty.StructField("gram", ty.StringType()), ty.StructField("place", ty.IntegerType())]))
class GramTable:
    """The q-grams of a text as rows."""

    def eval(self, text: str, q: int) -> Iterator[tuple]:
        for i in range(len(text or "") - q + 1):
            yield text[i : i + q], i + 1


#: Fixed parameters of the value probability, as in functions.distances.
FUNCTIONS = {
    "item_similarity": "(d DOUBLE, t DOUBLE) RETURNS DOUBLE RETURN CASE WHEN t = 0 THEN CASE WHEN d = 0 THEN 1.0D ELSE 0.0D END ELSE greatest((t - d) / t, 0.0D) END",
    "value_probability": "(k DOUBLE) RETURNS DOUBLE RETURN 1 / (1 + exp(least(0.1D * (k - 60), 700.0D)))",
    "within_edits": "(a STRING, b STRING, t INT) RETURNS BOOLEAN RETURN a = '*' OR b = '*' OR levenshtein(a, b, t) >= 0",
}


def register_functions(spark: SparkSession) -> None:
    """The rule language's functions for SQL, for this session."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("gram_table", GramTable)


def similar_titles(spark: SparkSession, d: str) -> DataFrame:
    t = T.page_profiles(spark, d).select("pid", F.array_distinct(F.split("title", " ")).alias("w"))
    return set_join(t, 0.7).select("u", "v", F.round(F.col("sim") * 1_000_000).cast("long").alias("sim6"))


def similar_vectors(spark: SparkSession, d: str) -> DataFrame:
    e = T.table(spark, d, "embeddings").select(F.col("vec_id").alias("pid"), F.col("embedding").alias("x"))
    return vector_join(e, 0.4).select("u", "v", F.round(F.col("sim") * 10_000).cast("long").alias("sim4"))


def harmonic_means(spark: SparkSession, d: str) -> DataFrame:
    o = T.table(spark, d, "orders")
    return o.groupBy("o_orderpriority").agg(F.round(harmonic("o_totalprice"), 3).alias("mean"))


def gram_rows(spark: SparkSession, d: str) -> DataFrame:
    register_functions(spark)
    names = T.table(spark, d, "part").select("p_name").distinct()
    return spark.sql("SELECT p_name, g.gram, g.place FROM {names}, LATERAL gram_table(p_name, 2) g", names=names)


def rule_in_sql(spark: SparkSession, d: str) -> DataFrame:
    """A link rule as plain SQL over registered functions."""
    register_functions(spark)
    p = T.supplier_profiles(spark, d)
    return spark.sql(
        """SELECT a.pid AS u, b.pid AS v, CAST(round(1e6 * item_similarity(abs(a.balance - b.balance), 1)) AS BIGINT) AS sim6
        FROM {p} a JOIN {p} b ON a.nation = b.nation AND a.pid < b.pid WHERE within_edits(a.name, b.name, 4) AND abs(a.balance - b.balance) <= 1 + 1e-9""",
        p=p,
    )


def arrays(spark: SparkSession, d: str) -> DataFrame:
    """Higher-order functions over the turns of conversations."""
    c = T.table(spark, d, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", F.length("text").alias("n")))).alias("t"))
    return c.select(
        "conv_id",
        F.size("t").cast("long").alias("turns"),
        F.array_join(F.transform("t", lambda x: x["role"]), ",").alias("roles"),
        F.aggregate("t", F.lit(0).cast("long"), lambda s, x: s + x["n"]).alias("characters"),
        F.exists("t", lambda x: x["n"] > 400).alias("has_long"),
        F.size(F.filter("t", lambda x: x["role"] == "user")).cast("long").alias("by_user"),
        F.size(F.array_distinct(F.transform("t", lambda x: x["role"]))).cast("long").alias("voices"),
    )


def variants(spark: SparkSession, d: str) -> DataFrame:
    e = T.table(spark, d, "events").withColumn("v", F.try_parse_json("props"))
    return e.select("event_id", F.try_variant_get("v", "$.k", "bigint").alias("k"), F.get_json_object(F.to_json(F.struct("event_id", "event_type")), "$.event_type").alias("again"))


def sketches(spark: SparkSession, d: str) -> DataFrame:
    """Approximate counts and quantiles beside the exact ones, per priority."""
    o = T.table(spark, d, "orders")
    return o.groupBy("o_orderpriority").agg(
        F.approx_count_distinct("o_custkey").alias("customers_approx"), F.count_distinct("o_custkey").alias("customers"),
        F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("customers_hll"), F.approx_percentile("o_totalprice", 0.5, 1000).alias("median_approx"), F.percentile("o_totalprice", 0.5).alias("median"),
    )


def write_links(links: DataFrame, path: str, form: str = "parquet", by: tuple[str, ...] = ()) -> None:
    """Links or profiles to a folder as parquet, orc, json or csv, partitioned by the columns named."""
    writer = links.write.mode("overwrite").partitionBy(*by) if by else links.write.mode("overwrite")
    (writer.option("header", True) if form == "csv" else writer).format(form).save(path)


def sinks(spark: SparkSession, d: str) -> DataFrame:
    """Suppliers written in every form, partitioned by nation where the form allows, and read again."""
    scratch = Scratch(spark, "sinks")
    p = T.supplier_profiles(spark, d)
    out = None
    for form in ("parquet", "orc", "json", "csv"):
        at = scratch.place(form)
        write_links(p, at, form, ("nation",) if form in ("parquet", "orc") else ())
        reader = spark.read.schema("pid long, eid long, type string, name string, balance double, nation long")
        back = (reader.option("header", True) if form == "csv" else reader).format(form).load(at)
        one = back.agg(F.count("*").alias("n"), F.sum("pid").alias("pids"), F.sum("nation").alias("nations"), F.count_distinct("name").alias("names")).select(F.lit(form).alias("form"), "*")
        out = one if out is None else out.unionAll(one)
    return out


TITLE_SETS = f"WITH {T.PAGES_SQL}, t AS (SELECT pid, list_distinct(string_split(title, ' ')) AS w FROM p), s AS (SELECT a.pid AS u, b.pid AS v, len(list_intersect(a.w, b.w)) AS i, len(a.w) + len(b.w) AS n FROM t a JOIN t b ON a.pid < b.pid)"


def queries() -> dict:
    return {
        "j5_set_join": similar_titles,
        "j6_vector_join": similar_vectors,
        "udaf_harmonic": harmonic_means,
        "udtf_grams": gram_rows,
        "sql_rule": rule_in_sql,
        "fn_arrays": arrays,
        "fn_variants": variants,
        "agg_sketches": sketches,
        "io_sinks": sinks,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "j5_set_join": f"{TITLE_SETS} SELECT u, v, CAST(round(1e6 * i / (n - i)) AS BIGINT) AS sim6 FROM s WHERE i >= 0.7 * (n - i) - 1e-9",
        "j6_vector_join": """WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings), s AS (SELECT a.vec_id AS u, b.vec_id AS v, list_cosine_similarity(a.x, b.x) AS s FROM e a JOIN e b ON a.vec_id < b.vec_id)
          SELECT u, v, CAST(round(s * 10000) AS BIGINT) AS sim4 FROM s WHERE s >= 0.4""",
        "udaf_harmonic": "SELECT o_orderpriority, round(count(*) / sum(1 / o_totalprice), 3) AS mean FROM orders GROUP BY o_orderpriority",
        "udtf_grams": "WITH t AS (SELECT DISTINCT p_name FROM part), g AS (SELECT p_name, unnest(range(1, length(p_name))) AS i FROM t) SELECT p_name, substr(p_name, i, 2) AS gram, i::INTEGER AS place FROM g",
        "sql_rule": f"""WITH {T.SUPPLIERS_SQL} SELECT a.pid AS u, b.pid AS v, CAST(round(1e6 * greatest(1 - abs(a.balance - b.balance), 0)) AS BIGINT) AS sim6 FROM p a JOIN p b ON a.nation = b.nation AND a.pid < b.pid
          WHERE levenshtein(a.name, b.name) <= 4 AND abs(a.balance - b.balance) <= 1 + 1e-9""",
        "fn_arrays": """SELECT conv_id, count(*) AS turns, string_agg(role, ',' ORDER BY turn, role, length(text)) AS roles, sum(length(text))::BIGINT AS characters, bool_or(length(text) > 400) AS has_long,
          count(*) FILTER (WHERE role = 'user') AS by_user, count(DISTINCT role) AS voices FROM conversations GROUP BY conv_id""",
        "fn_variants": "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, event_type AS again FROM events",
        "io_sinks": f"WITH {T.SUPPLIERS_SQL} SELECT form, count(*) AS n, sum(pid)::BIGINT AS pids, sum(nation)::BIGINT AS nations, count(DISTINCT name) AS names FROM p, (VALUES ('parquet'), ('orc'), ('json'), ('csv')) f(form) GROUP BY form",
    }
