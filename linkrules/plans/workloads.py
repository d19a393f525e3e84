"""The experiments on the given tables: thresholds against rules, rule counts, folds, nulls, anomalies, two sources."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.functions.distances import Item
from linkrules.operators import baselines as B
from linkrules.operators import linking as L
from linkrules.operators import mining as M
from linkrules.operators import pairs as P
from linkrules.operators import patterns as G
from linkrules.operators.rules import attr, link_rule
from linkrules.plans.scratch import Scratch
from linkrules.plans.settings import CUSTOMER_BLOCKS, CUSTOMER_ITEMS, CUSTOMER_RULES, DOCUMENT_ITEMS, PAGE_ITEMS, PAGE_RULES, SELECTIVE_PAGE_ITEMS, SUPPLIER_ITEMS
from linkrules.sources import tables as T


def _all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _scored(rows: DataFrame, profiles: DataFrame, label: str) -> DataFrame:
    return L.measures(rows, profiles).select(F.lit(label).alias("config"), "*")


def theta_against_rules(spark: SparkSession, d: str, train: int = 100, most: int = 3) -> DataFrame:
    """Similarity thresholds 1 to 5 and rules mined from at most `train` profiles, on the pages."""
    scratch = Scratch(spark, "w4")
    rows = scratch.keep(T.page_profiles(spark, d), "profiles")
    named = {i.name: i for i in PAGE_ITEMS}
    graph = scratch.keep(L.edges(scratch.keep(L.blocks(rows, PAGE_ITEMS), "blocks")), "edges")
    scored = scratch.keep(L.aggregated(rows, L.prune_light(graph).select("u", "v"), PAGE_ITEMS, scratch=scratch), "scored")
    out = [_scored(L.similar(scored, t), rows, f"theta={t}") for t in range(1, 6)]
    mined = M.select_rules(M.mine(M.sample_entities(rows, train), PAGE_ITEMS, k=2), rules=most)
    rules = [m.rule(named) for m in mined]
    return _all([*out, _scored(L.apply_rules(L.similar(scored, 1.0), rules, PAGE_ITEMS), rows, f"rules={len(rules)}")])


def number_of_rules(spark: SparkSession, d: str, most: int = 8) -> DataFrame:
    """Quality as more rules are used, on customers and pages; the rules are mined from the same profiles."""
    out = []
    for name, rows, items, blocks in (("customer", T.customer_profiles(spark, d), CUSTOMER_ITEMS, CUSTOMER_BLOCKS), ("page", T.page_profiles(spark, d), PAGE_ITEMS, SELECTIVE_PAGE_ITEMS[:2])):
        scratch = Scratch(spark, "w5")
        rows, named = scratch.keep(rows, "profiles"), {i.name: i for i in items}
        rules = [m.rule(named) for m in M.select_rules(M.mine(rows, items, k=5), rules=most)]
        one, true = L.value_classes(rows, list(named))
        one = scratch.keep(one, "classes")
        pairs = L.class_candidates(one, L.driving(rules, blocks) or blocks)
        linked = L.apply_rules(P.sides(one, pairs, [*named, "n"]), rules, items).select("u", "v", "a_n", "b_n", F.get("rules", F.lit(0)).alias("first"))
        by = L.class_counts(linked, true).groupBy("first").agg(F.sum("found").alias("found"), F.sum("tp").alias("tp"))
        truth = M.equal_pairs(rows, ["eid"]).agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("truth"))
        upto = spark.range(1, len(rules) + 1).select(F.col("id").alias("n")).join(by, F.col("first") < F.col("n"), "left")
        counts = upto.groupBy("n").agg(F.coalesce(F.sum("tp"), F.lit(0)).alias("tp"), F.coalesce(F.sum("found"), F.lit(0)).alias("found"))
        out.append(L.rated(counts.join(F.broadcast(truth), F.lit(True)).withColumn("config", F.concat(F.lit(f"{name} rules="), F.col("n").cast("string"))), "config"))
    return _all(out)


NUMBER_SQL = f"""WITH c AS (WITH {T.CUSTOMERS_SQL} SELECT a.eid = b.eid AS same, levenshtein(a.name, b.name) AS dn, abs(a.balance - b.balance) AS db, coalesce(a.nation = b.nation, false) AS c, coalesce(a.segment = b.segment, false) AS g FROM p a JOIN p b ON a.pid < b.pid),
  q AS (WITH {T.PAGES_SQL} SELECT coalesce(a.eid = b.eid, false) AS same, levenshtein(a.title, b.title) AS dt, abs(a.length - b.length) AS dl, a.paragraphs = b.paragraphs AS g FROM p a JOIN p b ON a.pid < b.pid),
  r(n, k) AS (SELECT n, CASE n WHEN 1 THEN 'a' WHEN 2 THEN 'b' WHEN 3 THEN 'c' WHEN 4 THEN 'd' ELSE 'e' END FROM range(1, 6) t(n)),
  h AS (SELECT same, CASE WHEN db <= 1 + 1e-9 AND dn <= 1 AND c AND g THEN 1 WHEN db <= 0.5 + 1e-9 AND dn <= 1 AND c THEN 2 WHEN dn <= 0 THEN 3 WHEN db <= 1e-9 AND c THEN 4 WHEN db <= 1e-9 AND dn <= 1 THEN 5 END AS first FROM c),
  i AS (SELECT same, CASE WHEN dl <= 0 AND dt <= 5 THEN 1 WHEN dl <= 50 AND g AND dt <= 5 THEN 2 END AS first FROM q),
  t AS (SELECT 'customer rules=' || n AS config, (SELECT count(*) FROM h WHERE first <= n AND same) AS tp, (SELECT count(*) FROM h WHERE first <= n) AS found, (SELECT count(*) FROM h WHERE same) AS truth FROM r
    UNION ALL SELECT 'page rules=' || n, (SELECT count(*) FROM i WHERE first <= n AND same), (SELECT count(*) FROM i WHERE first <= n), (SELECT count(*) FROM i WHERE same) FROM r WHERE n <= 2)
  SELECT config, tp, found, truth, round(tp / nullif(found, 0), 6) AS precision, round(tp / nullif(truth, 0), 6) AS recall, round(2.0 * tp / nullif(found + truth, 0), 6) AS f1 FROM t"""


def folds(spark: SparkSession, d: str, n: int = 5, constraints: int = 15) -> DataFrame:
    """Cross validation by entity on customers and pages: dataset, method, fold (null: the mean of all), tp, found, truth, f1.

    Rules are mined on the other folds with the pairs that share only values of few-valued items counted in, and the
    fold's links are decided by candidates, similarity and rules. The tuned disjunction and the
    formula stand-ins (two settings of how many constraints they may use, and the majority of formulas grown on each of
    the training folds) decide over the pairs within the greatest thresholds.
    """
    out = []
    tables = (("customer", T.customer_profiles(spark, d), CUSTOMER_ITEMS, CUSTOMER_BLOCKS, ["name", "balance"]), ("page", T.page_profiles(spark, d), PAGE_ITEMS, SELECTIVE_PAGE_ITEMS[:2], ["title", "length"]))
    for table, rows, items, blocks, dnf in tables:
        scratch = Scratch(spark, "w7")
        fold_of = F.pmod(F.crc32(F.coalesce("eid", -F.col("pid")).cast("string")), F.lit(n))
        # a fold is a type of its own, so that no pair crosses two
        rows = scratch.keep(rows.withColumn("fold", fold_of).withColumn("type", F.col("fold").cast("string")), "profiles")
        names, named = [i.name for i in items], {i.name: i for i in items}
        truth = {int(r["type"]): r["pairs"] for r in M.equal_pairs(rows, ["eid"]).collect()}
        cubes = M.cube_rows(rows, items, scratch=scratch)
        by = {f: cubes.get(str(f), []) for f in range(n)}
        one, true = L.value_classes(L.with_frequencies(rows, items), names, (*(f"k_{x}" for x in names), "of"))
        one, true = scratch.keep(one, "classes"), scratch.keep(true, "true")
        scored = L.similar(L.aggregated(one, L.class_candidates(one, blocks), items, scratch=scratch, counted=True), 0.5)
        folded = P.sides(one, scratch.keep(scored.select("u", "v"), "scored"), ["type", "n", *names])
        made: list[tuple] = []
        linked = []
        for fold in range(n):
            train, test, k = [x for f in range(n) if f != fold for x in by[f]], by[fold], truth.get(fold, 0)
            done, _ = M.search(M.Counts(train, names), items, 2)
            rules = [m.rule(named) for m in M.select_rules([M.Mined(table, s, c) for s, c in done.items()], constraints=constraints)]
            linked.append(L.apply_rules(folded.where(F.col("a_type") == str(fold)), rules, items).select("a_type", "u", "v", "a_n", "b_n"))
            small, large = B.greedy_formula(train, names, items, 5), B.greedy_formula(train, names, items, constraints)
            each = [B.greedy_formula(by[f], names, items, 5) for f in range(n) if f != fold]
            at = B.tuned(train, names, items, dnf)
            tests = {
                "formula_stand_in_s1": B.consensus([small], names),
                "formula_stand_in_s2": B.consensus([large], names),
                "formula_stand_in_consensus": B.consensus(each, names),
                "tuned_dnf": lambda sig, at=at: all(sig[names.index(x)] is not None and sig[names.index(x)] <= t for x, t in at.items()),
            }
            for name, hit in tests.items():
                tp, fp = sum(p for s, p, _ in test if hit(s)), sum(q for s, _, q in test if hit(s))
                made.append((name, fold, tp, tp + fp, k))
        hits = {int(r["a_type"]): r for r in L.class_counts(_all(linked), true).groupBy("a_type").agg(F.sum("found").alias("found"), F.sum("tp").alias("tp")).collect()}
        made += [("rule_linker", f, hits[f]["tp"] if f in hits else 0, hits[f]["found"] if f in hits else 0, truth.get(f, 0)) for f in range(n)]
        rated = [(table, a, f, tp, found, k, round(2 * tp / (found + k), 6) if found + k else 0.0) for a, f, tp, found, k in made]
        means = {a: [r for r in rated if r[1] == a] for a in dict.fromkeys(r[1] for r in rated)}
        out += rated + [(table, a, None, sum(r[3] for r in h), sum(r[4] for r in h), sum(r[5] for r in h), round(sum(r[6] for r in h) / len(h), 6)) for a, h in means.items()]
    return spark.createDataFrame(out, "dataset string, method string, fold int, tp long, found long, truth long, f1 double")


def _customers(spark: SparkSession, d: str, n: int) -> DataFrame:
    """The first customers with all their copies, n entities."""
    return T.customer_profiles(spark, d).where(F.col("eid") < n)


def mining_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Mining for samples of growing size: profiles, pairs that meet, signatures, rules, seconds."""
    out = []
    for n in (500, 1000, 2000, 4000):
        rows = Scratch(spark, "w1").keep(M.sample_entities(T.customer_profiles(spark, d), n), "sample")
        out.append((n, *_mined(spark, rows, CUSTOMER_ITEMS)))
    return spark.createDataFrame(out, MINED)


MINED = "size int, profiles long, pairs long, signatures long, tested long, rules long, seconds double"


def _mined(spark: SparkSession, rows: DataFrame, items: list) -> tuple:
    began = time.time()
    signed = Scratch(spark, "mined").keep(P.signatures(rows, items), "signed")
    cube = M.cube(signed, items).collect()  # at most 2 (1 + s) ** n rows of a small n
    names = [i.name for i in items]
    done, tested = M.search(M.Counts([(tuple(r[f"t_{x}"] for x in names), r["pos"], r["neg"]) for r in cube], names), items, 1)
    took = time.time() - began
    return rows.count(), sum(r["pos"] + r["neg"] for r in cube), len(cube), tested, len(done), round(took, 3)


def mining_attributes(spark: SparkSession, d: str) -> DataFrame:
    """Mining 100 profiles with 2 to 5 items of 1 to 3 thresholds: itemsets tested against the space of (1 + s) ** n."""
    rows = Scratch(spark, "w2").keep(M.sample_entities(T.page_profiles(spark, d), 100), "sample")
    wide = {"title": ("string", (5, 2, 0)), "length": ("number", (50, 10, 0)), "paragraphs": ("number", (1, 0.5, 0)), "lang": ("exact", (0,)), "domain": ("exact", (0,))}
    out = []
    for s in (1, 2, 3):
        for n in (2, 3, 4, 5):
            items = [Item(k, kind, tuple(sorted(t[:s]))) for k, (kind, t) in list(wide.items())[:n]]
            held = [Item(i.name, i.kind, i.thresholds, i.kind != "exact") for i in items]
            row = _mined(spark, rows, held)
            out.append((n, s, M.search_space(n, s), row[3], row[4], row[5]))
    return spark.createDataFrame(out, "items int, thresholds int, space long, tested long, rules long, seconds double")


def rule_tables(spark: SparkSession, d: str) -> DataFrame:
    """The rules mined from each kind of profile: dataset, rule, support. Customers come with the relation lives_in."""
    graph = T.customer_graph(spark, d)
    named_relation = G.relation_items(graph, "customer", ["lives_in"])
    people = T.customer_profiles(spark, d)
    people = people.join(named_relation.withColumnRenamed("pid", "eid"), "eid").drop("nation").withColumn("lives_in", F.when(F.col("pid") % 7 != 0, F.col("lives_in")))
    relation = [Item("name", "string", (0, 1)), Item("balance", "number", (0, 0.5, 1)), Item("lives_in", "exact", (0,), drives=False)]
    tables = (("page", T.page_profiles(spark, d), PAGE_ITEMS), ("customer", people, relation), ("supplier", T.supplier_profiles(spark, d), SUPPLIER_ITEMS))
    out = []
    for name, rows, items in tables:
        out += [(name, m.text({i.name: i for i in items}), m.support) for m in M.mine(rows, items, k=5)]
    return spark.createDataFrame(out, "dataset string, rule string, support long")


def linking_times(spark: SparkSession, d: str) -> DataFrame:
    """The linker on growing numbers of customers with 0, 2, 4 and 8 rules: profiles, rules, links, seconds.

    Links are counted by classes of equal values. The graph, its prune and the similarity do not depend on the rules, so they are made once for each number of customers;
    their seconds are part of those of every number of rules.
    """
    extra = [link_rule(attr("balance", 0.5), attr("name", 1), attr("segment", 0)), link_rule(attr("balance", 1), attr("name", 0)), link_rule(attr("balance", 0), attr("segment", 0), attr("nation", 0))]
    rules = [*CUSTOMER_RULES, *extra]
    out = []
    total = T.customer_profiles(spark, d).agg(F.max("eid")).first()[0] or 0
    for part in (0.25, 0.5, 1.0):
        scratch = Scratch(spark, "w6")
        rows = scratch.keep(_customers(spark, d, int(total * part) + 1), "profiles")
        held, began = rows.count(), time.time()
        near, one = L.near_similar(rows, rules, CUSTOMER_ITEMS, theta=0.5, block_items=CUSTOMER_BLOCKS, scratch=scratch)
        near = scratch.keep(near.select("u", "v", "pairs"), "similar")
        shared = time.time() - began
        for n in (0, 2, 4, 8):
            began = time.time()
            links = L.apply_rules(P.sides(one, near, [i.name for i in CUSTOMER_ITEMS]), rules[:n], CUSTOMER_ITEMS) if n else near
            out.append((held, n, links.agg(F.coalesce(F.sum("pairs"), F.lit(0))).first()[0], round(shared + time.time() - began, 2)))
        scratch.clear()
    return spark.createDataFrame(out, "profiles long, rules int, links long, seconds double")


def structured_against_markup(spark: SparkSession, d: str) -> DataFrame:
    """Rules mined from samples and applied to all, for profiles from markup (pages), relational tables and text.

    Links are decided on classes of equal values, with the frequencies of all profiles, and counted by how many pairs they hold.
    """
    out = []
    tables = (("page", T.page_profiles(spark, d), PAGE_ITEMS, SELECTIVE_PAGE_ITEMS[:2]), ("supplier", T.supplier_profiles(spark, d), SUPPLIER_ITEMS, SUPPLIER_ITEMS[:2]), ("document", T.document_profiles(spark, d), DOCUMENT_ITEMS, DOCUMENT_ITEMS[:1]))
    for name, rows, items, blocks in tables:
        scratch = Scratch(spark, "w10")
        rows, named = scratch.keep(rows, "profiles"), {i.name: i for i in items}
        # all pairs of a hundred profiles are few, and one join finds them
        mined = M.mine_all_pairs(scratch.keep(M.sample_entities(rows, 100), "sample"), items, k=2)
        rules = [m.rule(named) for m in M.select_rules(mined, rules=3)]
        if rules:
            one, true = L.value_classes(L.with_frequencies(rows, items), list(named), (*(f"k_{x}" for x in named), "of"))
            one = scratch.keep(one, "classes")
            met = scratch.keep(L.class_candidates(one, L.driving(rules, blocks) or blocks, L.needed(rules, items)), "pairs")
            near = L.similar(L.aggregated(one, met, items, scratch=scratch, counted=True), 0.5).select("u", "v")
            linked = L.apply_rules(P.sides(one, scratch.keep(near, "similar"), [*named, "n"]), rules, items).select("u", "v", "a_n", "b_n")
            counts = L.class_counts(linked, true).agg(F.coalesce(F.sum("tp"), F.lit(0)).alias("tp"), F.coalesce(F.sum("found"), F.lit(0)).alias("found"))
        else:
            counts = spark.range(1).select(F.lit(0).cast("long").alias("tp"), F.lit(0).cast("long").alias("found"))
        truth = M.equal_pairs(rows, ["eid"]).agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("truth"))
        out.append(L.rated(counts.join(F.broadcast(truth), F.lit(True)).withColumn("config", F.lit(name)), "config"))
    return _all(out)


def summaries(spark: SparkSession, d: str) -> DataFrame:
    """Size, attributes, true pairs and missing values of every kind of profile."""
    tables = (
        ("customer", T.customer_profiles(spark, d), ["name", "balance", "nation", "segment"]), ("supplier", T.supplier_profiles(spark, d), ["name", "balance", "nation"]),
        ("part", T.part_profiles(spark, d), ["name", "brand", "kind", "size", "price"]), ("order", T.order_profiles(spark, d), ["customer", "price", "day", "priority"]),
        ("document", T.document_profiles(spark, d), ["lang", "source", "size", "quality"]), ("page", T.page_profiles(spark, d), ["title", "length", "paragraphs", "lang", "domain"]),
    )
    return _all([L.dataset_summary(rows, cols).select(F.lit(name).alias("dataset"), "*") for name, rows, cols in tables])


def _summary_sql() -> str:
    def one(name: str, ctes: str, cols: list[str]) -> str:
        nulls = " + ".join(f"avg(({c} IS NULL)::INT)" for c in cols)
        return f"""SELECT * FROM (WITH {ctes} SELECT '{name}' AS dataset, count(*) AS profiles, {len(cols)} AS attributes,
          (SELECT count(*) FROM p a JOIN p b ON a.eid = b.eid AND a.pid < b.pid) AS true_pairs, round(100 * ({nulls}) / {len(cols)}, 3) AS null_percent FROM p)"""

    return " UNION ALL ".join((
        one("customer", T.CUSTOMERS_SQL, ["name", "balance", "nation", "segment"]), one("supplier", T.SUPPLIERS_SQL, ["name", "balance", "nation"]),
        one("part", T.PARTS_SQL, ["name", "brand", "kind", "size", "price"]), one("order", T.ORDERS_SQL, ["customer", "price", "day", "priority"]),
        one("document", T.DOCUMENTS_SQL, ["lang", "source", "size", "quality"]), one("page", T.PAGES_SQL, ["title", "length", "paragraphs", "lang", "domain"]),
    ))


def anomaly(spark: SparkSession, d: str) -> DataFrame:
    """Rules against both truths on the pages: copies that no rule can tell apart count as false positives."""
    number, canonical = T.page_profiles(spark, d, canonical=False), T.page_profiles(spark, d)
    links = Scratch(spark, "w8").keep(L.link(canonical, PAGE_RULES, PAGE_ITEMS, theta=None, scheme=None).select("u", "v"), "links")
    return _all([_scored(links, number, "number"), _scored(links, canonical, "canonical")])


ANOMALY_SQL = f"""WITH {T.PAGES_SQL}, q AS (SELECT p.*, pg.number FROM p JOIN pg USING (pid)),
  d AS (SELECT a.pid AS u, b.pid AS v, a.eid = b.eid AS c, a.number = b.number AS n,
    (a.length = b.length AND levenshtein(a.title, b.title) <= 5) OR (abs(a.length - b.length) <= 50 AND a.paragraphs = b.paragraphs AND levenshtein(a.title, b.title) <= 5) AS hit
    FROM q a JOIN q b ON a.pid < b.pid),
  t AS (SELECT 'number' AS config, count(*) FILTER (WHERE hit AND n) AS tp, count(*) FILTER (WHERE hit) AS found, count(*) FILTER (WHERE n) AS truth FROM d
    UNION ALL SELECT 'canonical', count(*) FILTER (WHERE hit AND c), count(*) FILTER (WHERE hit), count(*) FILTER (WHERE c) FROM d)
  SELECT config, tp, found, truth, round(tp / nullif(found, 0), 6) AS precision, round(tp / nullif(truth, 0), 6) AS recall, round(2.0 * tp / nullif(found + truth, 0), 6) AS f1 FROM t"""


def nulls(spark: SparkSession, d: str) -> DataFrame:
    """Recall of the customer rules as more values are missing."""
    out = []
    for r in (0, 2, 5, 10):
        rows = T.customer_profiles(spark, d, extra_null=r)
        links = L.link(rows, CUSTOMER_RULES, CUSTOMER_ITEMS, theta=None, scheme=None, block_items=CUSTOMER_BLOCKS, near_only=True)
        out.append(_scored(links, rows, f"null={5 * r}%"))
    return _all(out)


def two_sources(spark: SparkSession, d: str) -> DataFrame:
    """Links between the customers and their noisy copies only."""
    rows = T.customer_profiles(spark, d)
    return L.link(rows, CUSTOMER_RULES[:2], CUSTOMER_ITEMS, theta=None, scheme=None, block_items=CUSTOMER_BLOCKS, cross_source=True, near_only=True).select("u", "v")


def _null_sql() -> str:
    def one(r: int) -> str:
        ctes = T.CUSTOMERS_SQL.replace("    CASE c_custkey % 5", f"    CASE WHEN c_custkey % 20 >= {r} THEN CASE c_custkey % 5").replace("ELSE c_name END,", "ELSE c_name END END,").replace("WHEN c_custkey % 11 <> 0", f"WHEN c_custkey % 11 <> 0 AND c_custkey % 20 >= {r}")
        return f"""SELECT * FROM (WITH {ctes}, d AS (SELECT a.eid = b.eid AS same, levenshtein(a.name, b.name) AS dn, abs(a.balance - b.balance) AS db, a.nation = b.nation AS c, a.segment = b.segment AS g FROM p a JOIN p b ON a.pid < b.pid),
          t AS (SELECT count(*) FILTER (WHERE hit AND same) AS tp, count(*) FILTER (WHERE hit) AS found, count(*) FILTER (WHERE same) AS truth
            FROM (SELECT same, coalesce(dn = 0, false) OR coalesce(db <= 1 + 1e-9 AND dn <= 1 AND c AND g, false) OR coalesce(db <= 0.5 + 1e-9 AND dn <= 1 AND c, false) OR coalesce(db <= 1e-9 AND c, false) OR coalesce(db <= 1e-9 AND dn <= 1, false) AS hit FROM d))
          SELECT 'null={5 * r}%' AS config, tp, found, truth, round(tp / nullif(found, 0), 6) AS precision, round(tp / nullif(truth, 0), 6) AS recall, round(2.0 * tp / nullif(found + truth, 0), 6) AS f1 FROM t)"""

    return " UNION ALL ".join(one(r) for r in (0, 2, 5, 10))


TWO_SQL = f"""WITH {T.CUSTOMERS_SQL} SELECT a.pid AS u, b.pid AS v FROM p a JOIN p b ON a.pid < b.pid AND a.source <> b.source
  WHERE a.name = b.name OR (abs(a.balance - b.balance) <= 1 + 1e-9 AND levenshtein(a.name, b.name) <= 1 AND a.nation = b.nation AND a.segment = b.segment)"""


def queries() -> dict:
    return {
        "w1_mining_sizes": mining_sizes,
        "w2_mining_attributes": mining_attributes,
        "w3_rule_tables": rule_tables,
        "w4_theta_against_rules": theta_against_rules,
        "w5_number_of_rules": number_of_rules,
        "w6_linking_times": linking_times,
        "w7_folds": folds,
        "w8_anomaly": anomaly,
        "w9_nulls": nulls,
        "w10_structured_against_markup": structured_against_markup,
        "w11_summaries": summaries,
        "w12_two_sources": two_sources,
    }


def oracle_sql() -> dict[str, str]:
    return {"w5_number_of_rules": NUMBER_SQL, "w8_anomaly": ANOMALY_SQL, "w9_nulls": _null_sql(), "w11_summaries": _summary_sql(), "w12_two_sources": TWO_SQL}
