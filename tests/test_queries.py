"""Registered queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

from linkrules import registry

DATA = "/root/testdata/sf0.001"
PICKED = ["a4_match_path", "a8_violations_name_brand", "b1_entity_pairs", "b6_single_items", "c10_prune_light", "c18_link_pages", "c21_stages", "e1_prf", "rel_join_asof", "rel_win_range", "st_session", "w8_anomaly"]
PICKED += ["a7_satisfies_all", "a14_redundant", "a16_person_name", "a16_days_join", "a17_taxonomy_operator", "a18_wildcard", "b2_typed_subgraph", "b12_rules_by_lattice", "c4_date_blocks"]
PICKED += ["c16_distances_reused", "c18_link_customer_pruned", "e6_reduction", "j5_set_join", "udtf_grams", "io_sinks", "st_state"]


def normal(df):
    columns = sorted(df.columns)
    rows = df[columns].astype(object).where(df[columns].notna(), None).values.tolist()
    return sorted(repr([float(x) if isinstance(x, int | float) and not isinstance(x, bool) else str(x) for x in r]) for r in rows)


@pytest.mark.skipif(not os.path.isdir(DATA), reason="needs the given tables")
@pytest.mark.parametrize("name", PICKED)
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(DATA):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{DATA}/{f}'")
    got, want = registry.queries()[name](spark, DATA).toPandas(), con.execute(registry.oracle_sql()[name]).df()
    assert set(got.columns) == set(want.columns) and normal(got) == normal(want)


def test_no_cross_product_in_link_plans(spark):
    from linkrules.operators import linking as L
    from linkrules.plans.settings import PAGE_ITEMS
    from linkrules.sources.tables import page_profiles

    plan = L.edges(L.blocks(page_profiles(spark, DATA), PAGE_ITEMS))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "Python" not in plan


def test_entry_imports_without_a_session():
    import subprocess
    import sys

    here = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries())"], cwd=here, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr


def test_near_edges_give_the_blocks_weights(spark):
    """With one item, near edges are the block edges of pairs that are near each other, with the same weights."""
    from linkrules.functions.distances import Item
    from linkrules.operators import linking as L

    rows = spark.createDataFrame([(i, i, "t", float(v)) for i, v in enumerate([1, 2, 2, 3, 5, 6, 6, 9])], "pid long, eid long, type string, x double")
    item = [Item("x", "number", (0, 1))]
    values = {r.pid: r.x for r in rows.collect()}
    every = {(r.u, r.v): (round(r.arcs, 9), r.cbs) for r in L.edges(L.blocks(rows, item)).collect()}
    near = {(r.u, r.v): (round(r.arcs, 9), r.cbs) for r in L.near_edges(rows, item).collect()}
    assert near == {k: w for k, w in every.items() if abs(values[k[0]] - values[k[1]]) <= 1} and len(near) < len(every)


def test_lateral_orders_are_ranked_in_their_window(spark, tmp_path):
    """The window that keeps two orders a customer orders them itself, as a sort before a shuffle does not hold."""
    spark.createDataFrame([(1,), (1,), (2,), (3,)], "c_custkey long").write.parquet(f"{tmp_path}/customer.parquet")
    orders = [(n, n % 2 + 1, float(n % 7)) for n in range(40)] + [(50, 1, None), (51, 9, 1.0)]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_totalprice double").repartition(6).write.parquet(f"{tmp_path}/orders.parquet")
    df = registry.queries()["rel_join_lateral"](spark, str(tmp_path))
    windows = [x for x in df._jdf.queryExecution().optimizedPlan().toString().splitlines() if "windowspecdefinition" in x]
    assert windows and all("o_totalprice" in x.split("windowspecdefinition")[1] for x in windows)
    best = {c: sorted((-p, k) for k, o, p in orders if o == c and p is not None)[:2] for c in (1, 2)}
    assert sorted(map(tuple, df.collect())) == sorted([(c, k) for c in (1, 1, 2) for _, k in best[c]])


def test_conditional_rules_pair_only_what_their_constants_fit(spark):
    """Constants of both variables are met before pairs are made; a rule with a free variable keeps all profiles."""
    from linkrules.operators import patterns as G
    from linkrules.operators import rules as R
    from linkrules.plans.settings import PART_ITEMS

    rows = spark.createDataFrame([(n, "t", "a", n % 3) for n in range(9)] + [(9, "t", "a", None)], "pid long, type string, name string, size int")
    fit = G.fitting(rows, R.from_cfd(["name"], ["brand"], {"size": 1.0}), PART_ITEMS)
    assert fit.columns == rows.columns and sorted(r.pid for r in fit.collect()) == [1, 4, 7]
    assert G.fitting(rows, R.link_rule(R.attr("name"), R.attr_const("size", 1.0)), PART_ITEMS).count() == 10
    plan = registry.queries()["a15_cfd"](spark, DATA)._jdf.queryExecution().optimizedPlan().toString()
    below = plan[plan.index("Aggregate") :]
    assert "p_size" in below and "10" in below


def test_near_and_equal_pairs(spark):
    """Pairs that agree or hold a wildcard and are near in a number, each once, on boundaries, negatives and nulls too."""
    from linkrules.functions.distances import Item
    from linkrules.operators import pairs as P

    values = [(n, "t" if n % 7 else "o", [None, "a", "b", "*"][n % 4 if n % 5 else 1], None if n % 11 == 0 else (n * 37 % 60) / 2 - 15) for n in range(90)]
    rows = spark.createDataFrame(values, "pid long, type string, s string, x double")
    got = [(r.u, r.v) for r in P.near_and_equal(rows, Item("x", "number", (2.5,)), Item("s", "exact")).collect()]
    fits = lambda a, b: a[1] == b[1] and None not in (*a, *b) and (a[2] == b[2] or "*" in (a[2], b[2])) and abs(a[3] - b[3]) <= 2.5
    assert sorted(got) == [(a[0], b[0]) for a in values for b in values if a[0] < b[0] and fits(a, b)]


FROM_TABLES = {"b19_selected_rules": "customer", "b16_search_space": "part", "a19_rule_table": "customer", "a16_person_name": "part", "a16_lengths": "part", "a14_redundant": "customer"}


@pytest.mark.parametrize("name", FROM_TABLES)
def test_query_takes_its_rows_from_a_table(spark, name):
    """Spark reads the given table, and its rows decide the result."""
    sql = registry.oracle_sql()[name]
    assert f"FROM {FROM_TABLES[name]}" in sql and "range(" not in sql
    test_query_equals_sql(spark, name)


def in_one_class(rows, member):
    held = [(r[member], r.class_id, r.links) for r in rows.collect()]
    pairs = {(u, v) for u, c, _ in held for v, e, _ in held if c == e and u < v}
    assert all(n == sum(u in p for p in pairs) for u, _, n in held[::29])
    return pairs


def test_classes_hold_all_pairs_of_equal_relations(spark):
    """The classes of b15 expand to the pairs of customers whose relation ends at one nation; a null is met by none."""
    from linkrules.functions.distances import Item
    from linkrules.operators import pairs as P
    from linkrules.operators import patterns as G
    from linkrules.sources import tables as T

    rows = G.relation_items(T.customer_graph(spark, DATA), "customer", ["lives_in"]).withColumn("type", F.lit("customer"))
    pairs = P.expand(rows, P.similar_values(rows, Item("lives_in", "exact")), Item("lives_in", "exact"))
    assert in_one_class(registry.queries()["b15_relation_items"](spark, DATA), "pid") == {(r.u, r.v) for r in pairs.collect()}
    few = spark.createDataFrame([(1, None), (2, None), (3, 5), (4, 5)], "pid long, x long")
    assert sorted(map(tuple, P.classes(few, "pid", "x").collect()), key=lambda r: r[0]) == [(1, None, 1, 0), (2, None, 2, 0), (3, 5, 3, 1), (4, 5, 3, 1)]


def test_classes_hold_all_matches_of_a_shared_nation(spark):
    """The classes of a4 expand to the matches of the whole pattern."""
    from linkrules.operators import patterns as G
    from linkrules.sources import tables as T

    whole = G.Pattern((("x", "customer"), ("y", "nation"), ("w", "customer")), (("x", "lives_in", "y"), ("w", "lives_in", "y")))
    want = {(r.x, r.w) for r in G.match(T.customer_graph(spark, DATA), whole, injective=True, unordered=True).collect()}
    assert in_one_class(registry.queries()["a4_match_shared_nation"](spark, DATA), "x") == want


def test_profiles_are_not_broadcast(spark):
    """Small files may hold many rows: joins of profiles shuffle instead of passing through the driver."""
    from linkrules.operators import pairs as P
    from linkrules.plans.settings import CUSTOMER_BLOCKS
    from linkrules.sources import tables as T

    rows = T.customer_profiles(spark, DATA)
    for df in (P.entity_pairs(rows), P.sides(rows, P.entity_pairs(rows).select("u", "v"), ["name"]), P.expand(rows, P.similar_values(rows, CUSTOMER_BLOCKS[1]), CUSTOMER_BLOCKS[1])):
        assert "BroadcastExchange" not in df._jdf.queryExecution().executedPlan().toString()


def test_rules_drive_their_own_candidates(spark):
    """Each rule brings one item at the threshold it asks for; the links are those of all candidates."""
    from linkrules.functions.distances import Item
    from linkrules.operators import linking as L
    from linkrules.operators import pairs as P
    from linkrules.operators.rules import attr, link_rule
    from linkrules.plans.settings import CUSTOMER_BLOCKS, CUSTOMER_ITEMS, CUSTOMER_RULES
    from linkrules.sources import tables as T

    got = {i.name: i.thresholds for i in L.driving(CUSTOMER_RULES, CUSTOMER_BLOCKS)}
    assert got == {"name": (0,), "balance": (0, 1)}
    assert L.driving([*CUSTOMER_RULES, link_rule(attr("nation"))], CUSTOMER_ITEMS) is None and L.driving([], CUSTOMER_ITEMS) is None
    rows = T.customer_profiles(spark, DATA)
    every = L.apply_rules(P.sides(rows, P.candidates(rows, CUSTOMER_BLOCKS).select("u", "v"), [i.name for i in CUSTOMER_ITEMS]), CUSTOMER_RULES, CUSTOMER_ITEMS)
    links = L.link(rows, CUSTOMER_RULES, CUSTOMER_ITEMS, theta=None, scheme=None, block_items=CUSTOMER_BLOCKS, near_only=True)
    assert {(r.u, r.v) for r in links.collect()} == {(r.u, r.v) for r in every.collect()}


def test_near_strings_meet_by_combined_grams(spark):
    """All pairs within a gram difference and no others, short values, empty ones, repeated grams and several types too; one common gram is no key."""
    import random

    from linkrules.functions.distances import gram_diff, grams
    from linkrules.operators import pairs as P

    rng = random.Random(3)
    texts = {""} | {"".join(rng.choice("ab ") for _ in range(rng.randint(1, 24))) for _ in range(60)}
    for x in sorted(texts)[::3]:
        texts |= {x[1:], x + "c", x[: len(x) // 2] + "zz" + x[len(x) // 2 :]}
    values = spark.createDataFrame([(t, x) for t in ("t", "o") for x in sorted(texts)[: 90 if t == "t" else 40]], "type string, val string")
    a, b = values.select("type", F.col("val").alias("v1"), grams(F.col("val")).alias("g1")), values.select("type", F.col("val").alias("v2"), grams(F.col("val")).alias("g2"))
    every = a.join(b, "type").where("v1 < v2").select("type", "v1", "v2", gram_diff(F.col("g1"), F.col("g2")).alias("d")).collect()
    for most, differ in ((1, None), (2, 3), (5, 6)):
        got = sorted((r.type, r.v1, r.v2) for r in P.near_strings(values, most, differ).collect())
        assert got == sorted((r.type, r.v1, r.v2) for r in every if r.d <= (differ or 2 * most)) and got
    common = spark.createDataFrame([("t", f"{n:07d}" * 3) for n in range(400)], "type string, val string").select("type", F.col("val").alias("h"), grams(F.col("val")).alias("gs"))
    keys = P._gram_keys(common, 2 + P.SHARED).groupBy("key").count().agg(F.sum(F.col("count") * (F.col("count") - 1) / 2).alias("n")).first().n
    assert keys < 400 * 399 / 2


def test_counted_cube_holds_all_pairs(spark):
    """The cube by classes and cells is that of all pairs, with nulls, copies, boundaries, two types and profiles of no entity."""
    from linkrules.functions.distances import Item
    from linkrules.operators import mining as M
    from linkrules.operators import pairs as P

    items = [Item("s", "string", (0, 1)), Item("x", "number", (0, 0.5, 1)), Item("y", "number", (0, 2)), Item("g", "exact", (0,), drives=False)]
    words = ["aaaa", "aaab", "bbbb", None, "cccc", "bbbc", "*"]
    values = [(n, n % 17 if n % 10 else None, "t" if n % 5 else "o", words[n % 7], None if n % 9 == 0 else n * 7 % 20 / 2, n * 3 % 11, "pq"[n % 2] if n % 4 else None) for n in range(70)]
    values += [(n + 100, *v[1:]) for n, v in enumerate(values[:30])]
    rows = spark.createDataFrame(values, "pid long, eid long, type string, s string, x double, y int, g string")
    a, b = rows.select("type", F.col("pid").alias("u")), rows.select("type", F.col("pid").alias("v"))
    signed = P.signatures(rows, items, a.join(b, "type").where("u < v"))
    want = {(r.type, (r.t_s, r.t_x, r.t_y, r.t_g)): (r.pos, r.neg) for r in M.cube(signed, items).collect() if (r.t_s, r.t_x, r.t_y, r.t_g) != (None,) * 4}
    got = {(kind, s): (p, n) for kind, held in M.counted_cube(rows, items).items() for s, p, n in held}
    assert M.countable(rows, items) and got == want
    assert not M.countable(rows, [Item("s", "exact", (0,), drives=False), items[1]])


@pytest.mark.parametrize("name", ["a16_edit", "a16_jaccard", "a19_explain_links", "a16_cosine", "b17_label_sheet", "c8_near_edges", "c3_gamma"])
def test_pair_query_equals_sql(spark, name):
    test_query_equals_sql(spark, name)


@pytest.mark.parametrize("name", ["a16_edit", "a16_jaccard"])
def test_representatives_lose_no_pair(spark, name):
    """Pairs of representatives, with their members put in, are all pairs of pages; no two pages of one title meet but by their least."""
    from linkrules.sources import tables as T

    title = {r.pid: r.title for r in T.page_profiles(spark, DATA).where("title IS NOT NULL").collect()}
    least = {t: min(p for p in title if title[p] == t) for t in set(title.values())}
    got = {(r.u, r.v): r.d for r in registry.queries()[name](spark, DATA).collect()}
    assert {(u, v) for (u, v) in got if title[u] == title[v]} == {(least[t], p) for p, t in title.items() if p != least[t]}
    words = lambda t: set(t.split(" "))

    def edits(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, old = [i], row
            for j, y in enumerate(b, 1):
                row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (x != y)))
        return row[-1]

    near = (lambda a, b: edits(a, b) <= 5) if name == "a16_edit" else (lambda a, b: words(a) & words(b))
    for u in title:
        for v in title:
            a, b = sorted((least[title[u]], least[title[v]]))
            if u < v and a != b:
                assert ((a, b) in got) == bool(near(title[a], title[b]))


def test_overlapping_sets_meet_once(spark):
    """Each pair with a common word comes once with its counts, also where words are cut into parts."""
    from linkrules.operators import pairs as P

    sets = {n: sorted({"the", f"w{n % 5}", f"x{n % 7}"} if n % 3 else {f"y{n}", f"w{n % 5}"}) for n in range(60)}
    rows = spark.createDataFrame(list(sets.items()), "pid long, w array<string>")
    want = sorted((u, v, len(set(sets[u]) & set(sets[v])), len(sets[u]), len(sets[v])) for u in sets for v in sets if u < v and set(sets[u]) & set(sets[v]))
    for chunk in (7, 500):
        assert sorted(map(tuple, P.overlapping(rows, chunk).collect())) == want


def test_classes_give_the_measures_of_all_links(spark):
    """Found and true pairs counted by classes are those of the links of profiles."""
    from linkrules.operators import linking as L
    from linkrules.operators import pairs as P
    from linkrules.plans.settings import CUSTOMER_BLOCKS, CUSTOMER_ITEMS, CUSTOMER_RULES
    from linkrules.sources import tables as T

    rows = T.customer_profiles(spark, DATA)
    rows = rows.unionByName(rows.withColumn("pid", F.col("pid") + 5_000_000)).unionByName(rows.withColumns({"pid": F.col("pid") + 7_000_000, "eid": F.col("eid") + 7_000_000}))
    names = [i.name for i in CUSTOMER_ITEMS]
    want = L.measures(L.apply_rules(P.sides(rows, P.candidates(rows, CUSTOMER_BLOCKS).select("u", "v"), names), CUSTOMER_RULES, CUSTOMER_ITEMS), rows).first()
    one, true = L.value_classes(rows, names)
    linked = L.apply_rules(P.sides(one, L.class_candidates(one, CUSTOMER_BLOCKS), [*names, "n"]), CUSTOMER_RULES, CUSTOMER_ITEMS)
    got = L.class_counts(linked, true).agg(F.sum("found").alias("found"), F.sum("tp").alias("tp")).first()
    assert (got.found, got.tp) == (want.found, want.tp) and want.found > want.tp > 0


def test_near_by_grams_finds_all_pairs_once(spark):
    """All pairs of a gram difference of at most 1 or 2, each once, with short, empty and repetitive strings and two types."""
    from collections import Counter

    from linkrules.operators import pairs as P

    texts = ["", "a", "b", "ab", "aaa", "aaaa", "aaaaaa", "abab", "baba", "ababab", "Cust#00100", "Cust#00010", "Cust#01000", "Cust#0100", "Cust00100", "Cust.#0100", "Cust#00101", "xyz"]
    grams = lambda t: Counter(t[i : i + 2] for i in range(len(t) - 1))
    differ = lambda a, b: max(grams(a).total(), grams(b).total()) - (grams(a) & grams(b)).total()
    rows = spark.createDataFrame([("t", t) for t in texts] + [("o", t) for t in texts[:9]], "type string, val string")
    for most in (1, 2):
        want = sorted((k, a, b) for k, held in (("t", texts), ("o", texts[:9])) for a in held for b in held if a < b and differ(a, b) <= most)
        assert sorted(map(tuple, P.near_by_grams(rows, most).collect())) == want


def test_shared_anchors_count_what_two_lists_hold(spark):
    """Common anchors and their sizes, with lists whose numbers share a place in the table and values without a list."""
    from linkrules.operators import linking as L

    number = lambda h, size: (h << L.SIZE_BITS) | size
    lists = {n: [number(h, 2 + h % 5) for h in range(n, n + 1 + n % 4)] + [number((n % 3) + (1 << 16), 7), number(n % 3, 3)] * (n % 2) for n in range(12)}
    lists = {n: sorted(set(held)) for n, held in lists.items()}
    rows = spark.createDataFrame([("t", n, held) for n, held in lists.items()], "type string, val long, as array<long>")
    pairs = spark.createDataFrame([("t", a, b) for a in range(14) for b in range(a, 14)], "type string, anchor long, val long")
    size = lambda c: c & ((1 << L.SIZE_BITS) - 1)
    want = {(a, b): (round(sum(1 / size(c) for c in set(lists[a]) & set(lists[b])), 9), len(set(lists[a]) & set(lists[b]))) for a in lists for b in lists if a <= b}
    assert {(r.anchor, r.val): (round(r.arcs, 9), r.cbs) for r in L.shared_anchors(pairs, rows).collect()} == want


def test_linking_times_make_a_graph_once_a_size(spark, monkeypatch):
    """w6 makes three graphs for its twelve rows, and its links are those of the whole linker."""
    from linkrules.operators import linking as L
    from linkrules.plans import workloads as W
    from linkrules.plans.settings import CUSTOMER_BLOCKS, CUSTOMER_ITEMS, CUSTOMER_RULES

    made, plain = [], L.near_edges
    monkeypatch.setattr(L, "near_edges", lambda *a, **k: made.append(1) or plain(*a, **k))
    got = {(r.profiles, r.rules): r.links for r in W.linking_times(spark, DATA).collect()}
    assert len(made) == 3 and len(got) == 12
    rows = W._customers(spark, DATA, 10**9)
    assert got[rows.count(), 4] == L.link(rows, CUSTOMER_RULES[:4], CUSTOMER_ITEMS, theta=0.5, block_items=CUSTOMER_BLOCKS, near_only=True).count()


def test_markup_measures_are_those_of_all_links(spark, monkeypatch):
    """w10 decides on classes of equal values and makes no link of profiles; its figures are those of the links."""
    from linkrules.operators import linking as L
    from linkrules.operators import mining as M
    from linkrules.plans import workloads as W
    from linkrules.plans.settings import DOCUMENT_ITEMS
    from linkrules.sources import tables as T

    plain = L.link
    monkeypatch.setattr(L, "link", None)
    got = {r.config: (r.tp, r.found, r.truth, r.precision, r.recall, r.f1) for r in W.structured_against_markup(spark, DATA).collect()}
    assert set(got) == {"page", "supplier", "document"}
    rows, named = T.document_profiles(spark, DATA), {i.name: i for i in DOCUMENT_ITEMS}
    rules = [m.rule(named) for m in M.select_rules(M.mine(M.sample_entities(rows, 100), DOCUMENT_ITEMS, k=2), rules=3)]
    links = plain(rows, rules, DOCUMENT_ITEMS, theta=0.5, scheme=None, block_items=DOCUMENT_ITEMS[:1], near_only=True)
    assert got["document"] == tuple(L.measures(links, rows).select("tp", "found", "truth", "precision", "recall", "f1").first())


def test_lists_go_once_to_a_part(spark, monkeypatch):
    """Shared anchors send a list to a part of many pairs once, and the near edges of one value a part are those of one part."""
    from linkrules.operators import linking as L
    from linkrules.plans.settings import CUSTOMER_BLOCKS
    from linkrules.sources import tables as T

    n = 40
    lists = spark.createDataFrame([("t", v, [(a << L.SIZE_BITS) | 2 for a in range(n)]) for v in range(n)], "type string, val long, as array<long>")
    pairs = spark.createDataFrame([("t", a, b) for a in range(n) for b in range(a, n)], "type string, anchor long, val long")
    sent, plain = spark.sparkContext.accumulator(0), L._intersected

    def counted(left, right):
        sent.add(right.num_rows)
        return plain(left, right)

    monkeypatch.setattr(L, "_intersected", counted)
    got = L.shared_anchors(pairs, lists).collect()
    assert len(got) == n * (n + 1) // 2 and all((r.arcs, r.cbs) == (n / 2, n) for r in got) and sent.value == n
    monkeypatch.undo()
    edges = lambda: {(r.u, r.v): (round(r.arcs, 9), r.cbs) for r in L.near_edges(T.customer_profiles(spark, DATA), CUSTOMER_BLOCKS).collect()}
    one = edges()
    monkeypatch.setattr(L, "TAKEN", 7)
    assert edges() == one


def test_sketches_find_the_pairs_of_grams(spark, monkeypatch):
    """Near strings by sketches are those by rare grams, short ones, empty ones and several parts included."""
    import random

    from linkrules.operators import pairs as P

    r = random.Random(3)
    texts = ["", "a", "ab", "ba ab"] + ["".join(r.choice("abcd e") for _ in range(n % 45)) for n in range(150)]
    texts += ["".join(r.choice("xyz") if r.random() < 0.05 else c for c in t) for t in texts]
    rows = spark.createDataFrame(sorted({("t", t) for t in texts} | {("s", t) for t in texts[::3]}), "type string, val string")
    monkeypatch.setattr(P, "SKETCHED", 60)
    for differ in (4, 10):
        got = sorted(map(tuple, P.near_by_sketches(rows, differ).collect()))
        assert got == sorted(map(tuple, P.near_strings(rows, differ // 2, differ).collect())) and len(got) > 50


def test_link_counts_are_those_of_the_edges(spark, monkeypatch):
    """Counts by combinations are those of the pruned edges and their similarity, with nulls, copies and several parts, and no edge is made."""
    from linkrules.operators import degrees
    from linkrules.operators import linking as L
    from linkrules.plans.settings import PAGE_ITEMS

    titles = ["the same words in all of them", "the same words in all of then", "another line of other words here", "no", "na", None]
    rows = [(i, i, "p", titles[i * i % 6], None if i % 11 == 3 else i * 37 % 400, i % 4, "en" if i % 3 else None, f"d{i % 5}") for i in range(60)]
    rows += [(60 + i, i, *rows[i][2:]) for i in range(9)]
    rows = spark.createDataFrame(rows, "pid long, eid long, type string, title string, length int, paragraphs int, lang string, domain string")
    graph, want = L.edges(L.blocks(rows, PAGE_ITEMS)).cache(), {}
    for scheme in ("harmonic", "arcs", "cbs"):
        kept = L.aggregated(rows, L.prune_light(graph, scheme).select("u", "v"), PAGE_ITEMS).select("u", "v", "sim").collect()
        each = [(p, round(1e6 * r.sim)) for r in kept for p in (r.u, r.v)]
        want[scheme] = {p: [s for q, s in each if q == p] for p in range(69)}
    assert any(want["arcs"][p] != want["cbs"][p] for p in range(69))
    monkeypatch.setattr(L, "edges", None)
    monkeypatch.setattr(degrees, "OWN", 20)
    for scheme, found in want.items():
        got = degrees.link_counts(rows, PAGE_ITEMS, scheme, similarity=True).collect()
        assert {r.pid: (r.links, r.s6, r.most6) for r in got} == {p: (len(s), sum(s), max(s, default=None)) for p, s in found.items()}
        assert {r.pid: r.class_id for r in got} == {p: p % 60 if p >= 60 else p for p in range(69)}


def test_wildcard_query_reads_all_customers(spark):
    """a18 meets every customer and every noisy copy, each pair once, by a plan that does not join the pairs to profiles again."""
    from linkrules.sources import tables as T

    held = [(r.pid, "*" if r.pid % 200 == 0 else r.segment, r.balance) for r in T.customer_profiles(spark, DATA).collect()]
    held = sorted(r for r in held if None not in r)
    want = [(a[0], b[0]) for n, a in enumerate(held) for b in held[n + 1 :] if (a[1] == b[1] or "*" in (a[1], b[1])) and abs(a[2] - b[2]) <= 50 + 1e-9]
    found = registry.queries()["a18_wildcard"](spark, DATA)
    assert sorted(map(tuple, found.collect())) == want and any(v > 1_000_000 for _, v in want) and any(u % 5 for u, _ in want)
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Join Inner") == 3


def test_segments_find_all_near_strings(spark):
    """Pairs within 2, 3 and 5 edits by segments are those of all pairs, with short and empty strings and two types."""
    import random

    from linkrules.operators import pairs as P

    r = random.Random(5)
    texts = ["", "a", "ab", "ba ab", "aaaaaa", "aaaaaaaa"] + ["".join(r.choice("abcd é") for _ in range(n % 37)) for n in range(120)]
    change = lambda c: {0: "x", 1: "", 2: c + "q"}.get(r.randrange(30), c)
    texts += ["".join(map(change, t)) for t in texts]
    rows = spark.createDataFrame(sorted({("t", t) for t in texts} | {("s", t) for t in texts[::3]}), "type string, val string")
    every = rows.alias("a").join(rows.alias("b"), F.expr("a.type = b.type AND a.val < b.val")).select("a.type", F.col("a.val").alias("v1"), F.col("b.val").alias("v2"))
    for most in (2, 3, 5):
        want = sorted(map(tuple, every.where(F.levenshtein("v1", "v2") <= most).collect()))
        assert sorted(map(tuple, P.near_by_segments(rows, most).collect())) == want and len(want) > 50


def test_distances_are_computed_once(spark):
    """A pair's edit distance stands once in the plans of the similarity and of signatures, and is 0 to null as before."""
    from linkrules.functions.distances import Item
    from linkrules.operators import linking as L
    from linkrules.operators import mining as M

    item = Item("s", "string", (0, 2))
    rows = spark.createDataFrame([(1, "t", "abcd"), (2, "t", "abcd"), (3, "t", "abxy"), (4, "t", "wxyz"), (5, "t", None)], "pid long, type string, s string")
    pairs = spark.createDataFrame([(1, 2), (1, 3), (1, 4), (1, 5)], "u long, v long")
    scored = L.similar(L.aggregated(rows, pairs, [item]), 0.1)
    both = L.P.sides(rows.drop("type"), pairs, ["s"]).withColumns({"type": F.lit("t"), "w": F.lit(1)})
    signed = M.weighted_signatures(both, [item])
    for df in (scored, signed):
        assert df._jdf.queryExecution().optimizedPlan().toString().count("levenshtein(") == 1
    assert {r.v: r.d_s for r in L.P.distances(rows, pairs, [item]).collect()} == {2: 0.0, 3: 2.0, 4: None, 5: None}
    assert {(r.t_s, r.w) for r in signed.collect()} == {(0, 1), (1, 1), (None, 2)}


def test_near_edges_of_copies_are_made_by_classes(spark, monkeypatch):
    """Edges and links of profiles with copies are those of profiles that are each a class; few rows are made before the members."""
    from linkrules.operators import linking as L
    from linkrules.plans.settings import CUSTOMER_BLOCKS, CUSTOMER_ITEMS, CUSTOMER_RULES
    from linkrules.sources import tables as T

    base = T.customer_profiles(spark, DATA).where("eid < 60")
    rows = base
    for k in (1, 2):
        rows = rows.unionByName(base.withColumn("pid", F.col("pid") - F.lit(k * 10_000_000)))
    rows = rows.localCheckpoint()
    plain, made = L.member_classes, []

    def found(mean):
        edges = {(r.u, r.v): (round(r.arcs, 9), r.cbs) for r in L.near_edges(rows, CUSTOMER_BLOCKS).collect()}
        links = L.link(rows, CUSTOMER_RULES, CUSTOMER_ITEMS, theta=0.5, mean=mean, block_items=CUSTOMER_BLOCKS, near_only=True).collect()
        return edges, {(r.u, r.v): (round(r.sim, 9), tuple(r.rules)) for r in links}, len(links)

    for mean in ("harmonic", "arithmetic"):
        got = found(mean)
        own = lambda p, names, keep=(): plain(p.withColumn("own__", F.col("pid")), [*names, "own__"], keep)
        monkeypatch.setattr(L, "member_classes", own)
        assert got == found(mean) and got[2] == len(got[1]) > 0 and all(u < v for u, v in got[0])
        monkeypatch.undo()
    one = L.member_classes(rows, [i.name for i in CUSTOMER_BLOCKS])
    by = L.near_edges(rows, CUSTOMER_BLOCKS, one=one).agg(F.count("*").alias("n"), F.sum("pairs").alias("pairs")).first()
    assert by.pairs == len(got[0]) and by.n * 4 < by.pairs
