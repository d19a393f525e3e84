import pytest
from pyspark.sql import functions as F

from linkrules.functions import distances as D
from linkrules.functions.distances import Item
from linkrules.operators import linking as L
from linkrules.operators import mining as M
from linkrules.operators import pairs as P
from linkrules.operators import patterns as G
from linkrules.operators.clusters import connected_components
from linkrules.sources.tables import ProfileGraph

ITEMS = [Item("name", "exact"), Item("sex", "exact"), Item("height", "number", (0, 0.2)), Item("weight", "number", (10,)), Item("race", "exact"), Item("born", "exact"), Item("friend", "exact")]
ROWS = [
    (1, 1, "t", "john", "m", 1.7, 80, None, None, None),
    (2, 1, "t", "john", "m", 1.7, None, None, None, None),
    (3, 2, "t", "peter", "f", 1.7, None, None, None, None),
    (4, 2, "t", "peter", "f", 1.5, None, "asian", None, None),
    (5, 3, "t", "peter", "f", None, 80, None, None, 4),
    (6, 3, "t", "peter", None, None, 75, None, None, 4),
    (7, 4, "t", "rob", None, None, None, None, "1998", None),
    (8, 4, "t", "rob", None, None, None, None, "1998", None),
]
SCHEMA = "pid long, eid long, type string, name string, sex string, height double, weight int, race string, born string, friend long"


def found(spark, rows, k):
    named = {i.name: i for i in ITEMS}
    return {m.text(named): m.support for m in M.mine(spark.createDataFrame(rows, SCHEMA), ITEMS, k)}


def test_worked_mining_example(spark):
    published = [r if r[0] != 1 else (*r[:6], None, *r[7:]) for r in ROWS]
    assert found(spark, published, 1) == {"weight<=10": 1, "friend<=0": 1, "born<=0": 1, "height<=0.2,name<=0": 2, "height<=0.2,sex<=0": 2}
    assert found(spark, published, 2) == {"height<=0.2,name<=0": 2, "height<=0.2,sex<=0": 2}
    literal = found(spark, ROWS, 1)
    assert "weight<=10" not in literal and literal["name<=0,weight<=10"] == 1


def test_idle_items_are_counted_alike(spark):
    rows = spark.createDataFrame(ROWS, SCHEMA)
    idle = [Item(i.name, i.kind, i.thresholds, i.name not in ("sex", "name")) for i in ITEMS]
    assert M.mine(rows, idle, 1) == M.mine_all_pairs(rows, ITEMS, 1)


BLOCKS = {"b11": (1, 6, 8), "b12": (2, 9), "b21": (1, 3, 8), "b22": (2, 4, 9), "b31": (1, 3, 8), "b32": (6, 9), "b41": (1, 2, 3, 4, 6, 8), "b42": (1, 3, 6, 8), "b43": (2, 4, 9), "b44": (1, 2, 3, 8)}


def test_worked_graph_example(spark):
    members = spark.createDataFrame([(k, p, len(v)) for k, v in BLOCKS.items() for p in v], "block string, pid long, size long")
    for chunk in (2000, 2):  # whole blocks and blocks cut into parts
        rows = {(r.u, r.v): r for r in L.weighted(L.edges(members, chunk)).collect()}
        assert len(rows) == 18
        one = rows[1, 2]
        assert one.z1 == pytest.approx(5 / 3) and one.z2 == 6 and one.w == pytest.approx(0.285714, abs=1e-6) and one.mean == pytest.approx(0.247242, abs=1e-6)
    kept = {(r.u, r.v) for r in L.prune_light(L.edges(members)).collect()}
    assert set(rows) - kept == {(1, 4), (2, 6), (3, 4), (4, 6), (4, 8), (6, 9)}


def test_scalars(spark):
    row = spark.range(1).select(*(D.value_prob(F.lit(k)).alias(f"k{k}") for k in (10, 60, 100)), D.item_sim(F.lit(1.0), 4).alias("a"), D.item_sim(F.lit(0.0), 0).alias("b"), D.item_sim(F.lit(1.0), 0).alias("c"), D.item_sim(F.lit(9.0), 4).alias("d")).first()
    assert row.k10 == pytest.approx(0.993307, abs=1e-6) and row.k60 == 0.5 and row.k100 == pytest.approx(0.017986, abs=1e-6)
    assert (row.a, row.b, row.c, row.d) == (0.75, 1.0, 0.0, 0.0)


def test_dates(spark):
    rows = spark.createDataFrame([("2/25/87",), ("25-02-1978",), ("1978-02-25",)], "x string")
    assert [str(r[0]) for r in rows.select(D.parsed_date(F.col("x"))).collect()] == ["1987-02-25", "1978-02-25", "1978-02-25"]


def test_patterns(spark):
    nodes = spark.createDataFrame([(i, "loc" if i in (5, 7) else "person") for i in range(1, 10)], "pid long, type string")
    e = [(1, 2, "husband_of"), (2, 1, "wife_of"), (3, 4, "friends"), (4, 3, "friend"), (5, 8, "address_of"), (5, 9, "address_of"), (8, 5, "lives_at"), (8, 9, "husband_of"), (9, 5, "lives_at"), (9, 8, "wife_of")]
    graph = ProfileGraph(nodes, None, spark.createDataFrame(e, "src long, dst long, rela string"))
    two = G.Pattern((("x", "person"), ("y", "person")))
    assert G.match(graph, two, injective=True, unordered=True).count() == 21
    shared = G.Pattern((("x", "person"), ("p", "loc"), ("y", "person")), (("x", "lives_at", "p"), ("y", "lives_at", "p")))
    assert [tuple(r) for r in G.match(graph, shared, injective=True, unordered=True).collect()] == [(8, 5, 9)]
    assert G.match(graph, shared).count() == 4  # homomorphisms
    couples = G.Pattern((("a", "person"), ("b", "person"), ("c", "person"), ("d", "person")), (("a", "husband_of", "b"), ("c", "husband_of", "d")))
    assert {frozenset(r) for r in G.match(graph, couples, injective=True).collect()} == {frozenset((1, 2, 8, 9))}


def test_near_strings_miss_nothing(spark):
    words = ["", "a", "ab", "ba", "abc", "abd", "xabc", "abcdefgh", "abcdefgx", "bcdefgh", "zzzz", "zzz", "é"]
    values = spark.createDataFrame([("t", w) for w in words], "type string, val string")
    for most in (1, 2):
        got = {(r.v1, r.v2) for r in P.near_strings(values, most).collect()}
        every = values.select(F.col("val").alias("a")).join(values.select(F.col("val").alias("b")), F.col("a") < F.col("b")).where(F.levenshtein("a", "b") <= most)
        assert {(r.a, r.b) for r in every.collect()} <= got


def test_components(spark):
    edges = [(1, 2), (2, 3), (3, 4), (9, 8), (7, 7), (None, 3)] + [(100 + i, 101 + i) for i in range(40)]
    got = {r.node: r.component for r in connected_components(spark, spark.createDataFrame(edges, "u long, v long")).collect()}
    assert all(got[n] == 1 for n in (1, 2, 3, 4)) and got[9] == got[8] == 8 and all(got[100 + i] == 100 for i in range(41))
    assert connected_components(spark, spark.createDataFrame([], "u long, v long")).count() == 0


def test_components_of_a_long_rising_path(spark):
    n = 3000
    rows = connected_components(spark, spark.range(n).selectExpr("id AS u", "id + 1 AS v")).collect()
    assert len(rows) == n + 1 and {r.component for r in rows} == {0}


def test_measures(spark):
    rows = spark.createDataFrame([(1, 1, "t"), (2, 1, "t"), (3, 2, "t")], "pid long, eid long, type string")
    none = spark.createDataFrame([], "u long, v long")
    m = L.measures(none, rows).first()
    assert (m.tp, m.found, m.truth, m.precision, m.recall) == (0, 0, 1, None, 0.0)
