"""Applying link rules: blocking, the weighted graph of blocks, aggregated similarity, decision, clusters."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkrules.functions.distances import EPS, Item, day_number, item_sim, value_prob
from linkrules.operators import pairs as P
from linkrules.operators.rules import Rule, all_hold
from linkrules.plans.scratch import Scratch

TINY = 1e-12
SIZE_BITS = 26


def grams_of(item: Item, gamma: float | None) -> float:
    """The greatest number of differing grams in a block: gamma in [threshold + 1, 2 * threshold], the latter by default."""
    if gamma is None:
        return 2 * item.most
    if not min(item.most + 1, 2 * item.most) <= gamma <= 2 * item.most:
        raise ValueError(f"gamma of {item.name} must lie between {item.most + 1:g} and {2 * item.most:g}")
    return gamma


def near_values(held: DataFrame, item: Item, gamma: float | None = None, hashed: bool = False) -> DataFrame:
    """(type, anchor, val): for each value, those near it, itself included; held has type, val.

    Near means at most gamma differing grams for strings and the threshold for numbers and dates. `hashed` gives strings by
    their hashes.
    """
    values = held.select("type", "val").distinct()
    hashed = hashed and item.kind == "string"
    if hashed and item.most > 0 and grams_of(item, gamma) in (1, 2):
        values = values.select("type", F.xxhash64("val").alias("val"), F.col("val").alias("text"))
        met = P.near_by_grams(values, int(grams_of(item, gamma)), "text")
    elif hashed:
        met = near_values(held, item, gamma)
        return met.select("type", F.xxhash64("anchor").alias("anchor"), F.xxhash64("val").alias("val"))
    elif item.most == 0:
        return values.select("type", F.col("val").alias("anchor"), "val")
    elif item.kind == "string":
        met = P.near_strings(values, int(item.most), int(grams_of(item, gamma)))
    else:
        met = P.near_numbers(values, item.most)
    # both directions of a pair from one row, as a union would make the pairs twice
    way = lambda a, b: F.struct(F.col(a).alias("anchor"), F.col(b).alias("val"))
    both = met.select("type", F.inline(F.array(way("v1", "v2"), way("v2", "v1"))))
    return both.unionAll(values.select("type", "val", "val"))


def held_values(profiles: DataFrame, item: Item, *keep: str) -> DataFrame:
    """(type, pid, val) and the kept columns, dates as day numbers; text dates meet as strings."""
    val = day_number(F.col(item.name)) if item.kind == "days" else F.col(item.name)
    return profiles.where(F.col(item.name).isNotNull()).select("type", "pid", val.alias("val"), *keep)


def anchors(held: DataFrame, near: DataFrame) -> DataFrame:
    """(type, anchor, size): the blocks of two profiles or more; of those with the same members, one.

    Sizes and prints of members come from the values and how many profiles hold each, so no member is listed.
    """
    h = F.xxhash64("pid")
    values = held.groupBy("type", "val").agg(F.count("*").alias("n"), F.bit_xor(h).alias("h1"), F.sum(F.pmod(F.xxhash64("pid", F.lit(1)), F.lit(1 << 30))).alias("h2"))
    print_ = near.join(values, ["val", "type"]).groupBy("anchor", "type").agg(F.sum("n").alias("size"), F.bit_xor("h1").alias("h1"), F.sum("h2").alias("h2")).where("size > 1")
    return print_.groupBy("type", "size", "h1", "h2").agg(F.min("anchor").alias("anchor")).select("type", "anchor", "size")


def blocks(profiles: DataFrame, items: list[Item], gamma: float | None = None) -> DataFrame:
    """(block, rho, pid, size): one block for each value of an item, of the profiles whose value is near it.

    Blocks of one profile are dropped, and blocks of an item with the same members count once.
    """
    out = []
    for item in items:
        held = held_values(profiles, item)
        near = near_values(held, item, gamma)
        one = anchors(held, near)
        members = near.join(one, ["type", "anchor"]).join(held, ["type", "val"])
        out.append(members.select(F.xxhash64(F.lit(item.name), "type", F.col("anchor").cast("string")).alias("block"), F.lit(item.name).alias("rho"), "type", "pid", "size"))
    return reduce(DataFrame.unionByName, out)


#: How many values a task of shared_anchors() takes with all their pairs.
TAKEN = 500


def shared_anchors(pairs: DataFrame, lists: DataFrame) -> DataFrame:
    """(type, anchor, val, arcs, cbs): what the anchor lists of two values have in common, for pairs (type, anchor, val).

    lists has (type, val, as), numbers that hold an anchor's hash and its block's size. Values are dealt to parts; a list goes
    once to each part that has a pair with it, not once with each pair.
    """
    parts = -(-lists.count() // TAKEN) or 1
    part = lambda k: F.pmod(F.col(k), F.lit(parts)).alias("part")
    keyed = pairs.select(F.xxhash64("type", "anchor").alias("ka"), F.xxhash64("type", "val").alias("kv"), "type", "anchor", "val")
    asked = keyed.select(part("ka"), F.col("kv").alias("k")).unionAll(keyed.select(part("ka"), "ka")).distinct()
    packed = lists.select(F.xxhash64("type", "val").alias("k"), "as").mapInArrow(_packed, "k long, as binary")
    sent = asked.join(P.shuffled(packed), "k").select("part", "k", "as")
    kinds = {f.name: f.dataType.simpleString() for f in pairs.schema}
    made = f"type string, anchor {kinds['anchor']}, val {kinds['val']}, arcs double, cbs long"
    return keyed.select(part("ka"), "*").groupBy("part").cogroup(sent.groupBy("part")).applyInArrow(_intersected, made)


def _packed(batches):
    """The lists as the bytes of their numbers, which pass through joins and to Python without a step per number."""
    import pyarrow as pa

    for b in batches:
        made = [v.values.to_numpy().tobytes() for v in b.column("as")]
        yield pa.RecordBatch.from_arrays([b.column("k"), pa.array(made, pa.binary())], ["k", "as"])


def _intersected(pairs, lists):
    import numpy as np
    import pyarrow as pa

    k, held = lists.column("k").to_numpy(), [np.frombuffer(v.as_buffer(), "int64") for v in lists.column("as")]
    coded = pa.array(np.concatenate([*held, np.array([], "int64")])).dictionary_encode()
    code = coded.indices.to_numpy()
    inverse = 1.0 / (coded.dictionary.to_numpy() & ((1 << SIZE_BITS) - 1))
    begin = np.cumsum([0, *map(len, held)])
    order = np.argsort(k)
    k = k[order]

    def row(column):
        """Where each value's list is, and whether it has one."""
        v = pairs.column(column).to_numpy()
        at = np.minimum(np.searchsorted(k, v), max(len(k) - 1, 0))
        return (order[at], k[at] == v) if len(k) else (at, np.zeros(len(v), bool))

    (a, has_a), (b, has_b) = row("ka"), row("kv")
    rows = np.flatnonzero(has_a & has_b)
    rows = rows[np.argsort(a[rows], kind="stable")]
    a, b = a[rows], b[rows]
    arcs, cbs, table = np.zeros(len(rows)), np.zeros(len(rows), "int64"), np.zeros(len(inverse))
    starts = np.flatnonzero(np.r_[True, a[1:] != a[:-1]]) if len(a) else np.array([], "int64")
    for s, e in zip(starts, np.r_[starts[1:], len(a)]):
        own = code[begin[a[s]] : begin[a[s] + 1]]
        table[own] = inverse[own]
        got = table[np.concatenate([code[begin[i] : begin[i + 1]] for i in b[s:e]])]
        at = np.r_[0, np.cumsum(begin[b[s : e - 1] + 1] - begin[b[s : e - 1]])]
        arcs[s:e], cbs[s:e] = np.add.reduceat(got, at), np.add.reduceat((got > 0).astype("int64"), at)
        table[own] = 0
    out = pairs.select(["type", "anchor", "val"]).take(pa.array(rows))
    return out.append_column("arcs", pa.array(arcs)).append_column("cbs", pa.array(cbs))


def member_classes(profiles: DataFrame, names: list[str], keep: tuple[str, ...] = ()) -> DataFrame:
    """(type, <names>, <keep>, pid, n, members): the profiles of equal values as one: the least of them, how many and which they are."""
    return profiles.groupBy("type", *names, *keep).agg(F.min("pid").alias("pid"), F.count("*").alias("n"), F.collect_list("pid").alias("members"))


def member_pairs(rows: DataFrame, one: DataFrame) -> DataFrame:
    """Rows (u, v, ...) of classes as rows of all their profiles u < v; a class with itself gives the pairs within it."""
    a, b = one.select(F.col("pid").alias("u"), F.col("members").alias("us")), one.select(F.col("pid").alias("v"), F.col("members").alias("vs"))
    met = rows.join(P.shuffled(a), "u").join(P.shuffled(b), "v")
    each = met.withColumn("x", F.explode("us")).withColumn("y", F.explode("vs")).where((F.col("u") != F.col("v")) | (F.col("x") < F.col("y")))
    return each.select(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"), *(c for c in rows.columns if c not in ("u", "v")))


def near_edges(profiles: DataFrame, items: list[Item], gamma: float | None = None, scratch: Scratch | None = None, one: DataFrame | None = None) -> DataFrame:
    """(u, v, arcs, cbs) of the pairs of profiles whose values are near each other for at least one driving item.

    edges() joins all members of a block, also those that are near its anchor only. Such a pair is farther apart than the
    thresholds for this item, so it can satisfy no rule through it. Here the pairs come from the near values, and what
    the blocks of an item give a pair of values is computed once for all profiles that hold them: the common anchors of
    the two values. An item gives its share to the pairs that are near each other in it; items that do not drive give
    theirs to the pairs of the others. The mean is over the pairs made.

    Weights depend on values only, so the pairs are made of classes of equal values, and those of profiles come last, without being
    written or shuffled. With `one`, the member_classes() of these items or more, the rows are those of classes, a class of
    several profiles with itself too, and `pairs`, how many pairs of profiles each stands for.
    """
    scratch = scratch or Scratch(profiles.sparkSession, "near")
    if one is None:
        one = scratch.keep(member_classes(profiles, [i.name for i in items]), "classes")
        return member_pairs(near_edges(profiles, items, gamma, scratch, one).drop("pairs"), one)
    stands = lambda u, v, p, q: F.when(F.col(u) == F.col(v), F.expr(f"{p} * ({p} - 1) div 2")).otherwise(F.col(p) * F.col(q)).alias("pairs")
    found, parts = [], {}
    for item in items:
        # texts are replaced by their hashes, which are cheaper keys
        key = F.xxhash64 if item.kind == "string" else F.col
        held = held_values(profiles, item).select("type", "pid", key("val").alias("val"))
        near = near_values(held_values(profiles, item), item, gamma, hashed=True)
        if item.drives and item.most > 0:
            near = scratch.keep(near, "near")
        large = anchors(held, near)
        mine = held_values(one, item, "n").select("type", "pid", key("val").alias("val"), "n")
        if not item.drives or item.most == 0:
            parts[item.name] = large.select("type", F.col("anchor").alias("val"), F.col("size").alias("n"))
            if not item.drives:
                continue
            same = mine.select("type", F.col("pid").alias("u"), "val", "n").join(P.shuffled(mine.select("type", F.col("pid").alias("v"), "val")), ["val", "type"]).where("u < v OR u = v AND n > 1")
            found.append(same.select("u", "v"))
            continue
        # an anchor's hash and its block's size in one number: sets of numbers are intersected by hashing, structs are not
        packed = F.xxhash64("anchor").bitwiseAND(F.lit(~((1 << SIZE_BITS) - 1))).bitwiseOR(F.least("size", F.lit((1 << SIZE_BITS) - 1)))
        lists = scratch.keep(near.join(P.shuffled(large), ["anchor", "type"]).groupBy("val", "type").agg(F.collect_list(packed).alias("as")), "lists")
        weights = scratch.keep(shared_anchors(near.where(F.col("anchor") <= F.col("val")), lists), "weights")
        a, b = mine.select("type", F.col("pid").alias("x"), F.col("val").alias("anchor"), F.col("n").alias("p")), mine.select("type", F.col("pid").alias("y"), "val", F.col("n").alias("q"))
        wide = weights.join(P.shuffled(a), ["anchor", "type"]).join(P.shuffled(b), ["val", "type"]).where("x < y OR x <> y AND anchor <> val OR x = y AND p > 1")
        wide = scratch.keep(wide.select(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"), "arcs", "cbs", stands("x", "y", "p", "q")), "wide")
        parts[item.name] = wide
        found.append(wide.select("u", "v"))
    if all("arcs" in part.columns for part in parts.values()):
        pairs = None
    else:
        pairs = scratch.keep(reduce(DataFrame.unionAll, found).distinct(), "pairs")
    shares = []
    for item in items:
        part = parts[item.name]
        if "arcs" in part.columns:
            shares.append(part.select("u", "v", "arcs", "cbs", "pairs"))
        else:
            value = lambda side, key=F.xxhash64 if item.kind == "string" else F.col: key(f"{side}_{item.name}")
            both = P.sides(one, pairs, ["type", item.name, "n"]).where(F.col(f"a_{item.name}") == F.col(f"b_{item.name}"))
            both = both.select("u", "v", F.col("a_type").alias("type"), value("a").alias("val"), stands("u", "v", "a_n", "b_n")).join(part, ["val", "type"])
            shares.append(both.select("u", "v", (1 / F.col("n")).alias("arcs"), F.lit(1).cast("long").alias("cbs"), "pairs"))
    every = reduce(DataFrame.unionAll, shares)
    return every.groupBy("u", "v").agg(F.sum("arcs").alias("arcs"), F.sum("cbs").alias("cbs"), F.max("pairs").alias("pairs"))


def edges(members: DataFrame, chunk: int = 2000) -> DataFrame:
    """(u, v, arcs, cbs): profiles that share a block, the sum of 1 / size and the number of shared blocks.

    A block above `chunk` profiles is cut into parts, and every pair of parts is a join key of its own, so no task
    holds a large block.
    """
    parts = F.greatest(F.lit(1), F.ceil(F.col("size") / chunk)).cast("int")
    rows = members.select("block", "pid", "size", parts.alias("parts"), F.pmod(F.xxhash64("pid"), parts.cast("long")).cast("int").alias("part"))
    every = F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda o: F.struct(F.least(o, F.col("part")).alias("i"), F.greatest(o, F.col("part")).alias("j")))
    dealt = rows.select("block", "pid", "size", "part", F.explode(every).alias("k")).select("block", "pid", "size", "part", "k.i", "k.j")
    a = dealt.select("block", "i", "j", "size", F.col("pid").alias("u"), F.col("part").alias("pu"))
    b = dealt.select("block", "i", "j", F.col("pid").alias("v"), F.col("part").alias("pv"))
    met = a.join(b, ["block", "i", "j"]).where((F.col("u") < F.col("v")) & (F.least("pu", "pv") == F.col("i")) & (F.greatest("pu", "pv") == F.col("j")))
    return met.groupBy("u", "v").agg(F.sum(1 / F.col("size")).alias("arcs"), F.count("*").alias("cbs"))


def weighted(graph: DataFrame, scheme: str = "harmonic") -> DataFrame:
    """Adds w and mean: the edge weight and the harmonic mean of all weights, from one global aggregate; a row counts as many
    times as its column `pairs` says, if there is one."""
    held = [c for c in graph.columns if c == "pairs"]
    times = F.col("pairs") if held else F.lit(1)
    z = graph.agg(F.sum(times).alias("n"), F.max("arcs").alias("z1"), F.max("cbs").alias("z2"), F.sum(times / F.col("arcs")).alias("s1"), F.sum(times / F.col("cbs")).alias("s2"))
    w1, w2 = F.col("arcs") / F.col("z1"), F.col("cbs") / F.col("z2")
    weight = {"harmonic": 2 * w1 * w2 / (w1 + w2), "arcs": w1, "cbs": w2}[scheme]
    inverse = {"harmonic": (F.col("z1") * F.col("s1") + F.col("z2") * F.col("s2")) / 2, "arcs": F.col("z1") * F.col("s1"), "cbs": F.col("z2") * F.col("s2")}[scheme]
    return graph.join(F.broadcast(z), F.lit(True)).select("u", "v", "arcs", "cbs", weight.alias("w"), (F.col("n") / inverse).alias("mean"), "z1", "z2", *held)


def prune_light(graph: DataFrame, scheme: str = "harmonic", mean: str = "harmonic") -> DataFrame:
    """Edges of at least the mean weight."""
    rows = weighted(graph, scheme)
    if mean == "arithmetic":
        times = F.col("pairs") if "pairs" in rows.columns else F.lit(1)
        rows = rows.drop("mean").join(F.broadcast(rows.agg((F.sum(F.col("w") * times) / F.sum(times)).alias("mean"))), F.lit(True))
    return rows.where(F.col("w") >= F.col("mean") - TINY)


def with_frequencies(profiles: DataFrame, items: list[Item]) -> DataFrame:
    """The profiles with k_<item>, how many profiles of their type hold the same value, and of, how many there are."""
    named = profiles.join(F.broadcast(profiles.groupBy("type").agg(F.count("*").alias("of"))), "type")
    for i in items:
        freq = P.value_index(profiles, i).select("type", F.col("val").alias(i.name), F.col("freq").alias(f"k_{i.name}"))
        named = named.join(P.shuffled(freq), ["type", i.name], "left")
    return named


def aggregated(profiles: DataFrame, pairs: DataFrame, items: list[Item], a: float = 0.1, b: float = 60, clip: bool = True, scale: str = "absolute", scratch: Scratch | None = None, counted: bool = False) -> DataFrame:
    """The pairs with distances d_<item> and sim, their similarity weighted by the rarity of the values they hold.

    An item counts where both profiles have it and its distance is within the greatest threshold. `counted` profiles come
    with_frequencies() already.
    """
    scratch = scratch or Scratch(profiles.sparkSession, "similarity")
    named = profiles if counted else scratch.keep(with_frequencies(profiles, items), "named")
    d = P.distances(named, pairs, items, (*(f"k_{i.name}" for i in items), "of"))
    total = F.col("a_of")
    terms = []
    for i in items:
        pr = (value_prob(F.col(f"a_k_{i.name}"), a, b, scale, total) + value_prob(F.col(f"b_k_{i.name}"), a, b, scale, total)) / 2
        terms.append(F.when(F.col(f"d_{i.name}").isNotNull(), item_sim(F.col(f"d_{i.name}"), i.most, clip) * pr).otherwise(F.lit(0.0)))
    return d.withColumn("sim", reduce(lambda x, y: x + y, terms))


def similar(rows: DataFrame, theta: float = 1.0) -> DataFrame:
    return rows.where(F.col("sim") >= theta - EPS)


def fired(rules: list[Rule], items: list[Item]) -> Column:
    """Numbers of the rules whose left side holds, over columns a_ and b_."""
    named = {i.name: i for i in items}
    marks = [F.when(all_hold(r.left, named), F.lit(n)) for n, r in enumerate(rules)]
    return F.filter(F.array(*marks) if marks else F.array().cast("array<int>"), lambda x: x.isNotNull())


def apply_rules(rows: DataFrame, rules: list[Rule], items: list[Item]) -> DataFrame:
    """Pairs that satisfy at least one rule, with the numbers of those."""
    return rows.withColumn("rules", fired(rules, items)).where(F.size("rules") > 0)


def driving(rules: list[Rule], items: list[Item]) -> list[Item] | None:
    """Items that hold every pair a rule can link, or None where a rule has no constraint on one of them.

    A rule needs one of its constraints only: an item that another rule needs anyway, else numbers before exact values before
    strings. An item gets the greatest threshold that a rule asks of it, not its own.
    """
    named = {i.name: i for i in items if i.drives}
    wanted: dict[str, float] = {}
    order = ["number", "days", "exact", "string"]
    held = [{c.name: c.threshold for c in r.left if c.kind == "attr_attr" and c.name == c.other and c.name in named and c.threshold <= named[c.name].most} for r in rules]
    for h in sorted(held, key=len):
        if not h:
            return None
        n = min(h, key=lambda n: (n not in wanted or wanted[n] < h[n], order.index(named[n].kind) if named[n].kind in order else len(order), n))
        wanted[n] = max(h[n], wanted.get(n, 0))
    return [Item(n, named[n].kind, tuple(sorted({0, t}))) for n, t in wanted.items()] or None


def needed(rules: list[Rule], items: list[Item]) -> Item | None:
    """A number item that every rule constrains, with the greatest threshold that a rule asks of it: no other pair is linked."""
    for i in items:
        held = [[c.threshold for c in r.left if c.kind == "attr_attr" and c.name == c.other == i.name and c.threshold <= i.most] for r in rules]
        if i.kind == "number" and held and all(held) and max(map(min, held)) > 0:
            return Item(i.name, i.kind, (0, max(map(min, held))))
    return None


def near_similar(profiles: DataFrame, rules: list[Rule], items: list[Item], theta: float | None = 1.0, gamma: float | None = None, scheme: str = "harmonic", mean: str = "harmonic", block_items: list[Item] | None = None, cross_source: bool = False, scratch: Scratch | None = None, **similarity) -> tuple[DataFrame, DataFrame]:
    """(u, v, pairs, a_ and b_ of the items, sim) of near_edges() after both prunes, of classes of equal values, and the classes.

    Weights, similarity and rules depend on values only, so what holds for two classes holds for all their profiles. If a rule
    has other constraints than distances of one name, each profile is a class of its own.
    """
    scratch = scratch or Scratch(profiles.sparkSession, "link")
    blocked = block_items or items
    names = list(dict.fromkeys(i.name for i in [*blocked, *items]))
    if any(c.kind != "attr_attr" or c.name != c.other for r in rules for c in r.left):
        profiles, names = profiles.withColumn("own__", F.col("pid")), [*names, "own__"]
    named = with_frequencies(profiles, items)
    one = scratch.keep(member_classes(named, names, (*(f"k_{i.name}" for i in items), "of", *(["source"] if cross_source else []))), "classes")
    graph = scratch.keep(near_edges(profiles, blocked, gamma, scratch, one), "edges")
    pairs = prune_light(graph, scheme, mean).select("u", "v", "pairs")
    if cross_source:
        pairs = P.sides(one, pairs, ["source"]).where("a_source <> b_source").select("u", "v", "pairs")
    rows = aggregated(one, pairs, items, scratch=scratch, counted=True, **similarity)
    return rows if theta is None else similar(rows, theta), one


def link(
    profiles: DataFrame,
    rules: list[Rule],
    items: list[Item],
    theta: float | None = 1.0,
    gamma: float | None = None,
    scheme: str | None = "harmonic",
    mean: str = "harmonic",
    block_items: list[Item] | None = None,
    cross_source: bool = False,
    equality_only: bool = False,
    near_only: bool = False,
    scratch: Scratch | None = None,
    **similarity,
) -> DataFrame:
    """(u, v, sim, rules): linked pairs. theta=None and scheme=None switch off their prunes; no rules: similarity alone.

    near_only takes the graph from near_edges(), for tables whose blocks hold far more pairs than are near each other;
    without a weight scheme only the pairs within a greatest threshold are made.
    """
    scratch = scratch or Scratch(profiles.sparkSession, "link")
    profiles = scratch.keep(profiles, "profiles")
    if near_only and scheme is None:
        # no weight is asked for, so the pairs that a rule can link are enough, without rules those within a threshold
        drivers = driving(rules, block_items or items) or block_items or items
        graph = scratch.keep(P.candidates(profiles, drivers).select("u", "v"), "pairs")
    elif near_only:
        rows, one = near_similar(profiles, rules, items, theta, gamma, scheme, mean, block_items, cross_source, scratch, **similarity)
        if equality_only:
            rules = [r.equality_only() for r in rules]
        rows = apply_rules(rows, rules, items) if rules else rows.withColumn("rules", F.array().cast("array<int>"))
        return member_pairs(rows.select("u", "v", "sim", "rules"), one)
    else:
        graph = scratch.keep(edges(scratch.keep(blocks(profiles, block_items or items, gamma), "blocks")), "edges")
    pairs = prune_light(graph, scheme, mean).select("u", "v") if scheme else graph.select("u", "v")
    if cross_source:
        pairs = P.sides(profiles, pairs, ["source"]).where("a_source <> b_source").select("u", "v")
    rows = aggregated(profiles, pairs, items, scratch=scratch, **similarity)
    rows = rows if theta is None else similar(rows, theta)
    if equality_only:
        rules = [r.equality_only() for r in rules]
    rows = apply_rules(rows, rules, items) if rules else rows.withColumn("rules", F.array().cast("array<int>"))
    return rows.select("u", "v", "sim", "rules")


def all_pairs(profiles: DataFrame) -> DataFrame:
    """Every pair of one type: the naive way, for reference on small inputs only."""
    a, b = profiles.select("type", F.col("pid").alias("u")), profiles.select(F.col("type").alias("o"), F.col("pid").alias("v"))
    return a.join(b, (F.col("type") == F.col("o")) & (F.col("u") < F.col("v"))).select("u", "v")


def link_all_pairs(profiles: DataFrame, rules: list[Rule], items: list[Item], theta: float | None = None) -> DataFrame:
    rows = aggregated(profiles, all_pairs(profiles), items)
    rows = rows if theta is None else similar(rows, theta)
    return (apply_rules(rows, rules, items) if rules else rows.withColumn("rules", F.array().cast("array<int>"))).select("u", "v", "sim", "rules")


def stage_counts(profiles: DataFrame, rules: list[Rule], items: list[Item], theta: float = 1.0) -> DataFrame:
    """(step, stage, pairs, true_pairs) after each prune."""
    scratch = Scratch(profiles.sparkSession, "stages")
    profiles = scratch.keep(profiles, "profiles")
    graph = scratch.keep(edges(scratch.keep(blocks(profiles, items), "blocks")), "edges")
    light = scratch.keep(prune_light(graph), "light")
    near = scratch.keep(similar(aggregated(profiles, light.select("u", "v"), items, scratch=scratch), theta), "near")
    done = apply_rules(near, rules, items)
    stages = [("edges", graph), ("weight", light), ("similarity", near), ("links", done)]
    out = []
    for n, (name, rows) in enumerate(stages):
        both = P.sides(profiles.drop("type"), rows.select("u", "v"), ["eid"])
        out.append(both.agg(F.count("*").alias("pairs"), F.count_if(P.same_entity()).alias("true_pairs")).select(F.lit(n).alias("step"), F.lit(name).alias("stage"), "pairs", "true_pairs"))
    return reduce(DataFrame.unionAll, out)


def measures(links: DataFrame, profiles: DataFrame) -> DataFrame:
    """tp, found, truth, precision, recall, f1 of linked pairs; null where nothing was found or is true."""
    truth = P.entity_pairs(profiles).select("u", "v", F.lit(1).alias("t"))
    rows = links.select("u", "v", F.lit(1).alias("l")).join(truth, ["u", "v"], "full")
    counts = rows.agg(F.count(F.col("l") + F.col("t")).alias("tp"), F.count("l").alias("found"), F.count("t").alias("truth"))
    return rated(counts)


def rated(counts: DataFrame, *keep: str) -> DataFrame:
    """The kept columns, tp, found and truth with precision, recall and f1."""
    p, r = F.try_divide(F.col("tp"), F.col("found")), F.try_divide(F.col("tp"), F.col("truth"))
    return counts.select(*keep, "tp", "found", "truth", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f1"))


def value_classes(profiles: DataFrame, names: list[str], keep: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """(type, <names>, pid, n): the profiles of equal values as one, the least of them, and how many they are; and
    (u, v, same): of how many pairs of profiles of one entity two such classes, or one with itself, are made.

    Rules and similarity depend on values only, so decisions on classes hold for all their profiles.
    """
    held = profiles.withColumn("class__", F.min("pid").over(Window.partitionBy("type", *names)))
    one = held.groupBy("type", *names, *keep, F.col("class__").alias("pid")).agg(F.count("*").alias("n"))
    every = held.where(F.col("eid").isNotNull()).groupBy("type", "eid", "class__").agg(F.count("*").alias("n"))
    a, b = every.select("type", "eid", F.col("class__").alias("u"), F.col("n").alias("p")), every.select("type", "eid", F.col("class__").alias("v"), F.col("n").alias("q"))
    both = a.join(P.shuffled(b), ["type", "eid"]).where("u <= v")
    return one, both.select("u", "v", F.expr("if(u = v, p * (p - 1) div 2, p * q)").alias("same")).groupBy("u", "v").agg(F.sum("same").alias("same"))


def class_candidates(one: DataFrame, items: list[Item], beside: Item | None = None) -> DataFrame:
    """(u, v): the candidates among classes, near in `beside` too where it is given, and each class of several profiles with itself."""
    inside = one.where((F.col("n") > 1) & F.coalesce(*(F.col(i.name).cast("string") for i in items if i.drives)).isNotNull())
    return P.candidates(one, items, beside).select("u", "v").unionAll(inside.select(F.col("pid").alias("u"), F.col("pid").alias("v")))


def class_counts(linked: DataFrame, true: DataFrame) -> DataFrame:
    """Adds found and tp, how many pairs of profiles linked classes (u, v, a_n, b_n) stand for and how many are true."""
    rows = linked.withColumn("found", F.expr("if(u = v, a_n * (a_n - 1) div 2, a_n * b_n)"))
    return rows.join(P.shuffled(true), ["u", "v"], "left").withColumn("tp", F.coalesce("same", F.lit(0))).drop("same")


def dataset_summary(profiles: DataFrame, columns: list[str]) -> DataFrame:
    """profiles, attributes, true pairs and the mean share of nulls in percent."""
    nulls = reduce(lambda x, y: x + y, [F.avg(F.col(c).isNull().cast("int")) for c in columns])
    truth = P.entity_pairs(profiles).agg(F.count("*").alias("true_pairs"))
    return profiles.agg(F.count("*").alias("profiles"), F.round(100 * nulls / len(columns), 3).alias("null_percent")).join(truth, F.lit(True)).select("profiles", F.lit(len(columns)).alias("attributes"), "true_pairs", "null_percent")


def ambiguous(links: DataFrame, profiles: DataFrame, columns: list[str]) -> DataFrame:
    """Links outside the truth whose profiles agree on all columns: no rule could tell them apart."""
    both = P.sides(profiles, links.select("u", "v"), ["eid", *columns])
    alike = reduce(lambda x, y: x & y, [F.col(f"a_{c}").eqNullSafe(F.col(f"b_{c}")) for c in columns])
    return both.where(~P.same_entity() & alike).select("u", "v")


def reduction(profiles: DataFrame, stages: list[tuple[str, DataFrame]]) -> DataFrame:
    """(stage, pairs, kept_true, completeness, reduction): what each prune leaves of the true pairs and of all pairs."""
    n = F.col("n")
    every = profiles.groupBy("type").agg(F.count("*").alias("n")).agg(F.sum(F.floor(n * (n - 1) / 2)).cast("long").alias("every"))
    truth = P.entity_pairs(profiles).select("u", "v")
    total = truth.agg(F.count("*").alias("truth"))
    out = []
    for name, rows in stages:
        hits = rows.select("u", "v").join(truth.withColumn("t", F.lit(1)), ["u", "v"], "left").agg(F.count("*").alias("pairs"), F.count("t").alias("kept_true"))
        one = hits.join(F.broadcast(every), F.lit(True)).join(F.broadcast(total), F.lit(True))
        out.append(one.select(F.lit(name).alias("stage"), "pairs", "kept_true", F.round(F.try_divide("kept_true", "truth"), 6).alias("completeness"), F.round(1 - F.try_divide("pairs", "every"), 6).alias("reduction")))
    return reduce(DataFrame.unionAll, out)


def cluster_pairs(clusters: DataFrame) -> DataFrame:
    """(u, v): all pairs within a cluster (node, component), for measures over the closure of links."""
    a, b = clusters.select("component", F.col("node").alias("u")), clusters.select("component", F.col("node").alias("v"))
    return a.join(b, "component").where("u < v").select("u", "v")


def explain_links(profiles: DataFrame, links: DataFrame, rules: list[Rule], items: list[Item]) -> DataFrame:
    """(u, v, rule, item, threshold, left_value, right_value, distance): each constraint of each rule that links a pair."""
    named = {i.name: i for i in items}
    rows = []
    for n, r in enumerate(rules):
        for c in sorted(r.left):
            rows.append((n, c))
    used = list(dict.fromkeys(c.name for _, c in rows))
    both = apply_rules(P.sides(profiles, links.select("u", "v"), used), rules, items)
    each = [
        F.struct(F.lit(n).alias("rule"), F.lit(c.name).alias("item"), F.lit(float(c.threshold)).alias("threshold"), F.col(f"a_{c.name}").cast("string").alias("left_value"),
                 F.col(f"b_{c.name}").cast("string").alias("right_value"), named[c.name].distance(F.col(f"a_{c.name}"), F.col(f"b_{c.name}")).alias("distance"))
        for n, c in rows
    ]
    out = both.select("u", "v", "rules", F.explode(F.array(*each)).alias("e")).where(F.array_contains("rules", F.col("e.rule")))
    return out.select("u", "v", "e.*")
