"""Mining irreducible link rules from profiles with known entities.

A pair of profiles is reduced to the index of the least threshold that it meets for each item. Pairs with equal
indexes behave alike in every itemset, so their counts - the signature cube - hold all that the level-wise search
needs: an itemset's support and its violations are sums over the cube rows that it dominates. The cube has at most
2 (1+s)^n rows whatever the number of pairs, and only the cube reaches the driver, behind a check of its size.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkrules.functions.distances import EPS, Item, as_number, numeric, wild
from linkrules.operators import pairs as P
from linkrules.plans.scratch import Scratch
from linkrules.operators.rules import Rule, all_hold, attr, link_rule, show

CUBE_ROWS = 200_000


@dataclass(frozen=True)
class Mined:
    """A completed itemset: item name -> threshold index, with its support."""

    type: str
    itemset: tuple[tuple[str, int], ...]
    support: int

    def rule(self, items: dict[str, Item]) -> Rule:
        return link_rule(*(attr(n, items[n].thresholds[t]) for n, t in self.itemset))

    def text(self, items: dict[str, Item]) -> str:
        return ",".join(f"{n}<={items[n].thresholds[t]:g}" for n, t in sorted(self.itemset))


def search_space(n: int, s: int) -> int:
    return (1 + s) ** n


def cube(signed: DataFrame, items: list[Item]) -> DataFrame:
    """type, t_<item>..., pos, neg: how many pairs of one entity and of two share a signature."""
    return signed.groupBy("type", *(f"t_{i.name}" for i in items)).agg(F.count_if("same").alias("pos"), F.count_if(~F.col("same")).alias("neg"))


def equal_pairs(profiles: DataFrame, names: list[str]) -> DataFrame:
    """(type, pairs): pairs that agree on all names, by index arithmetic on the composite value."""
    n = F.col("n")
    held = profiles.dropna(subset=names).groupBy("type", *names).agg(F.count("*").alias("n"))
    return held.groupBy("type").agg(F.sum(F.floor(n * (n - 1) / 2)).cast("long").alias("pairs"))


class Counts:
    """Support and violations of itemsets of one type, from its cube rows."""

    def __init__(self, rows: list[tuple[tuple, int, int]], names: list[str]) -> None:
        self.rows, self.at = rows, {n: k for k, n in enumerate(names)}

    def of(self, itemset: Iterable[tuple[str, int]]) -> tuple[int, int]:
        need = [(self.at[n], t) for n, t in itemset]
        pos = neg = 0
        for sig, p, q in self.rows:
            if all(sig[k] is not None and sig[k] <= t for k, t in need):
                pos, neg = pos + p, neg + q
        return pos, neg


def looser(a: Iterable[tuple[str, int]], b: Iterable[tuple[str, int]]) -> bool:
    held = dict(b)
    return all(n in held and held[n] <= t for n, t in a)


def absorb(done: dict, itemset: tuple, support: int) -> None:
    """Adds a completed itemset unless one that is done implies it, and drops those that it implies."""
    if any(looser(o, itemset) for o in done):
        return
    for o in [o for o in done if looser(itemset, o)]:
        del done[o]
    done[itemset] = support


def search(counts: Counts, items: list[Item], k: int, most: int | None = None) -> tuple[dict[tuple, int], int]:
    """(completed itemsets with support, itemsets tested), level by level.

    An itemset with fewer than k positives cannot become frequent and complete, so it is dropped with all above it.
    """
    done: dict[tuple, int] = {}
    tested = 0
    level: list[tuple] = []
    for n, t in sorted((i.name, t) for i in items for t in range(len(i.thresholds))):
        pos, neg = counts.of([(n, t)])
        tested += 1
        if pos >= k:
            if neg == 0:
                absorb(done, ((n, t),), pos)
            else:
                level.append(((n, t),))
    single = [s[0] for s in level]
    for _ in range(2, len(items) + 1):
        if len(level) <= 1:
            break
        onward: list[tuple] = []
        for base in level:
            for n, t in single:
                if n <= base[-1][0]:
                    continue
                itemset = (*base, (n, t))
                if any(looser(o, itemset) for o in done):
                    continue
                pos, neg = counts.of(itemset)
                tested += 1
                if most and tested > most:
                    raise RuntimeError(f"more than {most} itemsets")
                if pos < k:
                    continue
                if neg == 0:
                    absorb(done, itemset, pos)
                else:
                    onward.append(itemset)
        level = onward
    return done, tested


def mine(profiles: DataFrame, items: list[Item], k: int = 1, pairs: DataFrame | None = None, most: int | None = None) -> list[Mined]:
    """The frequent irreducible link rules of each entity type.

    Every itemset needs a driving item; items that do not drive (of few values) are tested on the pairs of the
    others, and itemsets made of them alone are counted by composite keys.
    """
    scratch = Scratch(profiles.sparkSession, "mine")
    if pairs is None:
        profiles = scratch.keep(profiles, "profiles")
    out: list[Mined] = []
    for kind, rows in sorted(cube_rows(profiles, items, pairs, scratch).items()):
        done, _ = search(Counts(rows, [i.name for i in items]), items, k, most)
        out += [Mined(kind, s, n) for s, n in sorted(done.items(), key=lambda x: (-x[1], x[0]))]
    return out


def cube_rows(profiles: DataFrame, items: list[Item], pairs: DataFrame | None = None, scratch: Scratch | None = None) -> dict[str, list[tuple[tuple, int, int]]]:
    """type -> (signature, pos, neg) of the pairs given, or of all pairs near each other in at least one item."""
    scratch = scratch or Scratch(profiles.sparkSession, "cube")
    if pairs is None and countable(profiles, items):
        return counted_cube(profiles, items, scratch)
    signed = scratch.keep(P.signatures(profiles, items, pairs), "signed")
    out: dict[str, list] = {}
    for r in small(cube(signed, items)):
        out.setdefault(r["type"], []).append((tuple(r[f"t_{i.name}"] for i in items), r["pos"], r["neg"]))
    idle = [i.name for i in items if not i.drives]
    missing = unseen(profiles, signed, items, idle) if idle and pairs is None else {}
    return {kind: rows + missing.get(kind, []) for kind, rows in out.items()}


def small(table: DataFrame) -> list:
    """The rows of a cube, refused if they are too many for the driver."""
    rows = table.limit(CUBE_ROWS + 1).collect()
    if len(rows) > CUBE_ROWS:
        raise RuntimeError("the signature cube is too large for the driver: use fewer items or thresholds")
    return rows


def counted(items: list[Item]) -> list[Item]:
    """Items whose near pairs can be counted over cells of equal values: numbers, and those that do not drive."""
    return [i for i in items if i.kind == "number" or not i.drives]


def countable(profiles: DataFrame, items: list[Item]) -> bool:
    """Whether counted_cube() serves: strings drive, beside one to four counted items without a wildcard."""
    cells = counted(items)
    if not 0 < len(cells) <= 4 or any(i.kind != "string" for i in items if i not in cells) or any(i.kind not in ("number", "exact") for i in cells):
        return False
    return not any(profiles.agg(*(F.coalesce(F.bool_or(wild(F.col(i.name))), F.lit(False)).alias(i.name) for i in cells)).first())


def weighted_signatures(pairs: DataFrame, items: list[Item], side: str = "a_{}", other: str = "b_{}") -> DataFrame:
    """(type, t_<item>..., w): the sum of w over pairs of classes of one signature."""
    made = [i.distance(F.col(side.format(i.name)), F.col(other.format(i.name))).alias(f"d_{i.name}") for i in items]
    # as a row of its own: a bucket names its distance several times and would compute it each time
    held = pairs.select("type", "w", F.inline(F.array(F.struct(*made))))
    return held.select("type", *(i.bucket(F.col(f"d_{i.name}")).alias(f"t_{i.name}") for i in items), "w").groupBy("type", *(f"t_{i.name}" for i in items)).agg(F.sum("w").alias("w"))


def near_cells(profiles: DataFrame, items: list[Item]) -> DataFrame:
    """(type, t_<item>..., w): the pairs of profiles that are near each other in all of the counted items, by signature.

    Profiles of equal values are one cell; numbers meet by neighbouring buckets, exact values by equality. Pairs are met in
    both orders, and a cell meets itself.
    """
    value = lambda i: as_number(F.col(i.name)) if i.kind == "number" else F.col(i.name)
    cells = profiles.select("type", *(value(i).alias(i.name) for i in items)).dropna().groupBy("type", *(i.name for i in items)).agg(F.count("*").alias("n"))
    numbers, keys = [i for i in items if i.kind == "number"], [i.name for i in items if i.kind != "number"]
    x, y = cells, cells
    for i in numbers:
        b = F.floor(F.col(i.name) / (i.most + EPS))
        x, y = x.withColumn(f"b_{i.name}", F.explode(F.array(b - 1, b, b + 1))), y.withColumn(f"b_{i.name}", b)
    if not numbers:
        pairs = cells.select("type", *(F.lit(0).alias(f"t_{k}") for k in keys), (F.col("n") * (F.col("n") - 1)).alias("w"))
        return pairs.groupBy("type", *(f"t_{k}" for k in keys)).agg((F.sum("w") / 2).cast("long").alias("w"))
    held = [f"b_{i.name}" for i in numbers]
    x = x.select("type", *keys, *held, F.col("n").alias("p"), *(F.col(i.name).alias(f"x_{i.name}") for i in numbers))
    y = y.select("type", *keys, *held, F.col("n").alias("q"), *(F.col(i.name).alias(f"y_{i.name}") for i in numbers))
    met = x.join(P.shuffled(y), ["type", *keys, *held])
    same = F.lit(True)
    for i in numbers:
        same = same & (F.col(f"x_{i.name}") == F.col(f"y_{i.name}"))
        met = met.withColumn(f"t_{i.name}", i.bucket(numeric(F.col(f"x_{i.name}"), F.col(f"y_{i.name}"), i.most)))
    met = met.where(reduce(lambda a, b: a & b, [F.col(f"t_{i.name}").isNotNull() for i in numbers]))
    met = met.withColumns({f"t_{k}": F.lit(0) for k in keys}).withColumn("w", F.col("p") * (F.col("q") - same.cast("long")))
    return met.groupBy("type", *(f"t_{i.name}" for i in items)).agg((F.sum("w") / 2).cast("long").alias("w"))


def counted_cube(profiles: DataFrame, items: list[Item], scratch: Scratch | None = None) -> dict[str, list[tuple[tuple, int, int]]]:
    """type -> the cube rows (signature, pos, neg) of all pairs that are near each other in at least one item.

    Profiles with the same values are one class, so copies make no pairs. Only pairs near in a string are met one by one;
    for numbers and items of few values the pairs near in each set of items are counted over cells, and those
    near in no more than the set follow by inclusion and exclusion downwards.
    """
    scratch = scratch or Scratch(profiles.sparkSession, "cube")
    names, cells = [i.name for i in items], counted(items)
    strings = [i for i in items if i not in cells]
    where = [names.index(i.name) for i in cells]
    sig = lambda r: tuple(r[f"t_{n}"] for n in names)
    one = scratch.keep(profiles.groupBy("type", *names).agg(F.min("pid").alias("pid"), F.count("*").alias("n")), "classes")
    total: dict[tuple, int] = {}
    for i in strings:
        # the pairs near in this string and in none of the strings before it
        met = P.sides(one.drop("type"), P.expand(one, P.similar_values(one, i), i), [*names, "n"])
        for before in strings[: strings.index(i)]:
            met = met.where(before.distance(F.col(f"a_{before.name}"), F.col(f"b_{before.name}")).isNull())
        for r in small(weighted_signatures(met.withColumn("w", F.col("a_n") * F.col("b_n")), items)):
            total[r["type"], sig(r)] = total.get((r["type"], sig(r)), 0) + r["w"]
    inside = one.where(F.coalesce(*(F.col(i.name) for i in strings)).isNotNull() & (F.col("n") > 1)) if strings else one.limit(0)
    for r in small(weighted_signatures(inside.withColumn("w", F.expr("n * (n - 1) div 2")), items, "{}", "{}")):
        total[r["type"], sig(r)] = total.get((r["type"], sig(r)), 0) + r["w"]
    for (kind, s), w in _near_in_no_string(profiles, items, cells).items():
        # what is near in a string too was met above
        w -= sum(m for (o, t), m in total.items() if o == kind and tuple(t[x] for x in where) == s and any(t[names.index(i.name)] is not None for i in strings))
        full = tuple(s[where.index(x)] if x in where else None for x in range(len(names)))
        total[kind, full] = total.get((kind, full), 0) + w
    every = profiles.where(F.col("eid").isNotNull()).groupBy("type", "eid", *names).agg(F.min("pid").alias("pid"), F.count("*").alias("n"))
    side = lambda at: every.select("type", "eid", F.col("pid").alias(f"{at}_pid"), *(F.col(x).alias(f"{at}_{x}") for x in (*names, "n")))
    both = side("a").join(P.shuffled(side("b")), ["type", "eid"]).where("a_pid <= b_pid")
    both = both.withColumn("w", F.expr("if(a_pid = b_pid, a_n * (a_n - 1) div 2, a_n * b_n)"))
    true = {(r["type"], sig(r)): r["w"] for r in small(weighted_signatures(both, items))}
    out: dict[str, list] = {kind: [] for kind, _ in total}
    for (kind, s), w in total.items():
        pos = true.get((kind, s), 0)
        if w:
            out[kind].append((s, pos, w - pos))
    return out


def _near_in_no_string(profiles: DataFrame, items: list[Item], cells: list[Item]) -> dict[tuple, int]:
    """(type, signature of the counted items) -> pairs, near in exactly those of the counted items, whatever the strings."""
    from itertools import combinations

    sets = [c for n in range(len(cells), 0, -1) for c in combinations(cells, n)]
    parts = [near_cells(profiles, list(c)).select("type", *((F.col(f"t_{i.name}") if i in c else F.lit(None).cast("int")).alias(f"t_{i.name}") for i in cells), "w") for c in sets]
    held = {(r["type"], tuple(r[f"t_{i.name}"] for i in cells)): r["w"] for r in small(reduce(DataFrame.unionAll, parts))}
    out: dict[tuple, int] = {}
    for kind, s in sorted(held, key=lambda x: sum(t is None for t in x[1])):
        wider = [w for (o, t), w in out.items() if o == kind and t != s and all(x is None or x == y for x, y in zip(s, t))]
        out[kind, s] = held[kind, s] - sum(wider)
    return {k: w for k, w in out.items() if w}


def unseen(profiles: DataFrame, signed: DataFrame, items: list[Item], idle: list[str]) -> dict[str, list]:
    """Cube rows for pairs that agree on idle items only and so were never generated.

    For every set of idle items the pairs that agree on it are counted by composite keys, those of one entity by
    the entity pairs; what the generated pairs hold already is taken off, by inclusion and exclusion downwards.
    """
    from itertools import combinations

    names = [i.name for i in items]
    sets = [c for n in range(len(idle), 0, -1) for c in combinations(idle, n)]
    kinds = [r["type"] for r in profiles.select("type").distinct().collect()]
    one = P.sides(profiles, P.entity_pairs(profiles), idle)
    total: dict[tuple, tuple[int, int]] = {}
    for s in sets:
        agree = [F.coalesce(F.col(f"a_{n}") == F.col(f"b_{n}"), F.lit(False)) for n in s]
        every = {r["type"]: r["pairs"] for r in equal_pairs(profiles, list(s)).collect()}
        cond = agree[0]
        for x in agree[1:]:
            cond = cond & x
        same = {r["type"]: r["n"] for r in one.where(cond).groupBy("type").agg(F.count("*").alias("n")).collect()}
        seen_cond = F.lit(True)
        for n in s:
            seen_cond = seen_cond & F.col(f"t_{n}").isNotNull()
        seen = {r["type"]: (r["p"], r["n"]) for r in signed.where(seen_cond).groupBy("type").agg(F.count_if("same").alias("p"), F.count_if(~F.col("same")).alias("n")).collect()}
        for kind in kinds:
            p, n = seen.get(kind, (0, 0))
            pos = same.get(kind, 0)
            total[kind, s] = (pos - p, every.get(kind, 0) - pos - n)
    out: dict[str, list] = {}
    for kind in kinds:
        left: dict[tuple, tuple[int, int]] = {}
        for s in sets:
            above = [left[o] for o in left if set(s) < set(o)]
            left[s] = (total[kind, s][0] - sum(x[0] for x in above), total[kind, s][1] - sum(x[1] for x in above))
        out[kind] = [(tuple(0 if n in s else None for n in names), p, n) for s, (p, n) in left.items() if p or n]
    return out


def mine_all_pairs(profiles: DataFrame, items: list[Item], k: int = 1) -> list[Mined]:
    """The miner over all pairs of one type: the reference that the other must equal."""
    a, b = profiles.select("type", F.col("pid").alias("u")), profiles.select(F.col("type").alias("o"), F.col("pid").alias("v"))
    every = a.join(b, (F.col("type") == F.col("o")) & (F.col("u") < F.col("v"))).select("type", "u", "v")
    return mine(profiles, items, k, pairs=every)


def itemset_counts(signed: DataFrame, items: list[Item], sets: list[tuple[tuple[str, int], ...]]) -> DataFrame:
    """(itemset, pos, neg) of the itemsets given, in one aggregate."""
    named = {i.name: i for i in items}
    columns = []
    for k, s in enumerate(sets):
        cond = F.lit(True)
        for n, t in s:
            cond = cond & (F.coalesce(F.col(f"t_{n}"), F.lit(99)) <= t)
        columns += [F.count_if(cond & F.col("same")).alias(f"p{k}"), F.count_if(cond & ~F.col("same")).alias(f"n{k}")]
    row = signed.agg(*columns)
    text = lambda s: ",".join(f"{n}<={named[n].thresholds[t]:g}" for n, t in s)
    each = [F.struct(F.lit(text(s)).alias("itemset"), F.col(f"p{k}").alias("pos"), F.col(f"n{k}").alias("neg")) for k, s in enumerate(sets)]
    return row.select(F.explode(F.array(*each)).alias("r")).select("r.*")


def select_rules(mined: list[Mined], rules: int | None = None, constraints: int | None = None) -> list[Mined]:
    """Most supported first, then fewer constraints, then by name; stops before too many distinct constraints."""
    out: list[Mined] = []
    for m in sorted(mined, key=lambda m: (-m.support, len(m.itemset), m.itemset)):
        if rules is not None and len(out) >= rules:
            break
        held = {c for o in [*out, m] for c in o.itemset}
        if constraints is None or len(held) <= constraints:
            out.append(m)
    return out


def sample_entities(profiles: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """About n profiles, whole entities of least hash first; deterministic under any partitioning."""
    key = F.md5(F.concat_ws("-", F.lit(seed), F.coalesce("eid", -F.col("pid")).cast("string")))
    return profiles.withColumn("key__", key).orderBy("key__", "pid").limit(n).drop("key__")


def mine_by_lattice(profiles: DataFrame, items: list[Item], k: int = 1) -> list[Mined]:
    """The miner level by level over the pairs themselves: every level is one aggregate with two counts an itemset.

    It serves as a check of the cube: the pairs, not the signatures, are counted anew for each level. Every item must
    drive.
    """
    scratch = Scratch(profiles.sparkSession, "lattice")
    signed = scratch.keep(P.signatures(profiles, items), "signed")
    out: list[Mined] = []
    for kind in sorted(r["type"] for r in signed.select("type").distinct().collect()):
        mine_rows = signed.where(F.col("type") == kind)
        level = [((i.name, t),) for i in sorted(items, key=lambda i: i.name) for t in range(len(i.thresholds))]
        done: dict[tuple, int] = {}
        single: list[tuple] = []
        while level:
            counts = mine_rows.agg(*(c for n, s in enumerate(level) for c in _two_counts(s, n))).first()
            onward = []
            for n, itemset in enumerate(level):
                if any(looser(o, itemset) for o in done) or counts[f"p{n}"] < k:
                    continue
                if counts[f"n{n}"] == 0:
                    absorb(done, itemset, counts[f"p{n}"])
                else:
                    onward.append(itemset)
            single = single or [s[0] for s in onward]
            level = [(*base, one) for base in onward for one in single if one[0] > base[-1][0]] if len(onward) > 1 else []
            level = [s for s in level if not any(looser(o, s) for o in done)]
        out += [Mined(kind, s, n) for s, n in sorted(done.items(), key=lambda x: (-x[1], x[0]))]
    return out


def _two_counts(itemset: tuple[tuple[str, int], ...], n: int) -> list:
    cond = F.lit(True)
    for name, t in itemset:
        cond = cond & F.coalesce(F.col(f"t_{name}") <= t, F.lit(False))
    return [F.count_if(cond & F.col("same")).alias(f"p{n}"), F.count_if(cond & ~F.col("same")).alias(f"n{n}")]


def rule_precision(profiles: DataFrame, pairs: DataFrame, rules: list[Rule], items: list[Item]) -> DataFrame:
    """(rule, found, tp, precision) of each rule on held-out pairs, in one aggregate."""
    named = {i.name: i for i in items}
    used = list(dict.fromkeys([*(i.name for i in items), "eid"]))
    both = P.sides(profiles, pairs, used)
    hit = [F.struct(F.lit(show(r.left)).alias("rule"), F.count_if(all_hold(r.left, named)).alias("found"), F.count_if(all_hold(r.left, named) & P.same_entity()).alias("tp")) for r in rules]
    rows = both.agg(F.array(*hit).alias("rows")).select(F.explode("rows").alias("r")).select("r.*")
    return rows.withColumn("precision", F.round(F.try_divide("tp", "found"), 6))


def label_sheet(scored: DataFrame, bands: list[float], per_band: int, seed: int = 1) -> DataFrame:
    """(u, v, band): pairs to be labelled by hand, `per_band` of each band of similarity, those of least hash.

    scored has u, v, sim; a pair belongs to the highest band whose lower bound it reaches; pairs below all go.
    """
    band = F.lit(None).cast("int")
    for n, low in enumerate(sorted(bands)):
        band = F.when(F.col("sim") >= low, F.lit(n)).otherwise(band)
    rows = scored.select("u", "v", band.alias("band")).where("band IS NOT NULL")
    order = Window.partitionBy("band").orderBy(F.md5(F.concat_ws("-", F.lit(seed), "u", "v")), "u", "v")
    return rows.withColumn("n", F.row_number().over(order)).where(F.col("n") <= per_band).drop("n")
