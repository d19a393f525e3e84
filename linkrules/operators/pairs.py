"""Pairs of profiles within an item's greatest distance, found over distinct values.

similar_values() computes the distances of pairs of distinct values; distance_table() keeps them for profile pairs that are
given. Strings within one edit meet by what is left of them without one character, others by a segment that edits leave
whole, numbers and dates by neighbouring buckets, everything else by equality, so no strategy compares all
pairs. A wildcard value meets every value of its type.
"""

from __future__ import annotations

import zlib
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkrules.functions.binding import let
from linkrules.functions.distances import EPS, JOINED, Item, as_number, day_number, gram_diff, grams, wild


def shuffled(rows: DataFrame) -> DataFrame:
    """Rows whose joins shuffle both sides. The planner takes a compressed file's size for its rows' and would send whole
    tables of profiles through the driver."""
    return rows.hint("merge")


def value_index(profiles: DataFrame, item: Item, by: tuple[str, ...] = ("type",)) -> DataFrame:
    """(type, val, freq): the distinct values of an item and how many profiles hold each."""
    return profiles.where(F.col(item.name).isNotNull()).groupBy(*by, F.col(item.name).alias("val")).agg(F.count("*").alias("freq"))


#: How many of the rarest grams two near strings must share to be compared.
SHARED = 3


def _gram_keys(rows: DataFrame, n: int) -> DataFrame:
    """(type, h, key): a key for every SHARED of each value's rarest n grams, under one order of all grams."""
    each = rows.select("type", "h", F.explode("gs").alias("gram"))
    often = each.groupBy("type", "gram").agg(F.count("*").alias("n"))
    ranked = each.join(often, ["type", "gram"]).groupBy("type", "h").agg(F.slice(F.sort_array(F.collect_list(F.struct("n", "gram"))), 1, n).alias("rare"))
    held = ranked.select("type", "h", F.transform("rare.gram", lambda x: F.xxhash64(x)).alias("p"))
    at = lambda i: F.element_at("p", i)
    upto = lambda i, end: F.when(i <= end, F.sequence(i, F.greatest(i, end))).otherwise(F.array().cast("array<int>"))
    size = F.size("p")
    triples = F.flatten(F.transform(upto(F.lit(1), size - 2), lambda i: F.flatten(F.transform(upto(i + 1, size - 1), lambda j: F.transform(upto(j + 1, size), lambda k: F.xxhash64(at(i), at(j), at(k)))))))
    return held.select("type", "h", F.explode(triples).alias("key"))


def near_by_grams(values: DataFrame, differ: int, text: str = "val") -> DataFrame:
    """(type, v1, v2): pairs of distinct strings v1 < v2 whose gram difference is at most `differ`, 1 or 2; `text` is the
    column of the strings where val stands for them.

    Two such strings hold the same grams after at most `differ` are taken from each, so they share a hash of what is left.
    The pair is kept only where the grams taken from one are not among those taken from the other, which is so for one
    of the shared hashes, so every pair is met once and no pair that is too far.
    """
    hs = F.transform(grams(F.col(text)), lambda g: F.xxhash64(g))
    none = F.lit(None).cast("long")
    left = lambda key, x, y: F.struct(key.alias("key"), x.alias("x"), y.alias("y"))

    def cuts(held: Column, whole: Column) -> Column:
        one = F.transform(held, lambda h: left(whole.bitwiseXOR(h), h, none))
        two = F.flatten(F.transform(held, lambda h, i: F.transform(F.slice(held, i + 2, F.size(held)), lambda g: left(whole.bitwiseXOR(h).bitwiseXOR(g), h, g))))
        return F.concat(F.array(left(whole, none, none)), one, *([two] if differ > 1 else []))

    each = let(hs, lambda held: let(F.aggregate(held, F.xxhash64("type"), lambda a, h: a.bitwiseXOR(h)), lambda whole: cuts(held, whole)))
    # few values give many keys, so they are dealt out first
    keyed = values.repartition(int(values.sparkSession.conf.get("spark.sql.shuffle.partitions")), "val").select("type", "val", F.inline(each))
    a, b = keyed.select("key", "type", F.col("val").alias("v1"), F.col("x").alias("x1"), F.col("y").alias("y1")), keyed.select("key", "type", F.col("val").alias("v2"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    met = a.join(shuffled(b), ["key", "type"]).where(F.col("v1") < F.col("v2"))
    both = reduce(lambda p, q: p | q, [F.coalesce(F.col(p) == F.col(q), F.lit(False)) for p in ("x1", "y1") for q in ("x2", "y2")])
    return met.where(~both).select("type", "v1", "v2")


def near_strings(values: DataFrame, most: int, differ: int | None = None) -> DataFrame:
    """(type, v1, v2): pairs of distinct strings v1 < v2 whose gram difference is at most `differ`, 2 * most by default.

    Edit distance d changes at most 2d grams, so no pair within `most` edits is missed. Of the rarest differ + SHARED grams
    two such values have SHARED in common, so they meet by a key of SHARED grams, which few values hold. That needs a value
    of differ + SHARED grams at least; two shorter values meet by their number of grams instead. A value meets by its 64-bit hash.
    """
    differ = 2 * most if differ is None else differ
    if differ in (1, 2):
        return near_by_grams(values, differ)
    # few values take long, so they are dealt out first; grams are compared by their hashes
    dealt = values.repartition(int(values.sparkSession.conf.get("spark.sql.shuffle.partitions")), "val")
    rows = dealt.select("type", "val", F.xxhash64("val").alias("h"), F.transform(grams(F.col("val")), lambda g: F.xxhash64(g)).alias("gs"))
    keys = _gram_keys(rows, differ + SHARED)
    a, b = keys.select("type", "key", F.col("h").alias("h1")), keys.select("type", "key", F.col("h").alias("h2"))
    met = a.join(shuffled(b), ["type", "key"]).where("h1 < h2").select("type", "h1", "h2").distinct()
    x, y = rows.select("type", F.col("h").alias("h1"), F.col("val").alias("x"), F.col("gs").alias("g1")), rows.select("type", F.col("h").alias("h2"), F.col("val").alias("y"), F.col("gs").alias("g2"))
    both = met.join(shuffled(x), ["type", "h1"]).join(shuffled(y), ["type", "h2"])
    both = both.where((F.greatest(F.size("g1"), F.size("g2")) >= differ + SHARED) & (F.abs(F.size("g1") - F.size("g2")) <= differ))
    near = both.where(gram_diff(F.col("g1"), F.col("g2")) <= differ).select("type", F.least("x", "y").alias("v1"), F.greatest("x", "y").alias("v2"))
    short = values.where(F.length("val") <= differ + SHARED).select("type", "val", F.greatest(F.length("val") - 1, F.lit(0)).alias("n"))
    x = short.select("type", F.col("val").alias("v1"), F.explode(F.sequence(F.col("n") - differ, F.col("n") + differ)).alias("n"))
    y = short.select("type", F.col("val").alias("v2"), "n")
    few = x.join(shuffled(y), ["type", "n"]).where(F.col("v1") < F.col("v2")).where(gram_diff(grams(F.col("v1")), grams(F.col("v2"))) <= differ)
    return near.unionByName(few.select("type", "v1", "v2"))


#: How many values a task of near_by_sketches() compares with the others.
SKETCHED = 2000


def near_by_sketches(values: DataFrame, differ: int) -> DataFrame:
    """(type, v1, v2): pairs of distinct strings v1 < v2 whose gram difference is at most `differ`.

    A sketch of 256 bits holds, for each bit, whether an odd number of a string's grams fall on it. Strings within `differ` differ
    in at most 2 * differ grams, so in as many bits at most; what is left is compared by its grams. All sketches of a type are
    compared, at a few nanoseconds a pair: the way for some hundred thousand different strings, where keys of rare grams
    take longer to make than the pairs to compare. A string counts by its 64-bit hash.
    """
    parts = -(-values.count() // SKETCHED) or 1
    rows = values.select("type", "val").repartition(min(parts, 200)).mapInArrow(_sketched, "type string, val string, n long, s0 long, s1 long, s2 long, s3 long")
    h = F.xxhash64("val")
    coded = rows.select("type", h.alias("h"), F.pmod(h, F.lit(parts).cast("long")).alias("home"), "n", "s0", "s1", "s2", "s3")
    # a task holds its own part and those after it
    sent = coded.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), "home")))
    met = sent.groupBy("type", "part").applyInArrow(_within(2 * differ, differ), "type string, h1 long, h2 long")
    x, y = values.select("type", F.xxhash64("val").alias("h1"), F.col("val").alias("x")), values.select("type", F.xxhash64("val").alias("h2"), F.col("val").alias("y"))
    both = met.join(shuffled(x), ["type", "h1"]).join(shuffled(y), ["type", "h2"])
    return both.where(gram_diff(grams(F.col("x")), grams(F.col("y"))) <= differ).select("type", F.least("x", "y").alias("v1"), F.greatest("x", "y").alias("v2"))


def _sketched(batches):
    import pyarrow as pa

    for b in batches:
        n, words = [], [[], [], [], []]
        for val in b.column("val").to_pylist():
            seen, sketch = {}, 0
            for i in range(len(val) - 1):
                g = val[i : i + 2]
                seen[g] = k = seen.get(g, 0) + 1
                sketch ^= 1 << (zlib.crc32(f"{g}{k}".encode()) & 255)
            n.append(max(len(val) - 1, 0))
            for w, at in zip(words, range(0, 256, 64)):
                w.append(sketch >> at & (1 << 64) - 1)
        made = [pa.array(w, pa.uint64()).view(pa.int64()) for w in words]
        yield pa.RecordBatch.from_arrays([b.column("type"), b.column("val"), pa.array(n, pa.int64()), *made], ["type", "val", "n", "s0", "s1", "s2", "s3"])


def _within(bits: int, longer: int):
    def near(rows):
        import numpy as np
        import pyarrow as pa

        h, home, n = (rows.column(c).to_numpy() for c in ("h", "home", "n"))
        # bits of signed numbers would be counted of their absolute values
        words = [rows.column(c).to_numpy().view("uint64") for c in ("s0", "s1", "s2", "s3")]
        part, us, vs = rows.column("part")[0].as_py(), [], []
        for u in np.flatnonzero(home == part):
            far = sum(np.bitwise_count(w ^ w[u]).astype("int16") for w in words)
            v = np.flatnonzero(far <= bits)
            v = v[((home[v] > part) | (h[v] > h[u])) & (np.abs(n[v] - n[u]) <= longer)]
            us.append(np.full(len(v), u))
            vs.append(v)
        u, v = (np.concatenate([*x, np.array([], "int64")]).astype("int64") for x in (us, vs))
        return pa.table({"type": rows.column("type").take(pa.array(u)), "h1": pa.array(h[u]), "h2": pa.array(h[v])})

    return near


def near_by_segments(values: DataFrame, most: int) -> DataFrame:
    """(type, v1, v2): pairs of distinct strings v1 < v2 at most `most` edits apart.

    A string is cut into most + 1 segments. Edits leave one of them whole, so the longer string holds it, shifted by no more than
    the edits allow on both of its sides. Strings meet by the shorter's length and a segment; those whose sketches (as in
    near_by_sketches()) differ in more bits than edits can turn are left out in the join, so a segment that many strings
    hold costs little. A string counts by its 64-bit hash.
    """
    parts, words = int(values.sparkSession.conf.get("spark.sql.shuffle.partitions")), ["s0", "s1", "s2", "s3"]
    sketched = values.select("type", "val").repartition(parts, "val").mapInArrow(_sketched, "type string, val string, n long, s0 long, s1 long, s2 long, s3 long")
    rows = sketched.withColumn("h", F.xxhash64("val"))

    def side(other: bool, h: str, n: str, marks: list[str]) -> DataFrame:
        kinds = f"type string, {h} long, {n} long, {', '.join(f'{w} long' for w in marks)}, keys array<long>"
        return rows.select("type", "val", "h", *words).mapInArrow(_segments(most, other), kinds).select("type", h, n, *marks, F.explode("keys").alias("key"))

    a, b = side(False, "h1", "n1", words), side(True, "h2", "n2", ["t0", "t1", "t2", "t3"])
    far = reduce(lambda x, y: x + y, [F.bit_count(F.col(s).bitwiseXOR(F.col(t))) for s, t in zip(words, ["t0", "t1", "t2", "t3"])])
    once = (F.col("n1") < F.col("n2")) | ((F.col("n1") == F.col("n2")) & (F.col("h1") < F.col("h2")))
    met = a.join(shuffled(b), ["type", "key"]).where(once & (far <= 4 * most)).select("type", "h1", "h2").distinct()
    x, y = values.select("type", F.xxhash64("val").alias("h1"), F.col("val").alias("x")), values.select("type", F.xxhash64("val").alias("h2"), F.col("val").alias("y"))
    both = met.join(shuffled(x), ["type", "h1"]).join(shuffled(y), ["type", "h2"])
    return both.where((F.col("x") != F.col("y")) & (F.levenshtein("x", "y", most) >= 0)).select("type", F.least("x", "y").alias("v1"), F.greatest("x", "y").alias("v2"))


def _segments(most: int, other: bool):
    """Rows with the keys of a string's own segments, or of the places where it may hold those of one as long or shorter."""
    m = most + 1
    at = lambda of: [of * i // m for i in range(m + 1)]
    key = lambda text, of, i: zlib.crc32(text.encode()) << 28 | (of & (1 << 20) - 1) << 8 | i & 255

    def keys(val: str) -> set[int]:
        size = len(val)
        if not other:
            p = at(size)
            return {key(val[p[i] : p[i + 1]], size, i) for i in range(m)}
        out = set()
        for longer in range(min(most, size) + 1):
            p = at(size - longer)
            for i in range(m):
                for shift in range(-((most - longer) // 2), (most + longer) // 2 + 1):
                    begin, end = p[i] + shift, p[i + 1] + shift
                    if begin >= 0 and end <= size:
                        out.add(key(val[begin:end], size - longer, i))
        return out

    def made(batches):
        import pyarrow as pa

        for b in batches:
            held = b.column("val").to_pylist()
            yield pa.RecordBatch.from_arrays(
                [b.column("type"), b.column("h"), pa.array([len(v) for v in held], pa.int64()), *(b.column(f"s{k}") for k in range(4)), pa.array([list(keys(v)) for v in held], pa.list_(pa.int64()))],
                ["type", "h2" if other else "h1", "n2" if other else "n1", *(f"{'t' if other else 's'}{k}" for k in range(4)), "keys"],
            )

    return made


def near_by_deletion(values: DataFrame) -> DataFrame:
    """(type, v1, v2): pairs of distinct strings v1 < v2 that may be one edit apart.

    Two such strings are equal after one character is taken from one or both, so they share a hash of a string with
    at most one character less. Each value gives its length plus one hashes.
    """
    cut = lambda i: F.concat(F.substring("val", F.lit(1), i - 1), F.substring(F.col("val"), i + 1, F.length("val")))
    left = F.transform(F.sequence(F.lit(1), F.greatest(F.length("val"), F.lit(1))), lambda i: F.xxhash64(cut(i)))
    keyed = values.select("type", "val", F.explode(F.array_distinct(F.concat(F.array(F.xxhash64("val")), left))).alias("h"))
    a, b = keyed.select("type", "h", F.col("val").alias("v1")), keyed.select("type", "h", F.col("val").alias("v2"))
    return a.join(shuffled(b), ["type", "h"]).where((F.col("v1") < F.col("v2")) & (F.levenshtein("v1", "v2", 1) >= 0)).select("type", "v1", "v2").distinct()


def near_numbers(values: DataFrame, most: float) -> DataFrame:
    """(type, v1, v2): pairs of distinct numbers v1 < v2 at most `most` apart, by neighbouring buckets."""
    b = F.floor(F.col("val") / (most + EPS))
    x = values.select("type", F.col("val").alias("v1"), F.explode(F.array(b, b + 1)).alias("b"))
    y = values.select("type", F.col("val").alias("v2"), b.alias("b"))
    return x.join(shuffled(y), ["type", "b"]).where((F.col("v1") < F.col("v2")) & (F.col("v2") - F.col("v1") <= most + EPS)).select("type", "v1", "v2")


def wild_pairs(values: DataFrame) -> DataFrame:
    """(type, v1, v2): the wildcard with every other value of its type."""
    other = values.where(~wild(F.col("val"))).select("type", F.col("val").alias("o"))
    met = F.broadcast(values.where(wild(F.col("val")))).join(other, "type")  # one row of a type at most
    return met.select("type", F.least("val", "o").alias("v1"), F.greatest("val", "o").alias("v2"))


def similar_values(profiles: DataFrame, item: Item) -> DataFrame:
    """(type, v1, v2, d): value pairs v1 <= v2 within the item's greatest threshold, each value with itself too."""
    if item.kind not in JOINED:
        raise ValueError(f"no join finds the near values of a {item.kind} item: use it beside one that drives")
    values = value_index(profiles, item).select("type", "val")
    text = profiles.schema[item.name].dataType.simpleString() == "string"
    near = values.select("type", F.col("val").alias("v1"), F.col("val").alias("v2"))
    if item.most > 0 and item.kind == "string":
        near = near.unionByName(near_by_deletion(values) if item.most < 2 else near_by_segments(values, int(item.most)))
    elif item.most > 0:
        days = values.select("type", "val", day_number(F.col("val")).alias("n")) if item.kind == "days" else None
        met = near_numbers(values if days is None else days.select("type", F.col("n").alias("val")), item.most)
        if days is not None:
            met = met.join(days.select("type", F.col("n").alias("v1"), F.col("val").alias("x")), ["type", "v1"])
            met = met.join(days.select("type", F.col("n").alias("v2"), F.col("val").alias("y")), ["type", "v2"]).select("type", F.col("x").alias("v1"), F.col("y").alias("v2"))
        near = near.unionByName(met)
    if text:
        near = near.unionByName(wild_pairs(values)).distinct()
    return near.select("type", "v1", "v2", item.distance(F.col("v1"), F.col("v2")).alias("d")).where(F.col("d").isNotNull())


def expand(profiles: DataFrame, values: DataFrame, item: Item) -> DataFrame:
    """(type, u, v): pairs of profiles u < v whose values are a pair of `values`."""
    a = profiles.where(F.col(item.name).isNotNull()).select("type", F.col("pid").alias("u"), F.col(item.name).alias("v1"))
    b = profiles.where(F.col(item.name).isNotNull()).select("type", F.col("pid").alias("v"), F.col(item.name).alias("v2"))
    met = values.join(shuffled(a), ["type", "v1"]).join(shuffled(b), ["type", "v2"]).where(F.col("u") != F.col("v"))
    return met.select("type", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def expand_near(profiles: DataFrame, values: DataFrame, item: Item, near: Item) -> DataFrame:
    """As expand(), but only pairs that are also within the greatest threshold of the number item `near`, whose bucket is a join key."""
    b = F.floor(as_number(F.col(near.name)) / (near.most + EPS))
    rows = profiles.where(F.col(item.name).isNotNull() & F.col(near.name).isNotNull())
    x = rows.select("type", F.col("pid").alias("u"), F.col(item.name).alias("v1"), as_number(F.col(near.name)).alias("p"), F.explode(F.array(b - 1, b, b + 1)).alias("b"))
    y = rows.select("type", F.col("pid").alias("v"), F.col(item.name).alias("v2"), as_number(F.col(near.name)).alias("q"), b.alias("b"))
    met = values.join(shuffled(x), ["v1", "type"]).join(shuffled(y), ["v2", "b", "type"]).where((F.col("u") != F.col("v")) & (F.abs(F.col("p") - F.col("q")) <= near.most + EPS))
    return met.select("type", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def near_and_equal(profiles: DataFrame, near: Item, equal: Item) -> DataFrame:
    """(type, u, v, a_<near>, b_<near>, a_<equal>, b_<equal>): pairs u < v within the number item's greatest threshold whose
    values of the other item agree or hold a wildcard, with these values.

    Both values are join keys, so an item of few values makes no pairs that the number rules out. Each pair is met once, from
    its lesser number.
    """
    number = as_number(F.col(near.name))
    b = F.floor(number / (near.most + EPS))
    rows = profiles.where(F.col(near.name).isNotNull() & F.col(equal.name).isNotNull())
    x = rows.select("type", F.col("pid").alias("u"), F.col(near.name).alias("x"), number.alias("p"), F.col(equal.name).alias("s"), F.explode(F.array(b, b + 1)).alias("b"))
    y = rows.select("type", F.col("pid").alias("v"), F.col(near.name).alias("y"), number.alias("q"), F.col(equal.name).alias("t"), b.alias("b"))
    named, any_x = x.where(~wild(F.col("s"))), x.where(wild(F.col("s")))
    fits = ((F.col("p") < F.col("q")) | ((F.col("p") == F.col("q")) & (F.col("u") < F.col("v")))) & (F.col("q") - F.col("p") <= near.most + EPS)
    same = y.where(~wild(F.col("t"))).withColumn("s", F.col("t"))
    met = [named.join(shuffled(same), ["type", "b", "s"])]
    met += [a.join(shuffled(o), ["type", "b"]) for a, o in ((any_x, y), (named, y.where(wild(F.col("t")))))]
    turned = lambda one, two: F.when(F.col("u") < F.col("v"), F.col(one)).otherwise(F.col(two))
    sides_ = [turned("x", "y").alias(f"a_{near.name}"), turned("y", "x").alias(f"b_{near.name}"), turned("s", "t").alias(f"a_{equal.name}"), turned("t", "s").alias(f"b_{equal.name}")]
    return reduce(DataFrame.unionAll, [m.where(fits).select("type", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), *sides_) for m in met])


def classes(rows: DataFrame, member: str, value: str) -> DataFrame:
    """(<member>, <value>, class_id, links): every member with the least member of its value and how many others hold it.

    Two members are a pair of equal values exactly where their class_id is the same, so a value of n members takes n rows
    instead of n (n - 1) / 2 pairs. A member without a value is a class of its own.
    """
    held = rows.where(F.col(value).isNotNull()).groupBy(F.col(value).alias("value__")).agg(F.min(member).alias("least__"), F.count("*").alias("n__"))
    met = rows.join(held, F.col(value) == F.col("value__"), "left")
    return met.select(member, value, F.coalesce("least__", member).alias("class_id"), (F.coalesce("n__", F.lit(1)) - 1).alias("links"))


def representatives(rows: DataFrame, *values: str) -> tuple[DataFrame, DataFrame]:
    """(pid, <values>): the least profile of each combination of values that has none missing; and (u, v): each other profile v with its u."""
    held = rows.select("pid", *values).dropna(subset=list(values))
    one = held.groupBy(*values).agg(F.min("pid").alias("pid"))
    met = held.join(shuffled(one.withColumnRenamed("pid", "least")), list(values)).where("pid <> least")
    return one.select("pid", *values), met.select(F.col("least").alias("u"), F.col("pid").alias("v"))


def overlapping(sets: DataFrame, chunk: int = 500) -> DataFrame:
    """(u, v, common, n, m): pairs u < v of sets (pid, w: sorted distinct words) with a common word, how many, and both sizes.

    A pair is kept where its first common word meets, so none is made twice and pairs are not shuffled. A word of more than
    `chunk` sets is cut into parts, and every pair of parts is a join key of its own.
    """
    rows = sets.select("pid", "w", F.explode("w").alias("x"))
    parts = F.ceil(F.col("sets") / chunk).cast("int")
    rows = rows.join(shuffled(rows.groupBy("x").agg(F.count("*").alias("sets"))), "x").where("sets > 1").withColumn("parts", parts).withColumn("part", F.pmod(F.xxhash64("pid"), F.col("parts").cast("long")).cast("int"))
    every = lambda at: rows.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("x", *([F.col("part").alias("i"), F.col("o").alias("j")] if at else [F.col("o").alias("i"), F.col("part").alias("j")]), "pid", "w")
    a, b = every(True).select("x", "i", "j", F.col("pid").alias("u"), F.col("w").alias("p")), every(False).select("x", "i", "j", F.col("pid").alias("v"), F.col("w").alias("q"))
    met = a.join(shuffled(b), ["x", "i", "j"]).where("u < v").select("u", "v", "x", F.size("p").alias("n"), F.size("q").alias("m"), F.array_intersect("p", "q").alias("c"))
    return met.where(F.get("c", F.lit(0)) == F.col("x")).select("u", "v", F.size("c").alias("common"), "n", "m")


def candidates(profiles: DataFrame, items: list[Item], beside: Item | None = None) -> DataFrame:
    """(type, u, v): pairs within the greatest threshold of at least one driving item, and of `beside` where it is given."""
    met = lambda i: expand(profiles, similar_values(profiles, i), i) if beside is None or beside.name == i.name else expand_near(profiles, similar_values(profiles, i), i, beside)
    found = [met(i) for i in items if i.drives]
    return reduce(DataFrame.unionByName, found).distinct()


def sides(profiles: DataFrame, pairs: DataFrame, columns: list[str]) -> DataFrame:
    """The pairs (u, v) with columns a_<name> and b_<name> of their two profiles; pairs that come with all of them are not joined."""
    if all(f"{side}_{c}" in pairs.columns for side in "ab" for c in columns):
        return pairs
    a = profiles.select(F.col("pid").alias("u"), *(F.col(c).alias(f"a_{c}") for c in columns))
    b = profiles.select(F.col("pid").alias("v"), *(F.col(c).alias(f"b_{c}") for c in columns))
    return pairs.join(shuffled(a), "u").join(shuffled(b), "v")


def distances(profiles: DataFrame, pairs: DataFrame, items: list[Item], keep: tuple[str, ...] = ()) -> DataFrame:
    """The pairs with d_<item>, each item's distance or null, and the kept columns as a_ and b_."""
    both = sides(profiles, pairs, list(dict.fromkeys([*(i.name for i in items), *keep])))
    made = [i.distance(F.col(f"a_{i.name}"), F.col(f"b_{i.name}")).alias(f"d_{i.name}") for i in items]
    # as a row of its own: a condition on a later column would compute the distances again for each time it names them
    return both.select("*", F.inline(F.array(F.struct(*made))))


def distance_table(profiles: DataFrame, pairs: DataFrame, items: list[Item]) -> DataFrame:
    """(item, v1, v2, d): the distance of every different pair of values v1 <= v2 (as text) that the pairs need, once.

    The item's name is part of the key, so equal values of two items stay apart; d is null beyond the greatest threshold.
    """
    both = sides(profiles, pairs, [i.name for i in items])
    out = []
    for i in items:
        a, b = F.col(f"a_{i.name}"), F.col(f"b_{i.name}")
        held = both.where(a.isNotNull() & b.isNotNull()).select(F.least(a, b).alias("x"), F.greatest(a, b).alias("y")).distinct()
        out.append(held.select(F.lit(i.name).alias("item"), F.col("x").cast("string").alias("v1"), F.col("y").cast("string").alias("v2"), i.distance(F.col("x"), F.col("y")).alias("d")))
    return reduce(DataFrame.unionByName, out)


def distances_from(profiles: DataFrame, pairs: DataFrame, items: list[Item], table: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """As distances(), with the distances taken from a table that distance_table() made, for runs that need them again."""
    out = sides(profiles, pairs, list(dict.fromkeys([*(i.name for i in items), *keep])))
    for i in items:
        a, b = F.col(f"a_{i.name}"), F.col(f"b_{i.name}")
        mine = table.where(F.col("item") == i.name).select(F.col("v1").alias("v1__"), F.col("v2").alias("v2__"), F.col("d").alias(f"d_{i.name}"))
        keyed = out.withColumn("v1__", F.least(a, b).cast("string")).withColumn("v2__", F.greatest(a, b).cast("string"))
        # least() skips nulls, so a missing side must not meet the other value with itself
        keyed = keyed.withColumn("v1__", F.when(a.isNotNull() & b.isNotNull(), F.col("v1__")))
        out = keyed.join(mine, ["v1__", "v2__"], "left").drop("v1__", "v2__")
    return out


def same_entity(keep: str = "eid") -> Column:
    return F.coalesce(F.col(f"a_{keep}") == F.col(f"b_{keep}"), F.lit(False))


def signatures(profiles: DataFrame, items: list[Item], pairs: DataFrame | None = None) -> DataFrame:
    """(type, u, v, t_<item>..., same): the index of the least threshold that each item's distance meets, or null."""
    pairs = candidates(profiles, items) if pairs is None else pairs
    d = distances(profiles, pairs, items, ("eid",))
    return d.select("type", "u", "v", *(i.bucket(F.col(f"d_{i.name}")).alias(f"t_{i.name}") for i in items), same_entity().alias("same"))


def entity_pairs(profiles: DataFrame) -> DataFrame:
    """(type, u, v): pairs of profiles of one entity."""
    a = profiles.where(F.col("eid").isNotNull()).select("type", "eid", F.col("pid").alias("u"))
    b = profiles.where(F.col("eid").isNotNull()).select("type", "eid", F.col("pid").alias("v"))
    return a.join(shuffled(b), ["type", "eid"]).where("u < v").select("type", "u", "v")
