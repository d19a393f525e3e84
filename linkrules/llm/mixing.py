"""Mixing sources to target weights by blocks of equal size.

The words of a source form one stream, its documents in a fixed pseudorandom order, and the stream is cut into
blocks. Every output shard draws how many of its slots each source gets: the whole part of a source's expected share,
and a multinomial draw over the fractional parts for the slots that are left. The draws decide how often a source is
read, so a source's total varies about its target by a few blocks. A source's slots, over all shards, are mapped to its
block numbers by a pseudorandom permutation, another one for each pass, and the blocks are joined by number.
Everything is DataFrame functions with a fixed seed, so reruns agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from linkrules.functions.binding import let
from linkrules.plans.scratch import Scratch

SPACES = r"[\x20\x09-\x0D]+"
BLOCK, SHARDS = 32, 16
_CELLS = 1024
_WORD_CHARS = r"[^\x20\x09-\x0D]+"


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(_WORD_CHARS)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: tuple[float, ...] = (3, 1, 2), budget: float = 1.5, most: float = 2.0) -> DataFrame:
    """source, source_size, target: the budget shared by weight, no source above `most` times its size.

    sizes has one row per source (source, source_size). Sources in code point order, null last, get the weights in
    turn. Raising one common level fills sources in the order of cap over weight, so the level at which the budget is
    used up follows from running sums; no iteration is needed.
    """
    order = W.orderBy(F.col("source").asc_nulls_last())
    cycle = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.row_number().over(order) - 1) % len(weights) + 1)
    rows = sizes.withColumn("w", cycle).withColumn("cap", F.col("source_size") * F.lit(float(most)))
    rows = rows.withColumn("ratio", F.col("cap") / F.col("w"))
    up = W.orderBy("ratio", F.col("source").asc_nulls_last())
    every = W.partitionBy()
    before = up.rowsBetween(W.unboundedPreceding, -1)
    rows = rows.withColumns(
        {
            "total": F.sum("source_size").over(every) * budget,
            "full": F.coalesce(F.sum("cap").over(before), F.lit(0.0)),
            "open": F.sum("w").over(every) - F.coalesce(F.sum("w").over(before), F.lit(0.0)),
        }
    )
    # the level if this source and all above it stay below their caps; the first such source sets it
    rows = rows.withColumn("level", (F.col("total") - F.col("full")) / F.col("open"))
    level = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "level"))).over(every)["level"]
    return rows.withColumn("at", level).select(
        "source", "source_size", F.when(F.col("at").isNull(), F.col("cap")).otherwise(F.least("cap", F.col("at") * F.col("w"))).alias("target")
    )


def permuted(i: Column, n: Column, key: Column, rounds: int = 6) -> Column:
    """The place of i under a keyed permutation of 0 .. n-1.

    A Feistel network over the least square that holds n, followed again while the result lies outside; each step
    leaves the range with a chance below one half, and 64 steps never come near their end.
    """
    side = F.ceil(F.sqrt(n.cast("double"))).cast("long")
    side = F.when(side * side < n, side + 1).otherwise(side)

    def once(x: Column, s: Column) -> Column:
        # both halves have the same range, so swapping them keeps the code in it
        start = F.struct(F.floor(x / s).cast("long").alias("a"), (x % s).alias("b"))
        turn = lambda c, r: F.struct(c["b"].alias("a"), F.pmod(c["a"] + F.pmod(F.xxhash64(key, r, c["b"]), s), s).alias("b"))
        return F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), start, turn, lambda c: c["a"] * s + c["b"])

    def walk(s: Column) -> Column:
        again = lambda c, r: F.when(c < n, c).otherwise(once(c, s))
        return let(once(i, s), lambda c: F.when(c < n, c).otherwise(F.aggregate(F.sequence(F.lit(1), F.lit(64)), c, again)))

    return let(side, lambda s: walk(s))


def placed(docs: DataFrame, keys: list[str], scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """(documents with source_size and begin, sources): each document's place in its source's stream of words.

    The order is by a hash; running sums are taken within parts of a source and over the parts' sums, so a source
    that holds most rows is spread over many tasks.
    """
    rows = docs.withColumn("h", F.xxhash64(*keys, "size"))
    n = docs.count()
    # as many parts as rows in a part, about, so that neither the parts nor their sums are many in one task
    parts = max(1, n // max(1000, int(4 * n**0.5)))
    rows = rows.withColumn("part", F.floor((F.col("h").cast("double") / 2.0**64 + 0.5) * parts).cast("long"))
    sums = rows.groupBy("source", "part").agg(F.sum("size").alias("words"))
    base = F.coalesce(F.sum("words").over(W.partitionBy("source").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    sums = sums.withColumn("base", base)
    sources = scratch.keep(sums.groupBy("source").agg(F.sum("words").alias("source_size")), "sources")
    starts = sums.select(F.col("source").alias("s"), F.col("part").alias("p"), "base")
    own = F.coalesce(F.sum("size").over(W.partitionBy("source", "part").orderBy("h", *keys).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    at = rows.withColumn("own", own).join(starts, F.col("source").eqNullSafe(F.col("s")) & (F.col("part") == F.col("p")))
    return at.withColumn("begin", F.col("base") + F.col("own")).drop("own", "base", "s", "p", "part", "h"), sources


def unit(*keys: Column) -> Column:
    """A pseudorandom number in [0, 1) from 53 bits of a hash."""
    return F.shiftrightunsigned(F.xxhash64(*keys), 11) / F.lit(float(1 << 53))


def draws(plan: DataFrame, block: int, seed: int, shards: int, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """(shares, extras): what the shards draw.

    shares has a row for each source: s, n (its blocks), whole (slots that each shard gives it for certain). extras
    has s, shard, j: a row for each slot drawn beyond these. A shard's slots are all alike in number; its j-th extra
    slot goes to the source whose part of the fractional shares holds a pseudorandom number. Extras are fewer than
    shards times sources. The draw meets the shares by cells of [0, 1), not all with all.
    """
    n = F.ceil(F.col("source_size") / block).cast("long")
    rows = plan.where("source_size > 0").select(F.col("source").alias("s"), n.alias("n"), (F.col("target") * n / F.col("source_size") / shards).alias("share"))
    whole = F.floor(F.col("share") + 1e-9).cast("long")
    rows = rows.withColumn("whole", whole).withColumn("part", F.greatest(F.col("share") - F.col("whole"), F.lit(0.0)))
    rows = scratch.keep(rows, "shares")
    sums = rows.agg(F.sum("part").alias("part")).first()["part"] or 0.0
    extra = round(sums)
    order = W.orderBy(F.col("s").asc_nulls_last())
    upto = F.sum("part").over(order.rowsBetween(W.unboundedPreceding, 0))
    ranges = rows.where("part > 0").withColumn("high", upto / F.lit(sums or 1.0)).withColumn("low", F.coalesce(F.lag("high").over(order), F.lit(0.0)))
    cell = lambda x: F.least(F.floor(x * _CELLS), F.lit(_CELLS - 1))
    ranges = ranges.select("s", "low", "high", F.explode(F.sequence(cell(F.col("low")), cell(F.col("high")))).alias("cell"))
    drawn = plan.sparkSession.range(shards * extra).select(F.floor(F.col("id") / max(extra, 1)).alias("shard"), F.pmod("id", F.lit(max(extra, 1))).alias("j"))
    drawn = drawn.withColumn("x", unit(F.lit(seed + 1), F.col("shard"), F.col("j"))).withColumn("cell", cell(F.col("x")))
    # the last range ends at 1 but for rounding, and x stays below that
    extras = drawn.join(ranges, "cell").where((F.col("x") >= F.col("low")) & (F.col("x") < F.col("high"))).select("s", "shard", "j")
    return rows.select("s", "n", "whole"), scratch.keep(extras, "extras")


def slots(plan: DataFrame, block: int, seed: int, shards: int, scratch: Scratch) -> DataFrame:
    """s, block, pass, slot, shard: what every output slot reads, no block more than twice."""
    shares, extras = draws(plan, block, seed, shards, scratch)
    rows = shares.withColumn("k", F.least(F.col("whole") * shards, 2 * F.col("n")))
    # ranges first, dealt to a number of tasks that follows the slots, as their own size says nothing
    step = 8192
    total = rows.agg(F.sum("k")).first()[0] or 0
    ranges = rows.where("k > 0").select("s", "n", "k", "whole", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("k") - 1) / step).cast("long"))).alias("range"))
    ranges = ranges.repartition(max(1, -(-total // (16 * step))), "s", "range")
    low = F.col("range") * step
    each = ranges.select("s", "n", "whole", F.explode(F.sequence(low, F.least(low + step, F.col("k")) - 1)).alias("slot"))
    each = each.select("s", "n", "slot", F.floor(F.col("slot") / F.col("whole")).alias("shard"))
    own = shares.select(F.col("s").alias("s2"), "n", "whole")
    number = F.row_number().over(W.partitionBy("s").orderBy("shard", "j")) - 1
    more = extras.join(own, F.col("s").eqNullSafe(F.col("s2"))).select("s", "n", (F.col("whole") * shards + number).cast("long").alias("slot"), "shard")
    each = each.unionByName(more.where(F.col("slot") < 2 * F.col("n")))
    turn = F.floor(F.col("slot") / F.col("n")).cast("int")
    key = F.xxhash64(F.lit(seed), F.coalesce("s", F.lit("")), F.col("s").isNull(), turn)
    return each.select("s", permuted(F.col("slot") % F.col("n"), F.col("n"), key).alias("block"), turn.alias("pass"), "slot", "shard")


def mixture(
    spark: SparkSession, docs: DataFrame, keys: list[str], block: int = BLOCK, seed: int = 7, scratch: Scratch | None = None, weights: tuple[float, ...] = (3, 1, 2), budget: float = 1.5, shards: int = SHARDS
) -> tuple[DataFrame, DataFrame]:
    """(documents, uses). docs needs source, size and the key columns.

    documents has every row with source_size, target, begin (its first word's place in the source). uses has a row
    for each part of a document in each pass that takes it: the keys, begin, pass, shard, slot, low, high (words
    low .. high-1 of the document). A source without words has target 0 and no slots.
    """
    scratch = scratch or Scratch(spark, "mixing")
    at, sources = placed(docs, keys, scratch)
    plan = scratch.keep(targets(sources, weights, budget), "plan")
    named = plan.select(F.col("source").alias("s"), "source_size", "target")
    full = scratch.keep(at.join(named, F.col("source").eqNullSafe(F.col("s"))).drop("s"), "documents")
    first, last = F.floor(F.col("begin") / block), F.floor((F.col("begin") + F.col("size") - 1) / block)
    held = full.where("size > 0").select(*keys, "source", "begin", "size", F.explode(F.sequence(first, last)).alias("b"))
    drawn = slots(plan, block, seed, shards, scratch)
    uses = held.join(drawn.hint("merge"), F.col("source").eqNullSafe(F.col("s")) & (F.col("b") == F.col("block"))).select(
        *keys, "begin", "pass", "shard", "slot",
        (F.greatest(F.col("b") * block, F.col("begin")) - F.col("begin")).alias("low"),
        (F.least((F.col("b") + 1) * block, F.col("begin") + F.col("size")) - F.col("begin")).alias("high"),
    )
    return full, uses


def taken(spark: SparkSession, docs: DataFrame, scratch: Scratch | None = None, **options) -> DataFrame:
    """doc_id, size, source_size, target, taken for every row of docs (doc_id, text, source; others are not read).

    A null or empty text has size 0 and is taken 0 times. Null sources are one source, the last. Repeated rows hold
    words of their own. Null doc_ids stay null. An empty table gives no rows.
    """
    scratch = scratch or Scratch(spark, "mixing")
    rows = docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string").alias("source"), size_of(F.col("text")).alias("size"), F.xxhash64("text").alias("t"))
    rows = scratch.keep(rows, "sizes")
    full, uses = mixture(spark, rows, ["doc_id", "t"], scratch=scratch, **options)
    # begin and size tell rows apart, as each row with words has a place of its own in its source
    sums = uses.groupBy("doc_id", "t", "begin").agg(F.sum(F.col("high") - F.col("low")).alias("taken"))
    sums = sums.select(F.col("doc_id").alias("d"), F.col("t").alias("t2"), F.col("begin").alias("b2"), "taken")
    same = F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("t") == F.col("t2")) & (F.col("begin") == F.col("b2")) & (F.col("size") > 0)
    out = full.join(sums, same, "left")
    return out.select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def apply(spark: SparkSession, docs: DataFrame, scratch: Scratch | None = None, **options) -> DataFrame:
    """The mixture as documents: for each pass, every document's taken words, its text unchanged where all are taken.

    A document of which a pass takes some words keeps these in order, joined by one space; in the pass it is left out
    of, it does not appear. Documents without words are in no block and go.
    """
    scratch = scratch or Scratch(spark, "mixing")
    keyed = docs.withColumn("t__", F.xxhash64("text"))
    rows = scratch.keep(keyed.select("doc_id", "source", size_of(F.col("text")).alias("size"), F.col("t__").alias("t")), "sizes")
    full, uses = mixture(spark, rows, ["doc_id", "t"], scratch=scratch, **options)
    spans = uses.groupBy("doc_id", "t", "begin", "pass").agg(F.sort_array(F.collect_list(F.struct("low", "high"))).alias("spans__"), F.sum(F.col("high") - F.col("low")).alias("n__"))
    # equal rows differ in begin only: number them, so that each meets one copy of its text
    numbered = spans.withColumn("copy__", F.dense_rank().over(W.partitionBy("doc_id", "t").orderBy("begin")))
    numbered = numbered.select(F.col("doc_id").alias("d__"), F.col("t").alias("u__"), "copy__", "spans__", "n__")
    once = docs.withColumn("t__", F.xxhash64("text")).dropDuplicates(["doc_id", "t__"])
    words = F.filter(F.split("text", SPACES), lambda w: w != "")
    part = let(words, lambda ws: F.array_join(F.flatten(F.transform("spans__", lambda s: F.slice(ws, (s["low"] + 1).cast("int"), (s["high"] - s["low"]).cast("int")))), " "))
    out = once.join(numbered, F.col("doc_id").eqNullSafe(F.col("d__")) & (F.col("t__") == F.col("u__")))
    out = out.withColumn("text", F.when(F.col("n__") == size_of(F.col("text")), F.col("text")).otherwise(part))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return taken(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"))
