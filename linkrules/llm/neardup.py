"""MinHash near-duplicate detection with min-max signatures.

Every hash function yields two signature values, its minimum and its maximum over a document's shingles, so half as
many evaluations fill a signature. Bands of four values, from two functions, become bucket keys. Documents that share
a bucket are candidates, and a link is confirmed on the full shingle sets.

A bucket is never expanded into all its pairs. Documents with equal sets form one class first. The classes of a
bucket are compared with its least class, confirmed links are joined into components, and only where a bucket still
holds several components are the classes outside its largest component compared with the rest. A pair inside one
component needs no comparison, so no link that could change a component is left out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.llm import textkernel as K
from linkrules.operators.clusters import connected_components
from linkrules.plans.scratch import Scratch

WIDTH = 5
#: Sets of so many shingles at most meet by a prefix of the set itself, which misses nothing.
EXACT = 20
SMALL_BUCKET, SMALL_KEY = 8, 64
SIGNATURE = "doc_id long, n_shingles long, set_a long, set_b long, bands array<long>"


def shingle_sets(column: pa.Array, width: int = WIDTH) -> Iterator[list[np.ndarray]]:
    """Sorted distinct shingle hashes of each text, for runs of rows; a text of fewer words has one shingle."""
    for i, j in K.slices(column):
        data, offsets = K.utf8(column.slice(i, j - i))
        w = K.words(data, offsets, lower=True)
        grams = K.ngrams(w.hash, width)
        out = []
        for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
            if b - a >= width:
                out.append(np.unique(grams[a : b - width + 1]))
            else:
                out.append(K.ngrams(w.hash[a:b], b - a, base=0xA24BAED4963EE407 + 2 * (b - a)) if b > a else w.hash[:0])
        yield out


def functions(count: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    draw = np.random.default_rng(seed)
    return draw.integers(0, 1 << 63, count, dtype=np.uint64), draw.integers(0, 1 << 63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def band_keys(sets: list[np.ndarray], bands: int, seed: int) -> np.ndarray:
    """(documents, bands) bucket keys of non-empty sets: least and greatest values of two functions for each band."""
    flat = np.concatenate(sets)
    starts = np.cumsum([0] + [len(s) for s in sets[:-1]])
    xor, times = functions(2 * bands, seed)
    out = np.empty((len(sets), bands), dtype=np.uint64)
    if not len(flat):
        return out
    for band in range(bands):
        key = np.full(len(sets), band + 1, dtype=np.uint64)
        for f in (2 * band, 2 * band + 1):
            v = (flat ^ xor[f]) * times[f]
            v ^= v >> np.uint64(29)
            key = K.mix(key + np.minimum.reduceat(v, starts))
            key = K.mix(key + np.maximum.reduceat(v, starts))
        out[:, band] = key
    return out


def prefix_keys(shingles: np.ndarray, percent: int) -> np.ndarray:
    """The first shingles of a sorted set, as many as two sets of the wanted similarity cannot differ in."""
    n = len(shingles)
    return K.mix(shingles[: n - -(-percent * n // 100) + 1] ^ np.uint64(0x8CB92BA72F3D8DD7))


def bucket_keys(sets: list[np.ndarray], bands: int, seed: int, percent: int) -> list[np.ndarray]:
    """The bucket keys of each non-empty set.

    A set of at most EXACT shingles links only with sets of at most EXACT * 100 / percent. All these have prefix keys, so
    such links are never missed; larger sets have band keys, those in between both.
    """
    large = [k for k, s in enumerate(sets) if len(s) > EXACT]
    out = [prefix_keys(s, percent) if percent * len(s) <= 100 * EXACT else s[:0] for s in sets]
    if large:
        for k, row in zip(large, band_keys([sets[k] for k in large], bands, seed), strict=True):
            out[k] = np.concatenate([out[k], row])
    return out


def signatures(docs: DataFrame, bands: int, seed: int, width: int, percent: int = 75) -> DataFrame:
    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for sets in shingle_sets(batch.column(1), width):
                full = [k for k, s in enumerate(sets) if len(s)]
                sizes = np.array([len(s) for s in sets], dtype=np.int64)
                a, b = np.zeros(len(sets), np.uint64), np.zeros(len(sets), np.uint64)
                offsets, keys = np.zeros(len(sets) + 1, np.int32), np.zeros(0, np.uint64)
                if full:
                    held = [sets[k] for k in full]
                    starts = np.cumsum([0] + [len(s) for s in held[:-1]])
                    flat = np.concatenate(held)
                    a[full] = np.add.reduceat(flat, starts)
                    b[full] = np.add.reduceat(K.mix(flat ^ np.uint64(0x5851F42D4C957F2D)), starts)
                    per = bucket_keys(held, bands, seed, percent)
                    keys = np.concatenate(per)
                    count = np.zeros(len(sets), np.int64)
                    count[full] = [len(x) for x in per]
                    offsets = np.concatenate([[0], np.cumsum(count)]).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(at, len(sets)),
                        pa.array(sizes),
                        pa.array(a.view(np.int64)),
                        pa.array(b.view(np.int64)),
                        pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys.view(np.int64))),
                    ],
                    names=["doc_id", "n_shingles", "set_a", "set_b", "bands"],
                )
                at += len(sets)

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(sign, SIGNATURE)


def confirmed(pairs: DataFrame, texts: DataFrame, percent: int, width: int, scratch: Scratch, name: str) -> DataFrame:
    """The pairs (u, v) whose full shingle sets are similar enough; texts holds (node, packed text) for each end."""
    codec = "zstd"

    def similar(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple = (None, None)

        def one(packed: bytes, size: int) -> np.ndarray:
            text = pa.decompress(packed, decompressed_size=size, codec=codec).to_pybytes() if size else b""
            raw = pa.array([text], type=pa.large_binary()).view(pa.large_string())
            return next(shingle_sets(raw, width))[0]

        for batch in batches:
            us, vs, pu, nu, pv, nv = (batch.column(k).to_pylist() for k in range(6))
            keep = []
            for k in range(len(us)):
                if last[0] != vs[k]:
                    last = (vs[k], one(pv[k], nv[k]))
                x, y = one(pu[k], nu[k]), last[1]
                if len(x) > len(y):
                    x, y = y, x
                if 100 * len(x) < percent * len(y):
                    continue
                found = np.searchsorted(y, x)
                common = int((y[np.minimum(found, len(y) - 1)] == x).sum())
                if 100 * common >= percent * (len(x) + len(y) - common):
                    keep.append(k)
            yield pa.RecordBatch.from_arrays([pa.array([us[k] for k in keep], pa.int64()), pa.array([vs[k] for k in keep], pa.int64())], names=["u", "v"])

    a = texts.select(F.col("node").alias("u"), F.col("packed").alias("pu"), F.col("size").alias("nu"))
    b = texts.select(F.col("node").alias("v"), F.col("packed").alias("pv"), F.col("size").alias("nv"))
    both = pairs.join(a, "u").join(b, "v").select("u", "v", "pu", "nu", "pv", "nv")
    return scratch.keep(both.mapInArrow(similar, "u long, v long"), name)


def packed(docs: DataFrame) -> DataFrame:
    """(node, packed, size): texts compressed one by one, as they are moved several times."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = [x.encode() if x else b"" for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([pa.compress(x, codec="zstd", asbytes=True) if x else b"" for x in raw], pa.binary()), pa.array([len(x) for x in raw], pa.int64())],
                names=["node", "packed", "size"],
            )

    return docs.mapInArrow(pack, "node long, packed binary, size long")


def across(rows: DataFrame, percent: int) -> DataFrame:
    """(u, v): pairs of different components that share a key and whose sizes allow a link.

    rows has key, node, c (component) and n_shingles. The nodes of a key's largest component meet only the others.
    """
    sizes = rows.groupBy("key", "c").agg(F.count("*").alias("n"))
    top = sizes.groupBy("key").agg(F.max_by("c", F.struct("n", "c")).alias("top"), F.count("*").alias("of")).where("of > 1").select("key", "top")
    held = rows.join(top, "key")
    minor = held.where("c <> top").select("key", F.col("node").alias("a"), F.col("c").alias("ca"), F.col("n_shingles").alias("na"))
    fits = (
        (F.col("c") != F.col("ca"))
        & ((F.col("c") == F.col("top")) | (F.col("node") > F.col("a")))
        & (100 * F.least("n_shingles", "na") >= percent * F.greatest("n_shingles", "na"))
    )
    return held.join(minor, "key").where(fits).select(F.greatest("node", "a").alias("u"), F.least("node", "a").alias("v")).distinct()


def rare_shingles(texts: DataFrame, nodes: DataFrame, percent: int, width: int, scratch: Scratch) -> DataFrame:
    """(key, node, c, n_shingles): the rarest shingles of each node, as many as make the filter exact.

    Under one order of all shingles, two sets of the wanted similarity share one of the first n - ceil(percent n /
    100) + 1 of each, so pairs that share none of these need no comparison. Rare shingles come first; a line that
    very many texts share is then no key.
    """

    def shingles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nodes_, packs, sizes = (batch.column(k).to_pylist() for k in range(3))
            raw = [pa.decompress(x, decompressed_size=n, codec="zstd").to_pybytes() if n else b"" for x, n in zip(packs, sizes, strict=True)]
            sets = [s for run in shingle_sets(pa.array(raw, pa.large_binary()).view(pa.large_string()), width) for s in run]
            yield pa.RecordBatch.from_arrays([pa.array(nodes_, pa.int64()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], names=["node", "shingles"])

    rows = texts.select("node", "packed", "size").mapInArrow(shingles, "node long, shingles array<long>")
    each = scratch.keep(rows.select("node", F.explode("shingles").alias("key")), "shingles")
    often = each.groupBy("key").agg(F.count("*").alias("df"))
    listed = each.join(often, "key").groupBy("node").agg(F.sort_array(F.collect_list(F.struct("df", "key"))).alias("s"))
    n = F.size("s")
    first = listed.select("node", F.explode(F.slice("s", F.lit(1), (n - F.ceil(n * percent / 100) + 1).cast("int"))).alias("r")).where("r.df > 1")
    return first.select(F.col("r.key").alias("key"), "node").join(nodes, "node").select("key", "node", "c", "n_shingles")


def blockwise(spark: SparkSession, rows: DataFrame, texts: DataFrame, percent: int, width: int, scratch: Scratch) -> DataFrame:
    """(u, v): links between different components among nodes that meet in keys too large to pair up.

    rows has key, node, c. Nodes that share keys, at one remove or more, form a group. The nodes outside a group's
    largest component are queries, met in blocks by blocks of all its nodes; the sets are compared inside a block and
    only links leave it.
    """
    edges = rows.join(rows.groupBy("key").agg(F.min("node").alias("head")), "key").select(F.col("node").alias("u"), F.col("head").alias("v"))
    groups = connected_components(spark, edges, scratch=scratch).select("node", F.col("component").alias("g"))
    held = scratch.keep(rows.select("node", "c").distinct().join(groups, "node"), "groups")
    sizes = held.groupBy("g", "c").agg(F.count("*").alias("n"))
    tops = sizes.groupBy("g").agg(F.max_by("c", F.struct("n", "c")).alias("top"), F.sum("n").alias("all"), F.max("n").alias("most"))
    dealt = held.join(tops, "g").join(texts, "node").withColumn("h", F.xxhash64("node"))
    one = F.struct("node", "c", "packed", "size")
    asked = dealt.where("c <> top").withColumn("qb", F.pmod("h", F.ceil((F.col("all") - F.col("most")) / 64)))
    asked = asked.groupBy("g", "qb", F.ceil(F.col("all") / 256).alias("blocks")).agg(F.collect_list(one).alias("q"))
    asked = asked.select("g", "q", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("rb"))
    every = dealt.withColumn("rb", F.pmod("h", F.ceil(F.col("all") / 256))).groupBy("g", "rb").agg(F.collect_list(one).alias("r"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def sets_of(held: list[dict]) -> list[np.ndarray]:
            raw = [pa.decompress(x["packed"], decompressed_size=x["size"], codec="zstd").to_pybytes() if x["size"] else b"" for x in held]
            return [s for run in shingle_sets(pa.array(raw, pa.large_binary()).view(pa.large_string()), width) for s in run]

        for batch in batches:
            us, vs = [], []
            for k in range(batch.num_rows):
                q, r = batch.column(0)[k].as_py(), batch.column(1)[k].as_py()
                rs = sets_of(r)
                flat, sizes_ = np.concatenate(rs), np.array([len(x) for x in rs])
                starts, labels, names = np.cumsum(sizes_) - sizes_, np.array([x["c"] for x in r]), np.array([x["node"] for x in r])
                for x, own in zip(q, sets_of(q), strict=True):
                    at = np.minimum(np.searchsorted(own, flat), len(own) - 1)
                    common = np.add.reduceat((own[at] == flat).astype(np.int64), starts)
                    hit = np.flatnonzero((100 * common >= percent * (len(own) + sizes_ - common)) & (labels != x["c"]))
                    # one link to each component is enough
                    for other in hit[np.unique(labels[hit], return_index=True)[1]].tolist():
                        us.append(max(x["node"], int(names[other])))
                        vs.append(min(x["node"], int(names[other])))
            yield pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(vs, pa.int64())], names=["u", "v"])

    pairs = asked.join(every, ["g", "rb"]).select("q", "r").repartition(max(8, min(4096, asked.count() // 4)))
    return scratch.keep(pairs.mapInArrow(compare, "u long, v long"), "blockwise")


def components(
    spark: SparkSession,
    docs: DataFrame,
    percent: int = 75,
    width: int = WIDTH,
    bands: int = 40,
    seed: int = 20,
    scratch: Scratch | None = None,
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of docs.

    Documents are linked when 100 * intersection >= percent * union of their sets of distinct word shingles; the
    component is the smallest doc_id reachable. Pairs of which one set has at most 20 shingles always share a bucket. Of
    the others, a pair exactly at 75 percent escapes all 40 bands with a chance of 4 in 10 million (21 of 28 shingles) to
    2.5 in 10 million (very large sets); a pair that shares a bucket is always settled. Null or empty texts and those
    without words are linked with nothing and stay. A null doc_id is a document of its own that is linked with nothing.
    Rows that share a doc_id are one document: their links are united and each row is returned. Texts of any length are
    read whole, an empty table gives no rows, other columns are not read.
    """
    scratch = scratch or Scratch(spark, "neardup")
    signed = scratch.keep(signatures(docs, bands, seed, width, percent), "signed")
    usable = signed.where((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull())
    classes = scratch.keep(usable.groupBy("set_a", "set_b", "n_shingles").agg(F.min("doc_id").alias("node"), F.count("*").alias("n")), "classes")
    leaders = classes.select("set_a", "set_b", F.col("node").alias("doc_id"))
    keyed = usable.join(leaders, ["doc_id", "set_a", "set_b"]).select(F.col("doc_id").alias("node"), "n_shingles", "set_a", "set_b", "bands").dropDuplicates(["node", "set_a", "set_b"])
    rows = keyed.select("node", "n_shingles", F.explode("bands").alias("key"))
    heads = rows.groupBy("key").agg(F.min("node").alias("head"), F.count("*").alias("n")).where("n > 1").select("key", "head")
    held = scratch.keep(rows.join(heads, "key"), "buckets")
    needed = held.select("node").distinct()
    first = held.where(F.col("node") != F.col("head")).select(F.col("node").alias("u"), F.col("head").alias("v")).distinct()
    texts = docs.select(F.col("doc_id").cast("long").alias("node"), F.col("text").cast("string")).join(needed, "node")
    texts = scratch.keep(packed(texts), "texts")
    links = confirmed(first, texts, percent, width, scratch, "links")
    found = connected_components(spark, links, scratch=scratch)
    label = scratch.keep(
        held.join(found.withColumnRenamed("component", "c"), "node", "left").select("key", "node", "head", "n_shingles", F.coalesce("c", "node").alias("c")), "labelled"
    )
    mixed = label.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count("*").alias("members")).where("lo <> hi")
    mixed = scratch.keep(mixed.select("key", "members"), "mixed")
    inside = label.join(mixed, "key")
    few = across(inside.where(F.col("members") <= SMALL_BUCKET).select("key", "node", "c", "n_shingles"), percent)
    crowd = scratch.keep(inside.where(F.col("members") > SMALL_BUCKET).select("node", "c", "n_shingles").distinct(), "crowd")
    rare = scratch.keep(rare_shingles(texts.join(crowd.select("node"), "node"), crowd, percent, width, scratch), "rare")
    counts = rare.groupBy("key", "c").agg(F.count("*").alias("n")).groupBy("key").agg(F.sum("n").alias("all"), F.max("n").alias("most"))
    meets = counts.where("most < all").select("key", ((F.col("all") - F.col("most")) * F.col("all") > SMALL_KEY).alias("large"))
    rare = scratch.keep(rare.join(meets, "key"), "meets")
    second = few.unionAll(across(rare.where("NOT large").drop("large"), percent)).distinct()
    second = scratch.keep(second.join(first, ["u", "v"], "left_anti"), "second")
    large = rare.where("large").select("key", "node", "c")
    if not large.isEmpty():
        links = links.unionAll(blockwise(spark, large, texts, percent, width, scratch))
    if not second.isEmpty():
        links = links.unionAll(confirmed(second, texts, percent, width, scratch, "more"))
    # rows of one doc_id with different texts are one document
    same = classes.join(usable.select("doc_id", "set_a", "set_b").distinct(), ["set_a", "set_b"]).where(F.col("doc_id") != F.col("node"))
    linked = connected_components(spark, links, scratch=scratch)
    twice = usable.groupBy("doc_id").agg(F.min(F.struct("set_a", "set_b")).alias("lo"), F.max(F.struct("set_a", "set_b")).alias("hi")).where("lo <> hi")
    if not twice.isEmpty():
        linked = connected_components(spark, links.unionAll(same.join(twice, "doc_id").select(F.col("doc_id").alias("u"), F.col("node").alias("v"))), scratch=scratch)
    of = classes.join(linked, "node", "left").select("set_a", "set_b", "n_shingles", F.coalesce("component", "node").alias("component_id"))
    out = signed.select("doc_id", "n_shingles", "set_a", "set_b").join(of, ["set_a", "set_b", "n_shingles"], "left")
    component = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))


def apply(spark: SparkSession, docs: DataFrame, scratch: Scratch | None = None, **options) -> DataFrame:
    """One document of each group of near duplicates, with its own columns.

    Rows that repeat a doc_id and its text count once; different texts of one kept doc_id all stay. Every row without
    a doc_id stays.
    """
    groups = components(spark, docs, scratch=scratch, **options)
    kept = groups.where("kept AND doc_id IS NOT NULL").select(F.col("doc_id").alias("kept__")).distinct()
    once = docs.where("doc_id IS NOT NULL").withColumn("t__", F.xxhash64("text")).dropDuplicates(["doc_id", "t__"])
    return once.join(kept, F.col("doc_id") == F.col("kept__")).select(*docs.columns).unionByName(docs.where("doc_id IS NULL"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return components(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws
  FROM documents),
s AS (
  SELECT DISTINCT doc_id, g FROM (
    SELECT doc_id, array_to_string(ws[i:i + 4], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 3)) AS i FROM d WHERE len(ws) >= 5)
    UNION ALL SELECT doc_id, array_to_string(ws, ' ') FROM d WHERE len(ws) BETWEEN 1 AND 4)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
e AS (
  SELECT a.doc_id AS u, b.doc_id AS v FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id
  JOIN n x ON x.doc_id = a.doc_id JOIN n y ON y.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, x.n, y.n HAVING 100 * count(*) >= 75 * (x.n + y.n - count(*))),
b AS (SELECT u, v FROM e UNION ALL SELECT v, u FROM e),
r AS (
  WITH RECURSIVE w(node, root) AS (
    SELECT DISTINCT u, u FROM b UNION SELECT b.v, w.root FROM w JOIN b ON b.u = w.node)
  SELECT node, min(root) AS root FROM w GROUP BY node)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(r.root, d.doc_id) AS component_id, coalesce(r.root, d.doc_id) = d.doc_id AS kept
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN r ON r.node = d.doc_id
"""
