"""Substring deduplication over a log-structured index of window fingerprints.

A window is a fixed number of consecutive words. Its fingerprint is the least hash among the word n-grams inside it,
so equal windows have equal fingerprints and neighbouring windows mostly share one; a text has about one fingerprint
per fifteen words. The index keeps them in immutable runs sorted by fingerprint. A new batch becomes a run of its
own and is merge-joined with the runs before it; fingerprints that occur at two places mark candidate windows.
Candidates are then verified: 128-bit hashes of the whole windows are compared across all candidate documents.
Compaction merges runs into one.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkrules.llm import textkernel as K
from linkrules.plans.scratch import Scratch

WINDOW, GRAM = 35, 8
BLOCK_BYTES = 2 << 20
EMPTY_SHA = hashlib.sha256(b"").hexdigest()


def window_marks(hashes: np.ndarray, first: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(fingerprint of the window at each place, which of these windows lie in one row, n-gram hashes)."""
    grams = K.ngrams(hashes, gram)
    marks = K.sliding(grams, window - gram + 1)
    return marks, K.whole(first, window, len(marks)) if len(marks) else np.zeros(0, bool), grams


def row_bytes(data: np.ndarray, w: K.Words, a: int, b: int) -> bytes:
    """Words a..b-1 of a run joined by one space."""
    if b <= a:
        return b""
    lo = w.start[a]
    piece = data[lo : w.end[b - 1]]
    inside = K._IS_WORD[piece]
    keep = inside.copy()
    keep[w.end[a : b - 1] - lo] = True  # the first separator after each word
    out = piece[keep]
    out[~inside[keep]] = 0x20
    return out.tobytes()


def fingerprints(docs: DataFrame, window: int, gram: int) -> DataFrame:
    """(k, doc_id, n_words, sha, marks): each document's fingerprints, one that occurs at several places twice."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column(2)
            for i, j in K.slices(text, BLOCK_BYTES):
                data, offsets = K.utf8(text.slice(i, j - i))
                w = K.words(data, offsets)
                marks, inside, grams = window_marks(w.hash, w.first, window, gram)
                shas = [hashlib.sha256(row_bytes(data, w, a, b)).hexdigest() for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True)]
                row = K.rows_of(w.first)
                found_rows, found = row[:0], grams[:0]
                if len(marks):
                    # an n-gram is an anchor if it is the least of some window that covers it
                    floor = np.where(inside, marks, np.uint64(0))
                    pad = np.zeros(window - gram, np.uint64)
                    reach = K.sliding(np.concatenate([pad, floor, pad]), window - gram + 1, np.maximum)
                    at = np.flatnonzero((reach[: len(grams)] == grams) & (reach[: len(grams)] > 0))
                    order = np.lexsort((grams[at], row[at]))
                    r, g = row[at][order], grams[at][order]
                    third = np.zeros(len(g), bool)
                    third[2:] = (g[2:] == g[:-2]) & (r[2:] == r[:-2])
                    found_rows, found = r[~third], g[~third]
                cuts = np.searchsorted(found_rows, np.arange(j - i + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(i, j - i),
                        batch.column(1).slice(i, j - i),
                        pa.array(np.diff(w.first).astype(np.int64)),
                        pa.array(shas),
                        pa.ListArray.from_arrays(pa.array(cuts), pa.array(found.view(np.int64))),
                    ],
                    names=["k", "doc_id", "n_words", "sha", "marks"],
                )

    return docs.mapInArrow(read, "k long, doc_id long, n_words long, sha string, marks array<long>")


class FingerprintIndex:
    """Immutable runs of (fp, k): fingerprints and the documents that hold them, sorted by fingerprint.

    texts has the documents (k, doc_id, text) of earlier batches, against which candidate windows are verified.
    """

    def __init__(self, spark: SparkSession, scratch: Scratch) -> None:
        self.spark, self.scratch, self.runs, self.texts = spark, scratch, [], []

    def append(self, marked: DataFrame) -> DataFrame:
        """Writes the fingerprints of a batch (k, marks) as a new run and returns the run."""
        rows = marked.select(F.explode("marks").alias("fp"), "k")
        run = self.scratch.keep(self.ordered(rows), "run")
        self.runs.append(run)
        return run

    @staticmethod
    def ordered(rows: DataFrame) -> DataFrame:
        """Rows sorted over all files; a fingerprint that very many documents hold is spread over several by k."""
        return rows.repartitionByRange("fp", "k").sortWithinPartitions("fp", "k")

    @staticmethod
    def union(runs: list[DataFrame]) -> DataFrame:
        every = runs[0]
        for run in runs[1:]:
            every = every.unionAll(run)
        return every

    @staticmethod
    def repeated(run: DataFrame) -> DataFrame:
        """(k, fp) for each fingerprint that occurs at two places or more of one run."""
        often = run.groupBy("fp").agg(F.count("*").alias("n")).where("n > 1").select("fp")
        return run.distinct().join(often.hint("merge"), "fp").select("k", "fp")

    def holders(self, fps: DataFrame, runs: list[DataFrame]) -> DataFrame:
        """(k, fp): the documents of the runs that hold one of the fingerprints."""
        return self.union(runs).join(fps.hint("merge"), "fp", "left_semi").select("k", "fp").distinct()

    @staticmethod
    def known(batch: DataFrame, runs: list[DataFrame]) -> DataFrame:
        """(k, fp) of a batch's fingerprints that one of the runs holds, by one merge join with each run."""
        met = [batch.join(run.select("fp").distinct().hint("merge"), "fp", "left_semi") for run in runs]
        return FingerprintIndex.union(met).select("k", "fp").distinct()

    def compact(self) -> DataFrame:
        """Merges all runs into one, which later batches read, and removes the files of the older ones."""
        older = self.runs
        self.runs = [self.scratch.keep(self.ordered(self.union(older)), "run")]
        for run in older:
            self.scratch.drop(run)
        return self.runs[0]


BLOCK = "block string, ks binary, docs binary, offsets binary, packed binary, size long, marked binary, n long"


def blocks(docs: DataFrame, window: int, gram: int) -> DataFrame:
    """Candidate documents packed into blocks; docs has k, doc_id, text and fps, its shared fingerprints."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column(2)
            for i, j in K.slices(text, BLOCK_BYTES):
                data, offsets = K.utf8(text.slice(i, j - i))
                w = K.words(data, offsets)
                marks, inside, _ = window_marks(w.hash, w.first, window, gram)
                row = K.rows_of(w.first)
                wanted = batch.column(3).slice(i, j - i)
                values = wanted.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
                lens = np.diff(wanted.offsets.to_numpy())
                pairs = np.sort(K.mix(values) ^ K.mix(np.repeat(np.arange(j - i), lens).astype(np.uint64) + np.uint64(1)))
                mine = K.mix(marks) ^ K.mix(row[: len(marks)].astype(np.uint64) + np.uint64(1))
                at = np.searchsorted(pairs, mine)
                hit = (pairs[np.minimum(at, max(len(pairs) - 1, 0))] == mine if len(pairs) else np.zeros(len(mine), bool)) & inside
                null = batch.column(1).slice(i, j - i)
                ids = null.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
                absent = np.packbits(null.is_null().to_numpy(zero_copy_only=False))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([uuid.uuid4().hex]),
                        pa.array([absent.tobytes()], pa.binary()),
                        pa.array([ids.tobytes()], pa.binary()),
                        pa.array([offsets.astype(np.int64).tobytes()], pa.binary()),
                        pa.array([pa.compress(data.tobytes(), codec="zstd", asbytes=True)], pa.binary()),
                        pa.array([len(data)], pa.int64()),
                        pa.array([np.packbits(hit).tobytes()], pa.binary()),
                        pa.array([int(hit.sum())], pa.int64()),
                    ],
                    names=["block", "ks", "docs", "offsets", "packed", "size", "marked", "n"],
                )

    return docs.select("k", "doc_id", "text", "fps").mapInArrow(pack, BLOCK)


def opened(row: dict, window: int) -> tuple[np.ndarray, K.Words, np.ndarray, np.ndarray, np.ndarray]:
    """A block's bytes and words, the places of its candidate windows and their two hashes."""
    size = row["size"]
    data = np.frombuffer(pa.decompress(row["packed"], decompressed_size=size, codec="zstd").to_pybytes() if size else b"", np.uint8)
    w = K.words(data, np.frombuffer(row["offsets"], np.int64))
    count = max(0, len(w.hash) - window + 1)
    at = np.flatnonzero(np.unpackbits(np.frombuffer(row["marked"], np.uint8), count=count)) if count else np.zeros(0, np.int64)
    h1 = K.ngrams(w.hash, window)[at] if count else np.zeros(0, np.uint64)
    h2 = K.ngrams(K.mix(w.hash ^ np.uint64(0xC2B2AE3D27D4EB4F)), window, base=0x9FB21C651E98DF25)[at] if count else h1
    return data, w, at, h1, h2


def distinct_windows(h1: np.ndarray, h2: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Each different window once, ordered by part: (places of one of each, its number for every window, repeats, cuts)."""
    part = (h1 % np.uint64(parts)).astype(np.int64)
    order = np.lexsort((h2, h1, part))
    a, b = h1[order], h2[order]
    new = np.ones(len(order), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    number = np.empty(len(order), np.int64)
    number[order] = np.cumsum(new) - 1
    one = order[new]
    return one, number, np.bincount(number, minlength=len(one)), np.searchsorted(part[one], np.arange(parts + 1))


def repeated_windows(held: DataFrame, window: int, parts: int) -> DataFrame:
    """(block, part, bits): which of a block's different windows occur elsewhere too."""

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                _, _, _, h1, h2 = opened(row, window)
                one, _, times, cuts = distinct_windows(h1, h2, parts)
                keys = np.stack([h1[one], h2[one]], axis=1)
                many = (times > 1).astype(np.uint8)
                p = np.flatnonzero(np.diff(cuts))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(p.astype(np.int32)),
                        pa.array([row["block"]] * len(p)),
                        pa.array([keys[cuts[k] : cuts[k + 1]].tobytes() for k in p], pa.binary()),
                        pa.array([many[cuts[k] : cuts[k + 1]].tobytes() for k in p], pa.binary()),
                    ],
                    names=["part", "block", "keys", "many"],
                )

    def count(table: pa.Table) -> pa.Table:
        names, keys, many = (table.column(c).to_pylist() for c in ("block", "keys", "many"))
        flat = np.concatenate([np.frombuffer(x, np.uint64).reshape(-1, 2) for x in keys])
        times = np.concatenate([np.frombuffer(x, np.uint8) for x in many]).astype(np.int64) + 1
        order = np.lexsort((flat[:, 1], flat[:, 0]))
        a = flat[order]
        new = np.ones(len(a), bool)
        new[1:] = (a[1:] != a[:-1]).any(axis=1)
        number = np.empty(len(a), np.int64)
        number[order] = np.cumsum(new) - 1
        again = np.bincount(number, weights=times)[number] > 1
        ends = np.cumsum([0] + [len(x) // 16 for x in keys])
        bits = [np.packbits(again[ends[k] : ends[k + 1]]).tobytes() for k in range(len(keys))]
        return pa.table({"block": pa.array(names), "part": table.column("part"), "bits": pa.array(bits, pa.binary())})

    sent = held.mapInArrow(send, "part int, block string, keys binary, many binary")
    return sent.groupBy("part").applyInArrow(count, "block string, part int, bits binary")


OUT = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def cut(held: DataFrame, replies: DataFrame, window: int, parts: int, text: bool) -> DataFrame:
    """Each candidate document without the words that repeated windows cover."""

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                data, w, at, h1, h2 = opened(row, window)
                one, number, _, cuts = distinct_windows(h1, h2, parts)
                again = np.zeros(len(one), bool)
                for reply in row["replies"] or []:
                    a, b = cuts[reply["part"]], cuts[reply["part"] + 1]
                    again[a:b] = np.unpackbits(np.frombuffer(reply["bits"], np.uint8), count=b - a).astype(bool)
                step = np.zeros(len(w.start) + 1, np.int64)
                hits = at[again[number]] if len(at) else at
                np.add.at(step, hits, 1)
                np.add.at(step, hits + window, -1)
                gone = np.cumsum(step)[:-1] > 0
                ids = np.frombuffer(row["docs"], np.int64)
                absent = np.unpackbits(np.frombuffer(row["ks"], np.uint8), count=len(ids)).astype(bool)
                removed, shas, left = [], [], []
                for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
                    keep = np.flatnonzero(~gone[a:b]) + a
                    kept = b" ".join([data[w.start[x] : w.end[x]].tobytes() for x in keep.tolist()]) if len(keep) < b - a else row_bytes(data, w, a, b)
                    removed.append(b - a - len(keep))
                    shas.append(hashlib.sha256(kept).hexdigest())
                    left.append(kept.decode() if text else None)
                columns = [pa.array(ids, mask=absent), pa.array(np.diff(w.first).astype(np.int64)), pa.array(removed, pa.int64()), pa.array(shas)]
                names = ["doc_id", "n_words", "n_removed", "kept_sha256"]
                if text:
                    columns, names = [*columns, pa.array(left, pa.string())], [*names, "text"]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    answers = replies.groupBy("block").agg(F.collect_list(F.struct("part", "bits")).alias("replies"))
    return held.join(answers, "block", "left").mapInArrow(remove, OUT + ", text string" * text)


def deduplicate(
    spark: SparkSession,
    docs: DataFrame,
    window: int = WINDOW,
    gram: int = GRAM,
    generations: int = 2,
    text: bool = False,
    index: FingerprintIndex | None = None,
    scratch: Scratch | None = None,
) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and the kept text, where asked) for every row of docs.

    A word goes if a window that covers it has a word sequence that also starts anywhere else, in the same document
    too; windows are judged on the input. Null and empty texts have no words. Texts shorter than a window lose
    nothing, longer ones are read whole whatever their length. Repeated rows are different documents with equal windows.
    Null doc_ids stay null. An empty table gives no rows. Other columns are not read.

    The rows are indexed as `generations` batches: the run of each is merge-joined with all runs before it, and every
    fingerprint met at two places marks candidates among its own and the earlier rows. With an index of earlier calls a
    window also counts as repeated if an earlier document has it. Only rows of this call are returned; their texts are
    kept in the index's scratch folder for calls to come, and its runs are compacted into one.
    """
    scratch = scratch or Scratch(spark, "substrings")
    lasting = index is not None
    index = index or FingerprintIndex(spark, scratch)
    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.select(F.xxhash64("doc_id", "text").alias("k"), "doc_id", "text")
    marked = scratch.keep(fingerprints(rows, window, gram), "marked")
    split = F.floor((F.col("k").cast("double") / 2.0**64 + 0.5) * generations)
    old_runs, fresh, found_, old_fps = list(index.runs), [], [], []
    for g in range(generations):
        run = index.append(marked.where(F.least(split, F.lit(generations - 1)) == g))
        found_.append(index.repeated(run))
        if old_runs or fresh:
            met = scratch.keep(index.known(run, [*old_runs, *fresh]), "known")
            fps = met.select("fp").distinct()
            found_.append(met)
            if fresh:
                found_.append(index.holders(fps, fresh))
            old_fps.append(fps)
        fresh.append(run)
    wanted = scratch.keep(index.union(found_).distinct().groupBy("k").agg(F.collect_list("fp").alias("fps")), "wanted")
    held = scratch.keep(blocks(rows.join(wanted, "k"), window, gram), "blocks")
    compared = held
    if old_runs:
        old = index.holders(index.union(old_fps).distinct(), old_runs).groupBy("k").agg(F.collect_list("fp").alias("fps"))
        compared = held.unionAll(scratch.keep(blocks(index.union(index.texts).join(old, "k"), window, gram), "old"))
    if lasting:
        index.texts.append(index.scratch.keep(rows, "texts"))
    total = compared.agg(F.sum("n")).first()[0] or 0
    parts = max(8, -(-total // 500_000))
    replies = repeated_windows(compared.where("n > 0"), window, parts)
    found = cut(held, replies, window, parts, text)
    clear = marked.join(wanted, "k", "left_anti")
    if text:
        clear = clear.join(rows.select("k", "text").dropDuplicates(["k"]), "k")
        clear = clear.withColumn("text", F.trim(F.regexp_replace("text", r"[\x20\x09-\x0D]+", " ")))
    clear = clear.select("doc_id", "n_words", F.lit(0).cast("long").alias("n_removed"), F.col("sha").alias("kept_sha256"), *(["text"] if text else []))
    if lasting:
        index.compact()
    return clear.unionByName(found)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicate(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws FROM documents),
win AS (SELECT r, i, md5(array_to_string(ws[i:i + 34], ' ')) AS g FROM (SELECT r, ws, unnest(range(1, len(ws) - 33)) AS i FROM d WHERE len(ws) >= 35)),
rep AS (SELECT r, i, count(*) OVER (PARTITION BY g) AS n FROM win),
gone AS (SELECT DISTINCT r, unnest(range(i, i + 35)) AS p FROM rep WHERE n > 1),
w AS (SELECT r, unnest(range(1, len(ws) + 1)) AS p, unnest(ws) AS x FROM d),
k AS (
  SELECT w.r, count(gone.p) AS n_removed, string_agg(CASE WHEN gone.p IS NULL THEN w.x END, ' ' ORDER BY w.p) AS kept
  FROM w LEFT JOIN gone ON gone.r = w.r AND gone.p = w.p GROUP BY w.r)
SELECT d.doc_id, len(d.ws)::BIGINT AS n_words, coalesce(k.n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(k.kept, '')) AS kept_sha256
FROM d LEFT JOIN k USING (r)
"""
