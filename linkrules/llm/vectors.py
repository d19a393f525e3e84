"""Approximate nearest neighbours: an inverted file of coarse centroids with product-quantised residuals.

Centroids and codebooks are fitted on a bounded sample. Every vector is then assigned to a cell and its residual to
one code per sub-space. A query visits the cells whose centroids have the greatest inner products with it, scores their
vectors from tables of inner products with the codes, and the best of each group of cells are ranked again on the original
vectors. How far the codes err is measured for each query and group; all vectors that such an error could lift among the
best are ranked again too, so dense groups of near copies lose none. Equal vectors are indexed once, with the least of their
ids. Vectors much farther from their centroid than the sample's are kept in a cell of their own that every query visits. How many cells are visited is calibrated on the sample: the least number that holds the wanted share of the
sample's own nearest neighbours. Clustered vectors need few cells, vectors without structure many.

Small cells are put together into groups, and a large one is cut into several, so a task holds a bounded number of
vectors and a query goes to it once; queries come in batches of bounded size.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from linkrules.plans.scratch import Scratch

SAMPLE, CALIBRATION = 20_000, 256
PART, BATCH = 4096, 8192
RERANK, PROBES = 128, 64
FAR = 0.999
PAIRS = 65_536


@dataclass(frozen=True)
class Index:
    """Coarse centroids (cells, dims), codebooks (sub-spaces, codes, dims / sub-spaces), cells that a query visits.

    A vector farther than `reach` from its centroid goes to one more cell, which every query visits.
    """

    centroids: np.ndarray
    codebooks: np.ndarray
    visits: int
    reach: float = float("inf")


def valid(vectors: DataFrame, vector: str = "embedding") -> DataFrame:
    """(vec_id, x): vectors that are not null, zero or of another length than most, with finite components only.

    Of different vectors with one vec_id the least counts, component by component.
    """
    kind = vectors.schema[vector].dataType.elementType.simpleString()
    x = F.col(vector).cast("array<float>" if kind == "float" else "array<double>")
    rows = vectors.where(F.col("vec_id").isNotNull() & F.col(vector).isNotNull()).select(F.col("vec_id").cast("long"), x.alias("x"))
    rows = rows.where(F.coalesce(F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf")))), F.lit(False)) & F.exists("x", lambda v: v != 0))
    size = rows.groupBy(F.size("x").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return rows.where(F.size("x") == (size["n"] if size else 0)).groupBy("vec_id").agg(F.min("x").alias("x"))


def distinct_vectors(rows: DataFrame, k: int) -> DataFrame:
    """(vec_id, ids, x): every different vector once, under its least id, with the k + 1 least ids of its copies."""
    place = F.row_number().over(W.partitionBy("x").orderBy("vec_id"))
    few = rows.withColumn("place", place).where(F.col("place") <= k + 1)
    return few.groupBy("x").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")).select(F.get("ids", F.lit(0)).alias("vec_id"), "ids", "x")


def stacked(x: pd.Series) -> np.ndarray:
    return np.stack(x.to_numpy()).astype(np.float64)


def kmeans(x: np.ndarray, k: int, rounds: int, draw: np.random.Generator) -> np.ndarray:
    centre = x[draw.choice(len(x), size=min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        near = np.argmax(x @ centre.T - 0.5 * (centre**2).sum(axis=1), axis=1)
        count = np.bincount(near, minlength=len(centre))
        sums = np.stack([np.bincount(near, x[:, d], len(centre)) for d in range(x.shape[1])], axis=1)
        full = count > 0
        centre[full] = sums[full] / count[full, None]
    return centre


def needed_cells(x: np.ndarray, centroids: np.ndarray, near: np.ndarray, far: np.ndarray, k: int, target: float) -> int:
    """The least number of cells that hold, on average, the target share of the k nearest of some vectors of a sample.

    Neighbours that are far from their centroid are met in any case. The sample is thinner than the table, so its neighbours are farther and the number errs on the high side.
    """
    q = x[:CALIBRATION]
    s = q @ x.T
    s[np.arange(len(q)), np.arange(len(q))] = -np.inf
    best = np.argsort(-s, axis=1, kind="stable")[:, : max(1, min(k, len(x) - 1))]
    place = np.argsort(np.argsort(-(q @ centroids.T), axis=1, kind="stable"), axis=1)
    ranks = np.sort(np.where(far[best], 0, np.take_along_axis(place, near[best], axis=1)).ravel())
    return int(ranks[min(len(ranks) - 1, int(np.ceil(target * len(ranks))))]) + 1


def fit(rows: DataFrame, total: int, most: int = SAMPLE, subspaces: int = 16, codes: int = 256, seed: int = 3, k: int = 20, target: float = 0.97) -> Index:
    """Fits on the `most` vectors of least hash; the number of cells follows the square root of all vectors, up to 4096.

    `target` is the share of the k nearest that the visited cells shall hold.
    """
    got = rows.orderBy(F.xxhash64(F.lit(seed), "vec_id"), "vec_id").limit(most).toPandas()
    x = stacked(got["x"])
    draw = np.random.default_rng(seed)
    cells = int(min(4096, max(1, round(total**0.5)), len(x)))
    centroids = kmeans(x, cells, 8, draw)
    near = np.argmax(x @ centroids.T - 0.5 * (centroids**2).sum(axis=1), axis=1)
    rest = x - centroids[near]
    dims = x.shape[1]
    parts = max(p for p in range(1, min(subspaces, dims) + 1) if dims % p == 0)
    books = [kmeans(rest[:, p * dims // parts : (p + 1) * dims // parts], min(codes, len(x)), 6, draw) for p in range(parts)]
    away = np.sqrt((rest**2).sum(axis=1))
    reach = float(np.quantile(away, FAR)) * (1 + 1e-9)
    return Index(centroids, np.stack(books), needed_cells(x, centroids, near, away > reach, k, target), reach)


def assigned(rows: DataFrame, index: Index) -> DataFrame:
    """vec_id, ids, x, cell, code: every vector's cell and the codes of its residual."""
    centroids, books = index.centroids, index.codebooks

    def assign(batches):
        half = 0.5 * (centroids**2).sum(axis=1)
        width = books.shape[2]
        for pdf in batches:
            if not len(pdf):
                continue
            x = stacked(pdf["x"])
            cell = np.argmax(x @ centroids.T - half, axis=1)
            rest = x - centroids[cell]
            far = np.sqrt((rest**2).sum(axis=1)) > index.reach
            code = np.stack([np.argmax(rest[:, p * width : (p + 1) * width] @ b.T - 0.5 * (b**2).sum(axis=1), axis=1) for p, b in enumerate(books)], axis=1)
            yield pd.DataFrame({"vec_id": pdf["vec_id"], "ids": pdf["ids"], "x": pdf["x"], "cell": np.where(far, len(centroids), cell).astype(np.int32), "code": [c.astype(np.uint8).tobytes() for c in code]})

    return rows.mapInPandas(assign, f"vec_id long, ids array<long>, x {rows.schema['x'].dataType.simpleString()}, cell int, code binary")


def inner(queries: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products summed in the order of the components, so that equal vectors get equal scores everywhere."""
    out = np.zeros(np.broadcast_shapes(queries.shape[:-1], x.shape[:-1]))
    for d in range(x.shape[-1]):
        out += queries[..., d] * x[..., d]
    return out


def inner_pairs(q: np.ndarray, x: np.ndarray, at: np.ndarray, v: np.ndarray) -> np.ndarray:
    """inner() of the pairs q[at], x[v], some at a time."""
    return np.concatenate([np.empty(0), *(inner(q[at[a : a + PAIRS]], x[v[a : a + PAIRS]]) for a in range(0, len(at), PAIRS))])


def places(at: np.ndarray) -> np.ndarray:
    """The place, from 0, of each entry among its equals in a sorted array."""
    return np.arange(len(at)) - np.searchsorted(at, at, side="left")


def groups(held_by: np.ndarray, most: int) -> tuple[list[tuple[int, int, int]], list[list[int]]]:
    """((cell, its first group, number of groups), the cells of each group): groups of at most `most` vectors, about."""
    table, cells, size = [], [], most
    for cell in np.flatnonzero(held_by).tolist():
        n = int(held_by[cell])
        parts = -(-n // most)
        if parts > 1 or size + n > most:
            table.append((cell, len(cells), parts))
            cells += [[cell] for _ in range(parts)]
            size = most if parts > 1 else n
        else:
            table.append((cell, len(cells) - 1, 1))
            cells[-1].append(cell)
            size += n
    return table, cells


def search(
    spark: SparkSession,
    vectors: DataFrame,
    queries: DataFrame,
    k: int = 20,
    rerank: int = RERANK,
    index: Index | None = None,
    scratch: Scratch | None = None,
) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k nearest found by inner product, ties to the smaller vec_id.

    vectors and queries have vec_id and embedding; a query is never its own neighbour. The index says how many cells are
    visited, and further cells follow until those visited hold more than k vectors; `rerank` is the least number of a
    group's vectors whose original vectors are scored, k + 1 at least. Vectors that are null, zero, not finite or of another
    length take no part. Of rows with one vec_id one counts (see valid). Fewer candidates than k give all of them; an
    empty table gives no rows. Other columns are not read.
    """
    scratch = scratch or Scratch(spark, "vectors")
    rows = scratch.keep(distinct_vectors(valid(vectors), k), "valid")
    asked = scratch.keep(valid(queries), "queries")
    total, asking = rows.count(), asked.count()
    out = "query_id long, rank int, vec_id long, score double"
    if not total or not asking:
        return spark.createDataFrame([], out)
    index = index or fit(rows, total, k=k)
    held = scratch.keep(assigned(rows, index), "assigned")
    n, visits = len(index.centroids), index.visits
    centroids, books = index.centroids, index.codebooks
    held_by = np.zeros(n + 1, np.int64)  # the last cell: vectors far from any centroid
    for r in held.groupBy("cell").count().collect():  # a row for each cell
        held_by[r["cell"]] = r["count"]
    table, cells_of = groups(held_by, max(256, min(PART, -(-total // 32))))
    batches_ = max(1, -(-asking // BATCH))
    kind = rows.schema["x"].dataType.simpleString()
    layout = F.broadcast(spark.createDataFrame(table, "cell int, first int, parts int"))
    dealt = held.join(layout, "cell").select((F.col("first") + F.pmod(F.xxhash64("vec_id"), F.col("parts"))).cast("int").alias("group"), "cell", "vec_id", "ids", "x", "code")
    dealt = dealt.withColumn("batch", F.explode(F.sequence(F.lit(0), F.lit(batches_ - 1))))

    def visit(batches):
        for pdf in batches:
            if not len(pdf):
                continue
            x = stacked(pdf["x"])
            near = np.argsort(-(x @ centroids.T), axis=1, kind="stable")
            # the query itself may be among the vectors, so k + 1 are needed
            before = np.cumsum(held_by[near], axis=1) - held_by[near]
            seen = np.ones((len(x), n + 1), bool)
            np.put_along_axis(seen, near, (np.arange(n) < visits) | (before < k + 1), axis=1)
            ids, q = pdf["vec_id"].to_numpy(), pdf["x"].to_numpy()
            for g, cells in enumerate(cells_of):
                mine = seen[:, cells]
                at = np.flatnonzero(mine.any(axis=1))
                if len(at):
                    yield pd.DataFrame({"query_id": ids[at], "group": np.full(len(at), g, np.int32), "q": q[at], "seen": [b.tobytes() for b in np.packbits(mine[at], axis=1)]})

    going = asked.mapInPandas(visit, f"query_id long, group int, q {kind}, seen binary")
    going = going.withColumn("batch", F.pmod(F.xxhash64("query_id"), F.lit(batches_)).cast("int"))

    def score(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype({"query_id": "int64", "vec_id": "int64", "score": "float64"})
        right = right.sort_values("vec_id")
        cells = np.array(cells_of[key[0]])
        x, cell = stacked(right["x"]), right["cell"].to_numpy()
        copies, ids = right["ids"].map(len).to_numpy(), np.concatenate(right["ids"].to_numpy())
        start = np.cumsum(copies) - copies
        code = np.frombuffer(b"".join(right["code"]), np.uint8).reshape(len(x), len(books))
        own, far = np.searchsorted(cells, cell), cell == n
        top = min(len(x), max(rerank, k + 1))
        probes = np.unique(np.linspace(0, len(x) - 1, PROBES).astype(int))
        middle = np.vstack([centroids, np.zeros(x.shape[1])])[cells]
        found: list[tuple] = []
        width = books.shape[2]
        for a in range(0, len(left), 64):
            q = stacked(left["q"].iloc[a : a + 64])
            names = left["query_id"].to_numpy()[a : a + 64]
            bits = np.frombuffer(b"".join(left["seen"].iloc[a : a + 64]), np.uint8).reshape(len(q), -1)
            seen = np.unpackbits(bits, axis=1, count=len(cells)).astype(bool)[:, own]
            guess = (q @ middle.T)[:, own]
            for p in range(len(books)):
                guess += (q[:, p * width : (p + 1) * width] @ books[p].T)[:, code[:, p]]
            # what the codes get wrong, over the best and over some vectors of the whole group
            error = np.where(far[probes], 0.0, np.abs(q @ x[probes].T - guess[:, probes])).max(axis=1)
            guess[:, far] = np.inf
            guess[~seen] = -np.inf
            best = np.argpartition(-guess, top - 1, axis=1)[:, :top] if top < len(x) else np.broadcast_to(np.arange(len(x)), guess.shape)
            chosen = np.zeros(guess.shape, bool)
            np.put_along_axis(chosen, best, True, axis=1)
            chosen &= seen
            score_, coded = np.einsum("qd,qtd->qt", q, x[best]), np.take_along_axis(guess, best, axis=1)
            known = np.isfinite(coded)
            error = np.maximum(error, np.abs(score_ - np.where(known, coded, score_)).max(axis=1))
            exact = np.where(np.take_along_axis(chosen, best, axis=1), score_, -np.inf)
            need = min(k + 1, top)
            least = np.partition(exact, top - need, axis=1)[:, top - need]
            chosen |= seen & (guess >= (least - error)[:, None])
            used = np.flatnonzero(chosen.any(axis=0))
            exact = np.where(chosen[:, used], q @ x[used].T, -np.inf)
            need = min(need, len(used))
            least = np.partition(exact, len(used) - need, axis=1)[:, len(used) - need] if need else np.full(len(q), np.inf)
            # those within rounding of the least needed keep their place until their sums are taken in one order
            slack = 1e-9 * np.sqrt((q**2).sum(axis=1)) * np.sqrt((x[used] ** 2).sum(axis=1).max(initial=0))
            at, v = np.nonzero(np.isfinite(exact) & (exact >= (least - slack)[:, None]))
            v = used[v]
            s = inner_pairs(q, x, at, v)
            order = np.lexsort((v, -s, at))  # vectors stand by their least id
            order = order[places(at[order]) <= k]
            at, v, s = at[order], v[order], s[order]
            each = np.repeat(np.arange(len(v)), copies[v])
            i = ids[start[v][each] + np.arange(len(each)) - np.repeat(np.cumsum(copies[v]) - copies[v], copies[v])]
            at, s = at[each], s[each]
            other = i != names[at]
            at, s, i = at[other], s[other], i[other]
            order = np.lexsort((i, -s, at))
            order = order[places(at[order]) < k]
            found.append((names[at[order]], i[order], s[order]))
        return pd.DataFrame({c: np.concatenate([f[i] for f in found]) for i, c in enumerate(("query_id", "vec_id", "score"))})

    near = going.groupBy("group", "batch").cogroup(dealt.groupBy("group", "batch")).applyInPandas(score, "query_id long, vec_id long, score double")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return near.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return search(spark, vectors, vectors.where(F.col("vec_id") % 20 == 0))
