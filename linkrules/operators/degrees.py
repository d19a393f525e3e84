"""How many edges of the pruned block graph each profile has, without making the edges.

Most pairs share blocks of items of few values only. Their weight is the same for all profiles of equal such values, so it is
taken once a combination. Pairs that also share a block of the widest number item or of a string item are put right one by
one, in a task's arrays. Each task holds the numbers of all profiles (some 60 bytes for each) and counts for its own.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkrules.functions.distances import EPS, Item
from linkrules.operators import linking as L
from linkrules.operators import pairs as P
from linkrules.plans.scratch import Scratch

#: How many profiles a task counts for.
OWN = 2000


def text_shares(rows: DataFrame, item: Item, scratch: Scratch) -> DataFrame:
    """(type, a, b, arcs, cbs, d): what the blocks of a string item give each two values, by their hashes and both ways, and
    their distance where it is within the greatest threshold."""
    held = L.held_values(rows, item)
    values = scratch.keep(held.select("type", "val").distinct(), "values")
    near = scratch.keep(P.near_by_sketches(values, int(L.grams_of(item, None))), "near")
    far = near.select("type", F.xxhash64("v1").alias("a"), F.xxhash64("v2").alias("b"), F.levenshtein("v1", "v2", int(item.most)).cast("double").alias("d")).where("d >= 0")
    way = lambda a, b: F.struct(F.xxhash64(a).alias("anchor"), F.xxhash64(b).alias("val"))
    both = near.select("type", F.inline(F.array(way("v1", "v2"), way("v2", "v1")))).unionAll(values.select("type", F.xxhash64("val"), F.xxhash64("val")))
    one = L.anchors(held.select("type", "pid", F.xxhash64("val").alias("val")), both)
    members = scratch.keep(both.join(P.shuffled(one), ["type", "anchor"]), "members")
    x, y = members.select("type", "anchor", "size", F.col("val").alias("a")), members.select("type", "anchor", F.col("val").alias("b"))
    met = x.join(P.shuffled(y), ["type", "anchor"]).groupBy("type", "a", "b").agg(F.sum(1 / F.col("size")).alias("arcs"), F.count("*").alias("cbs"))
    turned = far.select("type", "a", "b", "d").unionAll(far.select("type", "b", "a", "d"))
    found = met.join(P.shuffled(turned), ["type", "a", "b"], "left")
    return found.withColumn("d", F.when(F.col("a") == F.col("b"), F.lit(0.0)).otherwise(F.col("d")))


def link_counts(profiles: DataFrame, items: list[Item], scheme: str = "harmonic", similarity: bool = False, scratch: Scratch | None = None) -> DataFrame:
    """(pid, class_id, links): each profile, the least profile of equal values in all items, and how many edges
    prune_light(edges(blocks())) leaves it. `similarity` adds s6 and most6, the sum and the greatest of aggregated() over these
    edges in millionths, each rounded by itself; most6 is null without an edge.
    """
    texts = [i for i in items if i.kind == "string" and i.most > 0]
    if len(texts) > 1 or any(i.kind not in ("string", "number", "exact") for i in items):
        raise ValueError("counted are items of numbers, of exact values and one of strings")
    scratch = scratch or Scratch(profiles.sparkSession, "counts")
    names = [i.name for i in items]
    rows = profiles.select("type", "pid", *names, F.min("pid").over(Window.partitionBy("type", *names)).alias("class_id"))
    rows = scratch.keep(rows, "rows")
    as_number = lambda i: F.coalesce(F.col(i.name).cast("double"), F.lit(float("nan"))) if i.kind == "number" else F.coalesce(F.xxhash64(i.name) * F.col(i.name).isNotNull().cast("long"), F.lit(0))
    parts = -(-rows.count() // OWN) or 1
    coded = rows.select("type", "pid", "class_id", F.pmod(F.xxhash64("pid"), F.lit(parts)).alias("home"), *(as_number(i).alias(i.name) for i in items))
    sent = coded.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))))
    if texts:
        shares = scratch.keep(text_shares(rows, texts[0], scratch), "shares")
        asked = coded.select("type", F.col(texts[0].name).alias("a"), F.col("home").alias("part")).distinct()
        shares = asked.join(P.shuffled(shares), ["type", "a"])
    else:
        shares = coded.where(F.lit(False)).selectExpr("type", "0L AS a", "home AS part", "0L AS b", "0D AS arcs", "0L AS cbs", "0D AS d")
    shares = shares.select(F.col("type").alias("kind"), F.col("part").alias("to"), "a", "b", "arcs", "cbs", "d").groupBy("kind", "to")
    first = sent.groupBy("type", "part").cogroup(shares)
    totals = scratch.keep(first.applyInArrow(_counting(items, None, False), "n double, z1 double, z2 double, s1 double, s2 double"), "totals")
    z = totals.agg(F.sum("n").alias("n"), F.max("z1").alias("z1"), F.max("z2").alias("z2"), F.sum("s1").alias("s1"), F.sum("s2").alias("s2"))
    second = sent.join(F.broadcast(z), F.lit(True)).groupBy("type", "part").cogroup(shares)
    out = second.applyInArrow(_counting(items, scheme, similarity), "pid long, class_id long, links long, s6 long, most6 long")
    return out if similarity else out.select("pid", "class_id", "links")


def _counting(items: list[Item], scheme: str | None, similarity: bool):
    """The function of a task: totals of its profiles' edges without a scheme, else their counts."""

    def counted(profiles, shares):
        import numpy as np
        import pyarrow as pa

        if not profiles.num_rows:
            return _table(pa, scheme, [[]] * 5)
        with np.errstate(divide="ignore", invalid="ignore"):
            return _table(pa, scheme, Counter(profiles, shares, items, scheme, similarity).run())

    return counted


def _table(pa, scheme, columns):
    names = ["n", "z1", "z2", "s1", "s2"] if scheme is None else ["pid", "class_id", "links", "s6", "most6"]
    kind = pa.float64() if scheme is None else pa.int64()
    return pa.table({n: pa.array(c, kind) for n, c in zip(names, columns)})


class NumberBlocks:
    """The blocks of a number item over all profiles of a type: values in order, and for each the run of those near it."""

    def __init__(self, x, most: float) -> None:
        import numpy as np

        self.most, here = most, ~np.isnan(x)
        self.values, at, count = np.unique(x[here], return_inverse=True, return_counts=True)
        v, ends = self.values, np.r_[0, np.cumsum(count)]
        self.lo, self.hi = np.searchsorted(v, v - most - EPS, "left"), np.searchsorted(v, v + most + EPS, "right")
        size = ends[self.hi] - ends[self.lo]
        # blocks with the same members have the same run, and follow each other
        kept = (size > 1) & np.r_[True, (self.lo[1:] != self.lo[:-1]) | (self.hi[1:] != self.hi[:-1])][: len(v)]
        self.sums, self.number = np.r_[0, np.cumsum(kept / np.maximum(size, 1))], np.r_[0, np.cumsum(kept)]
        self.x, self.at, self.freq = x, np.full(len(x), -1), np.zeros(len(x))
        self.at[here], self.freq[here] = at, count[at]
        self.low, self.high = np.zeros(len(x), "int64"), np.zeros(len(x), "int64")
        self.low[here], self.high[here] = self.lo[at], self.hi[at]

    def shares(self, u, v):
        import numpy as np

        lo, hi = np.maximum(self.low[u], self.low[v]), np.minimum(self.high[u], self.high[v])
        hi = np.maximum(lo, hi)
        cbs = self.number[hi] - self.number[lo]
        return np.where(cbs > 0, self.sums[hi] - self.sums[lo], 0), cbs

    def near(self, u, v):
        """What the item adds to a similarity, before frequencies."""
        import numpy as np

        d = np.abs(self.x[u] - self.x[v])
        return np.where(d <= self.most + EPS, np.maximum((self.most - d) / self.most, 0), 0) if self.most else (d == 0) * 1.0


class ExactBlocks:
    def __init__(self, x) -> None:
        import numpy as np

        _, self.at, count = np.unique(x, return_inverse=True, return_counts=True)
        self.freq = np.where(x == 0, 0, count[self.at])
        self.at = np.where(x == 0, -1, self.at)
        self.share = np.where(self.freq > 1, 1 / np.maximum(self.freq, 1), 0)

    def shares(self, u, v):
        same = (self.at[v] == self.at[u]) & (self.share[u] > 0)
        return same * self.share[u], same * 1

    def near(self, u, v):
        return ((self.at[v] == self.at[u]) & (self.at[u] >= 0)) * 1.0


class Counter:
    """Counts of a task's profiles u over all others: by combinations, then what the wide number item and the texts change."""

    def __init__(self, profiles, shares, items: list[Item], scheme: str | None, similarity: bool) -> None:
        import numpy as np

        column = lambda t, n: t.column(n).to_numpy()
        self.scheme, self.similarity = scheme, similarity
        numbers = [i for i in items if i.kind == "number"]
        wide = max(numbers, key=lambda i: len(np.unique(column(profiles, i.name))), default=None)
        # by the wide item's value, so that the profiles near one are a run
        order = np.argsort(column(profiles, wide.name), kind="stable") if wide else np.arange(profiles.num_rows)
        get = lambda n: column(profiles, n)[order]
        self.pid, self.least = get("pid"), get("class_id")
        self.mine = np.flatnonzero(get("home") == get("part"))
        self.items, self.few, self.wide, self.text = [], [], None, None
        for i in items:
            if i.kind == "string" and i.most > 0:
                self.text, self.words, blocks = i, get(i.name), ExactBlocks(get(i.name))
            elif i is wide:
                self.wide = blocks = NumberBlocks(get(i.name), i.most)
            else:
                blocks = NumberBlocks(get(i.name), i.most) if i.kind == "number" else ExactBlocks(get(i.name))
                self.few.append(blocks)
            self.items.append((i, blocks, 1 / (1 + np.exp(np.minimum(0.1 * (blocks.freq - 60), 700)))))
        keys = np.stack([b.at for b in self.few] or [np.zeros(len(order), "int64")], axis=1)
        _, self.one, self.combination, self.count = np.unique(keys, axis=0, return_index=True, return_inverse=True, return_counts=True)
        self.combination = self.combination.reshape(-1)
        if self.wide:
            self.ends = np.searchsorted(get(wide.name), np.r_[self.wide.values, np.inf])
        if scheme:
            z = {n: float(column(profiles, n)[0] or 0) for n in ("n", "z1", "z2", "s1", "s2")} if profiles.column("z1")[0].is_valid else None
            self.z1, self.z2 = (z["z1"], z["z2"]) if z else (1.0, 1.0)
            inverse = {"harmonic": (z["z1"] * z["s1"] + z["z2"] * z["s2"]) / 2, "arcs": z["z1"] * z["s1"], "cbs": z["z2"] * z["s2"]}[scheme] if z else 0
            self.mean = z["n"] / inverse if inverse else 0.0
        self.by_text = {}
        if self.text:
            a, turn = column(shares, "a"), np.argsort(column(shares, "a"), kind="stable")
            self.b, self.arcs, self.cbs, self.d = (column(shares, n)[turn] for n in ("b", "arcs", "cbs", "d"))
            heads, begin = np.unique(a[turn], return_index=True)
            self.by_text = {h: (s, e) for h, s, e in zip(heads.tolist(), begin, np.r_[begin[1:], len(a)])}
            self.turned = np.argsort(self.words, kind="stable")
            held, count = np.unique(self.words, return_counts=True)
            self.held = {h: (s, s + c) for h, s, c in zip(held.tolist(), np.r_[0, np.cumsum(count)[:-1]], count)}

    def base(self, u, v):
        """(arcs, cbs) by the items of few values."""
        import numpy as np

        made = [b.shares(u, v) for b in self.few]
        return (reduce(np.add, [m[0] for m in made]), reduce(np.add, [m[1] for m in made])) if made else (np.zeros(len(v)), np.zeros(len(v), "int64"))

    def judged(self, arcs, cbs):
        """Which pairs are edges that stay."""
        w1, w2 = arcs / self.z1, cbs / self.z2
        w = {"harmonic": lambda: 2 * w1 * w2 / (w1 + w2), "arcs": lambda: w1, "cbs": lambda: w2}[self.scheme]()
        return (cbs > 0) & (w >= self.mean - L.TINY)

    def alike(self, u, v, d=None, wide=False):
        """Similarity in millionths; d holds the distances of the texts, where they are asked for."""
        import numpy as np

        total = 0.0
        for item, blocks, k in self.items:
            if item is self.text:
                near = None if d is None else np.where(np.isnan(d), 0, np.maximum((item.most - d) / item.most, 0))
            else:
                near = blocks.near(u, v) if wide or blocks is not self.wide else None
            if near is not None:
                total = total + near * ((k[u] + k[v]) / 2)
        return np.floor(1e6 * total + 0.5) + np.zeros(len(v))

    def tallied(self, u, v, arcs, cbs, times, **how):
        """What pairs (u, v) come to, each so many times: n, z1, z2, s1, s2, or links, s6, most6."""
        import numpy as np

        if self.scheme is None:
            there = (cbs > 0) & (times > 0)
            if not there.any():
                return np.zeros(5)
            arcs, cbs, times = arcs[there], cbs[there], np.broadcast_to(times, there.shape)[there]
            return np.array([times.sum(), arcs.max(), cbs.max(), (times / arcs).sum(), (times / cbs).sum()])
        kept = self.judged(arcs, cbs) & (times > 0)
        if not self.similarity:
            return np.array([(kept * times).sum(), 0, -1])
        v, times = v[kept], np.broadcast_to(times, kept.shape)[kept]
        how = {n: (x[kept] if n == "d" else x) for n, x in how.items()}
        s = self.alike(u, v, **how) if len(v) else np.zeros(0)
        return np.array([times.sum(), (s * times).sum(), s.max() if len(v) else -1])

    def changed(self, old, before, after):
        """`old` with the pairs that came to `before` coming to `after`; a pair's weight and similarity only grow."""
        import numpy as np

        top = [1, 2] if self.scheme is None else [2]
        out = old + after - before
        out[top] = np.maximum(old[top], after[top])
        return out

    def run(self):
        import numpy as np

        base, out = {}, []
        for u in self.mine:
            k = self.combination[u]
            if k not in base:
                others = self.count - (np.arange(len(self.count)) == k)
                base[k] = self.tallied(u, self.one, *self.base(u, self.one), others)
            now = base[k]
            if self.wide and (i := self.wide.at[u]) >= 0:
                # the values that have a block with this one
                w = self.wide
                s, e = self.ends[np.searchsorted(w.hi, w.lo[i], "right")], self.ends[np.searchsorted(w.lo, w.hi[i], "left")]
                v = np.arange(s, e)
                now = self.corrected(now, u, v, None)
            if self.text and (at := self.by_text.get(int(self.words[u]))):
                s, e = at
                runs = [self.held[h] for h in self.b[s:e].tolist()]
                v = np.concatenate([self.turned[x:y] for x, y in runs])
                each = np.array([y - x for x, y in runs])
                now = self.corrected(now, u, v, [np.repeat(c[s:e], each) for c in (self.arcs, self.cbs, self.d)])
            out.append(now)
        out = np.array(out).reshape(len(self.mine), -1)
        if self.scheme is None:
            both = out.sum(0) / 2  # each edge was met from both ends
            return [[both[0]], [out[:, 1].max(initial=0)], [out[:, 2].max(initial=0)], [both[3]], [both[4]]]
        whole = np.rint(out).astype("int64")
        return [self.pid[self.mine], self.least[self.mine], whole[:, 0], whole[:, 1], [None if m < 0 else m for m in whole[:, 2].tolist()]]

    def corrected(self, now, u, v, text):
        """The tally with the pairs (u, v) put right: for the wide item, or, with their shares given, for the texts."""
        import numpy as np

        times = (v != u) * 1
        arcs, cbs = self.base(u, v)
        more, most = self.wide.shares(u, v) if self.wide else (0, 0)
        if text is None:
            return self.changed(now, self.tallied(u, v, arcs, cbs, times), self.tallied(u, v, arcs + more, cbs + most, times, wide=True))
        arcs, cbs = arcs + more, cbs + most
        before = self.tallied(u, v, arcs, cbs, times, wide=True)
        return self.changed(now, before, self.tallied(u, v, arcs + text[0], cbs + text[1], times, wide=True, d=text[2].astype("float64")))
