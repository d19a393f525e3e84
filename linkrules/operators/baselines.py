"""Competitors of the rule linker: similarity thresholds, a tuned disjunction of attributes, a greedy formula search.

The formula search stands in for a program synthesiser whose inner workings are not known here; its results are
never those of a published method.
"""

from __future__ import annotations

from functools import reduce
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrules.functions.distances import Item
from linkrules.operators import linking as L


def link_by_threshold(profiles: DataFrame, items: list[Item], theta: float, prune: bool = True) -> DataFrame:
    """Aggregated similarity alone as the decision."""
    return L.link(profiles, [], items, theta, scheme="harmonic" if prune else None)


def dnf_grid(signed: DataFrame, items: list[Item], dnf: list[list[str]]) -> DataFrame:
    """(point, tp, found): every choice of thresholds for a disjunction of conjunctions of items, in one aggregate."""
    named = {i.name: i for i in items}
    names = sorted({n for c in dnf for n in c})
    points = list(product(*(range(len(named[n].thresholds)) for n in names)))
    columns = []
    for k, p in enumerate(points):
        at = dict(zip(names, p, strict=True))
        conj = [reduce(lambda x, y: x & y, [F.coalesce(F.col(f"t_{n}"), F.lit(99)) <= at[n] for n in c]) for c in dnf]
        hit = reduce(lambda x, y: x | y, conj)
        columns += [F.count_if(hit & F.col("same")).alias(f"p{k}"), F.count_if(hit).alias(f"f{k}")]
    row = signed.agg(*columns)
    label = lambda p: ",".join(f"{n}<={named[n].thresholds[t]:g}" for n, t in zip(names, p, strict=True))
    each = [F.struct(F.lit(label(p)).alias("point"), F.col(f"p{k}").alias("tp"), F.col(f"f{k}").alias("found")) for k, p in enumerate(points)]
    return row.select(F.explode(F.array(*each)).alias("r")).select("r.*")


def tune_dnf(signed: DataFrame, items: list[Item], dnf: list[list[str]], truth: int) -> tuple[str, float]:
    """The grid point of the best F1 on the training pairs."""
    best = ("", -1.0)
    for r in dnf_grid(signed, items, dnf).collect():  # one row per grid point
        f1 = 2 * r["tp"] / (r["found"] + truth) if r["found"] + truth else 0.0
        if f1 > best[1]:
            best = (r["point"], f1)
    return best


def greedy_formula(rows: list[tuple[tuple, int, int]], names: list[str], items: list[Item], constraints: int = 15) -> list[list[tuple[str, int, bool]]]:
    """A disjunction of conjunctions of (item, threshold index, wanted) grown greedily for F1 on signature counts."""
    named = {i.name: i for i in items}
    atoms = [(n, t, wanted) for n in names for t in range(len(named[n].thresholds)) for wanted in (True, False)]
    at = {n: k for k, n in enumerate(names)}
    holds = lambda sig, atom: (sig[at[atom[0]]] is not None and sig[at[atom[0]]] <= atom[1]) == atom[2]
    truth = sum(p for _, p, _ in rows)

    def f1(formula: list) -> float:
        tp = fp = 0
        for sig, p, q in rows:
            if any(all(holds(sig, a) for a in c) for c in formula):
                tp, fp = tp + p, fp + q
        return 2 * tp / (tp + fp + truth) if truth else 0.0

    formula: list[list] = []
    used = 0
    while used < constraints:
        clause: list = []
        score = f1(formula)
        while used + len(clause) < constraints:
            gains = [(f1([*formula, [*clause, a]]), a) for a in atoms if a not in clause]
            best = max(gains, key=lambda x: x[0])
            if clause and best[0] <= f1([*formula, clause]) + 1e-12:
                break
            clause.append(best[1])
        if f1([*formula, clause]) <= score + 1e-12:
            break
        formula.append(clause)
        used += len(clause)
    return formula


def consensus(formulas: list[list[list[tuple[str, int, bool]]]], names: list[str]):
    """A test of signatures by majority over several formulas; of an even number, half is enough."""
    at = {n: k for k, n in enumerate(names)}

    def hit(sig: tuple) -> bool:
        votes = sum(any(all((sig[at[n]] is not None and sig[at[n]] <= t) == w for n, t, w in c) for c in f) for f in formulas)
        return 2 * votes >= len(formulas) and votes > 0

    return hit


def tuned(rows: list[tuple[tuple, int, int]], names: list[str], items: list[Item], conjunction: list[str]) -> dict[str, int]:
    """The threshold indexes of a conjunction that give the best F1 on signature counts, the tightest of equals."""
    named, at = {i.name: i for i in items}, {n: k for k, n in enumerate(names)}
    truth = sum(p for _, p, _ in rows)
    best, score = {}, -1.0
    for point in product(*(range(len(named[n].thresholds)) for n in conjunction)):
        hit = [(p, q) for sig, p, q in rows if all(sig[at[n]] is not None and sig[at[n]] <= t for n, t in zip(conjunction, point, strict=True))]
        tp, found = sum(p for p, _ in hit), sum(p + q for p, q in hit)
        f1 = 2 * tp / (found + truth) if found + truth else 0.0
        if f1 > score:
            best, score = dict(zip(conjunction, point, strict=True)), f1
    return best
