"""Graph patterns, their matches, and rule satisfaction over matches."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkrules.functions.distances import Item
from linkrules.operators import pairs as P
from linkrules.operators.rules import Rule, all_hold
from linkrules.sources.tables import ProfileGraph


def label_match(a: Column, b: Column) -> Column:
    """Equal labels, or a wildcard on either side."""
    return (a == b) | (a == "*") | (b == "*")


@dataclass(frozen=True)
class Pattern:
    """nodes: variable -> label; edges: (variable, label, variable). Every variable but the first needs an edge to an
    earlier one, or is joined freely where the pattern says so."""

    nodes: tuple[tuple[str, str], ...]
    edges: tuple[tuple[str, str, str], ...] = ()


def match(graph: ProfileGraph, pattern: Pattern, injective: bool = False, unordered: bool = False) -> DataFrame:
    """One column of node numbers per variable.

    A match is a homomorphism; injective keeps different variables apart, unordered keeps one order of variables with
    the same label. Edges become joins on their ends; a variable without an edge meets all nodes of its label.
    """
    wanted = dict(pattern.nodes)

    def nodes(v: str) -> DataFrame:
        rows = graph.nodes if wanted[v] == "*" else graph.nodes.where(label_match(F.col("type"), F.lit(wanted[v])))
        return rows.select(F.col("pid").alias(v))

    out, bound, left = None, set(), list(pattern.edges)
    for v, _ in pattern.nodes:
        if v in bound:
            continue
        out = nodes(v) if out is None else out.join(nodes(v), F.lit(True))
        bound.add(v)
        moved = True
        while moved:
            moved = False
            for e in list(left):
                a, label, b = e
                if a not in bound and b not in bound:
                    continue
                rows = graph.edges if label == "*" else graph.edges.where(label_match(F.col("rela"), F.lit(label)))
                rows = rows.select(F.col("src").alias(a), F.col("dst").alias(b)).distinct()
                keys = [x for x in (a, b) if x in bound]
                out = out.join(rows, keys)
                for x in (a, b):
                    if x not in bound:
                        out = out.join(nodes(x), x)
                        bound.add(x)
                left.remove(e)
                moved = True
    names = [v for v, _ in pattern.nodes]
    for i, x in enumerate(names):
        for y in names[i + 1 :]:
            if injective:
                out = out.where(F.col(x) != F.col(y))
            if unordered and wanted[x] == wanted[y] and swappable(pattern, x, y):
                out = out.where(F.col(x) < F.col(y))
    return out.select(*names)


def swappable(pattern: Pattern, x: str, y: str) -> bool:
    """Whether exchanging two variables leaves the pattern's edges as they are."""
    swap = {x: y, y: x}
    moved = {(swap.get(a, a), label, swap.get(b, b)) for a, label, b in pattern.edges}
    return moved == set(pattern.edges)


def fitting(profiles: DataFrame, rule: Rule, items: list[Item]) -> DataFrame:
    """The profiles that meet the rule's constants for one of its variables at least; no other can be in a match of it."""
    named = {i.name: i for i in items}
    held = [c for c in rule.left if c.kind == "attr_const"]
    sides = [[replace(c, left="x") for c in held if c.left == v] for v in ("x", "y")]
    if not all(sides):
        return profiles
    own = {f"a_{c.name}": F.col(c.name) for c in held}
    return profiles.withColumns(own).where(all_hold(sides[0], named) | all_hold(sides[1], named)).drop(*own)


def violations(profiles: DataFrame, pairs: DataFrame, rule: Rule, items: list[Item], columns: list[str]) -> DataFrame:
    """(u, v): matches where the left side holds and the right side does not."""
    named = {i.name: i for i in items}
    both = P.sides(profiles, pairs, columns)
    return both.where(all_hold(rule.left, named) & ~all_hold(rule.right, named)).select("u", "v")


def satisfies(profiles: DataFrame, pairs: DataFrame, rule: Rule, items: list[Item], columns: list[str]) -> bool:
    return violations(profiles, pairs, rule, items, columns).limit(1).isEmpty()


def satisfies_all(profiles: DataFrame, pairs: DataFrame, rules: list[Rule], items: list[Item], columns: list[str]) -> DataFrame:
    """(rule, matches, broken, holds): for each rule, how many matches meet its left side and break its right one."""
    named = {i.name: i for i in items}
    both = P.sides(profiles, pairs, columns)
    counts = []
    for n, r in enumerate(rules):
        left, right = all_hold(r.left, named), all_hold(r.right, named)
        counts.append(F.struct(F.lit(n).alias("rule"), F.count_if(left).alias("matches"), F.count_if(left & ~right).alias("broken")))
    rows = both.agg(F.array(*counts).alias("rows")).select(F.explode("rows").alias("r")).select("r.*")
    return rows.withColumn("holds", F.col("broken") == 0)


def typed_subgraph(graph: ProfileGraph, label: str) -> ProfileGraph:
    """The nodes of a label with their neighbours, the edges at them, and the attributes of all these nodes."""
    own = graph.nodes.where(F.col("type") == label).select("pid")
    edges = graph.edges.join(own.select(F.col("pid").alias("src")), "src", "left_semi").unionByName(graph.edges.join(own.select(F.col("pid").alias("dst")), "dst", "left_semi")).distinct()
    near = edges.select(F.col("src").alias("pid")).unionAll(edges.select("dst")).unionAll(own).distinct()
    return ProfileGraph(graph.nodes.join(near, "pid", "left_semi"), graph.attrs.join(near, "pid", "left_semi"), edges.select("src", "dst", "rela"))


def relation_items(graph: ProfileGraph, label: str, relations: list[str]) -> DataFrame:
    """pid and a column for each relation: the node that a profile's only edge of it ends at, null without one.

    Of several edges of one relation the least end counts.
    """
    own = graph.nodes.where(F.col("type") == label).select("pid")
    ends = graph.edges.where(F.col("rela").isin(relations)).groupBy(F.col("src").alias("pid")).pivot("rela", relations).agg(F.min("dst"))
    return own.join(ends, "pid", "left")


def infer(profiles: DataFrame, pairs: DataFrame, rule: Rule, items: list[Item], columns: list[str]) -> DataFrame:
    """(u, v): pairs for which the rule's left side implies its right side."""
    return P.sides(profiles, pairs, columns).where(all_hold(rule.left, {i.name: i for i in items})).select("u", "v")


def key_violations(profiles: DataFrame, left: list[str], right: str) -> DataFrame:
    """Values of the left names with more than one value of the right one: an equality rule checked by one aggregate."""
    return profiles.dropna(subset=[*left, right]).groupBy(*left).agg(F.count_distinct(right).alias("n")).where("n > 1")
