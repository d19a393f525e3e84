"""Distance rules: constraints, the looser-than order, inference, irreducible sets, and their SQL.

A rule says: where all constraints of its left side hold for a match, all of its right side hold. Constraints are on
pairs of variables by default x and y.
"""

from __future__ import annotations

import json
from collections.abc import Iterable
from dataclasses import asdict, dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.functions.distances import EPS, Item


@dataclass(frozen=True, order=True)
class Constraint:
    """kind: attr_const, attr_attr, eid_const, eid_eid, rel_const, rel_rel or rel_to.

    `left` and `right` are variables, `name` and `other` attribute or relation names, `value` a constant.
    """

    kind: str
    name: str = ""
    other: str = ""
    left: str = "x"
    right: str = "y"
    value: str | None = None
    threshold: float = 0.0

    def key(self) -> tuple:
        return (self.kind, self.name, self.other, self.left, self.right, self.value)


def attr(name: str, threshold: float = 0, other: str = "") -> Constraint:
    return Constraint("attr_attr", name, other or name, threshold=threshold)


def attr_const(name: str, value, threshold: float = 0, left: str = "x") -> Constraint:
    return Constraint("attr_const", name, left=left, right="", value=str(value), threshold=threshold)


def entity_const(value: int, left: str = "x") -> Constraint:
    return Constraint("eid_const", left=left, right="", value=str(value))


def relation_const(name: str, value, left: str = "x") -> Constraint:
    return Constraint("rel_const", name, left=left, right="", value=str(value))


def same_entity() -> Constraint:
    return Constraint("eid_eid")


def same_relation(name: str) -> Constraint:
    return Constraint("rel_rel", name)


def relation_to(name: str) -> Constraint:
    return Constraint("rel_to", name)


Constraints = frozenset


@dataclass(frozen=True)
class Rule:
    """left -> right over one scope; an empty left side always holds, an empty right side is trivial."""

    left: frozenset[Constraint]
    right: frozenset[Constraint]
    scope: str = "pair"

    def equality_only(self) -> Rule:
        tight = lambda side: frozenset(Constraint(**(asdict(c) | {"threshold": 0.0})) for c in side)
        return Rule(tight(self.left), tight(self.right), self.scope)


def link_rule(*constraints: Constraint) -> Rule:
    return Rule(frozenset(constraints), frozenset([same_entity()]))


def normalised(side: Iterable[Constraint]) -> frozenset[Constraint]:
    """The least threshold of each constraint."""
    best: dict[tuple, Constraint] = {}
    for c in side:
        if c.key() not in best or c.threshold < best[c.key()].threshold:
            best[c.key()] = c
    return frozenset(best.values())


def below(n: float) -> float:
    """The threshold that a strict bound on a whole-number distance means."""
    return n - 1


def is_looser(a: Iterable[Constraint], b: Iterable[Constraint]) -> bool:
    """Whether every match of b is a match of a: each constraint of a is in b with the same or a lesser threshold."""
    held = {c.key(): c.threshold for c in normalised(b)}
    return all(c.key() in held and held[c.key()] <= c.threshold + EPS for c in a)


def implies(r1: Rule, r2: Rule) -> bool:
    return r1.scope == r2.scope and is_looser(r1.left, r2.left) and is_looser(r2.right, r1.right)


def reflexive(phi: Iterable[Constraint], psi: Iterable[Constraint]) -> Rule | None:
    """phi -> psi where psi is looser than phi; such a rule holds in every graph."""
    return Rule(frozenset(phi), frozenset(psi)) if is_looser(psi, phi) else None


def augment(r: Rule, extra: Iterable[Constraint]) -> Rule:
    return Rule(normalised([*r.left, *extra]), normalised([*r.right, *extra]), r.scope)


def chain(r1: Rule, r2: Rule) -> Rule | None:
    """r1.left -> r2.right where r2's left side is looser than r1's right side."""
    return Rule(r1.left, r2.right, r1.scope) if r1.scope == r2.scope and is_looser(r2.left, r1.right) else None


def non_redundant(rules: list[Rule]) -> list[Rule]:
    """Rules that no other implies; of rules that imply each other, the first."""
    kept: list[Rule] = []
    for i, r in enumerate(rules):
        if not any(implies(o, r) and (not implies(r, o) or j < i) for j, o in enumerate(rules) if j != i):
            kept.append(r)
    return kept


def from_fd(left: list[str], right: list[str]) -> Rule:
    return Rule(frozenset(attr(x) for x in left), frozenset(attr(x) for x in right))


def from_cfd(left: list[str], right: list[str], when: dict[str, object]) -> Rule:
    both = [attr_const(k, v, left=x) for k, v in when.items() for x in ("x", "y")]
    return Rule(frozenset([*(attr(x) for x in left), *both]), frozenset(attr(x) for x in right))


def from_key(left: list[str]) -> Rule:
    return link_rule(*(attr(x) for x in left))


def from_dd(left: dict[str, float], right: dict[str, float]) -> Rule:
    return Rule(frozenset(attr(k, t) for k, t in left.items()), frozenset(attr(k, t) for k, t in right.items()))


def from_md(left: dict[str, float]) -> Rule:
    return link_rule(*(attr(k, t) for k, t in left.items()))


def holds(c: Constraint, items: dict[str, Item], a: str = "a_", b: str = "b_") -> Column:
    """The constraint over columns a_<name> and b_<name>, false where a value is missing."""
    side = {"x": a, "y": b}
    if c.kind == "attr_attr":
        item = items[c.name]
        d = Item(item.name, item.kind, (c.threshold,)).distance(F.col(f"{side[c.left]}{c.name}"), F.col(f"{side[c.right]}{c.other}"))
        return F.coalesce(d <= c.threshold + EPS, F.lit(False))
    if c.kind == "attr_const":
        item = items[c.name]
        value = F.lit(c.value) if item.kind != "number" else F.lit(float(c.value))
        d = Item(item.name, item.kind, (c.threshold,)).distance(F.col(f"{side[c.left]}{c.name}"), value)
        return F.coalesce(d <= c.threshold + EPS, F.lit(False))
    if c.kind == "eid_eid":
        return F.coalesce(F.col(f"{a}eid") == F.col(f"{b}eid"), F.lit(False))
    if c.kind == "eid_const" and c.value is not None:
        return F.coalesce(F.col(f"{side[c.left]}eid") == int(c.value), F.lit(False))
    if c.kind == "rel_rel":
        return F.coalesce(F.col(f"{a}{c.name}") == F.col(f"{b}{c.name}"), F.lit(False))
    if c.kind == "rel_const":
        return F.coalesce(F.col(f"{side[c.left]}{c.name}").cast("string") == c.value, F.lit(False))
    if c.kind == "rel_to":
        return F.coalesce(F.col(f"{side[c.left]}{c.name}") == F.col(f"{side[c.right]}pid"), F.lit(False))
    raise ValueError(f"unknown constraint kind {c.kind}")


def all_hold(side: Iterable[Constraint], items: dict[str, Item]) -> Column:
    cheap = sorted(side, key=lambda c: (items[c.name].kind == "string" if c.name in items else False, c))
    return reduce(lambda x, y: x & y, [holds(c, items) for c in cheap], F.lit(True))


def rule_sql(side: Iterable[Constraint], items: dict[str, Item]) -> str:
    """The constraints as a Boolean SQL expression over a_<name> and b_<name>."""
    out = []
    for c in sorted(side):
        x, y = f"a_{c.name}", f"b_{c.other or c.name}"
        if c.kind == "attr_attr" and items[c.name].kind == "string":
            out.append(f"levenshtein({x}, {y}) <= {c.threshold:g}")
        elif c.kind == "attr_attr" and items[c.name].kind == "number":
            out.append(f"abs({x} - {y}) <= {c.threshold!r} + 1e-9")
        elif c.kind in ("attr_attr", "rel_rel"):
            out.append(f"{x} = {y}")
        elif c.kind == "eid_eid":
            out.append("a_eid = b_eid")
        else:
            raise ValueError(f"no SQL for {c.kind}")
    return " AND ".join(out) or "TRUE"


def show(side: Iterable[Constraint]) -> str:
    """A left side as text, for example name<=1,nation<=0."""
    return ",".join(f"{c.name}<={c.threshold:g}" for c in sorted(side))


def to_json(rules: list[Rule]) -> str:
    return json.dumps([{"scope": r.scope, "left": [asdict(c) for c in sorted(r.left)], "right": [asdict(c) for c in sorted(r.right)]} for r in rules])


def from_json(text: str) -> list[Rule]:
    side = lambda cs: frozenset(Constraint(**c) for c in cs)
    return [Rule(side(r["left"]), side(r["right"]), r["scope"]) for r in json.loads(text)]


RULES = "rule int, side string, kind string, name string, other string, variable string, other_variable string, value string, threshold double"


def to_table(spark: SparkSession, rules: list[Rule]) -> DataFrame:
    """A row for each constraint of each rule."""
    rows = [
        (n, side, c.kind, c.name, c.other, c.left, c.right, c.value, float(c.threshold))
        for n, r in enumerate(rules)
        for side, held in (("left", r.left), ("right", r.right))
        for c in sorted(held)
    ]
    return spark.createDataFrame(rows, RULES)


def from_table(table: DataFrame) -> list[Rule]:
    """The rules of a table that to_table() made; a rule without rows is not among them."""
    sides: dict[int, dict[str, list[Constraint]]] = {}
    for r in table.collect():  # rules are written by people or mined into a bounded set
        held = sides.setdefault(r["rule"], {"left": [], "right": []})
        held[r["side"]].append(Constraint(r["kind"], r["name"], r["other"], r["variable"], r["other_variable"], r["value"], r["threshold"]))
    return [Rule(frozenset(s["left"]), frozenset(s["right"])) for _, s in sorted(sides.items())]


def redundant(table: DataFrame) -> DataFrame:
    """(rule): link rules of a table that another one implies, found by one join of constraints.

    A rule is implied if each left constraint of another is among its own with the same or a lesser threshold; of rules
    that imply each other the first stays.
    """
    key = ["kind", "name", "other", "variable", "other_variable", "value"]
    left = table.where("side = 'left'").groupBy("rule", *key).agg(F.min("threshold").alias("threshold"))
    size = left.groupBy("rule").agg(F.count("*").alias("size"))
    a = left.select(F.col("rule").alias("loose"), *key, F.col("threshold").alias("wide"))
    same = [F.col(f"a.{k}").eqNullSafe(F.col(f"b.{k}")) for k in key]
    met = a.alias("a").join(left.alias("b"), same).where((F.col("loose") != F.col("rule")) & (F.col("threshold") <= F.col("wide") + EPS))
    covered = met.groupBy("loose", "rule").agg(F.count("*").alias("n")).join(size.withColumnRenamed("rule", "loose"), "loose").where("n = size").select("loose", "rule")
    back = covered.select(F.col("rule").alias("loose"), F.col("loose").alias("rule"), F.lit(True).alias("both"))
    return covered.join(back, ["loose", "rule"], "left").where("both IS NULL OR loose < rule").select("rule").distinct()


def from_cmd(left: dict[str, float], when: dict[str, object]) -> Rule:
    """A link rule that holds for profiles with given values only."""
    return link_rule(*(attr(k, t) for k, t in left.items()), *(attr_const(k, v, left=x) for k, v in when.items() for x in ("x", "y")))
