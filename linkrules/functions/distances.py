"""Items, distances, similarity and value probability.

An item is a profile column with ascending distance thresholds. A distance is null where a side is missing or where
it exceeds the greatest threshold. Thresholds are compared with a tolerance, as decimal differences of doubles fall
on both sides of a threshold they should equal.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from linkrules.functions.binding import let

EPS = 1e-9
WILDCARD = "*"


@dataclass(frozen=True)
class Item:
    """A profile column, its kind (string, number, exact, days or a registered one) and its thresholds in ascending order.

    A value that is the wildcard has distance 0 to every value, whatever the kind.

    An item that does not drive meets no join of its own; it must have the threshold 0 only.
    """

    name: str
    kind: str
    thresholds: tuple[float, ...] = (0,)
    drives: bool = True

    @property
    def most(self) -> float:
        return self.thresholds[-1]

    def distance(self, a: Column, b: Column) -> Column:
        return with_wildcard(DISTANCES[self.kind])(a, b, self.most)

    def bucket(self, d: Column) -> Column:
        """Index of the least threshold that holds, or null."""
        out = F.lit(None).cast("int")
        for i in range(len(self.thresholds) - 1, -1, -1):
            out = F.when(d <= self.thresholds[i] + EPS, F.lit(i)).otherwise(out)
        return out


def wild(x: Column) -> Column:
    """Whether a value of any type is the wildcard; a number or date never is."""
    return F.coalesce(x.cast("string") == WILDCARD, F.lit(False))


def with_wildcard(distance):
    """The distance, 0 where both values are present and one is the wildcard."""
    return lambda a, b, most: F.when(a.isNotNull() & b.isNotNull() & (wild(a) | wild(b)), F.lit(0.0)).otherwise(distance(a, b, most))


def edit_capped(a: Column, b: Column, most: float) -> Column:
    # a place in a list, as a condition on the distance would compute it twice; -1, beyond the threshold, has none
    d = F.get(F.array(*(F.lit(float(n)) for n in range(int(most) + 1))), F.levenshtein(a, b, int(most)))
    return F.when(a == b, F.lit(0.0)).otherwise(d)


def numeric(a: Column, b: Column, most: float) -> Column:
    d = F.abs(as_number(a) - as_number(b))
    return F.when(d <= most + EPS, d)


def as_number(x: Column) -> Column:
    return x.try_cast("double")


def relative(a: Column, b: Column, most: float) -> Column:
    """Difference as a share of the greater size; two zeros have distance 0."""
    x, y = as_number(a), as_number(b)
    top = F.greatest(F.abs(x), F.abs(y))
    d = F.when(top == 0, F.lit(0.0)).otherwise(F.try_divide(F.abs(x - y), top))
    return F.when(d <= most + EPS, d)


def day_number(x: Column) -> Column:
    """A date as days since 1970."""
    return F.unix_date(x.cast("date")).cast("double")


def exact(a: Column, b: Column, most: float = 0) -> Column:
    return F.when(a == b, F.lit(0.0))


def days(a: Column, b: Column, most: float) -> Column:
    d = F.abs(day_number(a) - day_number(b))
    return F.when(d <= most + EPS, d)


def qgram(a: Column, b: Column, most: float) -> Column:
    """Differing 2-grams: the greater gram count minus the common ones."""
    d = gram_diff(grams(a), grams(b)).cast("double")
    return F.when(d <= most + EPS, d)


def token_set(text: Column) -> Column:
    return F.array_distinct(F.filter(F.split(F.lower(text), "[^a-z0-9]+"), lambda x: x != ""))


def token_jaccard(a: Column, b: Column, most: float) -> Column:
    """One minus the overlap of two texts' sets of lower-case words."""
    d = jaccard(token_set(a), token_set(b))
    return F.when(d <= most + EPS, d)


def token_edit(a: Column, b: Column, most: float) -> Column:
    """Edit distance of the texts with their words in alphabetical order, so that their order counts for nothing."""
    ordered = lambda x: F.array_join(F.array_sort(F.filter(F.split(F.lower(x), "[^a-z0-9]+"), lambda w: w != "")), " ")
    return edit_capped(ordered(a), ordered(b), most)


def person_name(a: Column, b: Column, most: float) -> Column:
    """Edits between two names without regard to case, marks, title words, and the order of given name and family name.

    A single letter agrees with a word that begins with it; the least of the straight and the swapped reading counts.
    """
    words = lambda x: F.filter(F.split(F.lower(x), "[^a-z]+"), lambda w: (w != "") & ~w.isin("mr", "mrs", "ms", "dr", "prof"))
    one = lambda x, y: F.when((F.length(x) == 1) | (F.length(y) == 1), F.when(F.substring(x, 1, 1) == F.substring(y, 1, 1), F.lit(0)).otherwise(F.lit(1))).otherwise(F.levenshtein(x, y))
    total = lambda p, q: F.aggregate(F.zip_with(p, q, lambda x, y: one(F.coalesce(x, F.lit("")), F.coalesce(y, F.lit("")))), F.lit(0), lambda s, v: s + v)
    d = let(F.struct(words(a).alias("p"), words(b).alias("q")), lambda s: F.least(total(s["p"], s["q"]), total(F.reverse(s["p"]), s["q"])))
    return F.when(d <= most + EPS, d.cast("double"))


def jaccard(a: Column, b: Column, most: float = 1.0) -> Column:
    """One minus the overlap of two arrays of tokens taken as sets; two empty sets have distance 0."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, F.lit(0.0)).otherwise(1 - F.size(F.array_intersect(a, b)) / union)


def inner(x: Column, y: Column) -> Column:
    """The inner product of two arrays in double precision."""
    return F.aggregate(F.zip_with(x.cast("array<double>"), y.cast("array<double>"), lambda s, t: s * t), F.lit(0.0), lambda s, t: s + t)


def cosine(a: Column, b: Column, most: float = 2.0) -> Column:
    return 1 - inner(a, b) / F.sqrt(inner(a, a) * inner(b, b))


DISTANCES = {
    "string": edit_capped,
    "number": numeric,
    "relative": relative,
    "exact": exact,
    "days": days,
    "qgram": qgram,
    "words": token_jaccard,
    "token_edit": token_edit,
    "person_name": person_name,
}
#: Kinds whose pairs within a threshold can be found without comparing all values.
JOINED = ("string", "number", "exact", "days")


def register(kind: str, distance) -> None:
    """Adds a distance (a, b, greatest threshold) -> Column for items of a new kind."""
    DISTANCES[kind] = distance


def taxonomy(edges: list[tuple[str, str]]):
    """A distance for categories: the steps from the farther of two nodes up to their nearest common ancestor.

    edges are (child, parent) pairs of a forest; nodes without a common ancestor have no distance. The table of
    ancestors is part of the expression, so the tree must be small (at most 2,000 nodes).
    """
    parent = dict(edges)
    names = sorted({x for e in edges for x in e})
    if len(names) > 2000:
        raise ValueError("a taxonomy of more than 2,000 nodes belongs in a table")
    lines: dict[str, list[str]] = {}
    for name in names:
        line, x = [name], name
        while x in parent:
            x = parent[x]
            if x in line:
                raise ValueError(f"a cycle through {x}")
            line.append(x)
        lines[name] = line
    table = F.create_map(*(c for name, line in lines.items() for c in (F.lit(name), F.array(*(F.lit(x) for x in line)))))

    def distance(a: Column, b: Column, most: float) -> Column:
        up = lambda x: F.coalesce(F.try_element_at(table, x), F.array(x))

        def steps(p: Column, q: Column) -> Column:
            both = F.get(F.array_intersect(p, q), F.lit(0))
            return F.when(both.isNotNull(), F.greatest(F.array_position(p, both), F.array_position(q, both)) - 1)

        d = let(F.struct(up(a).alias("p"), up(b).alias("q")), lambda s: steps(s["p"], s["q"])).cast("double")
        return F.when(d <= most + EPS, d)

    return distance


def parsed_date(text: Column, pivot: int = 2030) -> Column:
    """A date written as 1978-02-25, 25-02-1978 or 2/25/87; a two-digit year beyond the pivot lies in the last century."""
    short = F.try_to_date(text, "M/d/yy")
    return F.coalesce(F.try_to_date(text, "yyyy-MM-dd"), F.try_to_date(text, "dd-MM-yyyy"), F.when(F.year(short) > pivot, F.add_months(short, -1200)).otherwise(short))


def parsed_length(text: Column) -> Column:
    """A length written in metres or centimetres (1.82m, 183 cm, 1.82), in metres."""
    number = F.regexp_extract(F.replace(text, F.lit(","), F.lit(".")), r"([0-9]+(?:\.[0-9]+)?)", 1).try_cast("double")
    return F.when(text.rlike(r"(?i)cm\s*$"), number / 100).otherwise(number)


def grams(text: Column, q: int = 2) -> Column:
    """Occurrence-numbered q-grams of a text as strings gram + separator + number."""
    n = F.length(text) - (q - 1)
    plain = F.when(n > 0, F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: F.substring(text, i, F.lit(q)))).otherwise(F.array().cast("array<string>"))
    number = lambda p: F.transform(p, lambda g, i: F.concat(g, F.lit("\x01"), F.size(F.filter(F.slice(p, 1, i + 1), lambda x: x == g)).cast("string")))
    return let(plain, number)


def gram_diff(a: Column, b: Column) -> Column:
    """Greater gram count minus common grams; at most twice the edit distance."""
    return F.greatest(F.size(a), F.size(b)) - F.size(F.array_intersect(a, b))


def value_prob(k: Column, a: float = 0.1, b: float = 60, scale: str = "absolute", total: Column | None = None) -> Column:
    """Decay of a value's weight with its frequency; 'relative' counts the frequency per 10,000 profiles."""
    k = k if scale == "absolute" else 10_000 * k / total
    return 1 / (1 + F.exp(F.least(a * (k - b), F.lit(700.0))))


def item_sim(d: Column, most: float, clip: bool = True) -> Column:
    if most == 0:
        return F.when(d == 0, F.lit(1.0)).otherwise(F.lit(0.0))
    s = (most - d) / most
    return F.greatest(s, F.lit(0.0)) if clip else s
