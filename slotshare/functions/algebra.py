"""What the axioms of an aggregate allow to share.

Axioms: A1 associative, A2 identity, A3 idempotent, A4 commutative, A5 divisible (a + x = b and
y + a = b have unique solutions).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

AXIOMS = ("A1", "A2", "A3", "A4", "A5")

#: Complexity of optimal sharing by axioms (None: either way).
COMPLEXITY = [
    (False, None, False, False, None, "PTime"),
    (False, None, False, True, None, "PTime"),
    (False, None, True, False, False, "PTime"),
    (False, None, True, True, False, "PTime"),
    (False, True, True, None, True, "O(1)"),
    (True, None, False, None, False, "NP-complete"),
    (True, True, False, None, True, "NP-complete"),
    (True, None, True, None, False, "NP-complete"),
    (True, None, True, None, True, "O(1)"),
]
#: Rows (from 1) whose hardness is only known for commutative aggregates.
OPEN_WITHOUT_A4 = (6, 7, 8)


@dataclass(frozen=True)
class Aggregate:
    """An aggregate's axioms and its native form."""

    name: str
    flags: tuple[bool, bool, bool, bool, bool]
    native: str
    derived_from: tuple[str, ...] = ()


AGGREGATES = {
    a.name: a
    for a in (
        Aggregate("top_k", (True, True, True, True, False), "collect_list of rank <= k"),
        Aggregate("min", (True, True, True, True, False), "min"),
        Aggregate("max", (True, True, True, True, False), "max"),
        Aggregate("bloom_union", (True, True, True, True, False), "bit_or"),
        Aggregate("bloom_intersection", (True, True, True, True, False), "bit_and"),
        Aggregate("sum", (True, True, False, True, True), "sum"),
        Aggregate("count", (True, True, False, True, True), "count"),
        Aggregate("product", (True, True, False, True, True), "product"),
        Aggregate("mean", (True, True, False, True, True), "sum / count", ("sum", "count")),
        Aggregate("variance", (True, True, False, True, True), "sum of squares / count - mean squared", ("sum", "count")),
    )
}


def structure_of(flags: tuple[bool, ...]) -> str:
    """Name of the algebraic structure with exactly these axioms."""
    a1, a2, a3, a4, a5 = flags
    if a3 and a5 and (a1 or a2):
        return "trivial"
    if a1 and a2 and a5:
        return "Abelian group" if a4 else "group"
    if a1 and a3 and a4:
        return "semilattice with identity" if a2 else "semilattice"
    if a1 and a3:
        return "band"
    if a1 and a2:
        return "commutative monoid" if a4 else "monoid"
    if a1:
        return "group" if a5 else "semigroup"
    if a5:
        return "loop" if a2 else "quasigroup"
    return "magma"


def sharing_complexity(flags: tuple[bool, ...]) -> str:
    """Complexity class of a best shared plan; ``open`` where none is known."""
    for i, row in enumerate(COMPLEXITY, 1):
        if all(want is None or want == have for want, have in zip(row[:5], flags, strict=True)):
            return "open" if i in OPEN_WITHOUT_A4 and not flags[3] else row[5]
    return "open"


def complexity_table(spark: SparkSession) -> DataFrame:
    """All 32 combinations of axioms, with structure and complexity."""
    rows = [(*flags, structure_of(flags), sharing_complexity(flags)) for flags in product((False, True), repeat=5)]
    return spark.createDataFrame(rows, ", ".join([*(f"{a.lower()} boolean" for a in AXIOMS), "structure string, complexity string"]))


def classified(rows: DataFrame) -> DataFrame:
    """Rows with flags a1 to a5, with structure and complexity; the table of all combinations is broadcast."""
    return rows.join(F.broadcast(complexity_table(rows.sparkSession)), [a.lower() for a in AXIOMS])


def check_axioms(op: Callable, samples: list) -> dict[str, tuple | None]:
    """A counterexample for each axiom on the samples, or None; the samples should be closed."""
    found: dict[str, tuple | None] = dict.fromkeys(AXIOMS)
    for a, b, c in product(samples, repeat=3):
        if op(a, op(b, c)) != op(op(a, b), c):
            found["A1"] = (a, b, c)
            break
    if not any(all(op(a, e) == a == op(e, a) for a in samples) for e in samples):
        found["A2"] = tuple(samples)
    found["A3"] = next(((a,) for a in samples if op(a, a) != a), None)
    found["A4"] = next(((a, b) for a, b in product(samples, repeat=2) if op(a, b) != op(b, a)), None)
    for a, b in product(samples, repeat=2):
        if sum(op(a, x) == b for x in samples) != 1 or sum(op(y, a) == b for y in samples) != 1:
            found["A5"] = (a, b)
            break
    return found


def check_axioms_relational(pairs: DataFrame) -> DataFrame:
    """(axiom, holds) from an operation table (a, b, r) over a closed carrier, by joins."""
    p = pairs.alias("p")
    q = pairs.select(F.col("a").alias("qa"), F.col("b").alias("qb"), F.col("r").alias("qr"))
    outer = p.join(q, F.col("r") == F.col("qa")).select(F.col("p.a").alias("a"), F.col("p.b").alias("b"), F.col("qb").alias("c"), F.col("qr").alias("left"))
    inner = p.join(q, F.col("r") == F.col("qb")).select(F.col("qa").alias("a"), F.col("p.a").alias("b"), F.col("p.b").alias("c"), F.col("qr").alias("right"))
    n = pairs.select("a").distinct().groupBy().agg(F.count("*").alias("n"))
    tests = [
        ("A1", outer.join(inner, ["a", "b", "c"]).where(~F.col("left").eqNullSafe(F.col("right"))).groupBy().agg((F.count("*") == 0).alias("holds"))),
        ("A2", pairs.where("a = r").groupBy("b").agg(F.count("*").alias("c1")).join(pairs.where("b = r").groupBy(F.col("a").alias("b")).agg(F.count("*").alias("c2")), "b").crossJoin(n).where("c1 = n and c2 = n").groupBy().agg((F.count("*") > 0).alias("holds"))),
        ("A3", pairs.where("a = b and r <> a").groupBy().agg((F.count("*") == 0).alias("holds"))),
        ("A4", pairs.join(q, (F.col("a") == F.col("qb")) & (F.col("b") == F.col("qa"))).where("r <> qr").groupBy().agg((F.count("*") == 0).alias("holds"))),
        ("A5", pairs.groupBy("a", "r").count().where("count > 1").unionAll(pairs.groupBy("b", "r").count().where("count > 1")).groupBy().agg((F.count("*") == 0).alias("holds"))),
    ]
    out = None
    for name, frame in tests:
        row = frame.select(F.lit(name).alias("axiom"), "holds")
        out = row if out is None else out.unionAll(row)
    return out


# --- expressions: a variable (string) or a pair of expressions --------------------------------------


def variables(e) -> list[str]:
    """Variables from left to right."""
    return [e] if isinstance(e, str) else variables(e[0]) + variables(e[1])


def same_query(e, f) -> bool:
    """Equivalence in a semilattice: equal sets of variables."""
    return set(variables(e)) == set(variables(f))


def canonical(e, flags: tuple[bool, ...]) -> str:
    """A form that is equal for expressions that the axioms make equal."""
    a1, _, a3, a4, _ = flags
    if a1:
        names = variables(e)
        if a3 and not a4:
            names = [n for i, n in enumerate(names) if i == 0 or names[i - 1] != n]
        if a4:
            names = sorted(set(names) if a3 else names)
        return "+".join(names)
    if isinstance(e, str):
        return e
    left, right = canonical(e[0], flags), canonical(e[1], flags)
    if a4 and right < left:
        left, right = right, left
    return left if a3 and left == right else f"({left}+{right})"


def plan_syntactic(expressions: list, flags: tuple[bool, ...] = (False,) * 5) -> dict[str, tuple[str, str]]:
    """Distinct inner nodes of the expressions, by canonical form: what sharing common
    sub-expressions leaves to compute.  Optimal without associativity."""
    nodes: dict[str, tuple[str, str]] = {}

    def visit(e) -> str:
        if not isinstance(e, str):
            left, right = visit(e[0]), visit(e[1])
            nodes.setdefault(canonical(e, flags), (left, right))
        return canonical(e, flags)

    for e in expressions:
        visit(e)
    return {name: pair for name, pair in nodes.items() if not (flags[2] and pair[0] == pair[1])}


def right_deep(names: list[str]):
    """The expression that adds its variables from the right."""
    out = names[-1]
    for name in reversed(names[:-1]):
        out = (name, out)
    return out
