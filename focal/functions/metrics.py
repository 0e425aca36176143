"""Distance functions as Column expressions (A1-A9, B5-B6 of the inventory).

A metric takes two payloads; either may be a Column or a Python value, which becomes
literals.  Vector kernels of few dimensions (``UNROLLED``) are unrolled into element arithmetic,
so they stay inside whole-stage code generation; longer ones make methods the JVM does not
compile, and like ragged arrays use higher-order functions.
The triangle inequality is declared, and can be checked on samples (``axiom_violations``).
"""

from __future__ import annotations

import json
import math
from collections.abc import Callable
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Payload = Column | list | tuple | str
UNROLLED = 32


@dataclass(frozen=True)
class Metric:
    name: str
    kind: str  # vector, string, set
    build: Callable[[Payload, Payload, int | None], Column]
    integer: bool = False
    is_metric: bool = True
    sql: str = ""  # DuckDB form of the distance of {a} and {b}
    options: dict = field(default_factory=dict, hash=False, compare=False)

    def __call__(self, a: Payload, b: Payload, dim: int | None = None) -> Column:
        return self.build(a, b, dim)

    def slack(self, r: float) -> float:
        """Filter slack that keeps objects exactly on the ball despite rounding."""
        return 0.0 if self.integer else 1e-9 * max(1.0, r)


def literal(value: Payload) -> Column:
    if isinstance(value, Column):
        return value
    if isinstance(value, str):
        return F.lit(value)
    if len(value) > UNROLLED and all(isinstance(v, str) for v in value):
        return F.from_json(F.lit(json.dumps(value)), "array<string>")  # one literal: thousands slow down every analysis of the plan
    return F.array(*(F.lit(v if isinstance(v, str) else float(v)) for v in value))


def _elements(value: Payload, dim: int) -> list[Column]:
    return [F.get(value, F.lit(i)) if isinstance(value, Column) else F.lit(float(value[i])) for i in range(dim)]


def _fold(a: Payload, b: Payload, dim: int | None, term: Callable[[Column, Column], Column]) -> Column:
    if dim is not None and dim <= UNROLLED:
        terms = [term(x, y) for x, y in zip(_elements(a, dim), _elements(b, dim))]
        while len(terms) > 1:  # a balanced sum: the expression tree stays shallow
            terms = [terms[i] + terms[i + 1] if i + 1 < len(terms) else terms[i] for i in range(0, len(terms), 2)]
        return terms[0]
    return F.aggregate(F.zip_with(literal(a), literal(b), term), F.lit(0.0), lambda s, x: s + x)


def _l2(a, b, dim):
    return F.sqrt(_fold(a, b, dim, lambda x, y: (x - y) * (x - y)))


def _linf(a, b, dim):
    if dim is not None and 1 < dim <= UNROLLED:
        return F.greatest(*(F.abs(x - y) for x, y in zip(_elements(a, dim), _elements(b, dim))))
    return F.array_max(F.zip_with(literal(a), literal(b), lambda x, y: F.abs(x - y)))


def lp(p: float, allow_pseudo: bool = False) -> Metric:
    if p < 1 and not allow_pseudo:
        raise ValueError("L_p is a metric only for p >= 1")
    if p == 1:
        build = lambda a, b, dim: _fold(a, b, dim, lambda x, y: F.abs(x - y))
    else:
        build = lambda a, b, dim: F.pow(_fold(a, b, dim, lambda x, y: F.pow(F.abs(x - y), F.lit(float(p)))), F.lit(1.0 / p))
    each = "list_sum(list_transform(list_zip({a}, {b}), lambda z: abs(z[1] - z[2]) ** %s))" % p
    return Metric(f"l{p:g}", "vector", build, is_metric=p >= 1, sql=each if p == 1 else f"pow({each}, 1.0 / {p})", options={"p": p})


def _edit(a, b, dim):
    return F.levenshtein(literal(a), literal(b)).cast("double")


def edit_within(a: Payload, b: Payload, cap: int) -> Column:
    """Edit distance up to cap (banded), null beyond."""
    d = F.levenshtein(literal(a), literal(b), cap)
    return F.when(d >= 0, d.cast("double"))


def _jaccard(a, b, dim):
    a, b = literal(a), literal(b)
    both = F.size(F.array_intersect(a, b))
    union = F.size(F.array_distinct(a)) + F.size(F.array_distinct(b)) - both
    return F.when(union == 0, F.lit(0.0)).otherwise(1.0 - both / union)


def _angular(a, b, dim):
    dot = _fold(a, b, dim, lambda x, y: x * y)
    norm = F.sqrt(_fold(a, a, dim, lambda x, y: x * y)) * F.sqrt(_fold(b, b, dim, lambda x, y: x * y))
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), dot / norm))) / math.pi


def _hamming(a, b, dim):
    a, b = literal(a), literal(b)
    return F.size(F.filter(F.zip_with(F.split(a, ""), F.split(b, ""), lambda x, y: ~x.eqNullSafe(y)), lambda z: z)).cast("double")


REGISTRY: dict[str, Metric] = {
    "l2": Metric("l2", "vector", _l2, sql="list_distance({a}, {b})", options={"p": 2}),
    "l1": lp(1),
    "l3": lp(3),
    "linf": Metric("linf", "vector", _linf, sql="list_max(list_transform(list_zip({a}, {b}), lambda z: abs(z[1] - z[2])))", options={"p": math.inf}),
    "edit": Metric("edit", "string", _edit, integer=True, sql="levenshtein({a}, {b})::DOUBLE"),
    "jaccard": Metric("jaccard", "set", _jaccard, sql="(1.0 - len(list_intersect({a}, {b}))::DOUBLE / (len({a}) + len({b}) - len(list_intersect({a}, {b}))))"),
    "angular": Metric("angular", "vector", _angular),
    "hamming": Metric("hamming", "string", _hamming, integer=True),
    "discrete": Metric("discrete", "string", lambda a, b, dim: F.when(literal(a) == literal(b), 0.0).otherwise(1.0), integer=True),
}
#: Refused unless asked for: they break the triangle inequality.
PSEUDO = {
    "squared_l2": Metric("squared_l2", "vector", lambda a, b, dim: _fold(a, b, dim, lambda x, y: (x - y) * (x - y)), is_metric=False),
    "cosine": Metric("cosine", "vector", lambda a, b, dim: 1 - F.cos(_angular(a, b, dim) * math.pi), is_metric=False),
}


def get(name: str, allow_pseudo: bool = False) -> Metric:
    if name in PSEUDO:
        if not allow_pseudo:
            raise ValueError(f"{name} is no metric: pruning by the triangle inequality would lose answers")
        return PSEUDO[name]
    return REGISTRY[name]


def register_udf(name: str, fn: Callable[[pd.Series, pd.Series], pd.Series], kind: str = "string", integer: bool = False) -> Metric:
    """A user's distance: fn gets two Series of payloads and returns a Series of doubles (Arrow batches)."""

    def distance(a: pd.Series, b: pd.Series) -> pd.Series:
        return fn(a, b).astype("float64")

    udf = F.pandas_udf(distance, "double")
    REGISTRY[name] = Metric(name, kind, lambda a, b, dim: udf(literal(a), literal(b)), integer)
    return REGISTRY[name]


def axiom_violations(sample: DataFrame, metric: Metric, dim: int | None = None) -> DataFrame:
    """sample (oid, payload), small -> one row: triples tried and violations of symmetry, identity, triangle."""
    side = lambda k: F.broadcast(sample.select(F.col("oid").alias(f"o{k}"), F.col("payload").alias(f"p{k}")))
    d = lambda i, j: metric(F.col(f"p{i}"), F.col(f"p{j}"), dim)
    pairs = side(1).crossJoin(side(2)).select("o1", "o2", d(1, 2).alias("d"), d(2, 1).alias("back"))
    near = pairs.agg(F.count(F.lit(1)).alias("pairs"), F.count(F.when(F.abs(F.col("d") - F.col("back")) > 1e-9, 1)).alias("asymmetric"), F.count(F.when((F.col("o1") == F.col("o2")) & (F.col("d") > 1e-7), 1)).alias("not_identical"), F.count(F.when(F.col("d") < 0, 1)).alias("negative"))
    e = lambda x, y, z: pairs.select(F.col("o1").alias(x), F.col("o2").alias(y), F.col("d").alias(z))
    third = e("x", "y", "xy").join(e("y", "z", "yz"), "y").join(e("x", "z", "xz"), ["x", "z"]).agg(F.count(F.lit(1)).alias("triples"), F.count(F.when(F.col("xz") > F.col("xy") + F.col("yz") + 1e-9, 1)).alias("triangle"))
    return near.crossJoin(F.broadcast(third))
