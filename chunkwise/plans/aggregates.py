"""Aggregates as per-chunk states with associative merges."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Decomposition:
    """states: name -> (chunk expression, merge); final: from merged states to the value."""

    states: dict[str, tuple[Callable[..., Column], Callable[[Column], Column]]]
    final: Callable[[dict[str, Column]], Column]


def _moments(final: Callable[[dict[str, Column]], Column], pair: bool = False) -> Decomposition:
    states = {"n": (lambda x, y=None: F.count(x if y is None else F.when(y.isNotNull(), x)).cast("double"), F.sum)}
    real = lambda c: c.cast("double")
    if pair:
        both = lambda x, y, z: F.sum(F.when(x.isNotNull() & y.isNotNull(), z))
        states |= {"sx": (lambda x, y: both(x, y, real(x)), F.sum), "sy": (lambda x, y: both(x, y, real(y)), F.sum), "sxy": (lambda x, y: both(x, y, real(x) * real(y)), F.sum), "sxx": (lambda x, y: both(x, y, real(x) * real(x)), F.sum), "syy": (lambda x, y: both(x, y, real(y) * real(y)), F.sum)}
    else:
        states |= {"s": (lambda x: F.sum(real(x)), F.sum), "ss": (lambda x: F.sum(real(x) * real(x)), F.sum)}
    return Decomposition(states, final)


def _single(chunk: Callable[..., Column], merge: Callable[[Column], Column], final: Callable[[Column], Column] = lambda v: v) -> Decomposition:
    return Decomposition({"v": (chunk, merge)}, lambda s: final(s["v"]))


def _spread(s: dict[str, Column], sample: bool) -> Column:
    below = s["n"] - 1 if sample else s["n"]
    return F.when(below > 0, F.greatest(s["ss"] - s["s"] * s["s"] / F.nullif(s["n"], F.lit(0.0)), F.lit(0.0)) / F.nullif(below, F.lit(0.0)))


def _cross(s: dict[str, Column]) -> Column:
    return s["sxy"] - s["sx"] * s["sy"] / F.nullif(s["n"], F.lit(0.0))


def _square(s: dict[str, Column], v: str) -> Column:
    return s[f"s{v}{v}"] - s[f"s{v}"] * s[f"s{v}"] / F.nullif(s["n"], F.lit(0.0))


REGISTRY: dict[str, Decomposition] = {
    "count": _single(lambda x: F.count(x), F.sum, lambda v: F.coalesce(v, F.lit(0)).cast("bigint")),
    "count_if": _single(lambda x: F.count_if(x.cast("boolean")), F.sum, lambda v: F.coalesce(v, F.lit(0)).cast("bigint")),
    "sum": _single(lambda x: F.sum(x), F.sum),
    "min": _single(lambda x: F.min(x), F.min),
    "max": _single(lambda x: F.max(x), F.max),
    "bool_and": _single(lambda x: F.bool_and(x), F.bool_and),
    "bool_or": _single(lambda x: F.bool_or(x), F.bool_or),
    "bit_and": _single(lambda x: F.bit_and(x), F.bit_and),
    "bit_or": _single(lambda x: F.bit_or(x), F.bit_or),
    "bit_xor": _single(lambda x: F.bit_xor(x), F.bit_xor),
    "max_by": _single(lambda v, o: F.max(F.when(o.isNotNull(), F.struct(o.alias("o"), v.alias("v")))), F.max, lambda s: s.getField("v")),
    "min_by": _single(lambda v, o: F.min(F.when(o.isNotNull(), F.struct(o.alias("o"), v.alias("v")))), F.min, lambda s: s.getField("v")),
    "avg": Decomposition({"s": (lambda x: F.sum(x), F.sum), "n": (lambda x: F.count(x), F.sum)}, lambda s: s["s"].cast("double") / F.nullif(s["n"].cast("double"), F.lit(0.0))),
    "weighted_avg": Decomposition({"a": (lambda x, w: F.sum(F.when(x.isNotNull(), x.cast("double") * w.cast("double"))), F.sum), "b": (lambda x, w: F.sum(F.when(x.isNotNull(), w.cast("double"))), F.sum)}, lambda s: s["a"] / F.nullif(s["b"], F.lit(0.0))),
    "geomean": Decomposition({"s": (lambda x: F.sum(F.log(x.cast("double"))), F.sum), "n": (lambda x: F.count(x).cast("double"), F.sum)}, lambda s: F.exp(s["s"] / F.nullif(s["n"], F.lit(0.0)))),
    "var_pop": _moments(lambda s: _spread(s, False)), "var_samp": _moments(lambda s: _spread(s, True)),
    "stddev_pop": _moments(lambda s: F.sqrt(_spread(s, False))), "stddev_samp": _moments(lambda s: F.sqrt(_spread(s, True))),
    "covar_pop": _moments(lambda s: _cross(s) / F.nullif(s["n"], F.lit(0.0)), True),
    "corr": _moments(lambda s: _cross(s) / F.nullif(F.sqrt(_square(s, "x") * _square(s, "y")), F.lit(0.0)), True),
    "regr_slope": _moments(lambda s: _cross(s) / F.nullif(_square(s, "y"), F.lit(0.0)), True),
    "approx_distinct": Decomposition({"h": (lambda x: F.hll_sketch_agg(x), lambda c: F.hll_union_agg(c))}, lambda s: F.hll_sketch_estimate(s["h"])),
    "approx_median": Decomposition({"q": (lambda x: F.kll_sketch_agg_double(x.cast("double")), lambda c: F.kll_merge_agg_double(c))}, lambda s: F.kll_sketch_get_quantile_double(s["q"], F.lit(0.5))),
}
#: Exact but not bounded by the number of groups: states are (group, value) rows.
HOLISTIC = ("count_distinct", "median", "mode")


@dataclass(frozen=True)
class Agg:
    """alias = kind(arguments); arguments are SQL expressions over the fact and dimensions."""

    alias: str
    kind: str
    args: tuple[str, ...]
    cast: str | None = None

    def columns(self) -> list[Column]:
        return [F.expr(a) for a in self.args]


def agg(alias: str, kind: str, *args: str, cast: str | None = None) -> Agg:
    return Agg(alias, kind, args, cast)


def register_algebraic(name: str, states: dict, final: Callable[[dict[str, Column]], Column]) -> None:
    """Add a user's aggregate, given as column builders (no Python touches the rows)."""
    REGISTRY[name] = Decomposition(states, final)


def chunk_states(aggs: list[Agg]) -> list[Column]:
    return [build(*a.columns()).alias(f"{a.alias}__{s}") for a in aggs for s, (build, _) in REGISTRY[a.kind].states.items()]


def merged_states(aggs: list[Agg]) -> list[Column]:
    return [merge(F.col(f"{a.alias}__{s}")).alias(f"{a.alias}__{s}") for a in aggs for s, (_, merge) in REGISTRY[a.kind].states.items()]


def finals(aggs: list[Agg]) -> list[Column]:
    out = []
    for a in aggs:
        d = REGISTRY[a.kind]
        value = d.final({s: F.col(f"{a.alias}__{s}") for s in d.states})
        out.append((value.cast(a.cast) if a.cast else value).alias(a.alias))
    return out
