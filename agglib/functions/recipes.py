"""Statistics as basic aggregates and a closing formula.

A recipe names slots; a slot is a basic aggregate of the first column (`p1x`), the second (`p1y`)
or the pair (`pxy`), and `n` is the number of rows that count. The formula is written once over a
small algebra and runs as a Column expression in a plan or on floats at the driver.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Mapping
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from .keys import KINDS, AggKey, of_slot, pair


class ColumnAlgebra:
    """Formulas as Column expressions; undefined results are NULL."""

    @staticmethod
    def div(a, b):
        return F.when(b != 0, a / b)

    @staticmethod
    def sqrt(a):
        return F.sqrt(a)

    @staticmethod
    def floor0(a):
        return F.when(a.isNotNull(), F.greatest(a, F.lit(0.0)))  # the greatest of NULL and 0 would be 0

    @staticmethod
    def exp(a):
        return F.exp(a)

    @staticmethod
    def unless(bad, a):
        return F.when(~bad, a)

    @staticmethod
    def parity(negatives, a):
        return F.when(negatives % 2 == 1, -a).otherwise(a)

    @staticmethod
    def unit(a):
        return F.when(a.isNotNull(), F.least(F.lit(1.0), F.greatest(F.lit(-1.0), a)))

    @staticmethod
    def choose(test, a, b):
        return F.when(test, a).otherwise(b)


class FloatAlgebra:
    """The same formulas on floats; undefined results are None."""

    @staticmethod
    def div(a, b):
        return None if a is None or b is None or b == 0 else a / b

    @staticmethod
    def sqrt(a):
        return None if a is None or a < 0 else math.sqrt(a)

    @staticmethod
    def floor0(a):
        return None if a is None else max(a, 0.0)

    @staticmethod
    def exp(a):
        return None if a is None else math.inf if a > 709.78 else math.exp(a)

    @staticmethod
    def unless(bad, a):
        return None if bad else a

    @staticmethod
    def parity(negatives, a):
        return None if a is None else -a if negatives % 2 == 1 else a

    @staticmethod
    def unit(a):
        return None if a is None else min(1.0, max(-1.0, a))

    @staticmethod
    def choose(test, a, b):
        return a if test else b


Formula = Callable[[object, Mapping[str, object]], object]


@dataclass(frozen=True)
class Recipe:
    stat: str
    arity: int
    slots: tuple[str, ...]  # without n
    finish: Formula

    def keys(self, cols: tuple[str, ...], pairwise: bool = False) -> dict[str, AggKey]:
        """The basic aggregate of each slot. pairwise: the pair keeps its own sums, as one column has nulls."""
        if len(cols) != self.arity:
            raise ValueError(f"{self.stat} takes {self.arity} column(s)")
        out = {}
        for slot in self.slots:
            if slot == "pxy":
                out[slot] = AggKey(pair(*cols), "pxy")
            elif pairwise and self.arity == 2:
                first = (slot[-1] == "x") == (cols[0] <= cols[1])
                out[slot] = AggKey(pair(*cols), slot[:-1] + ("a" if first else "b"))
            else:
                out[slot] = AggKey(cols["xy".index(slot[-1])], slot[:-1])
        return out


def _variance(o, v, s="x"):
    if f"var{s}" in v:  # computed before, for several statistics
        return v[f"var{s}"]
    m = o.div(v[f"p1{s}"], v["n"])
    return o.floor0(o.div(v[f"p2{s}"], v["n"]) - m * m) if m is not None else None


def _guard(f: Formula) -> Formula:
    """None in, None out, at the driver; NULL propagates by itself in a plan."""

    def run(o, v):
        if o is FloatAlgebra and (not v.get("n") or any(x is None for x in v.values())):
            return None
        try:
            return f(o, v)
        except TypeError:
            return None

    return run


def _moment3(o, v):
    m = o.div(v["p1x"], v["n"])
    return v["p3x"] - 3.0 * m * v["p2x"] + 2.0 * v["n"] * m * m * m


def _moment4(o, v):
    m = o.div(v["p1x"], v["n"])
    return v["p4x"] - 4.0 * m * v["p3x"] + 6.0 * m * m * v["p2x"] - 3.0 * v["n"] * m * m * m * m


def _covariance(o, v):
    if "cov" in v:
        return v["cov"]
    return o.div(v["pxy"], v["n"]) - o.div(v["p1x"], v["n"]) * o.div(v["p1y"], v["n"])


def _slope(o, v):
    return o.div(_covariance(o, v), _variance(o, v))


def _correlation(o, v):
    a, b = _variance(o, v), _variance(o, v, "y")
    return o.unit(o.div(_covariance(o, v), o.sqrt(a) * o.sqrt(b)))


_TABLE: list[tuple[str, int, str, Formula]] = [
    ("count", 1, "p1x", lambda o, v: v["n"]),
    ("sum", 1, "p1x", lambda o, v: v["p1x"]),
    ("min", 1, "minx", lambda o, v: v["minx"]),
    ("max", 1, "maxx", lambda o, v: v["maxx"]),
    ("product", 1, "logx negx zerox", lambda o, v: o.choose(v["zerox"] > 0, 0.0 * v["n"], o.parity(v["negx"], o.exp(v["logx"])))),
    ("mean", 1, "p1x", lambda o, v: o.div(v["p1x"], v["n"])),
    ("rms", 1, "p2x", lambda o, v: o.sqrt(o.div(v["p2x"], v["n"]))),
    ("var", 1, "p1x p2x", _variance),
    ("std", 1, "p1x p2x", lambda o, v: o.sqrt(_variance(o, v))),
    ("kurtosis", 1, "p1x p2x p3x p4x", lambda o, v: o.div(_moment4(o, v), v["n"] * _variance(o, v) * _variance(o, v)) - 3.0),
    ("skewness", 1, "p1x p2x p3x", lambda o, v: o.div(_moment3(o, v), v["n"] * _variance(o, v) * o.sqrt(_variance(o, v)))),
    ("geomean", 1, "logx negx zerox", lambda o, v: o.unless(v["negx"] + v["zerox"] > 0, o.exp(o.div(v["logx"], v["n"])))),
    ("harmonic", 1, "invx zerox", lambda o, v: o.unless(v["zerox"] > 0, o.div(v["n"], v["invx"]))),
    ("spread", 1, "minx maxx", lambda o, v: v["maxx"] - v["minx"]),
    ("variation", 1, "p1x p2x", lambda o, v: o.div(o.sqrt(_variance(o, v)), o.div(v["p1x"], v["n"]))),
    ("var_samp", 1, "p1x p2x", lambda o, v: o.div(_variance(o, v) * v["n"], v["n"] - 1.0)),
    ("std_samp", 1, "p1x p2x", lambda o, v: o.sqrt(o.div(_variance(o, v) * v["n"], v["n"] - 1.0))),
    ("std_error", 1, "p1x p2x", lambda o, v: o.sqrt(o.div(_variance(o, v), v["n"] - 1.0))),
    ("sum_sq_dev", 1, "p1x p2x", lambda o, v: _variance(o, v) * v["n"]),
    ("cov", 2, "pxy p1x p1y", _covariance),
    ("cov_samp", 2, "pxy p1x p1y", lambda o, v: o.div(_covariance(o, v) * v["n"], v["n"] - 1.0)),
    ("corr", 2, "pxy p1x p1y p2x p2y", _correlation),
    ("slope", 2, "pxy p1x p1y p2x", _slope),
    ("intercept", 2, "pxy p1x p1y p2x", lambda o, v: o.div(v["p1y"], v["n"]) - _slope(o, v) * o.div(v["p1x"], v["n"])),
    ("r2", 2, "pxy p1x p1y p2x p2y", lambda o, v: _correlation(o, v) * _correlation(o, v)),
    ("cosine", 2, "pxy p2x p2y", lambda o, v: o.div(v["pxy"], o.sqrt(v["p2x"]) * o.sqrt(v["p2y"]))),
    ("distance", 2, "pxy p2x p2y", lambda o, v: o.sqrt(o.floor0(v["p2x"] - 2.0 * v["pxy"] + v["p2y"]))),
]

_RECIPES: dict[str, Recipe] = {s: Recipe(s, a, tuple(t.split()), _guard(f)) for s, a, t, f in _TABLE}

#: Statistics that no merge of parts gives: answered from base rows, by built-in functions.
SCAN_ONLY: dict[str, Callable[[Column], Column]] = {
    "median": F.median,
    "p90": lambda c: F.percentile(c, 0.9),
    "mode": lambda c: F.mode(c, deterministic=True),
    "distinct": F.countDistinct,
    "approx_distinct": F.approx_count_distinct,
    "approx_median": lambda c: F.percentile_approx(c, 0.5),
}


def lookup(stat: str) -> Recipe:
    if stat not in _RECIPES:
        raise KeyError(f"no recipe for {stat!r}; known: {', '.join(sorted(_RECIPES))}")
    return _RECIPES[stat]


def statistics(arity: int | None = None) -> list[str]:
    return [s for s, r in _RECIPES.items() if arity in (None, r.arity)]


def register(stat: str, arity: int, slots: tuple[str, ...], finish: Formula) -> None:
    """Add a statistic: finish(algebra, values) over its slots and n."""
    unknown = [s for s in slots if s != "pxy" and s[:-1] not in KINDS]
    if unknown or stat in _RECIPES:
        raise ValueError(f"unknown slots {unknown}" if unknown else f"{stat} exists")
    _RECIPES[stat] = Recipe(stat, arity, tuple(slots), _guard(finish))


def route(stat: str) -> str:
    """'library' for statistics that merge, 'scan' for those that do not."""
    if stat in _RECIPES:
        return "library"
    if stat in SCAN_ONLY:
        return "scan"
    raise KeyError(stat)


def routed_share() -> float:
    """Share of all offered statistics that the library answers."""
    return len(_RECIPES) / (len(_RECIPES) + len(SCAN_ONLY))


def slot_power(slot: str) -> tuple[int, int]:
    """Powers of the first and second column's scale in a slot."""
    if slot == "pxy":
        return (1, 1)
    p = of_slot(slot).power[0]
    return (p, 0) if slot.endswith("x") else (0, p)


#: n^2 times a variance or covariance is n * the first sum less the product of the two others.
SPREADS = {"varx": ("p2x", "p1x", "p1x"), "vary": ("p2y", "p1y", "p1y"), "cov": ("pxy", "p1x", "p1y")}


def shared_terms(o, v: Mapping[str, object]) -> dict[str, object]:
    """Variances and covariance of the slots at hand, for formulas that use them more than once."""
    out = {f"var{s}": _variance(o, v, s) for s in "xy" if f"p1{s}" in v and f"p2{s}" in v}
    if {"pxy", "p1x", "p1y"} <= set(v):
        out["cov"] = _covariance(o, v)
    return out


def all_slots() -> list[str]:
    """Every slot that any recipe can ask for."""
    return list(dict.fromkeys(s for r in _RECIPES.values() for s in r.slots))
