"""Commutative and associative combiners, with identity and, where there is one, inverse."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Combiner:
    """agg aggregates rows, merge partial results (agg itself if None), fold numbers at the driver.

    inverse(whole, part) takes a part back out; without one, edits recompute. whole: whole numbers stay whole.
    """

    name: str
    agg: Callable[[Column], Column]
    identity: float | None
    inverse: Callable[[Column, Column], Column] | None = None
    merge: Callable[[Column], Column] | None = None
    fold: Callable[[Sequence[float]], float] = sum
    whole: bool = True

    def combine(self, c: Column) -> Column:
        return (self.merge or self.agg)(c)


_COMBINERS = {
    c.name: c
    for c in (
        Combiner("sum", F.sum, 0.0, lambda whole, part: whole - part),
        Combiner("count", F.count, 0.0, lambda whole, part: whole - part, merge=F.sum),
        Combiner("min", F.min, None, fold=min),
        Combiner("max", F.max, None, fold=max),
        # A product over 0 cannot be taken back, so edits recompute it.
        Combiner("product", F.product, 1.0, fold=math.prod, whole=False),
    )
}


def get(name: str) -> Combiner:
    return _COMBINERS[name]


def names() -> list[str]:
    return list(_COMBINERS)


def register(combiner: Combiner) -> None:
    """Add a combiner. It must be commutative and associative, with `merge` for partial results where `agg` does not merge them."""
    if combiner.name in _COMBINERS:
        raise ValueError(f"combiner {combiner.name} exists")
    _COMBINERS[combiner.name] = combiner


def signed_log_product(x: Column) -> dict[str, Column]:
    """A product that does not overflow: sum of ln|x|, number of negatives, number of zeros."""
    x = x.cast("double")
    return {"log_abs": F.coalesce(F.sum(F.when(x != 0, F.ln(F.abs(x)))), F.lit(0.0)), "negatives": F.coalesce(F.sum((x < 0).cast("long")), F.lit(0)), "zeros": F.coalesce(F.sum((x == 0).cast("long")), F.lit(0))}


def product_of(log_abs: Column, negatives: Column, zeros: Column) -> Column:
    return F.when(zeros > 0, F.lit(0.0)).otherwise(F.when(negatives % 2 == 1, -F.exp(log_abs)).otherwise(F.exp(log_abs)))
