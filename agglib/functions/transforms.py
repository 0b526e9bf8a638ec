"""Per-row transforms whose sums, minima and maxima the library keeps."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

_WIDE = "decimal(18,0)"


def _times(*cols: Column, exact: bool) -> Column:
    parts = [c.cast(_WIDE) if exact else c for c in cols]
    out = parts[0]
    for p in parts[1:]:
        out = (out * p).cast("decimal(38,0)") if exact else out * p
    return out


#: name -> (arity, function of (columns, exact)); exact columns are whole numbers.
_REGISTRY: dict[str, tuple[int, Callable[..., Column]]] = {
    "one": (1, lambda x, exact: F.when(x.isNotNull(), F.lit(1))),
    "x": (1, lambda x, exact: x),
    "x2": (1, lambda x, exact: _times(x, x, exact=exact)),
    "x3": (1, lambda x, exact: _times(x, x, x, exact=exact)),
    "x4": (1, lambda x, exact: _times(x, x, x, x, exact=exact)),
    "xy": (2, lambda x, y, exact: _times(x, y, exact=exact)),
    "a": (2, lambda x, y, exact: F.when(y.isNotNull(), x)),
    "b": (2, lambda x, y, exact: F.when(x.isNotNull(), y)),
    "a2": (2, lambda x, y, exact: F.when(y.isNotNull(), _times(x, x, exact=exact))),
    "b2": (2, lambda x, y, exact: F.when(x.isNotNull(), _times(y, y, exact=exact))),
    "inverse": (1, lambda x, exact: F.when(x != 0, F.lit(1.0) / x.cast("double"))),
    "log_abs": (1, lambda x, exact: F.when(x != 0, F.ln(F.abs(x.cast("double"))))),
    "negative": (1, lambda x, exact: F.when(x.isNotNull(), (x < 0).cast("int"))),
    "zero": (1, lambda x, exact: F.when(x.isNotNull(), (x == 0).cast("int"))),
}


def names() -> list[str]:
    return list(_REGISTRY)


def register(name: str, arity: int, function: Callable[..., Column]) -> None:
    """Add a transform: function(columns..., exact=bool) -> Column. It must be deterministic, row by row."""
    if name in _REGISTRY:
        raise ValueError(f"transform {name} exists")
    _REGISTRY[name] = (arity, function)


def apply(name: str, *cols: Column | str, exact: bool = False) -> Column:
    arity, function = _REGISTRY[name]
    if len(cols) != arity:
        raise ValueError(f"{name} takes {arity} column(s)")
    return function(*[F.col(c) if isinstance(c, str) else c for c in cols], exact=exact)
