"""Names of basic aggregates: (object, aggregate), an object being a column or an unordered pair."""

from __future__ import annotations

from dataclasses import dataclass
from typing import NamedTuple

from . import combiners


class AggKey(NamedTuple):
    obj: str
    agg: str

    @property
    def columns(self) -> tuple[str, ...]:
        return tuple(self.obj.split("~"))


def pair(x: str, y: str) -> str:
    """The object of a pair; the same for (y, x)."""
    return "~".join(sorted((x, y)))


@dataclass(frozen=True)
class AggKind:
    """How an aggregate is made: transform, combiner, the power of the column scale that it carries."""

    transform: str
    combiner: str
    power: tuple[int, int]  # of the first and second column
    exact: bool = True  # whole for whole inputs
    bivariate: bool = False


KINDS: dict[str, AggKind] = {
    "p1": AggKind("x", "sum", (1, 0)),
    "p2": AggKind("x2", "sum", (2, 0)),
    "p3": AggKind("x3", "sum", (3, 0)),
    "p4": AggKind("x4", "sum", (4, 0)),
    "min": AggKind("x", "min", (1, 0)),
    "max": AggKind("x", "max", (1, 0)),
    "inv": AggKind("inverse", "sum", (-1, 0), exact=False),
    "log": AggKind("log_abs", "sum", (0, 0), exact=False),
    "neg": AggKind("negative", "sum", (0, 0)),
    "zero": AggKind("zero", "sum", (0, 0)),
    "pxy": AggKind("xy", "sum", (1, 1), bivariate=True),
    "p1a": AggKind("a", "sum", (1, 0), bivariate=True),
    "p1b": AggKind("b", "sum", (0, 1), bivariate=True),
    "p2a": AggKind("a2", "sum", (2, 0), bivariate=True),
    "p2b": AggKind("b2", "sum", (0, 2), bivariate=True),
}

UNIVARIATE = tuple(k for k, v in KINDS.items() if not v.bivariate)


def register(name: str, kind: AggKind) -> None:
    """Add a basic aggregate, of a registered transform and a registered combiner, for recipes of one's own."""
    if name in KINDS:
        raise ValueError(f"aggregate {name} exists")
    if kind.combiner not in combiners.names():
        raise ValueError(f"unknown combiner {kind.combiner}")
    if kind.exact and not combiners.get(kind.combiner).whole:
        raise ValueError(f"{kind.combiner} does not keep whole numbers exact")
    KINDS[name] = kind


def combiner_of(agg: str) -> combiners.Combiner:
    """The combiner of an aggregate; what is not listed, as counts of deleted rows, is summed."""
    return combiners.get(KINDS[agg].combiner if agg in KINDS else "sum")


def of_slot(slot: str) -> AggKind:
    """The kind of aggregate that fills a recipe's slot."""
    return KINDS["pxy" if slot == "pxy" else slot[:-1]]
