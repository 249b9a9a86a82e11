"""What a walk is: static factor, dynamic factor with its bounds, stopping, order.

The weight of an edge for a walker is static(edge) * dynamic(edge, walker) * extension(walker).
Dynamic factors, bounds and conditions are functions from a frame's columns to a Column, so a
walk is declared and Spark plans it. `Dart` lists the columns a function may use.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Columns of a frame with one candidate a row: the walker's state, then its candidate edge.
Dart = ("walker", "step", "trial", "cur", "prev", "prev_w", "deg", "wsum", "dst", "w", "etype", "answer")

ENDLESS = (1 << 31) - 1  # no walk has so many steps

Factor = Callable[[], Column]


@dataclass(frozen=True)
class OutlierCase:
    """An edge that may rise above the envelope: its destination (`target`, null or below 0 for
    none), how high and how wide it is.

    `locate` says how the edge is found when a dart falls in its appendix. 'state': the height
    and width given are its own, nothing is looked up. 'lookup': they are upper estimates; the
    edge is looked up by (source, destination), and the dart counts with the part of the
    estimated area that the true width and `true_height` take. 'scan': the same by going
    through all out-edges, for targets that are a condition (`where`) rather than a vertex.
    """

    target: Factor
    height: float
    width: Factor
    locate: str = "state"
    true_height: Factor | None = None
    where: Factor | None = None


@dataclass(frozen=True)
class StateQuery:
    """What a walker asks of another vertex: rows (qa, qb, answer) joined on two keys."""

    left: Factor
    right: Factor
    answers: DataFrame | None = None
    default: float = 0.0


@dataclass(frozen=True)
class WalkSpec:
    name: str = "static"
    sampler: str = "uniform"  # uniform, prefix or alias
    folded: bool = False  # the static factor goes into the dynamic one
    order: int = 1
    dynamic: Factor | None = None  # as far as the envelope goes
    law: Factor | None = None  # with the heights of folded outliers; by default `dynamic`
    upper: float | Factor = 1.0  # one number, or by vertex over (deg, wsum, wmax)
    lower: float | Factor = 0.0
    use_floor: bool = False
    outliers: tuple[OutlierCase, ...] = ()
    fold_outliers: bool = False
    query: StateQuery | None = None
    eligible: Factor | None = None
    length: int = 80
    stop: tuple[int, int] | None = None  # probability as a fraction
    coin: str = "after"
    condition: Factor | None = None
    init: dict[str, Factor] = field(default_factory=dict)
    update: dict[str, Factor] = field(default_factory=dict)
    params: dict = field(default_factory=dict)

    def kind(self) -> str:
        if self.dynamic is None:
            return "static"
        return "higher_order" if self.query is not None else "first_order"

    def history(self) -> list[str]:
        """Columns with the vertices before the previous one, for orders above 2."""
        return [f"prev{i}" for i in range(2, self.order)]

    def by_vertex(self) -> bool:
        return callable(self.upper) or callable(self.lower)

    def top(self) -> Column:
        return self.upper() if callable(self.upper) else F.lit(float(self.upper))

    def bottom(self) -> Column:
        return self.lower() if callable(self.lower) else F.lit(float(self.lower))

    def scale(self) -> int | None:
        """A factor that makes all heights integers, where there is a small one."""
        if self.dynamic is None or self.params.get("schemes"):
            return 1
        return scan_scale(self.params["p"], self.params["q"]) if "p" in self.params else None

    def with_(self, **changes) -> WalkSpec:
        return replace(self, **changes)


def scan_scale(p: float, q: float) -> int | None:
    """The least factor up to 1000 that makes 1/p, 1 and 1/q integers."""
    return next((k for k in range(1, 1001) if abs(k / p - round(k / p)) < 1e-9 and abs(k / q - round(k / q)) < 1e-9), None)


def uniform(length: int = 80) -> WalkSpec:
    return WalkSpec(length=length)


def sampler_for(weighted: bool, sampler: str = "auto") -> str:
    """Unweighted graphs need no table; the alias table is built once and drawn from in O(1). Where
    weights change from walk to walk ('changing'), the prefix table is quicker to build."""
    if sampler in ("auto", "changing"):
        return "uniform" if not weighted else "alias" if sampler == "auto" else "prefix"
    if sampler not in ("uniform", "prefix", "alias"):
        raise ValueError(f"unknown sampler: {sampler}")
    return sampler


def fixed_length(length: int = 80, weighted: bool = False, sampler: str = "auto") -> WalkSpec:
    return WalkSpec("fixed_length", sampler_for(weighted, sampler), length=length, params={"weighted": weighted})


def geometric(stop: tuple[int, int] = (1, 80), weighted: bool = False, sampler: str = "auto", cap: int | None = 2000, coin: str = "after") -> WalkSpec:
    """After each move (or before, if coin says so) the walk ends with probability `stop`. With no `cap` the coin alone ends it."""
    return WalkSpec("geometric", sampler_for(weighted, sampler), length=ENDLESS if cap is None else cap, stop=stop, coin=coin, params={"weighted": weighted})


def typed(schemes: list[list[int]], length: int = 80, weighted: bool = False, sampler: str = "auto") -> WalkSpec:
    """An edge counts iff its type is the walker's scheme at this step (cyclic)."""
    wanted = wanted_type(schemes)
    return WalkSpec("typed", sampler_for(weighted, sampler), dynamic=lambda: F.when(F.col("etype") == wanted, 1.0).otherwise(0.0), upper=1.0, length=length, params={"schemes": schemes, "weighted": weighted})


def wanted_type(schemes: list[list[int]]) -> Column:
    table = F.array(*[F.array(*map(F.lit, s)) for s in schemes])
    pattern = F.element_at(table, F.col("scheme") + 1)
    return F.element_at(pattern, (F.col("step") % F.size(pattern) + 1).cast("int"))


def return_inout(p: float = 2.0, q: float = 0.5, length: int = 80, weighted: bool = False, use_floor: bool = True, fold_outliers: bool | str = "auto", sampler: str = "auto", folded: bool = False) -> WalkSpec:
    """Second order: 1/p back to the previous vertex, 1 to its neighbours, 1/q elsewhere. The
    first step has no previous vertex: every candidate is as high as the envelope."""
    back, out = 1 / p, 1 / q
    rest = max(1.0, out)
    fold = back > rest if fold_outliers == "auto" else bool(fold_outliers) and back > rest
    upper = rest if fold else max(back, rest)

    def pd() -> Column:
        return F.when(F.col("prev") < 0, upper).when(F.col("dst") == F.col("prev"), min(back, upper)).when(F.col("answer") > 0, 1.0).otherwise(out)

    def law() -> Column:
        return F.when(F.col("prev") < 0, upper).when(F.col("dst") == F.col("prev"), back).when(F.col("answer") > 0, 1.0).otherwise(out)

    case = OutlierCase(lambda: F.col("prev"), back, (lambda: F.col("prev_w")) if weighted else (lambda: F.lit(1)))
    return WalkSpec(
        "return_inout", sampler_for(weighted, sampler), folded, 2, pd, law, upper, min(back, 1.0, out), use_floor, (case,) if fold else (), fold,
        StateQuery(lambda: F.col("prev"), lambda: F.col("dst")), length=length, params={"p": p, "q": q, "weighted": weighted},
    )


def parse_scheme(text: str, names: dict[str, int], inverse: dict[str, str] | None = None) -> list[int]:
    """'placed_by > contains > contains^-1' as edge types; ^-1 takes the inverse relation's type."""
    out = []
    for part in (x.strip() for x in text.split(">")):
        base, _, sign = part.partition("^")
        out.append(names[(inverse or {}).get(base, base) if sign == "-1" else base])
    return out


def cyclic_schemes(n_types: int, length: int) -> list[list[int]]:
    """All rotations forward, then all backward."""
    return [[(k + i) % n_types for i in range(length)] for k in range(n_types)] + [[(k - i) % n_types for i in range(length)] for k in range(n_types)]
