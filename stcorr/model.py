"""Plain descriptions of what is correlated with what: granularities, keys, tables, signals, options, tasks."""

from __future__ import annotations

from dataclasses import dataclass, field

OVERLAP_INCLUSIVE = True


@dataclass(frozen=True)
class Hierarchy:
    """A directed acyclic graph of levels; an edge leads from a finer level to one it maps into."""

    axis: str
    coarser: dict[str, tuple[str, ...]]

    def path(self, fine: str, coarse: str) -> list[str] | None:
        """A shortest chain of levels from ``fine`` to ``coarse``, None if there is no functional map."""
        todo = [[fine]]
        while todo:
            p = todo.pop(0)
            if p[-1] == coarse:
                return p
            todo += [[*p, x] for x in self.coarser.get(p[-1], ())]
        return None

    def dominates(self, fine: str, coarse: str) -> bool:
        return self.path(fine, coarse) is not None

    def common_levels(self, a: str, b: str) -> list[str]:
        """All levels that both map into, finest first."""
        levels = {x for p in (self.coarser, *self.coarser.values()) for x in p}
        both = [x for x in levels if self.dominates(a, x) and self.dominates(b, x)]
        return sorted(both, key=lambda x: (-sum(self.dominates(x, y) for y in levels), x))

    def covering(self, seen: set[str]) -> str | None:
        """The finest level that every level in ``seen`` maps into."""
        levels = {x for p in (self.coarser, *self.coarser.values()) for x in p}
        fits = [x for x in levels if all(self.dominates(s, x) for s in seen)]
        return max(fits, key=lambda x: (sum(self.dominates(x, y) for y in levels), x), default=None)


TIME = Hierarchy("time", {"hour": ("day",), "day": ("month", "week"), "month": ("quarter",), "quarter": ("year",), "week": (), "year": ()})
SPACE = Hierarchy("space", {"customer": ("nation",), "supplier": ("nation",), "nation": ("region",), "region": ()})
CENSUS = Hierarchy("space", {"block": ("block_group",), "block_group": ("tract",), "tract": ("county",), "county": ("state",), "state": ("country",), "country": ()})
#: Lengths of the prefixes of a block code that name its coarser units (public coding scheme).
CENSUS_PREFIX = {"block": 15, "block_group": 12, "tract": 11, "county": 5, "state": 2}


@dataclass(frozen=True)
class KeySpec:
    """Which key attributes align a table: time (T), place (S), or both (TS), at which levels."""

    kind: str
    time: str | None = None
    space: str | None = None

    def compatible(self, other: KeySpec) -> bool:
        """Only keys of one kind at the same levels can be joined: units of different levels never mean the same."""
        return self == other

    @property
    def name(self) -> str:
        """The key as text, by which cells of several keys are told apart."""
        return ":".join([self.kind, self.time or "-", self.space or "-"])


@dataclass(frozen=True)
class DatasetSpec:
    """A logical table: a slice of base rows with key attributes and numeric variables."""

    name: str
    base: str
    temporal: tuple[str, ...] = ()
    spatial: tuple[str, ...] = ()
    measures: tuple[str, ...] = ()

    def keys(self) -> list[tuple[str, str | None, str | None]]:
        """Every temporal, every spatial and every pair of both: t + s + t * s."""
        return [("T", t, None) for t in self.temporal] + [("S", None, s) for s in self.spatial] + [("TS", t, s) for t in self.temporal for s in self.spatial]


@dataclass(frozen=True)
class Signal:
    """A number of a correlation that a threshold can act on; direction -1 where less is better.

    ``expression``: SQL over the columns of correlations; without one the signal is the column of its name.
    """

    name: str
    direction: int
    steps: int = 4
    expression: str | None = None


SIGNALS: dict[str, Signal] = {s.name: s for s in (Signal("abs_r", 1, 4, "abs(r_drop)"), Signal("n", 1), Signal("p", -1), Signal("miss_max", -1), Signal("zero_max", -1))}


def register_signal(name: str, direction: int, steps: int = 4, expression: str | None = None) -> Signal:
    """Adds a signal for queries and thresholds."""
    SIGNALS[name] = Signal(name, direction, steps, expression)
    return SIGNALS[name]


@dataclass(frozen=True)
class RunConfig:
    """Options of a run with the defaults of the experiments."""

    time: str = "month"
    space: str = "nation"
    kind: str = "TS"
    overlap: int = 10
    r_min: float = 0.0
    alpha: float = 0.05
    adjust: str = "bh"
    deletion: str = "pairwise"
    strategy: str = "cost"
    sample_fraction: float | None = None  # None: a sample of bounded size
    gamma: float | None = None  # None: calibrated on the sample
    dense: bool | None = None  # None: matrices where units have very many variables
    sigma: float = 0.6
    resolution: float = 1.0


@dataclass(frozen=True)
class CausalTask:
    """A question about one variable; ``truth`` holds the right answers as (name, sign of the effect)."""

    name: str
    target: str
    direction: str  # "causes" or "effects"
    truth: frozenset[tuple[str, int]] = field(default_factory=frozenset)
