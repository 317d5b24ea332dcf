"""Cube schema: hierarchies of levels, grains, sibling offsets."""

from __future__ import annotations

import calendar
from dataclasses import dataclass, field

ALL = "ALL"


@dataclass(frozen=True)
class Offset:
    """Inclusive sibling range [x + lo, x + hi]; without include_self, x itself is left out."""

    lo: int = 0
    hi: int = 0
    include_self: bool = True

    def __post_init__(self):
        if self.lo > self.hi:
            raise ValueError(f"empty range ({self.lo}, {self.hi})")

    @property
    def width(self) -> int:
        return self.hi - self.lo

    def __bool__(self) -> bool:
        return (self.lo, self.hi) != (0, 0)

    def hull(self, other: Offset) -> Offset:
        return Offset(min(self.lo, other.lo), max(self.hi, other.hi))

    def plus(self, other: Offset) -> Offset:
        return Offset(self.lo + other.lo, self.hi + other.hi)

    def mirrored(self) -> Offset:
        """From what a block reads to where a record goes, and back."""
        return Offset(-self.hi, -self.lo)


@dataclass(frozen=True)
class Level:
    """One domain. spark / duck: SQL of its value from the raw record. Numeric levels are whole-number ordinals; unit tells how they nest:
    ("fixed", n): n base steps each; ("months", n): n months each; None: nominal."""

    name: str
    spark: str
    duck: str
    unit: tuple[str, int] | None = None

    @property
    def numeric(self) -> bool:
        return self.unit is not None


def level(name: str, sql: str, unit: tuple[str, int] | None = None, duck: str | None = None) -> Level:
    return Level(name, sql, duck or sql, unit)


@dataclass(frozen=True)
class Hierarchy:
    """Levels of an attribute from fine to coarse, topped by ALL. `chains` lists alternative orders (fine to coarse); two levels are
    comparable if a chain holds both. By default there is one chain of all levels."""

    name: str
    levels: tuple[Level, ...]
    chains: tuple[tuple[str, ...], ...] = ()

    def __post_init__(self):
        if not self.chains:
            object.__setattr__(self, "chains", (tuple(x.name for x in self.levels),))
        known = {x.name for x in self.levels}
        if ALL in known or len(known) != len(self.levels) or any(set(c) - known for c in self.chains):
            raise ValueError(f"hierarchy {self.name}: bad level names")

    def __getitem__(self, name: str) -> Level:
        return next(x for x in self.levels if x.name == name)

    @property
    def numeric(self) -> bool:
        return all(x.numeric for x in self.levels)

    def coarser_or_equal(self, a: str, b: str) -> bool:
        """Is a at least as general as b?"""
        return a == b or a == ALL or any(b in c and a in c and c.index(a) >= c.index(b) for c in self.chains)

    def above(self, name: str) -> list[str]:
        """name and the levels above it, ALL excluded."""
        return [] if name == ALL else [x.name for x in self.levels if self.coarser_or_equal(x.name, name)]

    def common(self, *names: str) -> str:
        """The finest level that generalises all of names."""
        fit = [x.name for x in self.levels if all(self.coarser_or_equal(x.name, n) for n in names)]
        least = [x for x in fit if all(self.coarser_or_equal(y, x) for y in fit)]
        return least[0] if least else ALL

    def translate(self, offset: Offset, a: str, b: str) -> Offset:
        """The smallest range at level b that is sure to hold a range at level a (for coverage); ALL has no ranges."""
        if b == ALL or not offset:
            return Offset()
        if a == b:
            return offset
        (ka, na), (kb, nb) = self[a].unit, self[b].unit
        if ka == kb:
            if nb % na == 0:
                r = nb // na
                return Offset(offset.lo // r, -(-offset.hi // r))
            if na % nb == 0:
                r = na // nb
                return Offset(offset.lo * r - (r - 1), offset.hi * r + (r - 1))
            raise ValueError(f"levels {a} and {b} do not nest")
        if ka == "fixed":
            days = self.translate(offset, a, "day") if na != 86400 else offset
            months = Offset(-_months_back(-days.lo), _months_ahead(days.hi))
            return Offset(months.lo // nb, -(-months.hi // nb)) if nb > 1 else months
        months = Offset(offset.lo * na - (na - 1), offset.hi * na + (na - 1)) if na > 1 else offset
        days = Offset(*_days_of(months))
        if nb == 86400:
            return days
        r = 86400 // nb
        return Offset(days.lo * r - (r - 1), days.hi * r + (r - 1))


_LENGTHS = [calendar.monthrange(y, m)[1] for y in range(1996, 2004) for m in range(1, 13)]  # two leap cycles


def _months_ahead(days: int) -> int:
    """Most months that a day `days` later can lie ahead (negative: at least behind)."""
    if days <= 0:
        return 0 if days > -1 else -_least_span(-days)
    k = 0
    while days >= 1 + (min(sum(_LENGTHS[i : i + k]) for i in range(len(_LENGTHS) - k)) if k else 0):
        k += 1
    return k


def _months_back(days: int) -> int:
    return _months_ahead(days)


def _least_span(days: int) -> int:
    """Months surely crossed by going `days` days."""
    k = 0
    while days >= max(sum(_LENGTHS[i : i + k + 1]) for i in range(len(_LENGTHS) - k - 1)):
        k += 1
    return k


def _days_of(months: Offset) -> tuple[int, int]:
    """Day offsets from any day of a month to any day of the months in the range."""

    def far(k: int) -> int:  # first day of a month to the last day of the k-th month after
        return max(sum(_LENGTHS[i : i + k + 1]) for i in range(len(_LENGTHS) - k - 1)) - 1

    def near(k: int) -> int:  # last day of a month to the first day of the k-th month after (k >= 1)
        return min(sum(_LENGTHS[i + 1 : i + k]) for i in range(len(_LENGTHS) - k)) + 1

    hi = far(months.hi) if months.hi >= 0 else -near(-months.hi)
    lo = -far(-months.lo) if months.lo <= 0 else near(months.lo)
    return lo, hi


@dataclass(frozen=True)
class Grain:
    """One level per attribute; attributes not named are at ALL."""

    levels: tuple[tuple[str, str], ...] = ()

    @staticmethod
    def of(**levels: str) -> Grain:
        return Grain(tuple(sorted((a, x) for a, x in levels.items() if x != ALL)))

    def level(self, attribute: str) -> str:
        return dict(self.levels).get(attribute, ALL)

    def __str__(self) -> str:
        return "<" + ", ".join(f"{a}:{x}" for a, x in self.levels) + ">"


@dataclass(frozen=True)
class CubeSchema:
    """Attributes with their hierarchies, and where the records are: SQL of a table expression per dialect."""

    hierarchies: tuple[Hierarchy, ...]
    source: str = "records"
    columns: tuple[str, ...] = field(default=())

    def __getitem__(self, attribute: str) -> Hierarchy:
        return next(h for h in self.hierarchies if h.name == attribute)

    @property
    def attributes(self) -> list[str]:
        return [h.name for h in self.hierarchies]

    def is_coarser(self, a: Grain, b: Grain) -> bool:
        """Does a generalise (or equal) b?"""
        return all(h.coarser_or_equal(a.level(h.name), b.level(h.name)) for h in self.hierarchies)

    def lca(self, *grains: Grain) -> Grain:
        return Grain.of(**{h.name: h.common(*[g.level(h.name) for g in grains]) for h in self.hierarchies})

    def validate(self, available: list[str]) -> None:
        missing = [c for c in self.columns if c not in available]
        if missing:
            raise ValueError(f"records lack columns {missing}")


def contains(schema: CubeSchema, parent: dict, child: dict) -> bool:
    """Does the region `parent` ({(attribute, level): value}) contain the region `child`, given with all its coarser values?"""
    return all(child.get(k) == v for k, v in parent.items())


def banded(column: str, cuts: list[float], labels: list[str]) -> str:
    """SQL of a value band: labels[i] below cuts[i], the last label from the last cut on; null stays null."""
    whens = " ".join(f"when {column} < {c!r} then '{x}'" for c, x in zip(cuts, labels, strict=False))
    return f"case when {column} is null then null {whens} else '{labels[-1]}' end"


def time_levels(column: str) -> tuple[Level, ...]:
    """second, minute, hour, day as ordinals since 1970-01-01 UTC."""
    return tuple(level(n, f"cast(floor(unix_micros(cast({column} as timestamp)) / {s}000000) as bigint)", ("fixed", s), f"cast(floor(epoch_us({column}) / {s}000000.0) as bigint)") for n, s in (("second", 1), ("minute", 60), ("hour", 3600), ("day", 86400)))


def date_levels(column: str) -> tuple[Level, ...]:
    """day since 1970-01-01; month, quarter, year as counted from year 0."""
    months = f"(year({column}) * 12 + month({column}) - 1)"
    return (
        level("day", f"cast(datediff(cast({column} as date), date '1970-01-01') as bigint)", ("fixed", 86400), f"cast(date_diff('day', date '1970-01-01', cast({column} as date)) as bigint)"),
        level("month", f"cast({months} as bigint)", ("months", 1)),
        level("quarter", f"cast(floor({months} / 3) as bigint)", ("months", 3)),
        level("year", f"cast(year({column}) as bigint)", ("months", 12)),
    )


def integer_levels(column: str, steps: dict[str, int]) -> tuple[Level, ...]:
    """Levels of n consecutive integers each (floor division, also below zero)."""
    return tuple(level(n, f"cast(floor({column} / {s}) as bigint)", ("fixed", s)) for n, s in steps.items())
