"""Queries, time windows and regions."""

from __future__ import annotations

from dataclasses import dataclass

DAY = 1440
WEEK = 7 * DAY
MEASURES = ("gr", "lr", "hm", "bt")


@dataclass(frozen=True)
class Region:
    """Half-open box in micro-degrees."""

    x0: int
    y0: int
    x1: int
    y1: int


#: The box that holds every post of the fixtures.
WORLD = Region(0, 0, 300_000, 300_000)


@dataclass(frozen=True)
class Part:
    """One alternative of a window: all of its given bounds hold. Bounds are half-open."""

    week: tuple[int, int] | None = None
    day: tuple[int, int] | None = None
    between: tuple[str, str] | None = None


@dataclass(frozen=True)
class TimeWindow:
    """Alternatives of which one has to hold."""

    parts: tuple[Part, ...]

    @staticmethod
    def weekly(start: int, end: int) -> TimeWindow:
        """Minutes of the week (Monday 00:00 is 0); a window that ends before it starts runs over the week's end."""
        if start < end:
            return TimeWindow((Part(week=(start, end)),))
        return TimeWindow((Part(week=(start, WEEK)), Part(week=(0, end))))

    @staticmethod
    def weekdays(*days: int) -> TimeWindow:
        return TimeWindow(tuple(Part(week=(d * DAY, (d + 1) * DAY)) for d in days))

    @staticmethod
    def hours(start: int, end: int) -> TimeWindow:
        """Minutes of any day; may run over midnight."""
        if start < end:
            return TimeWindow((Part(day=(start, end)),))
        return TimeWindow((Part(day=(start, DAY)), Part(day=(0, end))))

    @staticmethod
    def absolute(start: str, end: str) -> TimeWindow:
        return TimeWindow((Part(between=(start, end)),))

    def union(self, other: TimeWindow) -> TimeWindow:
        return TimeWindow(self.parts + other.parts)

    def minutes(self) -> tuple[tuple[int, int], ...] | None:
        """Ranges of minutes of the week that say the same, or None where a part needs dates."""
        out = []
        for p in self.parts:
            if p.between or (p.week and p.day):
                return None
            if p.week:
                out.append(p.week)
            elif p.day:
                out += [(d * DAY + p.day[0], d * DAY + p.day[1]) for d in range(7)]
            else:
                out.append((0, WEEK))
        return tuple(out)


#: Sunday 06:00-11:00 and Monday 08:00-09:00.
SUNDAY_MORNING = TimeWindow.weekly(6 * DAY + 360, 6 * DAY + 660)
MONDAY_EIGHT = TimeWindow.weekly(480, 540)


@dataclass(frozen=True)
class Query:
    """Keywords (all have to occur; none: time only), time, and how to rank and prune.

    ``denominator``: 'all' counts every post of a cell and of the data set, 'window' only those inside the time window.
    ``points``: step two clusters the 'relevant' posts of a cell group or 'all' its posts.
    """

    terms: tuple[str, ...] = ()
    window: TimeWindow | None = None
    region: Region | None = None
    measure: str = "hm"
    k: int = 50
    min_relevant: int = 5
    mass: float = 0.8
    denominator: str = "all"
    neighbours: int = 8
    points: str = "relevant"
    min_points: int = 4
    eps_rule: str = "spacing"
    cell_cap: int = 2000
    min_area: float = 0.0

    def __post_init__(self) -> None:
        if self.measure not in MEASURES:
            raise ValueError(f"measure is one of {MEASURES}")
        if self.denominator not in ("all", "window") or self.points not in ("relevant", "all"):
            raise ValueError("denominator is all or window, points is relevant or all")
        object.__setattr__(self, "terms", tuple(dict.fromkeys(t.lower() for t in self.terms)))
