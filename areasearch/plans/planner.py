"""Choices made while a query's plan is built: index or scan, how to count, how to intersect, how to test times."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Query
from ..operators.areas import ranked_cells, scan_cells, search_areas
from ..operators.index import Index
from ..operators.partition import GRID
from ..operators.ranking import cells_of
from ..operators.retrieve import cell_counts_of, order_terms


#: A post that is scanned and cut into words costs as much as so many entries of lists that are read and met.
SCAN_COST = 8


@dataclass(frozen=True)
class Plan:
    """``path``: index, scan or nothing (a keyword is nowhere). ``intersect``: method for several terms."""

    path: str
    intersect: str
    terms: tuple[str, ...]


def plan(query: Query, index: Index | None, with_posts: bool = True) -> Plan:
    """The index serves keyword queries without a region whose window is weekly and whose denominators are those of all
    posts; the rest is scanned, and so are several words whose lists together are longer than the posts are worth. Lists
    are met rarest first."""
    weekly = query.window is None or query.window.minutes() is not None
    if index is None or query.region is not None or not weekly or query.denominator == "window":
        return Plan("scan", "", query.terms)
    ordered = order_terms(index, query.terms) if query.terms else []
    if query.terms and not ordered:
        return Plan("nothing", "", query.terms)
    if len(ordered) > 1 and with_posts:
        entries = index.term_stats.where(F.col("term").isin(ordered)).agg(F.sum("df")).first()[0]
        if entries > SCAN_COST * (index.cell_stats.agg(F.sum("n_posts")).first()[0] or 0):
            return Plan("scan", "", tuple(ordered))
    return Plan("index", "skip", tuple(ordered))


def search(query: Query, posts: DataFrame | None = None, index: Index | None = None, partition=GRID) -> DataFrame:
    """Ranked cells (cell, k, n, score, running) by whichever way the plan takes."""
    own = plan(query, index, posts is not None)
    if own.path == "scan":
        return ranked_cells(scan_cells(posts, query, partition), query)
    counts = cell_counts_of(index, query, own.intersect)
    return ranked_cells(cells_of(counts, index.cell_stats), query)


def search_both(query: Query, posts: DataFrame, index: Index | None = None, partition=GRID) -> DataFrame:
    """Both steps: areas with their own scores."""
    return search_areas(posts, query, partition, search(query, posts, index, partition))
