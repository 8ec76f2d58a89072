"""Relevant posts per cell from the sorted list of a query: one pass, bisection, bisection that remembers, or cluster sizes.

The list is cut into shards by ranges of cells, so a cell is in one shard and each shard is counted alone. The kernels
work on one sorted array and also tell how often they looked into it.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SHARD_CELLS = 250


def count_linear(cells: np.ndarray) -> tuple[list[int], list[int], int]:
    """Looks at every entry; a cell ends where the next entry differs."""
    found, sizes = [], []
    for c in cells:
        if found and found[-1] == c:
            sizes[-1] += 1
        else:
            found.append(int(c))
            sizes.append(1)
    return found, sizes, len(cells)


def count_binary(cells: np.ndarray) -> tuple[list[int], list[int], int]:
    """From the first entry of a cell, bisects all entries behind it for the cell's last one."""
    found, sizes, looks, at, n = [], [], 0, 0, len(cells)
    while at < n:
        cell = cells[at]
        looks += 1
        inside, outside = at, n
        while outside - inside > 1:
            middle = (inside + outside) // 2
            looks += 1
            if cells[middle] == cell:
                inside = middle
            else:
                outside = middle
        found.append(int(cell))
        sizes.append(outside - at)
        at = outside
    return found, sizes, looks


def count_improved(cells: np.ndarray) -> tuple[list[int], list[int], int]:
    """Bisection that never looks twice: entries of later cells that a search meets are kept, nearest on top.

    The nearest kept entry of another cell bounds the search; kept entries of the own cell move its beginning. The last
    entry is looked at first, so the last cell needs no search.
    """
    n = len(cells)
    if not n:
        return [], [], 0
    found, sizes, looks, at = [], [], 1, 0
    kept = [(n - 1, cells[n - 1])]
    while at < n:
        if kept[-1][0] == at:
            cell = kept.pop()[1]
        else:
            cell = cells[at]
            looks += 1
        inside = at
        while kept and kept[-1][1] == cell:
            inside = kept.pop()[0]
        outside = kept[-1][0] if kept else n
        while outside - inside > 1:
            if not kept:
                break
            middle = (inside + outside) // 2
            seen = cells[middle]
            looks += 1
            if seen == cell:
                inside = middle
            else:
                outside = middle
                kept.append((middle, seen))
        end = outside if kept else n
        found.append(int(cell))
        sizes.append(end - at)
        at = end
    return found, sizes, looks


KERNELS = {"lc": count_linear, "bc": count_binary, "ibc": count_improved}


def shards(found: DataFrame, shard_cells: int = SHARD_CELLS) -> DataFrame:
    """(shard, cells): the sorted list of a query's posts, cut at cells."""
    return found.groupBy(F.floor(F.col("cell") / shard_cells).cast("int").alias("shard")).agg(F.array_sort(F.collect_list("cell")).alias("cells"))


def count_shards(sharded: DataFrame, method: str) -> DataFrame:
    """(cell, k, probes, length): probes and length are those of the cell's shard."""
    kernel = KERNELS[method]

    def run(batches):
        for batch in batches:
            out = [[], [], [], []]
            for cells in batch["cells"]:
                found, sizes, looks = kernel(np.asarray(cells))
                for column, values in zip(out, (found, sizes, [looks] * len(found), [len(cells)] * len(found))):
                    column += values
            yield pd.DataFrame(dict(zip(("cell", "k", "probes", "length"), out)))

    return sharded.mapInPandas(run, "cell int, k long, probes long, length long")


def count_clusters(postings: DataFrame) -> DataFrame:
    """(cell, k) from the stored sizes of a term's clusters: no list is unpacked."""
    return postings.groupBy("cell").agg(F.sum("n").alias("k"))
