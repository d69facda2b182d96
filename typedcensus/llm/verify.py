"""Exact verification of set similarity within candidate components.

Members of a component are compared in blocks of bounded size. A task has one
block, or two different ones; it finds the links among its members by counting
common elements with matrix products over the elements that at least two share.
It returns counts and a spanning forest, never all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Members and elements of one block, about.
BLOCK_MEMBERS = 256
BLOCK_ELEMENTS = 200_000
_COLUMNS = 4096


def with_tasks(members: DataFrame, size: str) -> DataFrame:
    """Adds tasks, an array of (component, low, high, own): the tasks a member takes part in, and its block.

    members: node, component and the size column. Components over a block's size
    are cut into blocks by a hash of the node, and every two blocks meet.
    """
    totals = members.groupBy("component").agg(F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK_MEMBERS), F.ceil(F.sum(size) / BLOCK_ELEMENTS)).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    joined = members.join(totals, "component").withColumn("own", own)
    tasks = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.col("component"), F.least(F.col("own"), o).alias("low"), F.greatest(F.col("own"), o).alias("high"), F.col("own").alias("own")))
    return joined.withColumn("tasks", tasks).drop("blocks", "own")


def common_counts(sets: list[np.ndarray]) -> np.ndarray:
    """How many elements each two of the sets have in common; sets are distinct sorted hashes."""
    n = len(sets)
    if n == 2:
        both = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
        return np.array([[len(sets[0]), both], [both, len(sets[1])]])
    flat = np.concatenate(sets)
    owner = np.repeat(np.arange(n), [len(s) for s in sets])
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    new = np.ones(len(flat), bool)
    new[1:] = flat[1:] != flat[:-1]
    column = np.cumsum(new) - 1
    shared = np.bincount(column, minlength=column[-1] + 1 if len(column) else 0) > 1
    kept = shared[column]
    column, owner = column[kept], owner[kept]
    number = np.cumsum(shared) - 1
    column = number[column]
    total = np.zeros((n, n), np.float64)
    for at in range(0, int(shared.sum()), _COLUMNS):
        low, high = np.searchsorted(column, [at, at + _COLUMNS])
        part = np.zeros((n, _COLUMNS), np.float32)
        part[owner[low:high], column[low:high] - at] = 1
        total += part @ part.T
    return total


def linked(sets: list[np.ndarray], threshold: float) -> np.ndarray:
    """Which two of the sets have a Jaccard similarity of at least the threshold, exactly; empty sets have no links."""
    sizes = np.array([len(s) for s in sets], np.float64)
    both = common_counts(sets)
    share = Fraction(threshold).limit_denominator(10_000)
    out = (both * share.denominator >= share.numerator * (sizes[:, None] + sizes[None, :] - both)) & (sizes[:, None] > 0) & (sizes[None, :] > 0)
    np.fill_diagonal(out, False)
    return out


def forest(links: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of a boolean link matrix."""
    n = len(links)
    unseen = np.ones(n, bool)
    found = []
    for root in range(n):
        if not unseen[root]:
            continue
        unseen[root] = False
        queue = [root]
        while queue:
            i = queue.pop()
            for j in np.flatnonzero(links[i] & unseen).tolist():
                unseen[j] = False
                found.append((i, j))
                queue.append(j)
    return found


def verify(rows: DataFrame, threshold: float) -> DataFrame:
    """Rows (u, v, n_links, n_earlier): forest links with v, and with v null a node's links in one task. Repeats of a node in a task count once.

    rows: component, low, high, own, node, place (a struct of longs that orders
    the members) and elements (distinct hashes, sorted). Each two members meet in
    exactly one task. n_earlier counts the links to members of an earlier place.
    """

    def settle(members: list[tuple]) -> Iterator[tuple]:
        if len(members) < 2:
            return
        low, high = members[0][1], members[0][2]
        links = linked([m[6] for m in members], threshold)
        nodes = [m[4] for m in members]
        if low != high:
            own = np.array([m[3] for m in members])
            links &= own[:, None] != own[None, :]
        if not links.any():
            return
        by_place = sorted(range(len(members)), key=lambda i: members[i][5])
        rank = np.empty(len(members), np.int64)
        rank[by_place] = np.arange(len(members))
        degree = links.sum(axis=1)
        earlier = (links & (rank[None, :] < rank[:, None])).sum(axis=1)
        for i in np.flatnonzero(degree).tolist():
            yield nodes[i], None, int(degree[i]), int(earlier[i])
        for i, j in forest(links):
            yield nodes[i], nodes[j], 0, 0

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple] = {}
        out: list[tuple] = []
        task = None

        def packed() -> pa.RecordBatch:
            columns = list(zip(*out)) if out else [[]] * 4
            done = pa.RecordBatch.from_pydict({name: pa.array(c, pa.int64()) for name, c in zip(("u", "v", "n_links", "n_earlier"), columns)})
            out.clear()
            return done

        for batch in batches:
            if not batch.num_rows:
                continue
            component, low, high, own, node = (batch.column(i).to_pylist() for i in range(5))
            place = batch.column(5)
            places = list(zip(*(place.field(k).to_pylist() for k in range(place.type.num_fields))))
            lists = batch.column(6)
            offsets, values = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False)
            for i in range(batch.num_rows):
                if task != (component[i], low[i], high[i]):
                    out.extend(settle([*held.values()]))
                    held.clear()
                    task = (component[i], low[i], high[i])
                if node[i] not in held:
                    held[node[i]] = (*task, own[i], node[i], places[i], values[offsets[i] : offsets[i + 1]])
            if len(out) >= 10_000:
                yield packed()
        out.extend(settle([*held.values()]))
        yield packed()

    dealt = rows.select("component", "low", "high", "own", "node", "place", "elements").repartition("component", "low", "high").sortWithinPartitions("component", "low", "high")
    return dealt.mapInArrow(run, "u long, v long, n_links long, n_earlier long")


def explode_tasks(sets: DataFrame) -> DataFrame:
    """A row for each task of a row with tasks, node, place and elements."""
    return sets.select(F.explode("tasks").alias("task"), "node", "place", "elements").select("task.*", "node", "place", "elements")
