"""Connected components of links, by repeated contraction in DataFrames."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .session import cut

FOREST_LINKS = 1 << 19  # links that a task holds at once


def smallest_roots(n: int, i: np.ndarray, j: np.ndarray, root: np.ndarray | None = None) -> np.ndarray:
    """The smallest index of each of n nodes' component under the edges (i, j), beside those that `root` has already."""
    root = np.arange(n) if root is None else root
    while len(i):
        x, y = root[i], root[j]
        keep = x != y
        if not keep.any():
            break
        i, j, x, y = i[keep], j[keep], x[keep], y[keep]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while True:
            nxt = root[root]
            if (nxt == root).all():
                break
            root = nxt
    return root


def _forests(run: int):
    def forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Links (a, b) as the stars of their components within a task's runs of about `run` links: never more links than came. `whole`: the
        task's links were one run."""

        def stars(held: list[tuple[np.ndarray, np.ndarray]], whole: bool) -> pa.RecordBatch:
            a, b = (np.concatenate(x) for x in zip(*held, strict=True))
            node, index = np.unique(np.concatenate((a, b)), return_inverse=True)
            root = smallest_roots(len(node), index[: len(a)], index[len(a) :])
            led = np.flatnonzero(root != np.arange(len(node)))
            return pa.RecordBatch.from_arrays([pa.array(node[root[led]]), pa.array(node[led]), pa.array(np.full(len(led), whole))], names=["a", "b", "whole"])

        held, n, whole = [], 0, True
        for batch in batches:
            for i in range(0, batch.num_rows, run):
                part = batch.slice(i, run)
                if n and n + part.num_rows > run:
                    whole = False
                    yield stars(held, whole)
                    held, n = [], 0
                held.append((part.column("a").to_numpy(), part.column("b").to_numpy()))
                n += part.num_rows
        if n:
            yield stars(held, whole)

    return forests


def _leads(links: DataFrame) -> DataFrame:
    """node, to: each node that has a smaller neighbour, with the smallest."""
    return links.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("to"))


def components(links: DataFrame, steps: list[str] | None = None, run: int = FOREST_LINKS) -> DataFrame:
    """links (a, b) of long nodes -> (node, component): each linked node that is not the smallest of its component, with the
    smallest. Null ends link nothing; links of a node with itself and repeated links change nothing; without links there are no rows.

    A round: each task replaces its links by the stars of their components, before and after the shuffle that drops repeated ones. What one
    task holds whole is solved then, and so is, by one task, what is no more than `run` links. Else every node is led to its smallest smaller neighbour; leads are followed to their ends by
    doubling; and the links are carried over to where their ends lead. Each tree of leads has two nodes at least, so rounds are at most
    log2 of the nodes, and so is the doubling within one; chains and stars take one or two rounds. Sums and minima are combined
    before each shuffle, and joins have one row a node on one side, so a hub's links can be split. `steps`, if given, gets the
    name of each step that shuffles."""
    steps = [] if steps is None else steps
    forests, kinds = _forests(run), "a long, b long, whole boolean"
    e = links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    found = None
    while True:
        steps.append("meet")
        e = cut(e.mapInArrow(forests, kinds).select("a", "b").distinct().mapInArrow(forests, kinds))
        seen = e.select("whole", F.spark_partition_id().alias("place")).agg(F.min("place").alias("first"), F.max("place").alias("last"), F.min("whole").alias("whole"), F.count("*").alias("n")).head()
        if seen.first is None:
            break
        solved = seen.first == seen.last and seen.whole
        if not solved and seen.n <= run:  # no more than a task may hold
            e, solved = cut(e.select("a", "b").coalesce(1).mapInArrow(forests, kinds)), True
        lead = e.select(F.col("b").alias("node"), F.col("a").alias("to")) if solved else cut(_leads(e))
        while not solved:
            steps.append("double")
            on = lead.select(F.col("node").alias("n2"), F.col("to").alias("t2"))
            far = cut(lead.join(on, F.col("to") == F.col("n2"), "left").select("node", F.coalesce("t2", "to").alias("to"), F.col("t2").isNotNull().alias("moved")))
            lead = far.select("node", "to")
            if far.where("moved").isEmpty():
                break
        ends = lead.withColumnRenamed("to", "component")
        if found is None:
            found = ends
        else:  # ends of former rounds are led on; the nodes of this one were ends or are new
            on = lead.select(F.col("node").alias("n2"), "to")
            found = cut(found.join(on, F.col("component") == F.col("n2"), "left").select("node", F.coalesce("to", "component").alias("component")).unionByName(ends))
        if solved:
            break
        left = lead.select(F.col("node").alias("a"), F.col("to").alias("a2"))
        right = lead.select(F.col("node").alias("b"), F.col("to").alias("b2"))
        moved = e.join(left, "a", "left").join(right, "b", "left").select(F.coalesce("a2", "a").alias("x"), F.coalesce("b2", "b").alias("y"))
        e = moved.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    if found is None:
        return e.select(F.col("b").alias("node"), F.col("a").alias("component"))
    return found
