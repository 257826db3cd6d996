"""Exact inner-product search by cone trees, one tree for each partition, merged by a last ranking."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .signatures import query_batch, top

LEAF = 20
ROWS_A_TREE = 100_000


def build(v: np.ndarray, rows: np.ndarray, leaf: int = LEAF) -> dict:
    """A tree of nodes: centre direction, largest angle to it, largest norm, and two halves split by two far directions."""
    root: dict = {"rows": rows}
    open_ = [root]
    while open_:
        node = open_.pop()
        rows = node["rows"]
        norm = np.linalg.norm(v[rows], axis=1)
        unit = v[rows] / np.maximum(norm, 1e-300)[:, None]
        centre = unit.sum(axis=0)
        centre /= max(np.linalg.norm(centre), 1e-300)
        node |= {"centre": centre, "angle": float(np.arccos(np.clip(unit @ centre, -1, 1)).max()), "norm": float(norm.max())}
        if len(rows) > leaf:
            a = unit[int((unit @ unit[0]).argmin())]
            b = unit[int((unit @ a).argmin())]
            near = unit @ a >= unit @ b
            if near.any() and not near.all():
                node["parts"] = ({"rows": rows[near]}, {"rows": rows[~near]})
                open_.extend(node["parts"])
    return root


def query(tree: dict, v: np.ndarray, ids: np.ndarray, q: np.ndarray, t: int) -> tuple[list[tuple[float, int]], int]:
    """The t best (score, id), ties by id, and how many inner products were evaluated."""
    size, best, work = float(np.linalg.norm(q)), [], 0

    def bound(node: dict) -> float:
        angle = float(np.arccos(np.clip(node["centre"] @ q / max(size, 1e-300), -1, 1)))
        c = float(np.cos(max(0.0, angle - node["angle"])))
        return size * node["norm"] * c if c >= 0 else 0.0

    stack = [(bound(tree), tree)]
    while stack:
        b, node = stack.pop()
        if len(best) >= t and b < best[t - 1][0] - 1e-12:
            continue
        if "parts" in node:
            stack.extend(sorted(((bound(p), p) for p in node["parts"]), key=lambda x: x[0]))
            continue
        work += len(node["rows"])
        best = sorted(best + [(float(v[r] @ q), int(ids[r])) for r in node["rows"]], key=lambda x: (-x[0], x[1]))[:t]
    return best, work


def search(q: DataFrame, x: DataFrame, t: int = 10, rows_a_tree: int = ROWS_A_TREE) -> DataFrame:
    """qid, id, score, rank, examined (inner products evaluated for the query in that row's tree). Trees hold about rows_a_tree rows, however many
    rows there are."""
    asked = [(int(r.id), np.array(r.v, float)) for r in query_batch(q, "id", "v")]
    parts = max(1, -(-x.count() // rows_a_tree))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        v, ids = np.array(pdf["v"].tolist(), float), pdf["id"].to_numpy()
        tree, out = build(v, np.arange(len(ids))), []
        for qid, w in asked:
            best, work = query(tree, v, ids, w, t)
            out.extend((qid, i, s, work) for s, i in best)
        return pd.DataFrame(out, columns=["qid", "id", "score", "examined"])

    rows = x.select("id", "v", F.pmod(F.xxhash64("id"), F.lit(parts)).alias("part")).groupBy("part").applyInPandas(run, "qid long, id long, score double, examined long")
    return top(rows, "score", t)
