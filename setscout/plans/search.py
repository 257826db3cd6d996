"""A search plan: how to look for the sets with the largest overlap, lowered to DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import exact, index, signatures as S


@dataclass(frozen=True)
class SearchPlan:
    """scheme: exact, minhash, padded, double_padded or padded_binned. cap: sets larger than this are scored exactly and the rest
    padded to it. m: a declared M, else the largest set's size is looked up. exact_below: collections of fewer sets are scanned."""

    scheme: str = "padded"
    K: int = 1
    L: int = 64
    t: int = 10
    m: int | None = None
    cap: int | None = None
    exact_below: int = 0

    def lower(self, q: DataFrame, x: DataFrame) -> DataFrame:
        """qid, id, a, rank."""
        if self.scheme == "exact" or (self.exact_below and x.count() < self.exact_below):
            return S.top(exact.overlap(q, x).select("qid", "id", "a"), "a", self.t)
        core, large = (x, None) if self.cap is None else (x.where(F.col("f") <= self.cap), x.where(F.col("f") > self.cap))
        m = self.cap or S.stats(x, self.m)
        if self.scheme == "double_padded":
            m = max(m, S.stats(q))
        k = self.K * self.L
        scheme = {"minhash": lambda: index.minhash_scheme(k), "padded": lambda: index.padded_scheme(k, m), "double_padded": lambda: index.double_padded_scheme(k, m), "padded_binned": lambda: index.binned_scheme(k, m)}[self.scheme]()
        found = index.search(q, core, scheme, self.K, self.L, self.t)
        if large is None:
            return found
        rest = exact.overlap(q, large).select("qid", "id", "a")
        return S.top(found.select("qid", "id", "a").unionByName(rest), "a", self.t)

    def explain(self, q: DataFrame, x: DataFrame) -> str:
        return f"{self}\n" + self.lower(q, x)._jdf.queryExecution().toString()
