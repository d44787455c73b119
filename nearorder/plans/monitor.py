"""Watching sorts: which sorts a plan holds, and how nearly sorted the input of a sort already is."""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from nearorder.functions.keys import SortKey
from nearorder.operators.measure import exact_removals, removals_of
from nearorder.operators.tester import tolerant_test
from nearorder.sources.positioned import PositionedRelation

SORTING = ("Sort", "SortMergeJoin", "Window", "SortAggregate", "TakeOrderedAndProject")


@dataclass(frozen=True)
class SortSite:
    operator: str
    keys: str


class SortMonitor:
    def __init__(self, spark: SparkSession) -> None:
        self.spark = spark

    def watch(self, df: DataFrame) -> list[SortSite]:
        """The sorting operators of the physical plan, as its text names them."""
        text = df._jdf.queryExecution().executedPlan().toString()
        out = []
        for line in text.splitlines():
            m = re.search(r"(?:^|[-+*:( ])(" + "|".join(SORTING) + r")\b\s*(.*)", line)
            if m:
                out.append(SortSite(m[1], re.sub(r"#\d+L?", "", m[2])[:200]))
        return out

    def run(self, df: DataFrame) -> tuple[int, list[SortSite]]:
        """Runs the plan to its end: (rows, the sorting operators of the plan that ran)."""
        return df._jdf.queryExecution().toRdd().count(), self.watch(df)

    @staticmethod
    def root(n: int) -> int:
        return max(1, math.ceil(math.sqrt(n)))

    def count(self, relations: dict[str, PositionedRelation], key: SortKey) -> dict[str, tuple[int, dict[int, int]]]:
        """(rows, removals by roughness) of each relation: all are counted in one job, a task for each relation and roughness."""
        out: dict[str, tuple[int, dict[int, int]]] = {name: (r.layout.rows if r.layout else r.count(), {}) for name, r in relations.items()}
        ells = {name: [self.root(n), 6 * self.root(n)] for name, (n, _) in out.items()}
        for r in removals_of(relations, key, ells).collect():  # two rows a relation
            out[r["name"]][1][r.ell] = r.k
        return out

    def check(self, name: str, relation: PositionedRelation, key: SortKey, exact: bool = True, seed: int = 1, test: bool = True, counted: tuple[int, dict[int, int]] | None = None) -> tuple[str, int, int, int, int, str, str]:
        """(name, n, root, k at the root, k at six roots, class, verdict of the tolerant test).  ``counted``: rows and
        removals by roughness, if they are known (see ``count``)."""
        n = counted[0] if counted else relation.count()
        root = self.root(n)
        k1 = k6 = -1
        kind = "unknown"
        if exact:
            got = counted[1] if counted else {r.ell: r.k for r in exact_removals(relation, key, [root, 6 * root]).collect()}
            k1, k6 = got.get(root, 0), got.get(6 * root, 0)
            kind = "near" if k1 <= root else "far" if k6 > 6 * root else "gray"
        verdict = tolerant_test(relation, key, root, root, n, seed=seed).verdict if test else ""
        return name, n, root, k1, k6, kind, verdict
