"""Deciding between near-sort and the conventional way, with a fall-back when the decision was wrong.

The input is tested for (k0, ell0).  On ACCEPT it's near-sorted with (6 k0, 6 ell0); should that fail, Spark's full sort
takes over, so a wrong verdict costs time but never the result.  On REJECT the full sort runs at once.  The test itself
is left out where it would touch as much as a scan of the keys: pass one of the near-sort is such a scan, and finds out
for certain.  Verdicts of stored files are cached until a file changes.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from nearorder.functions.keys import SortKey
from nearorder.operators.sorter import SortReport, full_sort, near_sort
from nearorder.operators.tester import Constants, TestReport, choose_pair, estimate_profile, tolerant_test
from nearorder.plans.ledger import touched_blocks
from nearorder.sources.positioned import PositionedRelation

TOLERANCE = 6


@dataclass
class VerdictCache:
    """Verdicts by (files with their length and time, key, k, ell)."""

    known: dict[tuple, TestReport] = field(default_factory=dict)
    hits: int = 0

    @staticmethod
    def files(spark: SparkSession, paths: list[str]) -> tuple:
        """Name, length and time of every file, by Spark's own file system layer."""
        out = []
        for p in paths:
            path = spark._jvm.org.apache.hadoop.fs.Path(p)
            system = path.getFileSystem(spark._jsc.hadoopConfiguration())
            for status in system.listStatus(path):
                out.append((status.getPath().toString(), status.getLen(), status.getModificationTime()))
        return tuple(sorted(out))

    def get(self, key: tuple) -> TestReport | None:
        self.hits += key in self.known
        return self.known.get(key)

    def put(self, key: tuple, report: TestReport) -> None:
        self.known[key] = report


@dataclass
class Choice:
    """What was decided, and why."""

    way: str
    k: int
    ell: int
    reason: str
    test: TestReport | None = None

    def explain(self) -> str:
        seen = f" (active {self.test.active} of {self.test.anchors}, limit {self.test.limit:.4f})" if self.test else ""
        return f"{self.way}: k={self.k}, ell={self.ell}; {self.reason}{seen}"


def parameters(relation: PositionedRelation, key: SortKey, n: int, source: str = "sqrt", fixed: tuple[int, int] | None = None, history: list[tuple[int, int]] | None = None, memory_rows: int = 1 << 20, seed: int = 1) -> tuple[int, int]:
    """(k0, ell0): fixed, the largest that history has seen, from a profile under a memory budget, or the root of n."""
    if source == "fixed" and fixed:
        return fixed
    if source == "history" and history:
        return max(k for k, _ in history), max(e for _, e in history)
    if source == "profile":
        pair = choose_pair(estimate_profile(relation, key, max(1, memory_rows // 16), n=n, seed=seed), memory_rows)
        if pair:
            return max(1, pair[0] // TOLERANCE), max(1, pair[1] // TOLERANCE)
    root = max(1, math.ceil(math.sqrt(n)))
    return root, root


def plan_order(relation: PositionedRelation, key: SortKey, k: int, ell: int, n: int, mode: str = "gate", blocks: int | None = None, cache: VerdictCache | None = None, cache_key: tuple = (), seed: int = 1, constants: Constants | None = None) -> Choice:
    """``mode``: 'gate' tests only if that touches less than half of the row groups; 'test' always; 'always' and 'never'
    near-sort without a test."""
    if mode == "always":
        return Choice("near", TOLERANCE * k, TOLERANCE * ell, "without a test")
    if mode == "never":
        return Choice("conventional", k, ell, "without a test")
    c = constants or Constants.practical(n, k)
    blocks = blocks or (len(relation.layout.groups) if relation.layout else None)
    if mode == "gate" and touched_blocks(c.probes(ell, n), blocks or max(1, n // 20_000)) >= 0.5 * (blocks or max(1, n // 20_000)):
        return Choice("near", TOLERANCE * k, TOLERANCE * ell, "the test would touch most blocks; pass one certifies itself")
    full_key = (*cache_key, key, k, ell)
    report = cache.get(full_key) if cache else None
    why = "cached verdict" if report else "tested"
    if report is None:
        report = tolerant_test(relation, key, k, ell, n, c, seed)
        if cache:
            cache.put(full_key, report)
    if report.verdict == "ACCEPT":
        return Choice("near", TOLERANCE * k, TOLERANCE * ell, why, report)
    return Choice("conventional", k, ell, why, report)


def execute(relation: PositionedRelation, key: SortKey, choice: Choice) -> tuple[DataFrame, SortReport]:
    if choice.way == "near":
        return near_sort(relation, key, choice.k, choice.ell, on_fail="spark")
    return full_sort(relation, key), SortReport(engine="spark")


def expected_cost(near_share: float, error: float, test: float, near: float, conventional: float, wasted: float = 1.0) -> float:
    """Mean cost of test, then near or conventional, if a share of the inputs is near and each verdict errs with ``error``.
    ``wasted``: the part of the near-sort that runs before it fails."""
    right = near_share * ((1 - error) * near + error * conventional)
    wrong = (1 - near_share) * ((1 - error) * conventional + error * (wasted * near + conventional))
    return test + right + wrong


def gains(near_share: float, error: float, test: float, near: float, conventional: float) -> dict[str, float]:
    """Mean cost of testing, of always trying near-sort, and of never trying it."""
    return {
        "tested": expected_cost(near_share, error, test, near, conventional),
        "always_near": near_share * near + (1 - near_share) * (near + conventional),
        "always_conventional": conventional,
    }
