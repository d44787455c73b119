"""Sequential passes over one segment: a look-ahead window that lets rows out in order and sets late ones aside.

The scalar form holds exactly ``k + ell + 1`` rows (window and late rows together) and handles one row at a time; the array
form finds the same rows late and lets out the same, for many rows at a time.  The chunked form adds a whole batch to the window, sorts it, and lets out all but the rows that the window must hold; a
row below what has been let out is late.  Any row that stays in the window at some time has ell or more greater rows
before every late row, so the argument that at most k rows are late on a (k, ell)-near input holds for both.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np


class NearSortFailed(Exception):
    """More rows were late than the window allows, so the input isn't (k, ell)-near."""

    def __init__(self, position: int, late: int) -> None:
        super().__init__(f"{late} late rows at position {position}")
        self.position, self.late = position, late


@dataclass
class Ledger:
    """What a pass did, in rows."""

    reads: int = 0
    temp_writes: int = 0
    peak: int = 0
    late: int = 0
    compares: float = 0.0
    runs: int = 1
    marks: list[int] = field(default_factory=list)


def scalar_first_pass(rows: Iterable[tuple], k: int, ell: int, strict: bool = True, ledger: Ledger | None = None) -> Iterator[tuple[str, tuple]]:
    """('out', row) in order, and ('late', row).  Rows are (key, position), or whole numbers in the order of these.  Fails beyond k late rows, or, if lenient, when
    the window has run empty."""
    ledger = ledger if ledger is not None else Ledger()
    window: list[tuple] = []
    late, full = 0, False
    for row in rows:
        ledger.reads += 1
        if not full:
            heapq.heappush(window, row)
            full = len(window) == k + ell + 1
        else:
            if not window:
                raise NearSortFailed(row[1] if isinstance(row, tuple) else ledger.reads - 1, late)
            last = heapq.heappop(window)
            yield "out", last
            if row < last:
                late += 1
                yield "late", row
                if strict and late > k:
                    raise NearSortFailed(row[1] if isinstance(row, tuple) else ledger.reads - 1, late)
            else:
                heapq.heappush(window, row)
        ledger.late, ledger.peak = late, max(ledger.peak, len(window) + late)
        ledger.compares += math.log2(max(2, len(window)))
    while window:
        yield "out", heapq.heappop(window)


def turns(window: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rows let out, which of the rows taken are late, the window afterwards): what ``scalar_first_pass`` does with a full
    window (ordered) and the next rows, all different, until it is empty; as many rows are taken as are let out.

    Row i (from 1) is late if at most i - 1 of the window and the rows that aren't late are less: the i-th least of them is let
    out before it.  With late rows among them places are only higher, so rows that are late by that are late indeed; they are
    left out, and places are counted again until no more are found.
    """
    held, n = len(window), len(rows)
    both = np.concatenate([window, rows])
    order = np.argsort(both)
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    place, there, late = place[held:], np.ones(len(order), bool), np.zeros(n, bool)
    new = place <= np.arange(n)
    while new.any():
        late |= new
        there[place[new]] = False
        new = ~late & (np.cumsum(there)[place] <= np.arange(1, n + 1))
    gone = np.cumsum(late)
    taken = min(n, int(np.searchsorted(gone, held)) + 1) if late.any() else n  # the row that uses the window up is the last
    there[place[taken:]] = False
    left = both[order[there]]
    return left[:taken], late[:taken], left[taken:]


def array_pass(rows: np.ndarray, window: np.ndarray, at: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(next row, rows let out, which rows are late, window) from row ``at`` on, in steps until the rows or the window end."""
    while at < len(rows) and len(window):
        out, late, window = turns(window, rows[at : at + max(1 << 12, 2 * len(window))])
        at += len(late)
        yield at, out, late, window


def _array_first_pass(rows: np.ndarray, k: int, ell: int, ledger: Ledger) -> tuple[np.ndarray, np.ndarray]:
    """(rows in order, which rows are late); fails beyond k late rows."""
    size = min(len(rows), k + ell + 1)
    window, late, outs = np.sort(rows[:size]), np.zeros(len(rows), bool), []
    ledger.peak = size
    for at, out, part, left in array_pass(rows, window, size):
        late[at - len(part) : at] = part
        ledger.late += int(part.sum())
        if ledger.late > k:
            where = int(np.flatnonzero(late)[k])
            raise NearSortFailed(where, k + 1)
        outs.append(out)
        window = left
    ledger.reads += len(rows)
    return np.concatenate([*outs, window]), late


def merged(runs: list[np.ndarray]) -> np.ndarray:
    """Ordered arrays as one: the stable sort finds the runs and merges them."""
    out = np.concatenate(runs)
    out.sort(kind="stable")
    return out


def _array_sort(rows: np.ndarray, k: int, ell: int, spill: bool) -> tuple[np.ndarray, Ledger]:
    ledger, again = Ledger(), Ledger()
    run, gone = _array_first_pass(rows, k, ell, ledger)
    late = np.sort(rows[gone])
    if spill:
        ledger.temp_writes, ledger.reads = len(run), ledger.reads + len(run)
        return merged([run, late]), ledger
    del run
    run, _ = _array_first_pass(rows[~gone], k, ell, again)
    ledger.reads += len(rows)
    ledger.peak = max(ledger.peak, again.peak + len(late))
    return merged([run, late]), ledger


def scalar_sort(rows: list[tuple] | np.ndarray, k: int, ell: int, spill: bool, strict: bool = True) -> tuple[list[tuple] | np.ndarray, Ledger]:
    """Both sequential sorters on one list, or an array of different whole numbers.  ``spill``: keep what the first pass lets
    out and merge the late rows in (an intermediate run); else read the input again and replay the window with the late rows
    known."""
    if isinstance(rows, np.ndarray) and strict:
        return _array_sort(rows, k, ell, spill)
    ledger = Ledger()
    first = scalar_first_pass(rows, k, ell, strict, ledger)
    if spill:
        run, late = [], []
        for what, row in first:
            (run if what == "out" else late).append(row)
        ledger.temp_writes, ledger.reads = len(run), ledger.reads + len(run)
        return list(heapq.merge(run, sorted(late))), ledger
    late = sorted(row for what, row in first if what == "late")
    skip = set(late)
    again = Ledger()
    replay = (row for what, row in scalar_first_pass((r for r in rows if r not in skip), k, ell, strict, again) if what == "out")
    out = list(heapq.merge(replay, late))
    ledger.reads += len(rows)
    ledger.peak = max(ledger.peak, again.peak + len(late))
    return out, ledger


class ChunkedWindow:
    """The look-ahead window over batches of codes (see keys.codes) with positions.

    ``capacity`` rows stay in the window, less the late ones.  ``feed`` gives (rows let out, late rows) as indexes into the
    rows that are held: the caller keeps payload, if any, in the same order.
    """

    def __init__(self, k: int, ell: int, strict: bool = True) -> None:
        self.k, self.ell, self.strict = k, ell, strict
        self.codes: np.ndarray | None = None
        self.late = 0
        self.last = None
        self.peak = 0

    def feed(self, codes: np.ndarray, at: int) -> tuple[np.ndarray, np.ndarray]:
        """Take a batch (its first row is at position ``at``): (indexes let out, indexes late).  Indexes count the held
        rows first, in their order, and then the batch's."""
        held = 0 if self.codes is None else len(self.codes)
        late = np.zeros(len(codes), bool)
        if self.last is not None:
            late = codes < self.last
        self.late += int(late.sum())
        if self.late > (self.k if self.strict else self.k + self.ell):
            raise NearSortFailed(at, self.late)
        joined = codes[~late] if self.codes is None else np.concatenate([self.codes, codes[~late]])
        index = np.concatenate([np.arange(held), held + np.flatnonzero(~late)])
        order = np.argsort(joined, kind="stable")  # held rows come first, so ties stay by position
        keep = max(1, self.k + self.ell + 1 - self.late)
        cut = max(0, len(joined) - keep)
        self.peak = max(self.peak, len(joined) + self.late)
        out, stay = order[:cut], order[cut:]
        if cut:
            self.last = joined[out[-1]]
        self.codes, self.kept_index = joined[stay], index[stay]
        return index[out], held + np.flatnonzero(late)

    def drain(self) -> np.ndarray:
        """Indexes of the rows still held, in order."""
        n = 0 if self.codes is None else len(self.codes)
        self.codes = None
        return np.arange(n)
