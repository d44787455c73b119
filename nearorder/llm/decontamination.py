"""Benchmark decontamination by spaced seeds.

A mask picks some positions of a window of words, and skips the others.  Windows of benchmark items and of documents
whose picked words are equal share a seed hash, even if words at skipped positions were replaced.  Around each shared
seed, the texts are compared word by word along the seed's diagonal, both ways, to find the stretch with the best score
(a match +1, a substitution -``PENALTY``).  A document is contaminated by an item if some stretch of the diagonal around a
seed holds at least ``LEAST`` matching words, or nearly all of a shorter item, and at least ``SHARE`` of it matches.  The
best-scoring stretch is reported if it suffices; else the one with the most matches among those with that share.

The masks are fixed, with more of them for items under ``FEW`` words.  A stretch that suffices always holds a seed: for up
to 24 words all placements of the replaced words were counted out, and of a longer one cut into pieces of 12 to 24 words
some piece has no greater share of replaced words than the whole.
Benchmark items are a query set of checked size: their seed table is broadcast in blocks of ``BLOCK_CHARS`` characters,
and each further block costs one more scan, so its size is bounded.  Documents are scanned once a block and never
shuffled or collected; what leaves a task is one row for each contaminated pair.

Words are compared in lower case without punctuation at their ends; words of punctuation alone don't count.

Defined results: null or empty texts match nothing; items under
``SHORT`` words and items with a null id match nothing; repeated documents or items each count; a null doc_id is kept;
other columns are ignored by ``contamination`` and kept by ``clean``; an empty benchmark or empty documents give no pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.llm.common import Query, slices, table

# The masks (1: the word at this position counts).
MASKS = ("11111", "1101011", "110010011")
FEW, FEW_MASKS = 11, ("1111", "10111", "11101", "11011")
#: The fewest matching words of a stretch, the fewest words of an item that can match at all, the share that matches.
LEAST, SHORT, SHARE, PENALTY = 13, 5, 0.8, 2
BLOCK_CHARS = 4 << 20
EDGE = " \t\n\x0b\x0c\r.,;:!?\"'()[]{}<>*#$%&|-_`~/\\"
MIX = np.uint64(0x9E3779B97F4A7C15)
TABLE_BITS = 20
MEMO = 1 << 17


class Words(dict):
    """Numbers of raw words: that of the word without its edges and case, 0 if no item has it, -1 if nothing is left."""

    def __init__(self, vocabulary: dict[str, int]) -> None:
        self.vocabulary = vocabulary

    def __missing__(self, raw: str) -> int:
        word = raw.lower().strip(EDGE)
        got = self.vocabulary.get(word, 0) if word else -1
        if len(self) >= MEMO:
            self.clear()
        self[raw] = got
        return got

    def numbers(self, text: str | None) -> np.ndarray:
        ws = (text or "").split()
        out = np.fromiter(map(self.__getitem__, ws), np.int64, len(ws))
        return out[out >= 0]


class Seeds(NamedTuple):
    """The seed table of a block of items: for each mask sorted hashes, the (item, position) of each, and a bit table."""

    vocabulary: dict[str, int]
    ids: list[int]
    items: list[np.ndarray]
    hashes: list[np.ndarray]
    places: list[np.ndarray]
    there: list[np.ndarray]


def seed_hashes(words: np.ndarray, mask: str) -> np.ndarray:
    """The hash of the picked words of each window; 0, which matches nothing, if one of them is the unknown word 0."""
    n = max(0, len(words) - len(mask) + 1)
    out, known, ws = np.zeros(n, np.uint64), np.ones(n, bool), words.astype(np.uint64)
    for k, bit in enumerate(mask):
        if bit == "1":
            part = ws[k : k + n]
            known &= part != 0
            out = (out ^ part) * MIX
            out ^= out >> np.uint64(29)
    return np.where(known, (out * MIX) | np.uint64(1), np.uint64(0))


def build_seeds(rows: list[tuple[int | None, str | None]]) -> Seeds:
    vocabulary: dict[str, int] = {}
    ids, items = [], []
    for i, text in rows:
        ws = [w for w in (x.lower().strip(EDGE) for x in (text or "").split()) if w]
        if i is not None and len(ws) >= SHORT:
            ids.append(i)
            items.append(np.array([vocabulary.setdefault(w, len(vocabulary) + 1) for w in ws], np.int64))
    hashes, places, there = [], [], []
    for m in MASKS + FEW_MASKS:
        own = [seed_hashes(item if m in MASKS or len(item) < FEW else item[:0], m) for item in items]
        h = np.concatenate([*own, np.zeros(0, np.uint64)])
        at = np.array([np.repeat(np.arange(len(own)), list(map(len, own))), np.concatenate([*map(np.arange, map(len, own)), np.zeros(0, np.int64)])], np.int64).T
        order = np.argsort(h, kind="stable")
        hashes.append(h[order])
        places.append(at[order])
        bits = np.zeros(1 << TABLE_BITS, bool)
        bits[(h >> np.uint64(64 - TABLE_BITS)).astype(np.int64)] = True
        there.append(bits)
    return Seeds(vocabulary, ids, items, hashes, places, there)


def best_stretch(same: np.ndarray, at: int) -> tuple[int, int]:
    """[a, b) of the best-scoring stretch of a comparison that contains place ``at``."""
    score = np.where(same, 1, -PENALTY)
    right, left = np.cumsum(score[at:]), np.cumsum(score[: at + 1][::-1])
    return at - int(left.argmax()), at + int(right.argmax()) + 1


def widest_stretch(same: np.ndarray, at: int) -> tuple[int, int]:
    """[a, b) of the stretch with the most matches that contains place ``at``, a match, and has a share of ``SHARE``."""
    total = np.concatenate([[0], np.cumsum(100 * same - round(100 * SHARE))])
    matches = np.concatenate([[0], np.cumsum(same)])
    ahead = np.maximum.accumulate(total[:at:-1])  # the most that total reaches from an end on, last end first
    skipped = np.searchsorted(ahead, total[: at + 1], "left")
    ends = len(same) - skipped  # the last end for each start
    a = int(np.where(ends > at, matches[ends] - matches[: at + 1], 0).argmax())
    there = a + np.flatnonzero(same[a : ends[a]])
    return int(there[0]), int(there[-1]) + 1


def verify(doc: np.ndarray, item: np.ndarray, p: int, q: int) -> tuple[int, int, int] | None:
    """(first word in doc, length, matching words) of the overlap around doc[p] ~ item[q], if it suffices."""
    back = min(p, q)
    n = back + min(len(doc) - p, len(item) - q)
    same = doc[p - back : p - back + n] == item[q - back : q - back + n]
    least = min(LEAST, int(np.ceil(SHARE * len(item))))
    if int(same.sum()) < least:
        return None
    for stretch in (best_stretch, widest_stretch):
        first, last = stretch(same, back)
        hits, length = int(same[first:last].sum()), last - first
        if hits >= least and 100 * hits >= round(100 * SHARE) * length:
            return p - back + first, length, hits
    return None


def overlaps(texts: list[str | None], seeds: Seeds, words: Words) -> Iterator[tuple[int, int, tuple[int, int, int]]]:
    """(index of the text, index of the item, best overlap) of every contaminated pair."""
    docs = [words.numbers(t) for t in texts]
    gap = np.zeros(max(map(len, MASKS)), np.int64)
    starts = np.cumsum([0, *(len(d) + len(gap) for d in docs)])
    flat = np.concatenate([x for d in docs for x in (d, gap)] or [gap])
    found = [np.zeros((0, 4), np.int64)]
    for mask, hashes, places, there in zip(MASKS + FEW_MASKS, seeds.hashes, seeds.places, seeds.there, strict=True):
        if not len(hashes):
            continue
        h = seed_hashes(flat, mask)
        at = np.flatnonzero(there[(h >> np.uint64(64 - TABLE_BITS)).astype(np.int64)] & (h != 0))
        lo, hi = np.searchsorted(hashes, h[at], "left"), np.searchsorted(hashes, h[at], "right")
        n = hi - lo
        which = np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())
        p = np.repeat(at, n)
        d = np.searchsorted(starts, p, "right") - 1
        found.append(np.array([d, places[which, 0], p - starts[d] - places[which, 1], p - starts[d]]).T)
    hits = np.unique(np.concatenate(found), axis=0)  # by text, item, diagonal, place
    best: dict[tuple[int, int], tuple[int, int, int]] = {}
    last, end = None, -1
    for d, k, diagonal, p in hits.tolist():
        if last == (d, k, diagonal) and p < end:  # within a stretch that was compared
            continue
        got = verify(docs[d], seeds.items[k], p, p - diagonal)
        last, end = (d, k, diagonal), got[0] + got[1] if got else p
        if got and ((d, k) not in best or got[2] > best[d, k][2]):
            best[d, k] = got
    for (d, k), got in best.items():
        yield d, k, got


def benchmark_blocks(benchmark: DataFrame, chars: int = BLOCK_CHARS) -> Iterator[Seeds]:
    """Seed tables of parts of the benchmark, each small enough to be broadcast."""
    rows = benchmark.select(F.col("item_id").cast("long").alias("i"), "text")
    size = rows.agg(F.sum(F.length("text"))).first()[0] or 0
    blocks = 1 + int(size // (chars / 2 if size > chars else chars))
    for k in range(blocks):
        yield build_seeds([tuple(r) for r in rows.filter(F.pmod(F.xxhash64("i"), F.lit(blocks)) == k).orderBy("i", "text").collect()])


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, first_word, n_words and n_match of each document that overlaps an item."""
    docs, out = docs.select("doc_id", "text"), None
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, item_id long, first_word long, n_words long, n_match long"
    for seeds in benchmark_blocks(benchmark):
        shared = docs.sparkSession.sparkContext.broadcast(seeds)

        def pairs(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            words = Words(shared.value.vocabulary)
            for b in slices(batches, 1):
                got = list(overlaps(b.column(1).to_pylist(), shared.value, words))
                cols = [[shared.value.ids[k] for _, k, _ in got], *([x[2][c] for x in got] for c in range(3))]
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array([d for d, _, _ in got], pa.int64())), *(pa.array(c, pa.int64()) for c in cols)], ["doc_id", "item_id", "first_word", "n_words", "n_match"])

        part = docs.mapInArrow(pairs, schema)
        out = part if out is None else out.unionAll(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs``, all columns, without the rows that overlap an item.  One scan a block, no shuffle."""
    at, schema = docs.columns.index("text"), docs.schema
    for seeds in benchmark_blocks(benchmark):
        shared = docs.sparkSession.sparkContext.broadcast(seeds)

        def keep(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            words = Words(shared.value.vocabulary)
            for b in slices(batches, at):
                bad = {d for d, _, _ in overlaps(b.column(at).to_pylist(), shared.value, words)}
                yield b.filter(pa.array([d not in bad for d in range(b.num_rows)], pa.bool_()))

        docs = docs.mapInArrow(keep, schema)
    return docs


def op3_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))


QUERIES: dict[str, Query] = {"op3_benchmark_decontamination": op3_benchmark_decontamination}
