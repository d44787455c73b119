"""Toxicity by a subsequence string kernel, a support vector machine and Nystroem landmarks.

A unit is a word without its edges, in lower case, with end marks; runs of single letters are joined to one unit, too.
The kernel of two units sums over all strings of ``ORDER`` characters that both hold as subsequences, gaps allowed; an
occurrence over s places counts ``DECAY`` ** s, up to ``REACH`` places, and both units are scaled by their length.  So a
word with inserted characters still shares most of its subsequences with the plain one.  A unit with marks inside is also
scored without them; the greater margin counts.

Training, on the driver, from a sample of labelled documents of bounded number (``TOXIC_DOCS``, ``CLEAN_DOCS``, in the
order of a hash): units are compared with landmark units (insults by their document counts, clean words that resemble
these, common words); the Nystroem map turns the kernel rows into vectors; a linear SVM separates clean
words from witnesses of toxic documents (a toxic document is a bag of words of which some is an insult, so
witnesses and SVM are found in turn).  No sentence is cut, and no unit spans a word border but runs of single letters.  A document's score is a logistic function of its units' greatest margin and of how
many margins are positive.

As the SVM is linear in the kernel, its value of a unit is a sum over the unit's own subsequences of fixed weights, so
scoring takes time in proportion to the text, whatever the number of landmarks.

Defined results: a null or empty text has the lowest score; long words are scored in overlapping pieces, all of them; a
null doc_id isn't held out; labels of several rows for one doc_id are joined by their maximum; repeated rows score
alike; other columns are ignored; without any usable label every score is 0.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import combinations
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.llm.common import Query, slices, table

ORDER, DECAY, REACH = 4, 0.6, 7
CLASSES, PIECE = 64, 40
EDGE = " \t\n\x0b\x0c\r.,;:!?\"'()[]{}<>*#$%&|-_`~/\\"
TOXIC_DOCS, CLEAN_DOCS = 1500, 3000
INSULTS, LIKE, COMMON = 120, 80, 40
ROUNDS, COST, RIDGE = 3, 1.0, 1e-3
CUT = 0.3
MEMO = 1 << 17
TABLE_BITS = 20

OFFSETS = [c for c in combinations(range(1, REACH), ORDER - 1)]


def unit_of(word: str) -> str:
    return word.strip(EDGE)


def units_of(text: str | None) -> list[str]:
    """The units of a text, with repeats: words, and joined runs of three or more single letters."""
    ws = [u for u in map(unit_of, (text or "").lower().split()) if u]
    single = np.fromiter(map(len, ws), np.int64, len(ws)) == 1
    if single.sum() >= 3:
        edges = np.flatnonzero(np.diff(np.r_[False, single, False]))
        ws += ["".join(ws[a:b]) for a, b in zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True) if b - a >= 3]
    return ws


class Alphabet(NamedTuple):
    """Character classes: 0 and 1 mark a unit's ends, the frequent characters have their own, the others share the last."""

    points: np.ndarray
    classes: np.ndarray

    @classmethod
    def of(cls, units: list[str]) -> Alphabet:
        common = sorted(c for c, _ in Counter("".join(units)).most_common(CLASSES - 3))
        return cls(np.array([ord(c) for c in common] or [0], np.int64), np.arange(2, 2 + max(1, len(common))))

    def codes(self, text: str) -> np.ndarray:
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int64)
        at = np.minimum(np.searchsorted(self.points, points), len(self.points) - 1)
        return np.where(self.points[at] == points, self.classes[at], CLASSES - 1)


def subsequences(units: list[str], alphabet: Alphabet) -> Iterator[tuple[np.ndarray, np.ndarray, float]]:
    """For each way to leave gaps: (units, codes of the subsequences, weight)."""
    size = np.fromiter(map(len, units), np.int64, len(units)) + 2
    first = np.cumsum(size) - size
    flat = np.zeros(int(size.sum()), np.int64)
    inner = np.ones(len(flat), bool)
    inner[first], inner[first + size - 1] = False, False
    flat[inner], flat[first + size - 1] = alphabet.codes("".join(units)), 1
    owner = np.repeat(np.arange(len(units)), size)
    left = np.repeat(first + size, size) - np.arange(len(flat))
    for places in OFFSETS:
        at = np.flatnonzero(left > places[-1])
        code = flat[at]
        for p in places:
            code = code * CLASSES + flat[at + p]
        yield owner[at], code, DECAY ** (places[-1] + 1)


def scale(units: list[str]) -> np.ndarray:
    """1 / norm of a unit of that length whose subsequences all differ."""
    size = np.fromiter(map(len, units), np.int64, len(units)) + 2
    total = sum(np.maximum(0, size - c[-1]) * DECAY ** (2 * (c[-1] + 1)) for c in OFFSETS)
    return 1 / np.sqrt(np.maximum(total, DECAY ** (2 * ORDER)))


class Table(NamedTuple):
    """Values (one or several) by subsequence code, with a small bit table that most foreign codes fail."""

    codes: np.ndarray
    values: np.ndarray
    there: np.ndarray

    @classmethod
    def of(cls, codes: np.ndarray, values: np.ndarray) -> Table:
        there = np.zeros(1 << TABLE_BITS, bool)
        there[cls.slot(codes)] = True
        return cls(codes, values, there)

    @staticmethod
    def slot(codes: np.ndarray) -> np.ndarray:
        return (codes * 0x9E3779B1 & 0xFFFFFFFF) >> (32 - TABLE_BITS)

    def sums(self, units: list[str], alphabet: Alphabet) -> np.ndarray:
        """For each unit, the weighted sum of the values of its subsequences, scaled."""
        out = np.zeros((len(units), *self.values.shape[1:]), self.values.dtype)
        if len(units) and len(self.codes):
            for owner, code, weight in subsequences(units, alphabet):
                maybe = np.flatnonzero(self.there[self.slot(code)])
                at = np.minimum(np.searchsorted(self.codes, code[maybe]), len(self.codes) - 1)
                ok = self.codes[at] == code[maybe]
                if out.ndim == 1:
                    out += np.bincount(owner[maybe[ok]], weight * self.values[at[ok]], len(units))
                else:
                    np.add.at(out, owner[maybe[ok]], weight * self.values[at[ok]])
        return out * (scale(units) if out.ndim == 1 else scale(units)[:, None])


def landmark_table(landmarks: list[str], alphabet: Alphabet) -> Table:
    """By code, the scaled weight that each landmark gives it: its sums are kernel rows."""
    parts = [(code, owner, np.full(len(code), w)) for owner, code, w in subsequences(landmarks, alphabet)]
    code, owner, w = (np.concatenate(x) for x in zip(*parts, strict=True))
    codes, at = np.unique(code, return_inverse=True)
    values = np.zeros((len(codes), len(landmarks)))
    np.add.at(values, (at, owner), w)
    return Table.of(codes, values * scale(landmarks))


def svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, cost: float = COST) -> np.ndarray:
    """Weights (the last is the offset) of a linear SVM with squared hinge loss, by Newton steps."""
    x = np.c_[x, np.ones(len(x))]
    w, keep = np.zeros(x.shape[1]), np.r_[np.ones(x.shape[1] - 1), 1e-3]
    for _ in range(30):
        on = y * (x @ w) < 1
        xs, c = x[on], cost * weight[on]
        new = np.linalg.solve((xs * c[:, None]).T @ xs + np.diag(keep), (xs * c[:, None]).T @ y[on])
        if np.abs(new - w).max() < 1e-6:
            break
        w = new
    return w


def logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    x, w = np.c_[x, np.ones(len(x))], np.zeros(x.shape[1] + 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(len(w)), x.T @ (y - p) - 1e-2 * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


class Scorer(NamedTuple):
    alphabet: Alphabet
    table: Table
    offset: float
    final: np.ndarray

    def margins(self, units: list[str]) -> np.ndarray:
        pieces, owner = [], []
        plain = [(k, v) for k, u in enumerate(units) if not u.isalnum() and (v := "".join(filter(str.isalnum, u)))]
        for k, u in (*enumerate(units), *plain):
            starts = range(0, max(1, len(u) - PIECE // 2), PIECE // 2) if len(u) > PIECE else (0,)
            pieces += [u[a : a + PIECE] for a in starts]
            owner += [k] * len(starts)
        out = np.full(len(units), -np.inf)
        np.maximum.at(out, np.array(owner, np.int64), self.table.sums(pieces, self.alphabet) + self.offset)
        return out

    def features(self, margins: np.ndarray) -> np.ndarray:
        """What the final function sees of a document."""
        top = margins.max() if len(margins) else -2.0
        hits = (margins > 0).sum()
        return np.array([min(max(top, -2.0), 2.0), np.log1p(hits), np.log1p(100 * hits / max(1, len(margins)))])

    def score(self, rows: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(np.c_[rows, np.ones(len(rows))] @ self.final, -30, 30)))


class Memo(dict):
    """Margins of units seen before, a bounded number of them."""

    def __init__(self, scorer: Scorer) -> None:
        self.scorer = scorer

    def margins(self, units: list[str]) -> np.ndarray:
        fresh = list({u for u in units if u not in self})
        if len(self) + len(fresh) > MEMO:
            self.clear()
            fresh = list(set(units))
        for a in range(0, len(fresh), 1 << 14):
            part = fresh[a : a + (1 << 14)]
            self.update(zip(part, self.scorer.margins(part).tolist(), strict=True))
        return np.fromiter(map(self.__getitem__, units), np.float64, len(units))

    def features(self, texts: list[str | None]) -> np.ndarray:
        docs = [units_of(t) for t in texts]
        flat = self.margins([u for d in docs for u in d])
        ends = np.cumsum(list(map(len, docs)))
        return np.array([self.scorer.features(flat[e - len(d) : e]) for d, e in zip(docs, ends.tolist(), strict=True)]).reshape(-1, 3)


def disguises(unit: str) -> list[str]:
    """The unit with inserted characters, as writers disguise insults."""
    return [mark.join(unit) for mark in ".-*"] + [unit[:k] + c + unit[k:] for k in range(1, len(unit)) for c in (".", unit[k])]


def train(texts: list[str | None], toxic: list[int]) -> Scorer | None:
    """A scorer from labelled documents; None if one of the classes is missing."""
    y = np.array(toxic)
    if not 0 < y.sum() < len(y):
        return None
    docs = [units_of(t) for t in texts]
    bad, good = (Counter(u for d, t in zip(docs, toxic, strict=True) if t == c for u in set(d)) for c in (1, 0))
    n_bad, n_good = int(y.sum()), int((1 - y).sum())
    odds = {u: np.log((n + 0.5) / (n_bad + 1)) - np.log((good[u] + 0.5) / (n_good + 1)) for u, n in bad.items() if n >= max(2, n_bad // 200)}
    ranked = sorted((u for u, v in odds.items() if v > 1.5), key=lambda u: (-odds[u] * np.sqrt(bad[u]), u))
    insults = ranked[:INSULTS] or sorted(odds or bad, key=lambda u: (-bad[u], u))[:INSULTS]
    alphabet = Alphabet.of([u for d in docs for u in d])
    clean = sorted(good, key=lambda u: (-good[u], u))
    like = landmark_table(insults, alphabet)
    near = np.concatenate([like.sums(clean[a : a + 4096], alphabet).max(axis=1) for a in range(0, len(clean), 4096)])
    taken = set(insults)
    resembling = [clean[i] for i in np.argsort(-near, kind="stable")[: LIKE + len(taken)].tolist() if clean[i] not in taken][:LIKE]
    landmarks = [*insults, *resembling, *(u for u in clean[: 2 * COMMON] if u not in taken and u not in resembling)][: INSULTS + LIKE + COMMON]
    kernel = landmark_table(landmarks, alphabet)
    # Nystroem: vectors whose products are the kernel, exactly so between landmarks
    values, vectors = np.linalg.eigh(kernel.sums(landmarks, alphabet))
    strong = values > RIDGE * values.max()
    root = vectors[:, strong] / np.sqrt(values[strong])
    witness = Counter({u: bad[u] for u in ranked})
    hard = set(resembling) | set(clean[:2000])
    scorer = None
    for _ in range(ROUNDS):
        pos, neg = sorted(witness), sorted(hard - set(witness))
        rows = np.concatenate([kernel.sums(x[a : a + 4096], alphabet) for x in (pos, neg) for a in range(0, len(x), 4096)]) @ root
        masked = [v for u in insults for v in disguises(u) if not good[v]]
        rows = np.concatenate([rows, *(kernel.sums(masked[a : a + 4096], alphabet) @ root for a in range(0, len(masked), 4096))])
        target = np.r_[np.ones(len(pos)), -np.ones(len(neg)), np.ones(len(masked))]
        seen = np.r_[[witness[u] for u in pos], [1 + good[u] for u in neg], np.full(len(masked), 0.25)] ** 0.5
        w = svm(rows, target, seen)
        scorer = Scorer(alphabet, Table.of(kernel.codes, kernel.values @ (root @ w[:-1])), float(w[-1]), np.zeros(4))
        memo = Memo(scorer)
        m = memo.margins(clean)
        hard |= {clean[i] for i in np.argsort(-m)[:3000].tolist()}
        for d, t in zip(docs, toxic, strict=True):
            if t and d:
                own = memo.margins(d)
                best = int(own.argmax())
                if own[best] > 0 and bad[d[best]] > good[d[best]] and bad[d[best]] >= 2:
                    witness[d[best]] = bad[d[best]]
    rows = Memo(scorer).features(texts)
    return scorer._replace(final=logistic(rows, y))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame) -> list[tuple[str | None, int]]:
    """A bounded number of (text, toxic) of each class, the first by a hash of the id; held-out rows are never among them."""
    known = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    pick = lambda c, n: known.filter(F.col("toxic") == c).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    chosen = F.broadcast(pick(1, TOXIC_DOCS).unionAll(pick(0, CLEAN_DOCS)))  # bounded by the limits
    rows = docs.join(chosen, "doc_id").select("doc_id", "text", "toxic").dropDuplicates(["doc_id"])
    return [(r.text, r.toxic) for r in sorted(rows.collect(), key=lambda r: r.doc_id)]


def score_documents(docs: DataFrame, scorer: Scorer | None) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(scorer)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = Memo(shared.value)
        for b in slices(batches, 2, 1 << 20):
            score = shared.value.score(memo.features(b.column(2).to_pylist())) if shared.value else np.zeros(b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(score), pa.array((score >= CUT).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text").mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    rows = training_rows(docs, table(spark, sf_dir, "labels", "doc_id", "toxic"))
    return score_documents(docs, train([t for t, _ in rows], [y for _, y in rows]))


QUERIES: dict[str, Query] = {"op9_toxicity": op9_toxicity}
