"""SentencePiece encoding by forward filtering and backward sampling, and decoding.

The pieces of a SentencePiece model span a lattice over a text: its paths are all segmentations.  A piece's weight follows
from its rank in the model by a Zipf-Mandelbrot law, as a BPE model has no probabilities; a path's weight is the product,
raised to ``alpha``.  The forward pass sums, for each place, the weights of all paths that lead there.  The backward pass
draws, from the end, each last piece with its share of that sum, which gives an exact draw from the paths' distribution.
Draws are hashes of (row key, unit number, step), so a row has the same segmentation on every run and any cluster.

No piece holds a space but at its front, nor a line break.  So the lattice falls into units (a word with the spaces before
it), and the forward pass is needed once for each distinct unit: a worker keeps those, up to ``MAX_NODES`` places, and then
starts anew.  All units of a batch are drawn together.  Characters without a piece, and the space mark itself where a
text has it, become byte pieces, so decoding gives back every text.

Defined results: a null text has null ids; an empty text has no ids; a null key draws like the text 'None'; repeated
rows draw alike; other columns are ignored; very long units take time in proportion to their length; an empty table
gives no rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession

from nearorder.llm.common import Query, slices, table

MARK = "▁"
UNIT = re.compile(r"\n| *[^ \n]+| +")
ALPHA, SHIFT, SEED = 1.0, 2.7, 1
MAX_NODES = 1_000_000
#: Shares are whole multiples of 1 / PARTS.
PARTS = 1 << 36
#: Bytes of text that are encoded at once.
SLICE = 384 << 10


class Model(NamedTuple):
    """Pieces (the space mark as a space; None for control pieces), their log weights, and the ids of the 256 bytes."""

    pieces: list[str | None]
    weights: np.ndarray
    byte_ids: np.ndarray


def read_model(path: str) -> Model:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    n = sp.get_piece_size()
    special = [sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) or sp.is_byte(i) for i in range(n)]
    pieces = [None if s else sp.id_to_piece(i).replace(MARK, " ") for i, s in enumerate(special)]
    if any(" " in p.lstrip(" ") or "\n" in p for p in pieces if p):
        raise ValueError("units need pieces without inner spaces and line breaks")
    rank = np.cumsum([p is not None for p in pieces])
    norm = np.log(np.sum(1 / (np.arange(1, rank[-1] + 1) + SHIFT)))
    byte_ids = np.array([sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)], np.int64)
    return Model(pieces, -np.log(rank + SHIFT) - norm, byte_ids)


class Lattice:
    """Lattices of the distinct units seen so far.

    Place p of unit w is node ``base[w] + p``.  The arcs that end in a node are neighbours, from ``first[node]`` on, the
    likeliest first; ``share`` is the running sum of their shares, 1 at the last.
    """

    def __init__(self, model: Model, alpha: float = ALPHA) -> None:
        self.model, self.alpha = model, alpha
        self.fallback = len(model.pieces)  # arc codes from here on: a character, as bytes
        self.byte_weight = float(model.weights.min())
        edges: dict[tuple[int, str], int] = {}
        ends: dict[int, int] = {}
        for i, p in enumerate(model.pieces):
            if p:
                node = 0
                for c in p:
                    node = edges.setdefault((node, c), len(edges) + 1)
                ends[node] = i
        chars = sorted({c for _, c in edges})
        self.chars = np.array([ord(c) for c in chars], np.int64)
        number = {c: k for k, c in enumerate(chars)}
        keys = np.array([n * len(chars) + number[c] for n, c in edges], np.int64)
        order = np.argsort(keys)
        self.keys, self.to = keys[order], np.array(list(edges.values()), np.int64)[order]
        self.ends = np.full(len(edges) + 1, -1, np.int64)
        self.ends[list(ends)] = list(ends.values())
        self.reset()

    def reset(self) -> None:
        self.number: dict[str, int] = {}
        self.nodes = self.arcs = 0
        self.base, self.size = np.zeros(1 << 10, np.int64), np.zeros(1 << 10, np.int64)
        self.first, self.share, self.code, self.back = np.zeros(1 << 12, np.int32), np.zeros(1 << 12), np.zeros(1 << 12, np.int32), np.zeros(1 << 12, np.int32)

    def _room(self, name: str, n: int) -> None:
        old = getattr(self, name)
        if n > len(old):
            new = np.zeros(max(n, 2 * len(old)), old.dtype)
            new[: len(old)] = old
            setattr(self, name, new)

    def numbers(self, units: list[str]) -> np.ndarray:
        """The number of each unit; unseen ones get their lattice."""
        if self.nodes > MAX_NODES:
            self.reset()
        if fresh := list(set(units).difference(self.number)):
            self._add(fresh)
        return np.fromiter(map(self.number.__getitem__, units), np.int64, len(units))

    def _add(self, units: list[str]) -> None:
        first = len(self.number)
        self.number.update(zip(units, range(first, first + len(units)), strict=True))
        size = np.fromiter(map(len, units), np.int64, len(units))
        start = np.cumsum(size + 1) - size - 1  # node of place 0
        text = np.frombuffer("".join(units).encode("utf-32-le"), "<u4").astype(np.int64)
        unit = np.repeat(np.arange(len(units)), size)
        at = np.arange(len(text)) + unit  # node of the place before each character
        left = np.repeat(np.cumsum(size), size) - np.arange(len(text))  # characters to the unit's end
        char = np.minimum(np.searchsorted(self.chars, text), len(self.chars) - 1)
        char[self.chars[char] != text] = -1
        # walk the trie from all characters at once
        src, dst, code = [], [], []
        live, node, step = np.arange(len(text)), np.zeros(len(text), np.int64), 0
        while len(live):
            c = char[live + step]
            key = node * len(self.chars) + c
            place = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            ok = (c >= 0) & (self.keys[place] == key)
            live, node, step = live[ok], self.to[place[ok]], step + 1
            end = self.ends[node]
            got = end >= 0
            src.append(at[live[got]])
            dst.append(at[live[got]] + step)
            code.append(end[got])
            more = left[live] > step
            live, node = live[more], node[more]
        bare = np.ones(len(text) + len(units), bool)  # characters without a piece of their own
        bare[src[0] if src else []] = False
        lone = np.flatnonzero(bare[at])
        src, dst, code = (np.concatenate([*x, y]) for x, y in ((src, at[lone]), (dst, at[lone] + 1), (code, self.fallback + text[lone])))
        width = 1 + (text[lone] > 0x7F).astype(int) + (text[lone] > 0x7FF) + (text[lone] > 0xFFFF)
        weight = self.alpha * np.concatenate([self.model.weights[code[: len(code) - len(lone)]], width * self.byte_weight])
        # forward: places in order of their distance from the unit's start, all units together
        place_of = np.arange(len(text) + len(units)) - np.repeat(start, size + 1)
        order = np.argsort(place_of[dst] << 40 | dst << 5 | np.minimum(dst - src, 31))  # no two are equal
        src, dst, code, weight = src[order], dst[order], code[order], weight[order]
        bounds = np.searchsorted(place_of[dst], np.arange(1, size.max() + 2))
        alpha, value = np.zeros(len(text) + len(units)), np.empty(len(src))
        for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
            v = alpha[src[lo:hi]] + weight[lo:hi]
            heads = np.flatnonzero(np.r_[True, dst[lo + 1 : hi] != dst[lo : hi - 1]])
            top = np.maximum.reduceat(v, heads)
            runs = np.diff(np.r_[heads, hi - lo])
            e = np.exp(v - np.repeat(top, runs))
            total = np.add.reduceat(e, heads)
            alpha[dst[lo + heads]] = top + np.log(total)
            value[lo:hi] = e / np.repeat(total, runs)
        # likely arcs first, as most draws then end at once
        order = np.argsort(dst << 15 | (1023 - (value * 1023).astype(np.int64)) << 5 | np.minimum(dst - src, 31))
        src, dst, code, value = src[order], dst[order], code[order], value[order]
        heads = np.flatnonzero(np.r_[True, dst[1:] != dst[:-1]])
        runs = np.diff(np.r_[heads, len(dst)])
        # in whole parts, so that a unit's running sums don't depend on the units before it
        parts = np.rint(value * PARTS).astype(np.int64)
        sums = np.cumsum(parts)
        share = (sums - np.repeat(sums[heads] - parts[heads], runs)) / PARTS
        share[np.r_[heads[1:], len(dst)] - 1] = 1.0
        a, n = self.arcs, len(dst)
        for name in ("share", "code", "back"):
            self._room(name, a + n)
        self.share[a : a + n], self.code[a : a + n], self.back[a : a + n] = np.minimum(share, 1.0), code, dst - src
        self._room("first", self.nodes + len(text) + len(units))
        self.first[self.nodes + dst[heads]] = a + heads
        for name in ("base", "size"):
            self._room(name, first + len(units))
        self.base[first : first + len(units)], self.size[first : first + len(units)] = start + self.nodes, size
        self.arcs, self.nodes = a + n, self.nodes + len(text) + len(units)

    def sample(self, units: np.ndarray, key: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all units in order, how many each unit has).  key and index seed the draws of each unit."""
        live, place = np.arange(len(units)), self.size[units]
        steps, found = np.zeros(len(units), np.int64), []
        seed = key + index.astype(np.uint64) * np.uint64(0xD1342543DE82EF95)
        turn = 0
        while len(live):
            node = self.base[units[live]] + place
            arc, u = self.first[node], uniform(seed[live], turn)
            past = np.flatnonzero(self.share[arc] <= u)
            while len(past):
                arc[past] += 1
                past = past[self.share[arc[past]] <= u[past]]
            found.append((live, self.code[arc]))
            steps[live] += 1
            place = place - self.back[arc]
            live, place, turn = live[place > 0], place[place > 0], turn + 1
        first = np.cumsum(steps) - steps
        out = np.empty(int(steps.sum()), np.int64)
        for turn, (who, code) in enumerate(found):
            out[first[who] + steps[who] - 1 - turn] = code
        return self._bytes(out, np.repeat(np.arange(len(units)), steps), len(units))

    def _bytes(self, code: np.ndarray, unit: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        odd = np.flatnonzero(code >= self.fallback)
        if odd.size:
            raw = [chr(c).encode("utf-8") for c in (code[odd] - self.fallback).tolist()]
            many = np.ones(len(code), np.int64)
            many[odd] = list(map(len, raw))
            place = np.cumsum(many) - many
            code, unit = np.repeat(code, many), np.repeat(unit, many)
            for k, r in zip(place[odd].tolist(), raw, strict=True):
                code[k : k + len(r)] = self.model.byte_ids[list(r)]
        return code, np.bincount(unit, minlength=n)


def uniform(seed: np.ndarray, turn: int) -> np.ndarray:
    """A number in [0, 1) from each seed and the turn."""
    x = seed + np.uint64((turn + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(by)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)) * 2.0**-53 * (1 - 2.0**-20)


def encode(lattice: Lattice, texts: list[str | None], keys: list, seed: int = SEED) -> tuple[np.ndarray, np.ndarray]:
    """(ids of all texts in a row, how many each text has)."""
    units: list[str] = []
    counts = np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        if t:
            got = UNIT.findall(" " + t)  # the model's own front space
            counts[i] = len(got)
            units += got
    row = np.repeat(np.arange(len(texts)), counts)
    index = np.arange(len(units)) - np.repeat(np.cumsum(counts) - counts, counts)
    base = np.fromiter((xxhash.xxh64_intdigest(str(k), seed) for k in keys), np.uint64, len(keys))
    ids, sizes = lattice.sample(lattice.numbers(units), base[row], index)
    return ids, np.bincount(row, sizes, len(texts)).astype(np.int64)


class Decoder:
    """Texts of ids: pieces as UTF-8, bytes as they are, without the front space."""

    def __init__(self, model: Model) -> None:
        self.raw = [(p or "").encode("utf-8") for p in model.pieces]
        for b, i in enumerate(model.byte_ids.tolist()):
            self.raw[i] = bytes([b])

    def text(self, ids: list[int]) -> str:
        return b"".join(map(self.raw.__getitem__, ids)).decode("utf-8", "replace")[1:]


def encode_documents(docs: DataFrame, model: Model, alpha: float = ALPHA, seed: int = SEED) -> DataFrame:
    """doc_id, ids (array<int>), n_ids and lossless (decoding the ids gives the text) of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattice, decoder = Lattice(shared.value, alpha), Decoder(shared.value)
        for b in slices(batches, 1, SLICE):
            texts = b.column(1).to_pylist()
            ids, sizes = encode(lattice, texts, b.column(0).to_pylist(), seed)
            ends = np.cumsum(sizes)
            same = [t is None or decoder.text(ids[e - n : e].tolist()) == t for t, e, n in zip(texts, ends.tolist(), sizes.tolist(), strict=True)]
            null = pa.array([t is None for t in texts], pa.bool_())
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, ends], pa.int32()), pa.array(ids, pa.int32()), mask=null)
            yield pa.RecordBatch.from_arrays([b.column(0), lists, pa.array(sizes, pa.int64()), pa.array(same)], ["doc_id", "ids", "n_ids", "lossless"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, ids array<int>, n_ids long, lossless boolean")


def decode_documents(encoded: DataFrame, model: Model) -> DataFrame:
    """doc_id and text of rows of ``encode_documents``; null ids give a null text."""
    shared = encoded.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(shared.value)
        for b in batches:
            for part in (b.slice(k, 256) for k in range(0, b.num_rows, 256)):
                texts = [None if x is None else decoder.text(x) for x in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    kind = encoded.schema["doc_id"].dataType.simpleString()
    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {kind}, text string")


def model_path() -> str:
    """The default of the path parameter: the public tokenizer files' SentencePiece model."""
    from nearorder import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(table(spark, sf_dir, "documents", "doc_id", "text"), read_model(model_path()))


QUERIES: dict[str, Query] = {"op1_sentencepiece": op1_sentencepiece}
