"""Best-fit packing with several capacities (vector best-fit).

A document is its token ids and an end id; one longer than the capacity is cut into pieces of the capacity, the last may be shorter. A sequence
has three capacities: tokens, pieces and attention cost (the sum of squared lengths). Pieces are placed from the longest down; a piece goes to the
open sequence that has room under every capacity and, by `rule`, has the least weighted norm of what would be left ("norm"), or the largest
weighted dot product of demand and residual ("dot"). Weights are the shares of the capacities that all pieces of the group
ask for. If no sequence has room, a new one is opened.

Pieces are dealt by a hash of id and piece into groups of about `group_tokens`, packed in parallel; sequences that a group leaves filled less than
`well_filled` are dissolved and packed again, in as few groups as their tokens need. Memory is bounded by a group.

Token ids come from the library, through a memo: this vocabulary drops white space and joins nothing across it, so a text's ids are those of
its words, one after the other; each different word is encoded once (without regard to case, and apart from a stop or comma behind it).

Null texts are empty: one piece of the end id. Null and repeated ids are packed like others; equal lengths are placed by id. Extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import caches
from . import textkernel as K
from .frames import map_arrow, stash
from .keyindex import Growing, KeyIndex
from .token_counts import load_tokenizer

CAPACITY, END_ID = 4096, 1
#: words handed to the library in one call, which bounds what its results take
ENCODED_AT_ONCE = 8192
_CLOSING, _LETTERS = np.zeros(256, bool), np.zeros(256, bool)
_CLOSING[list(b".,;:!?")] = True
_LETTERS[[*range(0x41, 0x5B), *range(0x61, 0x7B)]] = True
_LOADED: dict[str, "WordIds"] = {}
caches.register("packing", _LOADED)


class WordIds:
    """Token ids of words by their hash, for a vocabulary that drops white space; one per Python worker."""

    MOST_WORDS = 1_500_000

    def __init__(self, path: str):
        self.tokenizer = load_tokenizer(path)
        self.index = KeyIndex(self.MOST_WORDS)
        self.forget()

    @classmethod
    def of(cls, path: str) -> "WordIds":
        if path not in _LOADED:
            _LOADED[path] = cls(path)
        return _LOADED[path]

    def forget(self) -> None:
        self.begin, self.length, self.ids = Growing(np.int32), Growing(np.int32), Growing(np.uint16 if self.tokenizer.get_vocab_size() < 1 << 16 else np.uint32)

    def of_slice(self, words: K.Words) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts of a slice one after the other, number of ids of each text)."""
        words = _parts(words)
        unique, where, back = np.unique(_part_hashes(words), return_index=True, return_inverse=True)

        def learn(new: np.ndarray) -> None:
            raw = words.data.tobytes()
            start, end = words.start[where[new]].tolist(), words.end[where[new]].tolist()
            for i in range(0, len(new), ENCODED_AT_ONCE):
                own = [raw[a:b].decode() for a, b in zip(start[i : i + ENCODED_AT_ONCE], end[i : i + ENCODED_AT_ONCE], strict=True)]
                found = [e.ids for e in self.tokenizer.encode_batch_fast(own, add_special_tokens=False)]
                length = np.fromiter(map(len, found), np.int64, len(found))
                self.begin.append(self.ids.size + np.cumsum(length) - length)
                self.length.append(length)
                self.ids.append(np.fromiter(chain.from_iterable(found), np.uint32, int(length.sum())))

        at = self.index.rows_of(unique, learn, self.forget)[back]
        length = self.length.rows[at].astype(np.int64)
        total = np.concatenate([[0], np.cumsum(length)])
        return self.ids.rows[K.ragged(self.begin.rows[at].astype(np.int64), length)].astype(np.uint32), np.diff(total[words.first])


def _parts(words: K.Words) -> K.Words:
    """Words cut before a full stop, comma or the like that follows an ASCII letter: the vocabulary's pre-tokeniser always cuts there."""
    data = words.data
    cut = np.flatnonzero(_CLOSING[data[1:]] & _LETTERS[data[:-1]]) + 1
    if not len(cut):
        return words
    cut = cut[~np.isin(cut, words.offsets)]
    start, end = np.sort(np.concatenate([words.start, cut])), np.sort(np.concatenate([words.end, cut]))
    return K.Words(data, words.offsets, start, end, np.searchsorted(start, words.offsets))


def _part_hashes(words: K.Words) -> np.ndarray:
    """Hashes without regard to the case of A-Z, which the vocabulary lowers; but for parts with a `<`, as special tokens are told by case."""
    out = words.hashes(lower=True)
    marks = np.concatenate([[0], np.cumsum(words.data == ord("<"))])
    some = np.flatnonzero(marks[words.end] > marks[words.start])
    if len(some):
        out[some] = K.mix(K.span_hashes(words.data, words.start[some], words.end[some]))
    return out


def pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of each piece of docs(doc_id, text)."""
    kind = dict(docs.dtypes)["doc_id"]

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        encoder = WordIds.of(vocabulary)
        for i, j, words in K.word_slices(part.column(1)):
            ids, counts = encoder.of_slice(words)
            stop = np.cumsum(counts + 1)
            own = np.full(int(stop[-1]), end_id, np.uint32)
            own[np.arange(len(ids)) + np.repeat(np.arange(j - i), counts)] = ids
            n_pieces = -(-(counts + 1) // capacity)
            owner = np.repeat(np.arange(j - i), n_pieces)
            piece = K.ragged(np.zeros(j - i, np.int64), n_pieces)
            length = np.minimum(counts[owner] + 1 - piece * capacity, capacity)
            begin = (stop - counts - 1)[owner] + piece * capacity
            raw = memoryview(own.astype("<u4").tobytes())
            sums = [zlib.crc32(raw[4 * a : 4 * (a + n)]) for a, n in zip(begin.tolist(), length.tolist(), strict=True)]
            columns = [part.column(0).take(pa.array(i + owner)), pa.array(piece.astype(np.int32)), pa.array(piece * capacity), pa.array(length), pa.array(sums, pa.int64())]
            if with_ids:
                columns.append(pa.ListArray.from_arrays(np.append(begin, stop[-1]).astype(np.int32), pa.array(own.astype(np.int32))))
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: len(columns)])

    schema = f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids
    return map_arrow(docs.select("doc_id", "text"), batch, schema, "packing")


def vector_best_fit(length: np.ndarray, capacities: tuple[int, int, int], rule: str = "norm", weights: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(sequence, offset) of each piece; length is sorted from the longest down. capacities: tokens, pieces, attention cost."""
    caps = np.array(capacities, float)
    demand = np.stack([length.astype(float), np.ones(len(length)), length.astype(float) ** 2], axis=1) / caps
    if weights is None:
        weights = demand.sum(axis=0) / max(1e-12, demand.sum())
    if (demand > 1).any():
        raise ValueError("a piece is over a capacity by itself")
    sequence, offset = np.empty(len(length), np.int64), np.zeros(len(length), np.int64)
    left = np.empty((1024, 3))
    names, used = np.empty(1024, np.int64), np.empty(1024, np.int64)
    n_open = total = 0
    least = demand.min(axis=0) - 1e-12 if len(demand) else 0
    for i in range(len(length)):
        best = -1
        d = demand[i]
        if n_open and d[0] < 1:
            after = left[:n_open] - d
            fits = np.flatnonzero((after >= -1e-12).all(axis=1))
            if len(fits):
                score = (after[fits] ** 2) @ weights if rule == "norm" else -(left[fits] @ (weights * d))
                best = int(fits[np.argmin(score)])
        if best < 0:
            if d[0] >= 1 or (1 - d < least).any():  # nothing else will fit: it never stands open
                sequence[i], total = total, total + 1
                continue
            if n_open == len(names):
                left, names, used = np.concatenate([left, left]), np.concatenate([names, names]), np.concatenate([used, used])
            best, n_open = n_open, n_open + 1
            left[best], names[best], used[best] = 1, total, 0
            total += 1
        sequence[i], offset[i] = names[best], used[best]
        left[best] -= d
        used[best] += length[i]
        if (left[best] < least).any():  # close it: the last open one takes its place
            n_open -= 1
            left[best], names[best], used[best] = left[n_open], names[n_open], used[n_open]
    return sequence, offset


def pack(found: DataFrame, capacities: tuple[int, int, int] = (CAPACITY, CAPACITY, CAPACITY**2), rule: str = "norm", group_tokens: int = 16_000_000, well_filled: float = 0.97) -> DataFrame:
    """found(doc_id, piece, length, ...) with sequence_id and offset."""
    names = found.columns
    schema = ", ".join(f"`{n}` {t}" for n, t in found.dtypes) + ", sequence_id long, offset long, filled double"

    def place(table: pa.Table) -> pa.Table:
        order = table.select(["length", "doc_id", "piece"]).append_column("at", pa.array(np.arange(table.num_rows))).sort_by([("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending")]).column("at")
        table = table.take(order)
        length = table.column("length").to_numpy()
        sequence, offset = vector_best_fit(length, capacities, rule)
        filled = np.bincount(sequence, weights=length)[sequence] / capacities[0] if len(length) else np.zeros(0)
        number = (table.column("group").to_numpy().astype(np.int64) << 32) | sequence
        return table.select(names).append_column("sequence_id", pa.array(number)).append_column("offset", pa.array(offset)).append_column("filled", pa.array(filled))

    def grouped(rows: DataFrame, first: int) -> DataFrame:
        tokens = rows.agg(F.sum("length")).first()[0] or 0
        n = max(1, round(tokens / group_tokens))
        return rows.withColumn("group", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(n)) + first).groupBy("group").applyInArrow(place, schema)

    packed = stash(grouped(found, 0), "packed")
    again = packed.filter(F.col("filled") < well_filled).select(*names)
    return packed.filter(F.col("filled") >= well_filled).unionByName(grouped(again, 1 << 30)).drop("filled")


def packed_documents(docs: DataFrame, vocabulary: str, **options) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) of all pieces of docs."""
    return pack(stash(pieces(docs, vocabulary), "pieces"), **options)
