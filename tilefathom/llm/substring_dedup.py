"""Substring dedup by seed and extend.

Words are runs of anything but ASCII white space, unchanged. A window of `length` words is judged: it goes if the same words also start
earlier (smaller doc_id, or earlier in the same document); every word that such a window covers is removed.

1. Seeds. Each window is ruled by one winnowed anchor: the minimum of the k-gram hashes inside it. Equal windows have equal anchors, so only
   windows behind equal anchors need comparing. Consecutive windows with the same place of an anchor form a run, about one for every
   (length - k + 2) / 2 words; only runs are shuffled, packed as arrays by hash bucket. Equal runs of a batch are reduced to the earliest
   before the shuffle, so a passage that a third of all documents hold sends a row for each batch.
2. Join on anchors. Runs of one anchor that cover the same words (by a second hash of all their words) are settled there: all but the
   earliest go as a whole. What is left where runs differ is one run for each different content.
3. Extend. For those runs the words on both sides of the anchor are compared, in every window that the anchor rules, and the
   earliest place of each window is kept. Windows that go are merged to maximal repeats over the length.

A task holds the runs of one bucket at a time; their number grows with the text, so a bucket is about 16 MB of text's runs. Windows that very many places share are looked up by
many tasks.

Nulls: a null or short text has no windows. A row with a null doc_id takes no part and keeps its words. Rows that repeat
an id are the same document; neither copy is earlier than the other. An empty table gives no rows. Extra columns are ignored by `repeats` and `removal`, and kept by `deduplicated`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .frames import map_arrow, maybe_among, partitions_for, spread_join, stash, text_bytes

GRAM = 6
#: bytes of text whose runs one task of the anchor join gets, in four buckets that it takes one after the other
BYTES_A_TASK = 64 << 20
_RUN = np.dtype([("anchor", "<u8"), ("content", "<u8"), ("doc", "<i8"), ("start", "<i4"), ("n", "<i4")])
_SPAN = np.dtype([("doc", "<i8"), ("start", "<i4"), ("n", "<i4")])


def _runs(ids: np.ndarray, column: pa.Array, length: int, k: int) -> np.ndarray:
    """Runs of windows under one anchor, for each text of a batch."""
    out = [np.zeros(0, _RUN)]
    for i, _, words in K.word_slices(column):
        inside = words.grams_inside(length)
        if not inside.any():
            continue
        hashes = words.hashes()
        grams = K.gram_hashes(hashes, k)
        anchor = K.sliding_min(grams, length - k + 1)
        # a run ends where the text does, or the anchor's first place in the window: with another anchor, or another copy of it
        moves = ~inside[:-1] | ~inside[1:] | (anchor[1:] != anchor[:-1]) | (grams[: len(anchor) - 1] == anchor[:-1])
        begins, ends = inside.copy(), inside.copy()
        begins[1:] &= moves
        ends[:-1] &= moves
        start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        runs = np.empty(len(start), _RUN)
        owner = words.owner[start]
        runs["anchor"], runs["content"] = anchor[start], K.run_hashes(hashes, start, end + length - 1)
        runs["doc"], runs["start"], runs["n"] = ids[i + owner], start - words.first[owner], end - start
        out.append(runs)
    return np.concatenate(out)


def _settle(runs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(earliest run of each content, the others), sorted by anchor; repeats of the earliest itself are dropped."""
    runs = runs[np.lexsort((runs["start"], runs["doc"], runs["content"], runs["n"], runs["anchor"]))]
    if not len(runs):
        return runs, runs
    new = np.append(True, (runs["anchor"][1:] != runs["anchor"][:-1]) | (runs["n"][1:] != runs["n"][:-1]) | (runs["content"][1:] != runs["content"][:-1]))
    first = runs[np.flatnonzero(new)[np.cumsum(new) - 1]]
    return runs[new], runs[(first["doc"] != runs["doc"]) | (first["start"] != runs["start"])]


def _pack(kind: int, buckets: np.ndarray, records: np.ndarray, n_buckets: int) -> Iterator[tuple[int, int, bytes]]:
    order = np.argsort(buckets, kind="stable")
    records, cut = records[order], np.searchsorted(buckets[order], np.arange(n_buckets + 1))
    for b in np.flatnonzero(np.diff(cut)).tolist():
        yield kind, b, records[cut[b] : cut[b + 1]].tobytes()


def _packed(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    kinds, buckets, blobs = zip(*rows, strict=True) if rows else ((), (), ())
    return pa.RecordBatch.from_arrays([pa.array(kinds, pa.int32()), pa.array(buckets, pa.int32()), pa.array(blobs, pa.binary())], ["kind", "bucket", "blob"])


def _gone(runs: np.ndarray, length: int) -> np.ndarray:
    spans = np.empty(len(runs), _SPAN)
    spans["doc"], spans["start"], spans["n"] = runs["doc"], runs["start"], runs["n"] + length - 1
    return spans


def _spans(docs: DataFrame, length: int, k: int) -> DataFrame:
    """(doc_id, start, n): spans of words to remove, not merged."""
    parts = partitions_for(docs.sparkSession, text_bytes(docs), BYTES_A_TASK)
    n_buckets = 4 * parts
    named = docs.filter("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")

    def seeds(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        kept, gone = _settle(_runs(part.column(0).to_numpy(), part.column(1), length, k))
        rows = list(_pack(0, (kept["anchor"] % np.uint64(n_buckets)).astype(np.int64), kept, n_buckets))
        spans = _gone(gone, length)
        rows += _pack(1, spans["doc"] % n_buckets, spans, n_buckets)
        yield _packed(rows)

    def settled(runs: list[np.ndarray], spans: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        kept, gone = _settle(np.concatenate(runs))
        spans = [*spans, _gone(gone, length)]
        if len(kept):
            new = np.append(True, kept["anchor"][1:] != kept["anchor"][:-1])
            several = np.diff(np.append(np.flatnonzero(new), len(kept)))[np.cumsum(new) - 1] > 1
            kept = kept[several]
        for found, kind in ((np.concatenate(spans), 1), (kept, 2)):
            for i in range(0, len(found), 65_536):
                x = found[i : i + 65_536]
                anchors = x["anchor"].view(np.int64) if kind == 2 else np.zeros(len(x), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), kind, np.int32)), pa.array(np.ascontiguousarray(anchors)), *(pa.array(np.ascontiguousarray(x[c])) for c in ("doc", "start", "n"))], ["kind", "anchor", "doc_id", "start", "n"])

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        runs, spans, now = [np.zeros(0, _RUN)], [np.zeros(0, _SPAN)], None
        for batch in batches:
            for kind, bucket, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                if bucket != now:
                    if now is not None:
                        yield from settled(runs, spans)
                    runs, spans, now = [np.zeros(0, _RUN)], [np.zeros(0, _SPAN)], bucket
                (spans if kind else runs).append(np.frombuffer(blob.as_buffer(), _SPAN if kind else _RUN))
        if now is not None:
            yield from settled(runs, spans)

    packed = map_arrow(named, seeds, "kind int, bucket int, blob binary")
    joined = stash(packed.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(join, "kind int, anchor long, doc_id long, start int, n int"), "anchor-runs")
    open_runs = joined.filter("kind = 2").groupBy("doc_id").agg(F.collect_list(F.struct("anchor", "start", "n")).alias("runs"))

    def extend(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        runs = part.column(2)
        values, at = runs.flatten(), runs.offsets.to_numpy() - runs.offsets[0].as_py()
        anchor, start, n = (values.field(c).to_numpy() for c in range(3))
        ids = part.column(0).to_numpy()
        for i, j, words in K.word_slices(part.column(1)):
            hashes = words.hashes()
            a = slice(at[i], at[j])
            owner = np.repeat(np.arange(j - i), np.diff(at[i : j + 1]))
            windows = K.ragged(start[a].astype(np.int64) + words.first[owner], n[a].astype(np.int64))
            owner, ruled = np.repeat(owner, n[a]), np.repeat(anchor[a], n[a])
            whole = K.run_hashes(hashes, windows, windows + length)
            yield pa.RecordBatch.from_arrays([pa.array(ruled), pa.array(whole.view(np.int64)), pa.array(ids[i + owner]), pa.array((windows - words.first[owner]).astype(np.int32))], ["anchor", "whole", "doc_id", "start"])

    near = maybe_among(named, open_runs.select("doc_id")).join(open_runs, "doc_id").select("doc_id", "text", "runs")
    windows = stash(map_arrow(near, extend, "anchor long, whole long, doc_id long, start int"), "anchor-windows")
    first = windows.groupBy("anchor", "whole").agg(F.min(F.struct("doc_id", "start")).alias("first"), F.max(F.struct("doc_id", "start")).alias("last"), F.count("*").alias("rows")).filter("first != last").drop("last")
    later = spread_join(windows, first, ["anchor", "whole"], "rows").filter((F.col("doc_id") != F.col("first.doc_id")) | (F.col("start") != F.col("first.start")))
    return joined.filter("kind = 1").select("doc_id", "start", "n").union(later.select("doc_id", "start", F.lit(length).alias("n")))


def _merged(start: np.ndarray, n: np.ndarray) -> list[tuple[int, int]]:
    """Maximal spans (start, end) of overlapping or adjoining spans."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(zip(start.tolist(), (start + n).tolist(), strict=True)):
        if out and a <= out[-1][1]:
            if b > out[-1][1]:
                out[-1] = (out[-1][0], b)
        else:
            out.append((a, b))
    return out


def repeats(docs: DataFrame, length: int = 20, k: int = GRAM) -> DataFrame:
    """(doc_id, start, n_words): maximal spans of words that have started earlier."""
    grouped = _spans(docs, length, k).groupBy("doc_id").agg(F.collect_list(F.struct("start", "n")).alias("spans"))

    def merge(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        ids, rows = part.column(0).to_pylist(), []
        for d, spans in zip(ids, part.column(1), strict=True):
            rows += [(d, a, b - a) for a, b in _merged(spans.values.field(0).to_numpy(), spans.values.field(1).to_numpy())]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.int32()), strict=True)], ["doc_id", "start", "n_words"])

    return map_arrow(grouped, merge, "doc_id long, start int, n_words int")


def _kept(raw: bytes, spans: pa.Scalar | None) -> tuple[int, int, bytes]:
    """(words, words removed, the others joined by one space) of a text."""
    words = raw.split()
    if spans is None or not spans.is_valid:
        return len(words), 0, b" ".join(words)
    last, pieces, gone = 0, [], 0
    for a, b in _merged(spans.values.field(0).to_numpy(), spans.values.field(1).to_numpy()):
        pieces += words[last:a]
        gone, last = gone + b - a, b
    return len(words), gone, b" ".join(pieces + words[last:])


def _with_spans(docs: DataFrame, length: int, k: int) -> tuple[DataFrame, DataFrame]:
    """(rows that may lose words, with their spans; the rest)."""
    spans = stash(_spans(docs, length, k), "repeat-spans")
    own = spans.groupBy("doc_id").agg(F.collect_list(F.struct("start", "n")).alias("__spans")).withColumnRenamed("doc_id", "__doc")
    touched, rest = maybe_among(docs, spans.select("doc_id"), split=True)
    return touched.join(own, touched["doc_id"] == own["__doc"], "left").drop("__doc"), rest


def removal(docs: DataFrame, length: int = 20, k: int = GRAM) -> DataFrame:
    """(doc_id, n_words, n_removed, kept) of each row; kept: the words that stay, joined by one space."""
    kind = dict(docs.dtypes)["doc_id"]
    touched, rest = _with_spans(docs.select("doc_id", "text"), length, k)

    def cut(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        data, offsets, _ = K.text_buffers(part.column(1))
        raw, offs = data.tobytes(), offsets.tolist()
        spans = part.column(2) if part.num_columns > 2 else [None] * part.num_rows
        total, removed, kept = zip(*(_kept(raw[offs[i] : offs[i + 1]], spans[i]) for i in range(part.num_rows)), strict=True)
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())], ["doc_id", "n_words", "n_removed", "kept"])

    schema = f"doc_id {kind}, n_words long, n_removed long, kept string"
    return map_arrow(rest, cut, schema).unionByName(map_arrow(touched, cut, schema))


def deduplicated(docs: DataFrame, length: int = 20, k: int = GRAM) -> DataFrame:
    """The rows of docs with the words removed; a text that loses nothing stays as it is, white space included. n_chars follows the text."""
    touched, rest = _with_spans(docs, length, k)
    at, sizes = docs.columns.index("text"), docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def cut(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        columns, spans = list(part.columns[:-1]), part.column(part.num_columns - 1)
        texts = columns[at].to_pylist()
        for i in np.flatnonzero(spans.is_valid().to_numpy(zero_copy_only=False)).tolist():
            texts[i] = _kept(texts[i].encode(), spans[i])[2].decode()
        if sizes is not None:
            columns[sizes] = pa.array([old if old_text is None or new == old_text else len(new) for old, new, old_text in zip(columns[sizes].to_pylist(), texts, columns[at].to_pylist(), strict=True)], columns[sizes].type)
        columns[at] = pa.array(texts, columns[at].type)
        yield pa.RecordBatch.from_arrays(columns, part.schema.names[:-1])

    return map_arrow(touched, cut, docs.schema).unionByName(rest)
