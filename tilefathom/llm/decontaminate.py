"""Benchmark decontamination by winnowed fingerprints.

Words are runs of ASCII digits, letters and non-ASCII characters, A-Z lower-cased. A test window is `window` consecutive item words (an
item of fewer words, but not none, is one window). Fingerprint of a window: the minimum of its k-gram hashes. Each training
text keeps the minimum of every `window` words (winnowing: runs of equal minima are kept once), so any occurrence of a full test window is
sure to share a fingerprint with it. Hits of the fingerprint join are then extended: the hashes of the windows behind a common fingerprint
are compared with the test windows, and equal ones mark their words. Items shorter than a window have the whole item as fingerprint.

Two strategies, with equal results for every input: "broadcast" sends the test index to the executors, if the test words are at most
`broadcast_bytes` (checked); "shuffle" joins fingerprints and windows as tables. "auto" chooses by that check. What a text holds depends on
the text alone, so the joins go by a digest of it and never by doc_id: null and repeated ids are rows like others, and equal texts are looked up once.

Null or empty texts have no words, are never hit, and null or wordless items have no windows; an item without id can hit but is not
listed. Repeated items and ties count once, repeated documents each on their own. Empty tables give no rows, or rows without hits. Extra columns are ignored
by `contamination` and kept by `decontaminated`, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .frames import map_arrow, maybe_among, stash

BROADCAST_BYTES = 32 << 20
#: tasks that the copies of one text are dealt to in a lookup
COPY_TASKS = 16


def _minima(hashes: np.ndarray, k: int, window: int) -> np.ndarray:
    """Fingerprint of each full window of a word sequence."""
    return K.sliding_min(K.gram_hashes(hashes, k), window - k + 1)


class TestIndex:
    """Windows of the test items by length: sorted window hashes, their items, and sorted fingerprints of the full windows."""

    def __init__(self, ids: list[str | None], texts: list[str | None], window: int, k: int):
        self.window, self.k = window, k
        by_length: dict[int, list[tuple[np.ndarray, int]]] = {}
        prints = [np.zeros(0, np.uint64)]
        column = pa.array(texts, pa.large_string())
        for i, _, words in K.word_slices(column, K.ALPHANUMERIC):
            hashes = words.hashes(lower=True)
            for t in range(len(words.first) - 1):
                own = hashes[words.first[t] : words.first[t + 1]]
                if len(own):
                    n = min(window, len(own))
                    by_length.setdefault(n, []).append((K.gram_hashes(own, n), i + t))
                    if n == window:
                        prints.append(_minima(own, k, window))
        self.prints = np.unique(np.concatenate(prints))
        self.windows: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for n, found in by_length.items():
            hashes = np.concatenate([h for h, _ in found])
            items = np.repeat([t for _, t in found], [len(h) for h, _ in found])
            order = np.lexsort((items, hashes))
            hashes, items = hashes[order], items[order]
            first = np.flatnonzero(np.append(True, hashes[1:] != hashes[:-1]))
            self.windows[n] = (hashes[first], np.append(first, len(hashes)), items)
        self.ids = ids

    def hits(self, words: K.Words, hashes: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
        """(length, starting words, index of the window found, its row in the windows table of that length)."""
        for n, (known, _, _) in self.windows.items():
            inside = words.grams_inside(n)
            if not len(inside):
                continue
            if n == self.window:
                at = np.flatnonzero(inside & _among(_minima(hashes, self.k, n), self.prints))
                if not len(at):
                    continue
                grams = K.run_hashes(hashes, at, at + n) if n > 8 else K.gram_hashes(hashes, n)[at]
            else:
                at = np.flatnonzero(inside)
                grams = K.gram_hashes(hashes, n)[at]
            row = np.minimum(np.searchsorted(known, grams), len(known) - 1)
            same = known[row] == grams
            yield n, at[same], row[same]


def _among(x: np.ndarray, known: np.ndarray) -> np.ndarray:
    if not len(known):
        return np.zeros(len(x), bool)
    # a table of 16 leading bits rules most values out before the binary search
    lead = np.zeros(1 << 16, bool)
    lead[(known >> np.uint64(48)).astype(np.int64)] = True
    out = lead[(x >> np.uint64(48)).astype(np.int64)]
    some = np.flatnonzero(out)
    out[some] = known[np.minimum(np.searchsorted(known, x[some]), len(known) - 1)] == x[some]
    return out


def scan_column(index: TestIndex, column: pa.Array) -> tuple[np.ndarray, np.ndarray, list[list[str]]]:
    """(words, words hit, item ids with occurring windows) of each text."""
    n_words, n_hit, items = [], [], []
    for i, j, words in K.word_slices(column, K.ALPHANUMERIC):
        hashes = words.hashes(lower=True)
        delta = np.zeros(len(hashes) + 1, np.int64)
        pairs = [np.zeros((0, 2), np.int64)]
        owner = words.owner
        for n, at, row in index.hits(words, hashes):
            np.add.at(delta, at, 1)
            np.add.at(delta, at + n, -1)
            _, first, found = index.windows[n]
            length = first[row + 1] - first[row]
            pairs.append(np.stack([np.repeat(owner[at], length), found[K.ragged(first[row], length)]], axis=1))
        hit = np.concatenate([[0], np.cumsum(np.cumsum(delta[:-1]) > 0)])
        n_words.append(np.diff(words.first))
        n_hit.append(hit[words.first[1:]] - hit[words.first[:-1]])
        own: list[list[str]] = [[] for _ in range(j - i)]
        for d, t in np.unique(np.concatenate(pairs), axis=0).tolist():
            if index.ids[t] is not None:
                own[d].append(index.ids[t])
        items += [sorted(set(x)) for x in own]
    return np.concatenate(n_words), np.concatenate(n_hit), items


def _scan(docs: DataFrame, index: TestIndex) -> DataFrame:
    kind = dict(docs.dtypes)["doc_id"]
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        n_words, n_hit, items = scan_column(shared.value, part.column(1))
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n_words), pa.array(n_hit), pa.array(items, pa.list_(pa.string()))], ["doc_id", "n_words", "n_hit", "item_ids"])

    return map_arrow(docs, batch, f"doc_id {kind}, n_words long, n_hit long, item_ids array<string>")


def _text_key() -> Column:
    """128 bits that stand for a text in joins; null for a null text, which nothing hits."""
    return F.md5(F.col("text").cast("binary"))


def _shuffled(docs: DataFrame, items: DataFrame, window: int, k: int) -> DataFrame:
    """(__key, n_hit, item_ids) of each different text that is hit, by joins: fingerprints first, then the windows behind common fingerprints, then covered words by text."""

    def rows(of: str, want: str):
        """Map function: fingerprints or windows of texts as rows."""

        def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
            for i, j, words in K.word_slices(part.column(1), K.ALPHANUMERIC):
                hashes, counts = words.hashes(lower=True), np.diff(words.first)
                owner = words.owner
                lengths = {window: np.ones(j - i, bool)} if of == "docs" else {n: np.minimum(counts, window) == n for n in np.unique(np.minimum(counts, window)).tolist() if n}
                for n in short if of == "docs" else ():
                    lengths[n] = counts >= n
                for n, texts in lengths.items():
                    inside = words.grams_inside(n)
                    at = np.flatnonzero(inside & texts[owner[: len(inside)]]) if len(inside) else np.zeros(0, np.int64)
                    if not len(at):
                        continue
                    prints = _minima(hashes, k, n)[at] if n == window else K.gram_hashes(hashes, n)[at]
                    if want == "prints":
                        keep = np.append(True, (prints[1:] != prints[:-1]) | (owner[at[1:]] != owner[at[:-1]]))
                        at, prints = at[keep], prints[keep]
                    whole = K.run_hashes(hashes, at, at + n) if n > 8 else K.gram_hashes(hashes, n)[at]
                    yield pa.RecordBatch.from_arrays(
                        [part.column(0).take(pa.array(i + owner[at])), pa.array(at - words.first[owner[at]]), pa.array(np.full(len(at), n, np.int32)), pa.array(prints.view(np.int64)), pa.array(whole.view(np.int64))],
                        ["id", "start", "length", "print", "whole"],
                    )

        return batch

    schema = "id string, start long, length int, print long, whole long"
    short: list[int] = []
    tests = stash(map_arrow(items.select(F.col("item_id").alias("id"), "text"), rows("items", "windows"), schema), "test-windows")
    short = [r[0] for r in tests.select("length").distinct().filter(F.col("length") < window).collect()]  # at most window - 1 numbers
    texts = docs.filter("text is not null").select(_text_key().alias("__key"), "text")
    prints = map_arrow(texts, rows("docs", "prints"), schema).select(F.col("id").alias("__key"), "length", "print")
    hit = stash(prints.join(tests.select("length", "print").distinct(), ["length", "print"], "left_semi").select("__key").distinct(), "hit-texts")
    # one row for each different text that shares a fingerprint; copies meet only in the minimum, which is taken before the shuffle
    near = maybe_among(texts, hit, "__key").join(hit, "__key", "left_semi").groupBy("__key").agg(F.min("text").alias("text"))
    found = map_arrow(near, rows("docs", "windows"), schema).join(tests.select("length", "print", "whole", F.col("id").alias("item_id")), ["length", "print", "whole"])
    found = stash(found.select(F.col("id").alias("__key"), "start", "length", "item_id"), "hit-windows")
    covered = found.select("__key", F.explode(F.sequence("start", F.col("start") + F.col("length") - 1)).alias("w")).distinct().groupBy("__key").agg(F.count("*").alias("n_hit"))
    listed = found.groupBy("__key").agg(F.sort_array(F.collect_set("item_id")).alias("item_ids"))
    return stash(covered.join(listed, "__key"), "hit-counts")


def _counted(docs: DataFrame) -> DataFrame:
    """docs(doc_id, __key, text) as (doc_id, __key, n_words)."""
    kind = dict(docs.dtypes)["doc_id"]

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        n_words = np.concatenate([np.diff(words.first) for _, _, words in K.word_slices(part.column(2), K.ALPHANUMERIC)])
        yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(n_words)], ["doc_id", "__key", "n_words"])

    return map_arrow(docs, batch, f"doc_id {kind}, __key string, n_words long")


def _by_joins(docs: DataFrame, items: DataFrame, window: int, k: int) -> DataFrame:
    """(doc_id, n_words, n_hit, item_ids) of each row: the texts that are hit are looked up by their digest, copies of one text over several tasks."""
    hits = _shuffled(docs, items, window, k)
    some, rest = maybe_among(_counted(docs.select("doc_id", _text_key().alias("__key"), "text")), hits.select("__key"), "__key", split=True)
    salt = F.pmod(F.monotonically_increasing_id(), F.lit(COPY_TASKS)).cast("int")
    spread = hits.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(COPY_TASKS - 1))))
    looked = some.withColumn("__salt", salt).join(spread, ["__key", "__salt"], "left")
    none = [F.lit(0).cast("long").alias("n_hit"), F.array().cast("array<string>").alias("item_ids")]
    return looked.select("doc_id", "n_words", F.coalesce("n_hit", none[0]).alias("n_hit"), F.coalesce("item_ids", none[1]).alias("item_ids")).unionByName(rest.select("doc_id", "n_words", *none))


def _index(items: DataFrame, window: int, k: int, broadcast_bytes: int) -> TestIndex | None:
    """The index of the test items, or None if their texts are over broadcast_bytes."""
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    if size > broadcast_bytes:
        return None
    found = items.distinct().collect()  # of checked size
    return TestIndex([r[0] for r in found], [r[1] for r in found], window, k)


def _texts(items: DataFrame) -> DataFrame:
    return items.filter("text is not null").select(F.col("item_id").cast("string").alias("item_id"), "text")


def contamination(docs: DataFrame, items: DataFrame, window: int = 13, k: int = 5, share: int = 20, broadcast_bytes: int = BROADCAST_BYTES, strategy: str = "auto") -> DataFrame:
    """(doc_id, n_words, n_hit, item_ids, contaminated) of each row of docs(doc_id, text) against items(item_id, text).

    contaminated: n_hit > 0 and share * n_hit >= n_words.
    """
    docs, items = docs.select("doc_id", "text"), _texts(items)
    index = None if strategy == "shuffle" else _index(items, window, k, broadcast_bytes if strategy == "auto" else 1 << 62)
    hits = _scan(docs, index) if index else _by_joins(docs, items.distinct(), window, k)
    return hits.withColumn("contaminated", (F.col("n_hit") > 0) & (share * F.col("n_hit") >= F.col("n_words")))


def decontaminated(docs: DataFrame, items: DataFrame, window: int = 13, k: int = 5, share: int = 20, broadcast_bytes: int = BROADCAST_BYTES, strategy: str = "auto") -> DataFrame:
    """The rows of docs that aren't contaminated, with all their columns. A row goes or stays by its own text, whatever its id."""
    items, at = _texts(items), docs.columns.index("text")
    index = None if strategy == "shuffle" else _index(items, window, k, broadcast_bytes if strategy == "auto" else 1 << 62)
    if index is None:
        hits = _shuffled(docs.select("text"), items.distinct(), window, k)
        # a text's number of words is that of its windows' table, so it is counted for texts that are hit only
        keyed = maybe_among(docs.select(F.lit(None).cast("long").alias("doc_id"), _text_key().alias("__key"), "text"), hits.select("__key"), "__key")
        sizes = _counted(keyed).groupBy("__key").agg(F.max("n_words").alias("n_words"))
        gone = stash(hits.join(sizes, "__key").filter(share * F.col("n_hit") >= F.col("n_words")).select("__key"), "contaminated")
        some, rest = maybe_among(docs.withColumn("__key", _text_key()), gone, "__key", split=True)
        salt = F.pmod(F.monotonically_increasing_id(), F.lit(COPY_TASKS)).cast("int")
        spread = gone.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(COPY_TASKS - 1))))
        return some.withColumn("__salt", salt).join(spread, ["__key", "__salt"], "left_anti").select(*docs.columns).unionByName(rest.select(*docs.columns))
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        n_words, n_hit, _ = scan_column(shared.value, part.column(at))
        yield part.filter(pa.array((n_hit == 0) | (share * n_hit < n_words)))

    return map_arrow(docs, batch, docs.schema)
