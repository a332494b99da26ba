"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads the bytes of a unit (a run of anything but white space; a longer run is cut every `MOST_BYTES` bytes, so that every byte of a text is read
once) from both sides, and gives each byte position probabilities of the languages. It is trained in numpy by backpropagation through time on units of
labelled texts, each position labelled with the language of its text. A text's probabilities are the mean over all its positions. As a state does
not pass the end of a unit, equal units have equal positions: a worker runs each different unit once and keeps the sums in a bounded memo.

Training takes at most `texts_a_language` texts of each language, those of the smallest hash of the id (a documented bound), and at most `most_units` different units of
them; nothing else depends on a sample. Null or empty texts, and texts without a letter, are `und` with score 0. Without
any labelled text all are `und`. Ties go to the first language in the order of names. Rows with a null id are scored and never learned from; rows that repeat an id are
scored each by its own text. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import textkernel as K
from .frames import map_arrow
from .gru import Adam, Params, byte_matrix, gru_backward, gru_forward, init_gru, memo_for, softmax
from .samples import one_text_each

MOST_BYTES = 24


def units(words: K.Words, most: int = MOST_BYTES) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, length, first unit of each text): words cut to pieces of at most `most` bytes."""
    length = words.end - words.start
    n = -(-length // most)
    start = np.repeat(words.start, n) + most * K.ragged(np.zeros(len(n), np.int64), n)
    total = np.concatenate([[0], np.cumsum(n)])
    return start, np.minimum(np.repeat(words.end, n) - start, most), total[words.first]


class ByteNetwork:
    """A bidirectional layer over bytes and a softmax over the languages at each position."""

    def __init__(self, languages: list[str], hidden: int = 12, seed: int = 1):
        rng = np.random.default_rng(seed)
        self.languages, self.hidden = languages, hidden
        self.p: Params = {}
        for side in ("f", "b"):
            self.p |= init_gru(rng, side, hidden)
            self.p[f"{side}.E"] = (0.3 * rng.normal(size=(256, 3 * hidden))).astype(np.float32)  # input gates by byte
        self.p["O"] = (rng.normal(size=(2 * hidden, len(languages))) / hidden**0.5).astype(np.float32)
        self.p["o"] = np.zeros(len(languages), np.float32)

    def positions(self, data: np.ndarray, mask: np.ndarray) -> np.ndarray:
        """Probabilities (steps, rows, languages) at each position."""
        both = [gru_forward(self.p, side, self.p[f"{side}.E"][data], mask, side == "b") for side in ("f", "b")]
        return softmax(np.concatenate(both, axis=2) @ self.p["O"] + self.p["o"])

    def train_batch(self, data: np.ndarray, mask: np.ndarray, labels: np.ndarray, weights: np.ndarray, adam: Adam) -> float:
        found = {side: gru_forward(self.p, side, self.p[f"{side}.E"][data], mask, side == "b", keep=True) for side in ("f", "b")}
        states = np.concatenate([found["f"][0], found["b"][0]], axis=2)
        prob = softmax(states @ self.p["O"] + self.p["o"])
        weight = (mask * weights).astype(np.float32)
        weight /= weight.sum()
        truth = np.eye(len(self.languages), dtype=np.float32)[labels][None]
        loss = -float((weight * np.log(np.maximum((prob * truth).sum(axis=2), 1e-9))).sum())
        d_out = (prob - truth) * weight[..., None]
        grads: Params = {"O": np.einsum("trh,trl->hl", states, d_out, optimize=True), "o": d_out.sum(axis=(0, 1))}
        d_states = d_out @ self.p["O"].T
        for i, side in enumerate(("f", "b")):
            d_gates = gru_backward(self.p, side, found[side][1], mask, np.ascontiguousarray(d_states[..., i * self.hidden : (i + 1) * self.hidden]), grads)
            table = np.zeros_like(self.p[f"{side}.E"])
            np.add.at(table, data[mask], d_gates[mask])
            grads[f"{side}.E"] = table
        adam.update(self.p, grads)
        return loss

    def fit(self, texts: list[bytes], labels: np.ndarray, most_units: int, epochs: int = 3, batch: int = 256, seed: int = 3) -> list[float]:
        seen: Counter = Counter()
        for text, label in zip(texts, labels.tolist(), strict=True):
            words = K.words_of(np.frombuffer(text, np.uint8), np.array([0, len(text)]))
            start, length, _ = units(words)
            seen.update((text[a : a + n], label) for a, n in zip(start.tolist(), length.tolist(), strict=True))
        items = sorted(seen)
        rng = np.random.default_rng(seed)
        items = [items[i] for i in rng.permutation(len(items))[:most_units]]
        share = np.bincount([label for _, label in items], minlength=len(self.languages))
        flat = np.frombuffer(b"".join(x for x, _ in items), np.uint8)
        length = np.array([len(x) for x, _ in items])
        start, y = np.cumsum(length) - length, np.array([label for _, label in items])
        weights = np.sqrt(np.array([seen[x] for x in items])) / share[y]
        adam, losses = Adam(self.p, 0.01), []
        for epoch in range(epochs):
            adam.rate = 0.01 / (1 + epoch)
            order = rng.permutation(len(items))
            order = order[np.argsort(length[order] + rng.uniform(0, 4, len(order)), kind="stable")]
            groups = [order[i : i + batch] for i in range(0, len(order), batch)]
            losses.append(float(np.mean([self.train_batch(*byte_matrix(flat, start[g], length[g]), y[g], weights[g], adam) for g in (groups[i] for i in rng.permutation(len(groups)))])))
        return losses

    def unit_sums(self, data: np.ndarray, start: np.ndarray, length: np.ndarray, rows: int = 2048) -> np.ndarray:
        """Sum of the probabilities over the positions of each unit."""
        out = np.empty((len(start), len(self.languages)), np.float32)
        order = np.argsort(length, kind="stable")
        for i in range(0, len(order), rows):
            g = order[i : i + rows]
            at, mask = byte_matrix(data, start[g], length[g])
            out[g] = (self.positions(at, mask) * mask[..., None]).sum(axis=0)
        return out


def training_texts(docs: DataFrame, lang_col: str, usable: Column, texts_a_language: int) -> list:
    """Rows (doc_id, lang, text): the bounded sample; ids are chosen first, so only chosen texts leave the executors. An id that repeats takes a place for each row and counts once for each of its languages,
    with the smallest of its texts. Each task keeps at most texts_a_language rows of a language before the shuffle (the plan limits the ranks there)."""
    named = docs.filter(usable & F.col(lang_col).isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", F.col(lang_col).alias("lang"), "text")
    rank = F.row_number().over(W.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    chosen = named.select("doc_id", "lang").withColumn("rank", rank).filter(F.col("rank") <= texts_a_language).select("doc_id", "lang").distinct()
    return one_text_each(named.join(F.broadcast(chosen), ["doc_id", "lang"], "left_semi"))


def train(docs: DataFrame, usable: Column, lang_col: str = "lang", texts_a_language: int = 120, most_units: int = 40_000) -> ByteNetwork | None:
    """A network fit to the sample, or None if nothing is labelled."""
    rows = training_texts(docs, lang_col, usable, texts_a_language)
    languages = sorted({r["lang"] for r in rows})
    if not languages:
        return None
    network = ByteNetwork(languages)
    network.fit([r["text"].encode() for r in rows], np.array([languages.index(r["lang"]) for r in rows]), most_units)
    return network


def identify(docs: DataFrame, network: ByteNetwork | None, most_memo: int = 1_000_000) -> DataFrame:
    """(doc_id, lang_pred, score, probabilities) of each row of docs(doc_id, text)."""
    kind = dict(docs.dtypes)["doc_id"]
    shared = docs.sparkSession.sparkContext.broadcast(network)
    letter = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    key = uuid.uuid4().hex

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        network = shared.value
        names = network.languages if network else ["und"]
        means = np.zeros((part.num_rows, len(names)))
        if network:
            memo = memo_for(key, most_memo)
            for i, j, words in K.word_slices(part.column(1)):
                start, length, first = units(words)
                if not len(start):
                    continue
                unique, where, back = np.unique(K.span_hashes(words.data, start, start + length), return_index=True, return_inverse=True)
                at = memo.places(unique, lambda new, w=words, a=start, n=length, x=where: network.unit_sums(w.data, a[x[new]], n[x[new]]))[back]
                filled = np.flatnonzero(np.diff(first))
                sums = np.add.reduceat(memo.rows[at], first[:-1][filled], axis=0, dtype=np.float64)
                means[i + filled] = sums / sums.sum(axis=1, keepdims=True)
        has = part.column(2).to_numpy(zero_copy_only=False)
        best = means.argmax(axis=1)
        known = has & bool(network)
        langs = np.where(known, np.array(names, object)[best], "und")
        score = np.where(known, means[np.arange(len(best)), best], 0.0)
        rounded = pa.ListArray.from_arrays(np.arange(0, means.size + 1, len(names), dtype=np.int32), pa.array(means.ravel()))
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(langs.tolist(), pa.string()), pa.array(np.clip(score, 0, 1)), rounded], ["doc_id", "lang_pred", "score", "probabilities"])

    return map_arrow(docs.select("doc_id", "text", letter.alias("letter")), batch, f"doc_id {kind}, lang_pred string, score double, probabilities array<double>", "network")


def position_labels(network: ByteNetwork, text: str) -> list[str | None]:
    """The language at each byte of a text; None at white space."""
    data = np.frombuffer(text.encode(), np.uint8)
    out: list[str | None] = [None] * len(data)
    start, length, _ = units(K.words_of(data, np.array([0, len(data)])))
    if len(start):
        at, mask = byte_matrix(data, start, length)
        best = network.positions(at, mask).argmax(axis=2)
        for u, (a, n) in enumerate(zip(start.tolist(), length.tolist(), strict=True)):
            out[a : a + n] = [network.languages[x] for x in best[:n, u]]
    return out
