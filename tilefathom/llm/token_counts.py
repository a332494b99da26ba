"""Token counts by overlap resynchronisation.

A text of up to `chunk_chars` characters is encoded at once. A longer one is cut into chunks that overlap; each chunk is encoded alone,
with character offsets. Two neighbours are spliced at a character position in their overlap that (1) is a token start in both encodings,
and (2) is a proven stable boundary: a white-space character follows a character that is not white space, where the pre-tokeniser of a
byte-level vocabulary always cuts, whatever stands before or after. If the overlap has no such place, it is doubled, up to the rest
of the text. So the spliced encoding equals the encoding of the whole text, and memory is bounded by a chunk.

Texts that are encoded at once go through a memo: a text is cut at the same stable boundaries into units (white space and the word behind
it), each different unit is encoded once by the library, and equal units (by a 64-bit hash) share the count. A text with other than ASCII
white space is encoded without the memo.

Null text counts as empty: 0 bytes, 0 tokens. Repeated rows are counted each. Extra columns are ignored.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import caches
from . import textkernel as K
from .frames import map_arrow
from .keyindex import Growing, KeyIndex

#: white space of which not every reader says the same, or that is not ASCII
_OTHER_SPACE = re.compile("[\x1c-\x1f\x85\xa0 ᠎ -     　]")
#: white space for every reader
_PLAIN_SPACE = frozenset(" \t\n\r\x0b\x0c")
MEMO_UNITS = 1_000_000
_LOADED: dict[str, "Counter"] = {}
caches.register("token_counts", _LOADED)


def load_tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    tokenizer.no_padding()
    tokenizer.no_truncation()
    return tokenizer


class Counter:
    """Counts tokens for one vocabulary file; one per Python worker, whose memo lives on between tasks."""

    def __init__(self, path: str, chunk_chars: int, overlap_chars: int):
        self.tokenizer = load_tokenizer(path)
        self.chunk, self.overlap = chunk_chars, overlap_chars
        self.index = KeyIndex(MEMO_UNITS)
        self.forget()

    @classmethod
    def of(cls, path: str, chunk_chars: int, overlap_chars: int) -> "Counter":
        key = f"{path}|{chunk_chars}|{overlap_chars}"
        if key not in _LOADED:
            _LOADED[key] = cls(path, chunk_chars, overlap_chars)
        return _LOADED[key]

    def forget(self) -> None:
        self.counts = Growing(np.int64)

    # -- texts of ordinary length

    def count_slice(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Tokens of each text of a slice, by units."""
        n = len(offsets) - 1
        if not len(data):
            return np.zeros(n, np.int64)
        space = K.SPACES[data]
        cut = np.zeros(len(data) + 1, bool)
        cut[1:-1] = space[1:] & ~space[:-1]
        cut[offsets] = True
        start = np.flatnonzero(cut[:-1])
        end = np.append(start[1:], len(data))
        hashes = K.span_hashes(data, start, end)
        unique, where, back = np.unique(hashes, return_index=True, return_inverse=True)

        def learn(new: np.ndarray) -> None:
            raw = data.tobytes()
            units = [raw[a:b].decode() for a, b in zip(start[where[new]].tolist(), end[where[new]].tolist(), strict=True)]
            self.counts.append(np.fromiter((len(e.ids) for e in self.tokenizer.encode_batch_fast(units, add_special_tokens=False)), np.int64, len(units)))

        rows = self.index.rows_of(unique, learn, self.forget)
        counts = self.counts.rows[rows]
        total = np.concatenate([[0], np.cumsum(counts[back])])
        first = np.searchsorted(start, offsets)
        return total[first[1:]] - total[first[:-1]]

    # -- long texts

    def _encode(self, text: str, start: int, end: int) -> np.ndarray:
        """Character positions in the whole text at which the tokens of a chunk begin."""
        found = self.tokenizer.encode(text[start:end], add_special_tokens=False).offsets
        return np.fromiter((a for a, _ in found), np.int64, len(found)) + start

    @staticmethod
    def _stable(text: str, low: int, high: int) -> Iterator[int]:
        """Proven boundaries in [low, high], from the middle on: white space right after something else."""
        middle = (low + high) // 2
        for i in (*range(middle, high), *range(middle - 1, low - 1, -1)):
            if 0 < i < len(text) and text[i] in _PLAIN_SPACE and not text[i - 1].isspace():
                yield i

    def count_long(self, text: str) -> int:
        return sum(map(len, self._spliced(text)))

    def long_starts(self, text: str) -> Iterator[int]:
        """Starts of all tokens of a text."""
        for part in self._spliced(text):
            yield from part.tolist()

    def _spliced(self, text: str) -> Iterator[np.ndarray]:
        """Starts of the tokens from overlapping chunks, each up to its splice."""
        n, begin, kept = len(text), 0, 0
        end = min(n, self.chunk)
        left = self._encode(text, begin, end)
        while end < n:
            overlap = self.overlap
            while True:
                start = max(begin, end - overlap)
                right_end = min(n, start + max(self.chunk, 2 * overlap))
                right = self._encode(text, start, right_end)
                splice = next((i for i in self._stable(text, max(start + 1, kept), end) if _has(left, i) and _has(right, i)), None)
                if splice is not None:
                    break
                if start == begin and right_end < n:  # nothing to hold on to in the whole chunk: let it grow
                    end = min(n, end + self.chunk)
                    left = self._encode(text, begin, end)
                    if end == n:
                        break
                elif start == begin and right_end == n:
                    left, end = right, n
                    break
                overlap *= 2
            if splice is None:
                break
            yield left[(left >= kept) & (left < splice)]
            kept, begin, end, left = splice, start, right_end, right
        yield left[left >= kept]


def _has(starts: np.ndarray, position: int) -> bool:
    at = int(np.searchsorted(starts, position))
    return at < len(starts) and starts[at] == position


def token_counts(docs: DataFrame, vocabulary: str, limit: int = 512, chunk_chars: int = 32_768, overlap_chars: int = 512, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit, chunked) of every whole text; vocabulary: path of a byte-level .json file."""
    kind = dict(docs.dtypes)[id_col]

    def batch(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        counter = Counter.of(vocabulary, chunk_chars, overlap_chars)
        column = part.column(1)
        data, offsets, _ = K.text_buffers(column)
        sizes = np.diff(offsets)
        tokens, chunked = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), bool)
        for i, j in K.slices(offsets):
            tokens[i:j] = counter.count_slice(*_short_only(data, offsets, i, j, chunk_chars, chunked))
        for i in np.flatnonzero(chunked).tolist():
            tokens[i] = counter.count_long(data[offsets[i] : offsets[i + 1]].tobytes().decode())
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes), pa.array(tokens), pa.array(tokens > limit), pa.array(chunked)], ["doc_id", "n_bytes", "n_tokens", "over_limit", "chunked"])

    return map_arrow(docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text")), batch, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean, chunked boolean", "token_counts")


def _short_only(data: np.ndarray, offsets: np.ndarray, i: int, j: int, chunk_chars: int, chunked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The slice without its long texts and those with other white space, which are marked in chunked."""
    part = data[offsets[i] : offsets[j]]
    sizes = np.diff(offsets[i : j + 1])
    chunked[i:j] = sizes > chunk_chars
    if (part >= 0xC2).any() or (part < 0x20).any():
        suspects = np.unique(np.searchsorted(offsets, offsets[i] + np.flatnonzero(((part >= 0x1C) & (part <= 0x1F)) | (part == 0xC2) | (part == 0xE1) | (part == 0xE2) | (part == 0xE3)), side="right") - 1)
        for d in suspects.tolist():
            if not chunked[d] and _OTHER_SPACE.search(data[offsets[d] : offsets[d + 1]].tobytes().decode()):
                chunked[d] = True
    if chunked[i:j].any():
        keep = ~chunked[i:j]
        part = part[np.repeat(keep, sizes)]
        sizes = np.where(keep, sizes, 0)
    return part, np.concatenate([[0], np.cumsum(sizes)])
