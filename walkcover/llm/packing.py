"""Packing token sequences: first-fit decreasing over a tournament tree, in randomised groups of documents.

A document's ids are cut into full pieces of SEQUENCE ids and one remainder. The lengths alone are dealt by a hash of doc_id into
groups of about GROUP_DOCS documents; in each group the remainders, longest first, go to the first sequence that still has room, which a
tournament tree over the free room finds in logarithmic time. Neither texts nor ids are ever shuffled: a piece's checksum is taken where its
document is encoded, and only lengths and checksums travel.

Defined results: a null or empty text is the end id alone. Rows are packed row by row, repeated or not; a null doc_id is a value like
any other. An empty table gives an empty result. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bytescan as bs
from .runtime import cut, ship, with_columns
from .wordcache import WordTable
from .worker import coder as kept_coder
from .worker import tidy

SEQUENCE = 2048
END_ID = 1
GROUP_DOCS = 4096
#: Letter runs whose ids a worker remembers; when there are more, it starts anew.
CACHE_PARTS = 150_000
#: Bytes of text that are encoded at once.
SLICE = 1 << 20
#: The letters, digits and marks of Latin-1 in the classes of the tokenizer's pattern.
_LATIN = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-z\xaa\xb5\xba\xdf-\xf6\xf8-\xff]+|[0-9]|[^\\sa-z0-9\xaa\xb5\xba\xdf-\xf6\xf8-\xff]+")
#: Control characters, and Latin-1 characters that lower-casing or the digit class treat in ways of their own; words with them take the slow way.
_ODD = re.compile("[\x00-\x1f\x7f-\xa9\xab-\xb4\xb6-\xb9\xbb-\xbf]")


class WordIds(WordTable):
    """Ids of texts put together from remembered ids of their words, as no token of this vocabulary holds white space."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
        rest = [b for b in range(256) if b not in printable]
        self.byte_char = {b: chr(b) for b in printable} | {b: chr(256 + n) for n, b in enumerate(rest)}
        self.parts: dict[str, bytes] = {}

    def _part(self, part: str) -> bytes:
        got = self.parts.get(part)
        if got is None:
            if len(self.parts) > CACHE_PARTS:
                self.parts.clear()
            spelled = part if part.isascii() else "".join(self.byte_char[b] for b in part.encode())
            got = self.parts[part] = np.array([t.id for t in self.tokenizer.model.tokenize(spelled)], dtype="<u4").tobytes()
        return got

    def _word(self, word: str) -> bytes:
        if "<|" in word or max(word) > "\xff" or _ODD.search(word):
            return np.array(self.tokenizer.encode(word, add_special_tokens=False).ids, dtype="<u4").tobytes()
        return b"".join([self._part(p) for p in _LATIN.findall(word.lower())])

    def spell(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        raw = data.tobytes()
        spelled = [self._word(raw[a:b].decode()) for a, b in zip(start.tolist(), end.tolist(), strict=True)]
        return np.frombuffer(b"".join(spelled), dtype="<u4"), np.array([len(x) // 4 for x in spelled])

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
        """The ids of each text of a slice, and END_ID."""
        ids, bound = self.ids_of(bs.Runs(data, offsets))
        bound, end = bound.tolist(), np.array([END_ID], dtype="<u4")
        return [np.concatenate([ids[a:b], end]) for a, b in zip(bound, bound[1:], strict=False)]


def word_ids(path: str) -> WordIds:
    """One for each worker process and file; it lives from task to task."""
    return kept_coder("words", path, WordIds)


class RoomTree:
    """A tournament tree over the free room of sequences: each inner node holds the greatest room below it."""

    def __init__(self, size: int, leaves: int):
        self.half = 1 << max(0, leaves - 1).bit_length()
        self.room = [size] * (2 * self.half)
        self.used = 0

    def place(self, length: int) -> int:
        """The first sequence with room for ``length``, whose room shrinks by it."""
        room, node = self.room, 1
        while node < self.half:
            node *= 2
            if room[node] < length:
                node += 1
        leaf = node - self.half
        self.used = max(self.used, leaf + 1)
        room[node] -= length
        while node > 1:
            node //= 2
            best = room[2 * node] if room[2 * node] >= room[2 * node + 1] else room[2 * node + 1]
            if room[node] == best:
                break
            room[node] = best
        return leaf


def first_fit_decreasing(lengths: np.ndarray, size: int = SEQUENCE) -> np.ndarray:
    """The sequence of each piece; pieces of equal length keep their order."""
    tree = RoomTree(size, len(lengths))
    out = np.zeros(len(lengths), dtype=np.int64)
    for i in np.argsort(-lengths, kind="stable").tolist():
        out[i] = tree.place(int(lengths[i]))
    return out


MEASURED = "doc_id long, doc_tokens long, crcs array<long>"


def _measure(path: str):
    """Columns doc_id and text in; each document's number of ids and the checksums of its pieces out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = word_ids(path)
        for batch in batches:
            for a, b, data, offsets in bs.slices(batch.column(1), SLICE):
                got = coder.encode(data, offsets)
                crcs = [[zlib.crc32(x[i : i + SEQUENCE]) for i in range(0, len(x), SEQUENCE)] for x in got]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array([len(x) for x in got], type=pa.int64()), pa.array(crcs, type=pa.list_(pa.int64()))],
                    ["doc_id", "doc_tokens", "crcs"],
                )

    return run


def measure(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, doc_tokens (the end id included) and the checksums of the pieces of every document."""
    ship(docs.sparkSession)
    return with_columns(docs, ["doc_id", "text"]).mapInArrow(tidy(_measure(path), "words"), MEASURED)


PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def _pack(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
    """The pieces of a group's documents with their sequences. Full pieces are sequences of their own."""
    own = own.sort_values(["deal", "line"], kind="stable")
    tokens = own["doc_tokens"].to_numpy(dtype=np.int64)
    pieces = -(-tokens // SEQUENCE)
    at = np.repeat(np.arange(len(tokens)), pieces)
    step = np.arange(len(at)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    length = np.minimum(SEQUENCE, tokens[at] - step * SEQUENCE)
    order = np.argsort(-length, kind="stable")
    at, step, length = at[order], step[order], length[order]
    bins = first_fit_decreasing(length)
    order = np.argsort(bins, kind="stable")
    at, step, length, bins = at[order], step[order], length[order], bins[order]
    before = np.cumsum(length) - length
    first = np.ones(len(bins), dtype=bool)
    first[1:] = bins[1:] != bins[:-1]
    return pd.DataFrame(
        {
            "doc_id": own["doc_id"].array[at],
            "start": step * SEQUENCE,
            "length": length,
            "ids_crc32": np.concatenate([*own["crcs"], np.zeros(0)]).astype(np.int64)[(np.cumsum(pieces) - pieces)[at] + step],
            "doc_tokens": tokens[at],
            "sequence_id": (int(key[0]) << 32) + bins,
            "offset": before - np.maximum.accumulate(np.where(first, before, 0)),
        }
    )


def pack(spark: SparkSession, docs: DataFrame, path: str) -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id and offset."""
    own = cut(spark, measure(docs, path).withColumn("line", F.monotonically_increasing_id()))
    groups = max(1, -(-own.count() // GROUP_DOCS))
    deal = own.withColumn("deal", F.xxhash64(F.lit(5), "doc_id", "line")).withColumn("group", F.pmod("deal", F.lit(groups)))
    return deal.groupBy("group").applyInPandas(_pack, PIECE)
