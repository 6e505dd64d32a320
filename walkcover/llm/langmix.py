"""Language identification by multilingual mixtures.

Every labelled document adds the byte trigram around each of its letters (A-Z in lower case, bytes from 128 on are letters, anything else a gap) to its
language's hashed counts. A text
is a mixture of languages: expectation-maximisation finds the proportions that make its trigrams likeliest, then the languages are
added in that order for as long as the penalised likelihood rises, and the greatest proportion names the text.

Defined results: a null text, or one without any Unicode letter, is `und` with score 0; so is every text if nothing could be learned. Ties go to the
language that sorts first. The score counts
one trigram more than there are, which all languages share, so a short text is never certain. Rows are judged one by one, repeated or not. An empty table gives an empty result. Columns other than doc_id and
text never enter a prediction, and a null lang teaches nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan as bs
from .runtime import ship, with_columns
from .toxicity import held_out
from .worker import tidy

CELL_BITS = 13
CELLS = 1 << CELL_BITS
#: Pseudo-count of a cell.
SMOOTH = 0.5
STEPS = 12
#: Texts that are mixed at once.
TEXTS_AT_ONCE = 128
UNKNOWN = "und"
_LETTER = np.array([c if 97 <= c <= 122 or c >= 128 else c + 32 if 65 <= c <= 90 else 32 for c in range(256)], dtype=np.uint8)


def cells(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The cell and text of the trigram around each letter; a gap stands before and after every text, so any letter has one."""
    x = _LETTER[data].astype(np.uint32)
    full = np.diff(offsets) > 0
    left, right = np.roll(x, 1), np.roll(x, -1)
    left[offsets[:-1][full]] = 32
    right[offsets[1:][full] - 1] = 32
    at = np.flatnonzero(x != 32)
    code = ((left[at] << np.uint32(16)) | (x[at] << np.uint32(8)) | right[at]) * np.uint32(0x9E3779B1)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[at]
    return (code >> np.uint32(32 - CELL_BITS)).astype(np.int64), row


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Columns lang and text in; counts by language and cell out."""
    total: dict[str, np.ndarray] = {}
    for batch in batches:
        langs = batch.column(0).dictionary_encode()
        names, own = langs.dictionary.to_pylist(), np.asarray(langs.indices)
        for a, b, data, offsets in bs.slices(batch.column(1)):
            cell, row = cells(data, offsets)
            lang = own[a:b][row]
            for k in np.unique(own[a:b]).tolist():
                got = np.bincount(cell[lang == k], minlength=CELLS)
                total[names[k]] = total[names[k]] + got if names[k] in total else got
    for name, n in sorted(total.items()):
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array([name] * len(at), type=pa.string()), pa.array(at), pa.array(n[at])], ["lang", "cell", "n"])


def fit(docs: DataFrame) -> tuple[list[str], np.ndarray]:
    """The languages in order, and each one's distribution over the cells. The table has a row for each language and cell, however many texts."""
    ship(docs.sparkSession)
    own = docs.where("lang is not null and text is not null").select("lang", "text")
    rows = own.mapInArrow(tidy(_count), "lang string, cell long, n long").groupBy("lang", "cell").agg(F.sum("n").alias("n")).toPandas()
    names = sorted(set(rows["lang"]))
    table = np.full((len(names), CELLS), SMOOTH)
    place = {n: k for k, n in enumerate(names)}
    np.add.at(table, ([place[n] for n in rows["lang"]], rows["cell"].to_numpy(dtype=np.int64)), rows["n"].to_numpy(dtype=float))
    return names, (table / table.sum(axis=1, keepdims=True)).astype(np.float32)


def _sums(x: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Sums of the runs of the last axis that begin at ``starts``."""
    return np.add.reduceat(x, starts, axis=-1) if len(starts) else np.zeros((*x.shape[:-1], 0))


def _em(n: np.ndarray, prob: np.ndarray, starts: np.ndarray, some: np.ndarray, allowed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Proportions (zero where not allowed) and log-likelihood of each text.

    ``n`` and ``prob`` (languages by cells) hold the cells that occur, text after text; the runs of the texts ``some`` begin at ``starts``.
    """
    share = allowed / allowed.sum(axis=1, keepdims=True)
    like = np.zeros(len(share))
    own, length = share[some].T, np.diff(np.append(starts, len(n)))
    total = _sums(n, starts)
    for _ in range(STEPS):
        new = own * _sums(prob * (n / (np.repeat(own, length, axis=1) * prob).sum(axis=0)), starts) / total
        own = new / np.maximum(new.sum(axis=0), 1e-30)
    # A text without a trigram keeps the equal proportions that it begins with.
    share[some] = own.T
    like[some] = _sums(n * np.log((np.repeat(own, length, axis=1) * prob).sum(axis=0)), starts)
    return share, like


def mixture(count: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(proportions over all languages, proportions over the selected ones) of each row of counts."""
    n_lang = len(table)
    # Double precision and sums within a text, so that a text's rounded score does not depend on the texts beside it.
    row, cell = np.nonzero(count)
    some, starts = np.unique(row, return_index=True)
    n, prob = count[row, cell].astype(np.float64), table.astype(np.float64)[:, cell]
    free, free_like = _em(n, prob, starts, some, np.ones((len(count), n_lang)))
    single = np.zeros((len(count), n_lang))
    single[some] = _sums(n * np.log(prob), starts).T
    first = single.argmax(axis=1)
    order = np.argsort(-free, axis=1, kind="stable")
    rows = np.arange(len(count))
    chosen = np.zeros((len(count), n_lang))
    chosen[rows, first] = 1
    best = single[rows, first].astype(np.float64)
    price = 0.5 * np.log(np.maximum(count.sum(axis=1, dtype=np.float64), 2))
    for k in range(2, n_lang + 1):
        share, like = free, free_like
        if k < n_lang:
            allowed = np.zeros((len(count), n_lang))
            allowed[rows[:, None], order[:, :k]] = 1
            share, like = _em(n, prob, starts, some, allowed)
        like = like - (k - 1) * price
        gain = like > best
        chosen[gain] = share[gain]
        best[gain] = like[gain]
    return free, chosen


def _predict(names: list[str], table: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in bs.slices(batch.column(1), 1 << 20):
                rows = b - a
                cell, row = cells(data, offsets)
                bound = np.searchsorted(row, np.arange(rows + 1))
                letter = (data < 128) & (_LETTER[data] != 32)
                ascii_letter = np.diff(np.concatenate([[0], np.cumsum(letter)])[offsets]) > 0
                lang, score, found = [UNKNOWN] * rows, np.zeros(rows), [[] for _ in range(rows)]
                for k in range(0, rows if names else 0, TEXTS_AT_ONCE):
                    end = min(rows, k + TEXTS_AT_ONCE)
                    own = slice(bound[k], bound[end])
                    count = np.bincount((row[own] - k) * CELLS + cell[own], minlength=(end - k) * CELLS).reshape(end - k, CELLS).astype(np.float32)
                    free, chosen = mixture(count, table)
                    # One trigram more, shared equally, so that a score near one takes evidence.
                    total = count.sum(axis=1, keepdims=True)
                    sure = (free * total + 1 / len(names)) / (total + 1)
                    for i in range(end - k):
                        n = k + i
                        if not ascii_letter[n] and not any(c.isalpha() for c in data[offsets[n] : offsets[n + 1]].tobytes().decode()):
                            continue
                        top = int(chosen[i].argmax())
                        lang[n], score[n] = names[top], min(1.0, round(float(sure[i, top]), 6))
                        found[n] = [{"lang": names[j], "share": round(float(chosen[i, j]), 6)} for j in np.flatnonzero(chosen[i] > 0)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, rows), pa.array(lang), pa.array(score), pa.array(found, type=MIX)], ["doc_id", "lang_pred", "score", "mixture"])

    return run


MIX = pa.list_(pa.struct([("lang", pa.string()), ("share", pa.float64())]))


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray]) -> DataFrame:
    """doc_id, lang_pred, score (the predicted language's share of the free mixture) and the selected mixture."""
    ship(docs.sparkSession)
    return with_columns(docs, ["doc_id", "text"]).mapInArrow(tidy(_predict(*model)), "doc_id long, lang_pred string, score double, mixture array<struct<lang:string,share:double>>")


def identify(docs: DataFrame) -> DataFrame:
    """Learns from the rows that are not held out, and predicts all rows."""
    return predict(docs, fit(docs.where(~held_out())))
