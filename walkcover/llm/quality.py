"""Quality rules: counted base rules, then a hashed n-gram likelihood ratio between trusted documents and the raw corpus.

Every document's byte n-grams are hashed into a fixed number of cells. Two multinomials over the cells, one from trusted
documents and one from the whole corpus, give each document the mean log ratio of its n-grams; a document whose mean lies
below one fixed threshold is rejected. The threshold is read off all labelled documents and then holds for every document.

Defined results: a null or empty text has no words, fails the base rule and scores 0. A null doc_id is kept as it is and is never
trusted. Repeated rows are judged row by row. An empty table gives an empty result. Without labels the ratio is flat, and
only the base rule decides. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bytescan as bs
from .runtime import ship, with_columns
from .worker import tidy

#: Bits of the filter that spares documents without a label the join with the labels; the join itself decides.
FILTER_BITS = 1 << 24
#: Labelled scores reach the driver as counts in steps of this size, so that their number does not follow the labels'.
SCORE_STEP = 1e-6
CELL_BITS = 16
GRAM = 3
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
REPEAT_WINDOW = 8
#: How many junk documents one rejected clean document outweighs when the threshold is chosen.
CLEAN_WEIGHT = 20.0
_SYMBOL = np.zeros(256, dtype=np.int64)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = 1

COUNTS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"


def _per_row(values: np.ndarray, at: np.ndarray, rows: int) -> np.ndarray:
    return np.bincount(at, weights=values, minlength=rows).astype(np.int64) if len(at) else np.zeros(rows, dtype=np.int64)


def base_counts(data: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """The counts of the base rules for each text of a slice."""
    runs = bs.Runs(data, offsets)
    rows = runs.rows

    def summed(flag: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(flag)])
        return total[offsets[1:]] - total[offsets[:-1]]

    inside = ~bs.SPACE[data]
    out = {
        "n_words": runs.count.astype(np.int64),
        "word_chars": summed(inside & ((data & 0xC0) != 0x80)),
        "n_symbols": summed(_SYMBOL[data]),
    }
    breaks = np.flatnonzero(data == 10)
    lo = np.sort(np.concatenate([offsets[:-1], breaks + 1]))
    hi = np.sort(np.concatenate([breaks, offsets[1:]]))
    full = np.searchsorted(runs.start, hi) > np.searchsorted(runs.start, lo)
    lo, hi = lo[full], hi[full]
    row = np.searchsorted(offsets, lo, side="right") - 1
    key = bs.mix64(runs.hashes(lo, hi) + row.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    order = np.argsort(key, kind="stable")
    again = np.zeros(len(key), dtype=bool)
    again[1:] = key[order][1:] == key[order][:-1]
    out["n_dup_lines"] = np.bincount(row[order][again], minlength=rows).astype(np.int64)

    key, at = bs.windows(runs.words(), runs.first, runs.count, REPEAT_WINDOW)
    key = bs.mix64(key + runs.row[at].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    twice = np.zeros(len(key) + 1, dtype=bool)
    twice[1:-1] |= same
    twice[:-2] |= same
    hit = at[order[twice[:-1]]]
    cover = np.zeros(len(runs.start) + 1, dtype=np.int64)
    np.add.at(cover, hit, 1)
    np.add.at(cover, hit + REPEAT_WINDOW, -1)
    inside = np.cumsum(cover)[:-1] > 0
    out["n_repeat_words"] = np.bincount(runs.row[inside], minlength=rows).astype(np.int64)
    return out


def base_failed(counts: dict[str, np.ndarray]) -> np.ndarray:
    return (counts["n_words"] < MIN_WORDS) | (100 * counts["n_repeat_words"] > MAX_REPEAT_PERCENT * counts["n_words"])


def grams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The cell of each n-gram of bytes, and for each text where its n-grams begin; no n-gram crosses two texts."""
    n = len(data)
    width = np.maximum(np.diff(offsets) - GRAM + 1, 0)
    if n < GRAM:
        return np.zeros(0, dtype=np.int64), np.zeros(len(offsets), dtype=np.int64)
    code = data[: n - GRAM + 1].astype(np.uint32)
    for k in range(1, GRAM):
        code = (code << np.uint32(8)) | data[k : n - GRAM + 1 + k]
    code *= np.uint32(0x9E3779B1)
    code >>= np.uint32(32 - CELL_BITS)
    ok = np.ones(len(code), dtype=bool)
    for k in range(1, GRAM):
        back = offsets[1:] - k
        ok[back[(back >= offsets[:-1]) & (back < len(code))]] = False
    return code[ok].astype(np.int64), np.concatenate([[0], np.cumsum(width)])


def _count_cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    cells = 1 << CELL_BITS
    seen = np.zeros(cells, dtype=np.int64)
    for batch in batches:
        for _, _, data, offsets in bs.slices(batch.column(0)):
            seen += np.bincount(grams(data, offsets)[0], minlength=cells)
    at = np.flatnonzero(seen)
    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(seen[at])], ["cell", "n"])


@dataclass
class Ratio:
    """The fitted rule: a log ratio for each cell, and the least mean that is kept."""

    table: np.ndarray
    threshold: float = -np.inf

    def __post_init__(self):
        self.micro = np.round(self.table * 1e6).astype(np.int64)

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        code, first = grams(data, offsets)
        # Millionths are summed as integers, so that equal texts have equal scores wherever they stand.
        total = np.concatenate([[0], np.cumsum(self.micro[code])])
        n = np.diff(first)
        return np.where(n > 0, (total[first[1:]] - total[first[:-1]]) / (np.maximum(n, 1) * 1e6), 0.0)


def _judge(model: Ratio, keep: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column(batch.schema.names.index("text"))
            for a, b, data, offsets in bs.slices(text):
                counts = base_counts(data, offsets)
                failed, score = base_failed(counts), model.score(data, offsets)
                kept = ~failed & (score >= model.threshold)
                own = [batch.column(batch.schema.names.index(n)).slice(a, b - a) for n in keep]
                yield pa.RecordBatch.from_arrays(
                    [*own, *(pa.array(v) for v in counts.values()), pa.array(failed), pa.array(score), pa.array(kept)],
                    [*keep, *counts, "base_failed", "ratio_score", "kept"],
                )

    return run


def _threshold(low: np.ndarray, high: np.ndarray, junk: np.ndarray, clean: np.ndarray) -> float:
    """The midpoint between two neighbouring groups of scores with the least weighted error; junk lies below.

    A group is given by its least and greatest score and its junk and clean documents.
    """
    if not junk.sum() or not clean.sum():
        return -np.inf
    order = np.argsort(low, kind="stable")
    low, high = low[order], high[order]
    lost = np.concatenate([[0], np.cumsum(clean[order])]) * CLEAN_WEIGHT
    passed = junk.sum() - np.concatenate([[0], np.cumsum(junk[order])])
    k = int(np.argmin(lost + passed))
    if k == 0:
        return -np.inf
    return float(high[k - 1] + np.finfo(float).eps) if k == len(low) else float((high[k - 1] + low[k]) / 2)


def _near(docs: DataFrame, label: DataFrame) -> DataFrame:
    """The documents whose doc_id may have a label: all that have one, and few others; a broadcast of FILTER_BITS at most."""
    cell = F.pmod(F.xxhash64("doc_id"), F.lit(FILTER_BITS))
    word, bit = (cell / 64).cast("long"), F.expr(f"shiftleft(1L, cast(pmod(xxhash64(doc_id), {FILTER_BITS}) % 64 as int))")
    marks = label.select(word.alias("word"), bit.alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits"))
    return docs.withColumn("word", word).join(F.broadcast(marks), "word").where(F.col("bits").bitwiseAND(bit) != 0).select(*docs.columns)


def _counted(texts: DataFrame) -> np.ndarray:
    rows = texts.select("text").mapInArrow(tidy(_count_cells), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(1 << CELL_BITS)
    out[rows["cell"].to_numpy(dtype=np.int64)] = rows["n"]
    return out


def fit(docs: DataFrame, labels: DataFrame) -> Ratio:
    """Counts all documents' n-grams and those of all trusted ones, and sets the threshold by all labelled ones.

    Only trusted documents' texts are shuffled, to meet their labels; labelled scores meet them as numbers.
    """
    ship(docs.sparkSession)
    label = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.max("quality").cast("long").alias("good"))
    own = with_columns(docs, ["doc_id", "text"])
    best = label.where("good = 1").select("doc_id")
    raw, trusted = _counted(own), _counted(_near(own, best).join(best, "doc_id"))
    prior = (raw + 0.5) / (raw.sum() + 0.5 * len(raw))
    # The trusted multinomial is drawn towards the raw one by as many n-grams as a hundredth of its own.
    weight = max(1.0, trusted.sum() / 100)
    model = Ratio(np.log((trusted + weight * prior) / (trusted.sum() + weight)) - np.log(prior))
    scored = judge(_near(own, label), model).where("not base_failed").select("doc_id", "ratio_score").join(label, "doc_id")
    step = scored.groupBy(F.floor(F.col("ratio_score") / SCORE_STEP).alias("step"))
    got = step.agg(F.min("ratio_score").alias("low"), F.max("ratio_score").alias("high"), F.sum((F.col("good") == 0).cast("long")).alias("junk"), F.sum((F.col("good") == 1).cast("long")).alias("clean")).toPandas()
    model.threshold = _threshold(*(got[c].to_numpy() for c in ("low", "high", "junk", "clean")))
    return model


def judge(docs: DataFrame, model: Ratio, keep: list[str] | None = None) -> DataFrame:
    """Adds the base counts, base_failed, ratio_score and kept to the columns named in ``keep`` (doc_id by default)."""
    ship(docs.sparkSession)
    keep = keep or ["doc_id"]
    need = list(dict.fromkeys([*keep, "text"]))
    own = docs.select(*need)
    schema = ", ".join(f"`{n}` {own.schema[n].dataType.simpleString()}" for n in keep)
    return own.mapInArrow(tidy(_judge(model, keep)), f"{schema}, {COUNTS}, base_failed boolean, ratio_score double, kept boolean")


def quality(spark: SparkSession, docs: DataFrame, labels: DataFrame) -> DataFrame:
    return judge(docs, fit(docs, labels))


def keep_good(spark: SparkSession, docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the rules keep, with all their columns, whatever their names."""
    model = fit(docs, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in bs.slices(batch.column(batch.schema.names.index("text"))):
                kept = ~base_failed(base_counts(data, offsets)) & (model.score(data, offsets) >= model.threshold)
                yield batch.slice(a, b - a).filter(pa.array(kept))

    return docs.mapInArrow(tidy(run), docs.schema)
