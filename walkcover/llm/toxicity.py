"""Toxicity by maximum-scoring segments over token log-odds.

Training, on labelled documents only: each token's log-odds between toxic and clean documents under an informative Dirichlet
prior (the two groups' pooled counts, a document counting once for a token), kept where the signed root of its likelihood ratio is significant. A
token counts as a whole word and as its first four and six bytes, so that unseen forms of a known stem still score; the longest known one decides. All
other tokens carry one small negative score, so that a random text drifts down.

Scoring: one linear scan finds every maximal segment of positive score. Positive tokens are sparse, so the scan visits only them and takes the
sums between them from prefix sums. Under the clean documents' score distribution the greatest segment follows an extreme-value
law, whose rate solves the usual moment equation and whose scale comes from clean documents. A document's evidence, in nats, is how unlikely its greatest
segment is by that law, and what each other significant segment exceeds chance by. A logistic curve turns it into 0 to 1. Scale and curve are fitted on
training documents that the tokens in question were not learned from: each of FOLDS parts is measured by a model of the other parts.

Defined results: a null or tokenless text has no segment, evidence 0 and so the curve's least score. Rows are scored one by one, repeated or not;
equal texts get equal scores. A label without a document, or with a null value, is ignored; without labels of both kinds all scores are 0, and where no
token is significant all scores are the toxic share. An empty table gives an empty result. Columns other than doc_id and text never enter a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bytescan as bs
from .runtime import cut, hash_sample, ship, with_columns
from .worker import tidy

#: Labelled documents that are learned from at most; so the tokens kept are some of the tokens of these.
SAMPLE_BOUND = 40_000
#: Parts of the training documents, each measured by what the others teach.
FOLDS = 4
#: Pseudo-counts that the prior spreads over all tokens, as a share of the toxic documents' count.
PRIOR_SHARE = 0.25
LEAST_Z = 3.0
#: Taken off each token's log-odds; with it, two toxic words further apart than about 30 tokens are two passages.
DRIFT = 0.2
THRESHOLD = 0.3
STEMS = (4, 6)
_U = np.uint64
_TABLE_BITS = 20


def features(runs: bs.Runs) -> list[np.ndarray]:
    """Hashes of each token as a whole, then of its stems; 0 stands for a stem of a token that is not longer than it."""
    out = [bs.mix64(runs.words(bs.LOWER)) | _U(1)]
    for n in STEMS[::-1]:
        long = runs.end - runs.start > n
        h = bs.mix64(runs.hashes(runs.start, np.minimum(runs.start + n, runs.end), bs.LOWER) + _U(n)) | _U(1)
        out.append(np.where(long, h, _U(0)))
    return out


COUNTED = [f"{kind}{k}" for k in range(FOLDS) for kind in ("clean", "toxic")]


def _count_tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Columns toxic, fold and text in; out, for each feature, its documents by fold and kind. Token 0 stands for all tokens."""
    held: list[tuple[np.ndarray, np.ndarray]] = []
    total = np.zeros(2 * FOLDS, dtype=np.int64)

    def merged() -> tuple[np.ndarray, np.ndarray]:
        u, inv = np.unique(np.concatenate([h[0] for h in held]), return_inverse=True)
        n = np.zeros((len(u), 2 * FOLDS), dtype=np.int64)
        np.add.at(n, inv, np.concatenate([h[1] for h in held]))
        held[:] = [(u, n)]
        return u, n

    for batch in batches:
        cell = 2 * np.asarray(batch.column(1)) + (np.asarray(batch.column(0)) == 1)
        for a, b, data, offsets in bs.slices(batch.column(2)):
            runs = bs.Runs(data, offsets, bs.LOOSE)
            for k, h in enumerate(features(runs)):
                # Once for each document, as a text that repeats a word says no more about that word.
                once = np.flatnonzero(h != 0)
                once = once[np.lexsort((h[once], runs.row[once]))]
                new = np.ones(len(once), dtype=bool)
                new[1:] = (h[once][1:] != h[once][:-1]) | (runs.row[once][1:] != runs.row[once][:-1])
                once = once[new]
                own = cell[a:b][runs.row[once]]
                if k == 0:
                    total += np.bincount(own, minlength=2 * FOLDS)
                u, inv = np.unique(h[once], return_inverse=True)
                held.append((u, np.bincount(inv * 2 * FOLDS + own, minlength=len(u) * 2 * FOLDS).reshape(-1, 2 * FOLDS)))
            if len(held) > 60:
                merged()
    if held:
        u, n = merged()
        n = np.concatenate([n, total[None]])
        yield pa.RecordBatch.from_arrays([pa.array(np.append(u.view(np.int64), 0)), *(pa.array(np.ascontiguousarray(c)) for c in n.T)], ["token", *COUNTED])


@dataclass
class Model:
    """Sorted feature hashes and their scores, the score of any other token, and the calibration."""

    token: np.ndarray = field(default_factory=lambda: np.zeros(0, dtype=_U))
    value: np.ndarray = field(default_factory=lambda: np.zeros(0))
    other: float = -DRIFT
    rate: float = 1.0
    scale: float = 1.0
    curve: tuple[float, float] = (-50.0, 0.0)

    def sieve(self) -> np.ndarray:
        out = np.zeros(1 << _TABLE_BITS, dtype=bool)
        out[(self.token >> _U(64 - _TABLE_BITS)).astype(np.int64)] = True
        return out

    def scores(self, runs: bs.Runs, sieve: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The places of tokens that the model knows, and their scores."""
        n = len(runs.start)
        if not len(self.token):
            return np.zeros(0, dtype=np.int64), np.zeros(0)
        known, value = np.zeros(n, dtype=bool), np.zeros(n)
        for h in features(runs):
            at = np.flatnonzero(sieve[(h >> _U(64 - _TABLE_BITS)).astype(np.int64)] & ~known)
            if len(at):
                k = np.searchsorted(self.token, h[at])
                k[k == len(self.token)] = 0
                hit = self.token[k] == h[at]
                known[at[hit]], value[at[hit]] = True, self.value[k[hit]]
        at = np.flatnonzero(known)
        return at, value[at]


def segments(place: np.ndarray, value: np.ndarray, other: float) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first token, last token, score) of one text, in order.

    ``place`` and ``value`` are the known tokens; every token between them scores ``other`` (< 0), so no segment begins or ends there.
    A stack holds candidate segments with the sums before and after them; a new positive token is joined to the last candidate that
    begins lower and ends lower than it does, as often as there is one.
    """
    # With each candidate, the place of the nearest one before it that begins lower; searches follow these links, so all of them are linear.
    stack: list[tuple[int, int, float, float, int]] = []
    total, last = 0.0, -1
    for p, v in zip(place.tolist(), value.tolist(), strict=True):
        left = total + other * (p - last - 1)
        total, last = left + v, p
        if v <= 0:
            continue
        first, low, k = p, left, len(stack) - 1
        while True:
            while k >= 0 and stack[k][2] >= low:
                k = stack[k][4]
            if k < 0 or stack[k][3] >= total:
                break
            first, _, low, _, link = stack[k]
            del stack[k:]
            k = link
        stack.append((first, p, low, total, k))
    return [(a, b, high - low) for a, b, low, high, _ in stack]


def _scan(model: Model, data: np.ndarray, offsets: np.ndarray, sieve: np.ndarray) -> Iterator[tuple[int, list[tuple[int, int, float]], bs.Runs]]:
    runs = bs.Runs(data, offsets, bs.LOOSE)
    at, value = model.scores(runs, sieve)
    bound = np.searchsorted(at, runs.first)
    for i in range(runs.rows):
        a, b = bound[i], bound[i + 1]
        yield i, segments(at[a:b] - runs.first[i], value[a:b], model.other) if b > a else [], runs


def evidence(found: list[tuple[int, int, float]], tokens: int, rate: float, scale: float) -> float:
    """Nats: minus the log of the chance that a clean text of that length has so great a segment, and every other significant segment's excess over chance."""
    if not found or not tokens:
        return 0.0
    over = sorted((rate * s - np.log(max(scale * tokens, 1.0)) for *_, s in found), reverse=True)
    expected = scale * tokens * np.exp(-rate * max(s for *_, s in found))
    # Where little is expected, the chance is that expectation; its log is taken directly, as it may be too small for a number.
    best = -np.log(-np.expm1(-expected)) if expected > 1e-12 else rate * max(s for *_, s in found) - np.log(scale * tokens)
    return float(best + sum(x for x in over[1:] if x > 0))


def probability(nats: np.ndarray, curve: tuple[float, float]) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(curve[0] + curve[1] * np.log1p(nats), -700, 700)))


def _by_fold(models: list[Model], batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, int, list[tuple[int, int, float]]]]:
    """(fold, toxic, tokens, segments) of each training text, by the model that did not learn from its fold."""
    sieves = [m.sieve() for m in models]
    for batch in batches:
        toxic, fold = np.asarray(batch.column(0)), np.asarray(batch.column(1))
        for k, model in enumerate(models):
            at = np.flatnonzero(fold == k)
            for a, _, data, offsets in bs.slices(batch.column(2).take(pa.array(at))):
                for i, found, runs in _scan(model, data, offsets, sieves[k]):
                    yield k, int(toxic[at[a + i]]), int(runs.count[i]), found


def _chance(models: list[Model]):
    """For each fold, its clean texts with tokens and the sum of what their greatest segments make of the extreme-value law, in micros."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros((FOLDS, 2), dtype=np.int64)
        for k, toxic, tokens, found in _by_fold(models, batches):
            if toxic == 0 and tokens:
                out[k] += (1, round(1e6 * tokens * np.exp(-models[k].rate * max((s for *_, s in found), default=0.0))))
        yield pa.RecordBatch.from_arrays([pa.array(range(FOLDS), type=pa.int32()), pa.array(out[:, 0].copy()), pa.array(out[:, 1].copy())], ["fold", "texts", "micros"])

    return run


def _measure(models: list[Model]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [(toxic, evidence(found, tokens, models[k].rate, models[k].scale)) for k, toxic, tokens, found in _by_fold(models, batches)]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], type=pa.int64()), pa.array([r[1] for r in rows], type=pa.float64())], ["toxic", "nats"])

    return run


def _rate(share: np.ndarray, score: np.ndarray) -> float:
    """The positive root of sum(share * exp(rate * score)) = 1; without a positive score there is none, and 1 is taken."""
    if not (score > 0).any() or (share * score).sum() >= 0:
        return 1.0
    lo, hi = 0.0, 1.0
    while (share * np.exp(hi * score)).sum() < 1 and hi < 64:
        hi *= 2
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if (share * np.exp(mid * score)).sum() < 1 else (lo, mid)
    return (lo + hi) / 2


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        h = (x * (p * (1 - p) + 1e-9)[:, None]).T @ x + ridge * np.eye(len(w))
        step = np.linalg.solve(h, x.T @ (y - p) - ridge * w)
        w += step
        if abs(step).max() < 1e-8:
            break
    return w


def _log_odds(t: Column, c: Column, nt: float, nc: float) -> Column:
    """The log-odds of a token with t toxic and c clean documents of nt and nc, under the prior."""
    weight = PRIOR_SHARE * min(nt, nc)
    prior = (t + c) * (weight / max(nt + nc, 1.0))
    odds = lambda n, total: F.log((n + prior) / (F.lit(total + weight) - n - prior))
    return F.when(t + c > 0, odds(t, nt) - odds(c, nc)).otherwise(F.lit(0.0))


def _root(t: Column, c: Column, nt: float, nc: float) -> Column:
    """The signed root of the likelihood ratio between the token's own toxic share and that of all tokens."""
    share = nt / (nt + nc)
    part = lambda n, q: F.when(n > 0, n * F.log(n / ((t + c) * q))).otherwise(F.lit(0.0))
    return F.signum(t - (t + c) * share) * F.sqrt(F.greatest(2 * (part(t, share) + part(c, 1 - share)), F.lit(0.0)))


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    """Learns from the labelled documents given; the caller leaves out held-out ones. Labels are a sample of SAMPLE_BOUND at most."""
    ship(docs.sparkSession)
    label = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").cast("long").alias("toxic"))
    label = F.broadcast(hash_sample(label, "doc_id", SAMPLE_BOUND))
    own = with_columns(docs, ["doc_id", "text"]).where("text is not null").join(label, "doc_id").select("toxic", "text")
    # Copies of one text are one document; the sample's bound holds for this shuffle too.
    own = cut(docs.sparkSession, own.groupBy("text").agg(F.max("toxic").alias("toxic")).select("toxic", "text"))
    own = own.withColumn("fold", F.pmod(F.xxhash64(F.lit(29), "text"), F.lit(FOLDS))).select("toxic", "fold", "text")
    counts = own.mapInArrow(tidy(_count_tokens), "token long, " + ", ".join(f"{c} long" for c in COUNTED)).groupBy("token").agg(*[F.sum(c).alias(c) for c in COUNTED])
    counts = cut(docs.sparkSession, counts)
    whole = counts.where("token = 0").first()
    if whole is None:
        return Model()
    clean, toxic = (np.array([whole[f"{kind}{k}"] for k in range(FOLDS)], dtype=float) for kind in ("clean", "toxic"))
    if not clean.sum() or not toxic.sum():
        return Model()
    # One view of the counts for each fold, without it, and one of all.
    views = [[k for k in range(FOLDS) if k != left] for left in range(FOLDS + 1)]
    columns = []
    for v, folds in enumerate(views):
        nt, nc = float(toxic[folds].sum()), float(clean[folds].sum())
        t, c = (sum((F.col(f"{kind}{k}") for k in folds), F.lit(0)).cast("double") for kind in ("toxic", "clean"))
        columns += [(delta if nt and nc else F.lit(0.0)).alias(f"delta{v}") for delta in [_log_odds(t, c, nt, nc)]]
        columns += [(_root(t, c, nt, nc) if nt and nc else F.lit(0.0)).alias(f"z{v}"), c.alias(f"clean{v}_all")]
    scored = counts.where("token <> 0").select("token", *columns)
    chosen = [(F.col(f"z{v}") >= LEAST_Z) & (F.col(f"delta{v}") > DRIFT) for v in range(len(views))]
    table = scored.where(reduce(lambda a, b: a | b, chosen)).toPandas().sort_values("token")
    models = []
    for v, folds in enumerate(views):
        best = table[(table[f"z{v}"] >= LEAST_Z) & (table[f"delta{v}"] > DRIFT)]
        token, value, n = best["token"].to_numpy(dtype=np.int64).view(_U), best[f"delta{v}"].to_numpy() - DRIFT, best[f"clean{v}_all"].to_numpy()
        order = np.argsort(token)
        models.append(Model(token[order], value[order]))
        share = np.append(n[order] + 0.5, max(clean[folds].sum() - n.sum(), 1.0))
        models[-1].rate = _rate(share / share.sum(), np.append(value[order], models[-1].other))
    # The expected number of segments above s in n tokens is scale * n * exp(-rate * s); this scale makes the clean documents' mean exactly one.
    seen = own.mapInArrow(tidy(_chance(models[:-1])), "fold int, texts long, micros long").groupBy("fold").agg(F.sum("texts").alias("texts"), F.sum("micros").alias("micros")).collect()
    for r in seen:
        models[r["fold"]].scale = max(r["texts"], 1) / max(r["micros"] / 1e6, 1.0)
    models[-1].scale = max(sum(r["texts"] for r in seen), 1) / max(sum(r["micros"] for r in seen) / 1e6, 1.0)
    # Sorted, so that the sums below do not depend on the order in which tasks end.
    nats = own.mapInArrow(tidy(_measure(models[:-1])), "toxic long, nats double").toPandas().sort_values(["toxic", "nats"])
    curve = _logistic(np.stack([np.ones(len(nats)), np.log1p(nats["nats"].to_numpy())], axis=1), (nats["toxic"] == 1).to_numpy(dtype=float))
    models[-1].curve = float(curve[0]), max(float(curve[1]), 0.0)
    return models[-1]


def _score(model: Model, keep: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sieve = model.sieve()
        for batch in batches:
            names = batch.schema.names
            for a, b, data, offsets in bs.slices(batch.column(names.index("text"))):
                nats, passages = [], []
                for i, found, runs in _scan(model, data, offsets, sieve):
                    n = int(runs.count[i])
                    floor = np.log(max(model.scale * n, 1.0))
                    nats.append(evidence(found, n, model.rate, model.scale))
                    at, base = int(runs.first[i]), int(offsets[i])
                    passages.append([{"start": int(runs.start[at + x]) - base, "end": int(runs.end[at + y]) - base, "nats": s * model.rate - floor} for x, y, s in found if s * model.rate > floor])
                score = probability(np.array(nats), model.curve)
                own = [batch.column(names.index(n)).slice(a, b - a) for n in keep]
                yield pa.RecordBatch.from_arrays([*own, pa.array(score), pa.array(passages, type=PASSAGES)], [*keep, "toxic_score", "passages"])

    return run


PASSAGES = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("nats", pa.float64())]))


def score(docs: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """Adds toxic_score and the significant passages (byte offsets and nats above chance) to the columns in ``keep``."""
    ship(docs.sparkSession)
    keep = keep or ["doc_id"]
    own = docs.select(*dict.fromkeys([*keep, "text"]))
    schema = ", ".join(f"`{n}` {own.schema[n].dataType.simpleString()}" for n in keep)
    return own.mapInArrow(tidy(_score(model, keep)), f"{schema}, toxic_score double, passages array<struct<start:long,end:long,nats:double>>")


def held_out(key: str = "doc_id"):
    """The rows that training never sees: CRC-32 of doc_id as text leaves 2 when divided by 4."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def keep_clean(spark: SparkSession, docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that score below the threshold, with all their columns; learned from all labels given but the held-out ones."""
    model = fit(docs, labels.where(~held_out()))
    inner = _score(model, [])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pa.RecordBatch.from_arrays([batch.column(batch.schema.names.index("text"))], ["text"])
            scores = np.concatenate([np.zeros(0), *(np.asarray(x.column(0)) for x in inner(iter([text])))])
            yield batch.filter(pa.array(scores < THRESHOLD))

    return docs.mapInArrow(tidy(run), docs.schema)
