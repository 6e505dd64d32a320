"""Near-duplicate documents by min-max hashing, confirmed on full shingle sets.

A document's set holds its distinct five-word shingles. Under each hash permutation both the least and the greatest value are
kept, so PERMUTATIONS hash evaluations give twice as many signature values. Bands of BAND_ROWS values propose candidates; two
documents at the least similarity share a band with probability 1 - (1 - 0.85**6)**32, all but three in ten million.

No step lists the pairs of a group. Equal sets collapse to one representative. Inside a bucket, a search over packed two-bit
sketches links documents whose estimated similarity is SKETCH_FLOOR or more, and returns at most one edge for each member; a
document pair at 0.85 lies below that floor about once in a million. The components of these edges are then confirmed: each
component's whole sets meet in cells of bounded size, and a search by exact intersections returns at most one edge for each
member. A bucket or component beyond a cell's size is dealt into chunks, each with a copy of the least member; only members that this does not link with the
others meet all chunks, so a group of m near copies costs rows in proportion to m, and nothing is capped.

Defined results: words are runs of anything but the space and bytes 9 to 13, with A-Z in lower case; fewer than five words are one
shingle; a null or wordless text has an empty set and is linked with nothing. A null doc_id is linked with nothing, and its component_id is
null. Rows that repeat a doc_id are judged row by row; sets whose least doc_id is the same are one component. An empty table gives an
empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bytescan as bs
from .components import EDGE, components
from .runtime import cut, ship, with_columns
from .worker import tidy

WORDS = 5
PERMUTATIONS = 96
BAND_ROWS = 6
BANDS = 2 * PERMUTATIONS // BAND_ROWS
#: Links need 100 * intersection >= PERCENT * union.
PERCENT = 85
SKETCH_FLOOR = 0.68
#: Members of a chunk, and bytes of the sets of a chunk.
CHUNK_ROWS = 512
CHUNK_BYTES = 24 << 20
#: Chunks of a group in which every pair of chunks meets; so a member has as many copies at most.
MEET = 8
#: Times that members outside a large group's largest part are searched with its best linked member before they meet all others.
HUB_ROUNDS = 2
_U = np.uint64
_rng = np.random.default_rng(20_011)
_XOR = _rng.integers(0, 1 << 63, PERMUTATIONS, dtype=np.uint64) * _U(2) + _rng.integers(0, 2, PERMUTATIONS, dtype=np.uint64)
_MUL = _rng.integers(0, 1 << 63, PERMUTATIONS, dtype=np.uint64) * _U(2) + _U(1)
_BLOCK = 1 << 15


def shingle_sets(data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    runs = bs.Runs(data, offsets)
    words = runs.words(bs.LOWER)
    value, at = bs.windows(words, runs.first, runs.count, WORDS)
    row = runs.row[at]
    bound = np.searchsorted(row, np.arange(runs.rows + 1))
    out = []
    for i in range(runs.rows):
        n = runs.count[i]
        if n >= WORDS:
            out.append(np.unique(value[bound[i] : bound[i + 1]]))
        elif n:
            h = np.array([n], dtype=_U)
            for w in words[runs.first[i] : runs.first[i + 1]]:
                h = bs.mix64(h * _U(0x9FB21C651E98DF25) + w)
            out.append(h)
        else:
            out.append(np.zeros(0, dtype=_U))
    return out


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """Least and greatest value of each non-empty set under each permutation, as rows of 2 * PERMUTATIONS values."""
    out = np.empty((len(sets), 2 * PERMUTATIONS), dtype=_U)
    i = 0
    while i < len(sets):
        j, total = i, 0
        while j < len(sets) and (j == i or total + len(sets[j]) <= _BLOCK):
            total += len(sets[j])
            j += 1
        flat = np.concatenate(sets[i:j])
        first = np.cumsum([0, *(len(s) for s in sets[i : j - 1])])
        y = np.empty_like(flat)
        for k in range(PERMUTATIONS):
            np.bitwise_xor(flat, _XOR[k], out=y)
            np.multiply(y, _MUL[k], out=y)
            np.minimum.reduceat(y, first, out=out[i:j, 2 * k])
            np.maximum.reduceat(y, first, out=out[i:j, 2 * k + 1])
        i = j
    return out


def bands_and_sketch(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Band keys as int64 rows, and two bit planes of the mixed values as rows of bytes."""
    mixed = bs.mix64(values)
    key = np.zeros((len(values), BANDS), dtype=_U) + np.arange(1, BANDS + 1, dtype=_U) * _U(0xD1342543DE82EF95)
    for r in range(BAND_ROWS):
        key = bs.mix64(key) + mixed[:, r::BAND_ROWS]
    planes = [np.packbits((mixed >> _U(s)) & _U(1) != 0, axis=1) for s in (7, 41)]
    return bs.mix64(key).view(np.int64), np.concatenate(planes, axis=1)


SKETCHED = "doc_id long, n_shingles long, hi long, lo long, bands array<long>, bits binary"


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b, data, offsets in bs.slices(batch.column(1)):
            sets = shingle_sets(data, offsets)
            size = np.array([len(s) for s in sets], dtype=np.int64)
            full = np.flatnonzero(size)
            hi, lo = np.zeros(b - a, dtype=np.int64), np.zeros(b - a, dtype=np.int64)
            bands: list = [[]] * (b - a)
            bits: list = [b""] * (b - a)
            if len(full):
                some = [sets[i] for i in full]
                keys, sketch = bands_and_sketch(signatures(some))
                for n, i in enumerate(full):
                    bands[i], bits[i] = keys[n], sketch[n].tobytes()
                    hi[i] = np.add.reduce(bs.mix64(some[n])).view(np.int64)
                    lo[i] = np.add.reduce(bs.mix64(some[n] ^ _U(0x5851F42D4C957F2D))).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(a, b - a), pa.array(size), pa.array(hi), pa.array(lo), pa.array(bands, type=pa.list_(pa.int64())), pa.array(bits, type=pa.binary())],
                ["doc_id", "n_shingles", "hi", "lo", "bands", "bits"],
            )


def _grouped(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Consecutive rows with equal first ``keys`` columns, whole groups at a time; the input is sorted by them."""
    held: pa.Table | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        cols = [np.asarray(t.column(k)) for k in range(keys)]
        new = np.zeros(t.num_rows, dtype=bool)
        for c in cols:
            new[1:] |= c[1:] != c[:-1]
        if held is not None and any(held.column(k)[-1].as_py() != c[0] for k, c in enumerate(cols)):
            yield held.combine_chunks()
            held = None
        last = np.flatnonzero(new)
        if len(last):
            head = t.slice(0, int(last[-1]))
            yield (pa.concat_tables([held, head]) if held is not None else head).combine_chunks()
            held = t.slice(int(last[-1]))
        else:
            held = pa.concat_tables([held, t]) if held is not None else t
    if held is not None:
        yield held.combine_chunks()


def _bounds(t: pa.Table, keys: int) -> np.ndarray:
    new = np.ones(t.num_rows + 1, dtype=bool)
    new[1:-1] = False
    for k in range(keys):
        c = np.asarray(t.column(k))
        new[1:-1] |= c[1:] != c[:-1]
    return np.flatnonzero(new)


def forest(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> list[tuple[int, int]]:
    """Edges of a spanning forest: near(i, others) tells which of the others are linked with i. Each member is asked once at most."""
    left, out = np.arange(n), []
    while len(left) > 1:
        front, left = [int(left[0])], left[1:]
        while front and len(left):
            i = front.pop()
            hit = near(i, left)
            if hit.any():
                new = left[hit]
                out += [(i, int(j)) for j in new]
                front += new.tolist()
                left = left[~hit]
    return out


def _agree(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """The similarity that two-bit sketches (rows of six words) suggest: of the values that differ, one in four agrees by chance."""
    d = x ^ y
    differ = np.bitwise_count(d[..., :3] | d[..., 3:]).sum(axis=-1, dtype=np.int64)
    return 1 - (differ / (2 * PERMUTATIONS)) / 0.75


def _edges(a: list[np.ndarray], b: list[np.ndarray]) -> pa.RecordBatch:
    x = np.concatenate([*a, np.zeros(0, dtype=np.int64)])
    y = np.concatenate([*b, np.zeros(0, dtype=np.int64)])
    return pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], ["a", "b"])


def _link_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Columns key, x, y, doc_id, bits, sorted by the first three."""
    for t in _grouped(batches, 3):
        ids = np.asarray(t.column(3))
        bits = np.frombuffer(b"".join(t.column(4).to_pylist()), dtype=_U).reshape(len(ids), 6)
        bound = _bounds(t, 3)
        size = np.diff(bound)
        two = bound[:-1][size == 2]
        close = two[_agree(bits[two], bits[two + 1]) >= SKETCH_FLOOR]
        a, b = [ids[close]], [ids[close + 1]]
        for s, n in zip(bound[:-1][size > 2], size[size > 2], strict=True):
            own, sk = ids[s : s + n], bits[s : s + n]
            got = np.array(forest(int(n), lambda i, rest, sk=sk: _agree(sk[rest], sk[i]) >= SKETCH_FLOOR), dtype=np.int64).reshape(-1, 2)
            a.append(own[got[:, 0]])
            b.append(own[got[:, 1]])
        yield _edges(a, b)


def _exact(sets: list[np.ndarray]) -> Callable[[int, np.ndarray], np.ndarray]:
    size = np.array([len(s) for s in sets], dtype=np.int64)

    def linked(inter: np.ndarray, i: int, rest: np.ndarray) -> np.ndarray:
        return 100 * inter >= PERCENT * (size[i] + size[rest] - inter)

    if len(sets) <= 48:

        def near(i: int, rest: np.ndarray) -> np.ndarray:
            inter = np.zeros(len(rest), dtype=np.int64)
            for k, j in enumerate(rest):
                x, y = (sets[i], sets[j]) if size[i] <= size[j] else (sets[j], sets[i])
                if 100 * len(x) >= PERCENT * len(y):
                    at = np.searchsorted(y, x)
                    at[at == len(y)] = 0
                    inter[k] = (y[at] == x).sum()
            return linked(inter, i, rest)

        return near
    _, code = np.unique(np.concatenate(sets), return_inverse=True)
    first = np.concatenate([[0], np.cumsum(size)])
    flag = np.zeros(int(code.max()) + 1, dtype=np.int32)

    def near_by_index(i: int, rest: np.ndarray) -> np.ndarray:
        own = code[first[i] : first[i + 1]]
        flag[own] = 1
        inter = np.add.reduceat(flag[code], first[:-1])[rest]
        flag[own] = 0
        return linked(inter, i, rest)

    return near_by_index


def _confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Columns root, x, y, doc_id, shingles, sorted by the first three."""
    for t in _grouped(batches, 3):
        ids = np.asarray(t.column(3))
        bound = _bounds(t, 3)
        a, b = [], []
        for s, e in zip(bound[:-1], bound[1:], strict=True):
            if e - s > 1:
                sets = [np.frombuffer(x, dtype=_U) for x in t.column(4).slice(s, e - s).to_pylist()]
                got = np.array(forest(len(sets), _exact(sets)), dtype=np.int64).reshape(-1, 2)
                a.append(ids[s:e][got[:, 0]])
                b.append(ids[s:e][got[:, 1]])
        yield _edges(a, b)


def _full_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Columns doc_id and text."""
    for batch in batches:
        for a, b, data, offsets in bs.slices(batch.column(1)):
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array([s.tobytes() for s in shingle_sets(data, offsets)], type=pa.binary())], ["doc_id", "shingles"])


def _linked(spark: SparkSession, members: DataFrame, search: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The components that ``search`` finds inside groups, as (id, root).

    ``members`` has key, chunks and doc_id, ``chunks`` being the number of cells that the group needs. ``search`` takes cells (key, x, y, doc_id) and returns
    spanning edges of each. In groups of MEET chunks or fewer, every pair of chunks meets in one cell. In the others each chunk is searched with the group's least
    member; members outside the group's largest part are then dealt anew and searched with the member that has most edges so far, HUB_ROUNDS times at most. Whoever is still
    outside (x) meets every chunk (y), so no link is lost, and a group around one text never comes to that.
    """
    zero = F.lit(0).cast("long")
    chunk = lambda n: F.sequence(zero, F.col(n) - 1)
    own, large = F.pmod(F.xxhash64("doc_id"), F.col("chunks")), members.where(F.col("chunks") > MEET)
    meet = members.where(F.col("chunks") <= MEET).select("key", "doc_id", own.alias("own"), F.explode(chunk("chunks")).alias("other"))
    cells = meet.select("key", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "doc_id")
    least = large.groupBy("key").agg(F.min("doc_id").alias("doc_id"), F.max("chunks").alias("chunks"))
    few = least.isEmpty()
    if not few:
        copies = least.select("key", F.explode(chunk("chunks")).alias("x"), zero.alias("y"), "doc_id")
        # The least member's own chunk has it already.
        copies = copies.join(least.select("key", own.alias("x")), ["key", "x"], "left_anti")
        cells = cells.union(large.select("key", own.alias("x"), zero.alias("y"), "doc_id")).union(copies)
    edges = search(cells)
    if few:
        return components(spark, edges)
    edges = cut(spark, edges)
    found = components(spark, edges)
    for turn in range(HUB_ROUNDS + 1):
        placed = large.join(found, large["doc_id"] == found["id"], "left").select("key", "chunks", "doc_id", F.coalesce("root", "doc_id").alias("root"))
        parts = placed.groupBy("key", "root").agg(F.count("*").alias("n"))
        main = parts.groupBy("key").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.sum("n").alias("all"), F.max("n").alias("most"))
        # A group in one part has no one left to ask.
        left = placed.join(main.where("all > most"), "key")
        left = cut(spark, left.withColumn("odd_chunks", F.ceil((F.col("all") - F.col("most")) * F.col("chunks") / F.col("all")).cast("long")))
        if left.isEmpty():
            break
        odd = left.where("root <> main")
        if turn < HUB_ROUNDS:
            degree = edges.select(F.explode(F.array("a", "b")).alias("doc_id")).groupBy("doc_id").agg(F.count("*").alias("degree"))
            hub = left.join(degree, "doc_id").groupBy("key").agg(F.max_by("doc_id", F.struct("degree", "doc_id")).alias("doc_id"), F.max("odd_chunks").alias("odd_chunks"))
            dealt = odd.select("key", F.pmod(F.xxhash64(F.lit(turn + 1), "doc_id"), F.col("odd_chunks")).alias("x"), zero.alias("y"), "doc_id")
            cells = dealt.union(hub.select("key", F.explode(chunk("odd_chunks")).alias("x"), zero.alias("y"), "doc_id"))
        else:
            at = F.xxhash64("doc_id")
            cells = left.select("key", F.explode(chunk("odd_chunks")).alias("x"), F.pmod(at, F.col("chunks")).alias("y"), "doc_id")
            cells = cells.union(odd.select("key", F.pmod(at, F.col("odd_chunks")).alias("x"), F.explode(chunk("chunks")).alias("y"), "doc_id"))
        more = cut(spark, search(cells.distinct()))
        edges = edges.union(more)
        found = components(spark, more.union(found.select(F.col("root").alias("a"), F.col("id").alias("b"))))
    return found


def _dealt(df: DataFrame) -> DataFrame:
    return df.repartition("key", "x", "y").sortWithinPartitions("key", "x", "y", "doc_id")


def classes(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for every document."""
    return _classes(spark, docs).drop("line")


def _classes(spark: SparkSession, docs: DataFrame) -> DataFrame:
    ship(spark)
    own = with_columns(docs, ["doc_id", "text"])
    sketched = cut(spark, own.mapInArrow(tidy(_sketch), SKETCHED).withColumn("line", F.monotonically_increasing_id()))
    full = sketched.where("n_shingles > 0 and doc_id is not null")
    same = cut(spark, full.groupBy("hi", "lo", "n_shingles").agg(F.min(F.struct("doc_id", "line")).alias("rep")).select("hi", "lo", "n_shingles", "rep.doc_id", "rep.line"))
    reps = full.select("line", "doc_id", "bands", "bits").join(same.select("line"), "line", "left_semi")

    keys = reps.select("doc_id", F.explode("bands").alias("key"))
    shared = keys.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    shared = keys.join(shared, "key").select("key", F.ceil(F.col("n") / CHUNK_ROWS).cast("long").alias("chunks"), "doc_id")
    bits = reps.select("doc_id", "bits")
    guess = _linked(spark, cut(spark, shared), lambda cells: _dealt(cells.join(bits, "doc_id")).select("key", "x", "y", "doc_id", "bits").mapInArrow(tidy(_link_buckets), EDGE))

    weight = guess.join(same.groupBy("doc_id").agg(F.sum("n_shingles").alias("n")), guess["id"] == F.col("doc_id")).groupBy("root").agg(F.count("*").alias("members"), (F.sum("n") * 8).alias("bytes"))
    weight = weight.select("root", F.greatest(F.ceil(F.col("members") / CHUNK_ROWS), F.ceil(F.col("bytes") / CHUNK_BYTES)).cast("long").alias("chunks"))
    members = cut(spark, guess.join(weight, "root").select(F.col("root").alias("key"), "chunks", F.col("id").alias("doc_id")))
    # The whole sets of the members alone are kept, as every search needs them.
    sets = cut(spark, own.where("text is not null").join(members.select("doc_id"), "doc_id").select("doc_id", "text").mapInArrow(tidy(_full_sets), "doc_id long, shingles binary"))
    linked = _linked(spark, members, lambda cells: _dealt(cells.join(sets, "doc_id")).select("key", "x", "y", "doc_id", "shingles").mapInArrow(tidy(_confirm), EDGE))

    named = same.join(linked, same["doc_id"] == linked["id"], "left").select("hi", "lo", "n_shingles", F.coalesce("root", "doc_id").alias("component_id"))
    out = sketched.select("line", "doc_id", "n_shingles", "hi", "lo").join(named, ["hi", "lo", "n_shingles"], "left")
    out = out.select("line", "doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def keep_one(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """One document of each component stays, the one with the least doc_id; all its columns stay.

    Rows that share a doc_id, or have none, are judged by their own texts: the table is then written once with a number for each row, and
    the numbers are linked in a second search.
    Of wordless rows, which are linked with nothing, one of each doc_id stays, and all without a doc_id.
    """
    found = cut(spark, classes(spark, docs))
    odd = found.groupBy("doc_id").agg(F.count("*").alias("n")).where("doc_id is null or n > 1")
    if odd.isEmpty():
        return docs.join(found.where("not kept").select("doc_id").distinct(), "doc_id", "left_anti").select(*docs.columns)
    row = next(name for name in (f"row_{k}" for k in range(len(docs.columns) + 1)) if name not in docs.columns)
    rows = cut(spark, docs.withColumn(row, F.monotonically_increasing_id()))
    found = classes(spark, rows.select(F.col(row).alias("doc_id"), "text")).select(F.col("doc_id").alias(row), "n_shingles", "component_id")
    bare = F.col("n_shingles") == 0
    group = [F.when(~bare, F.col("component_id")), F.when(bare, F.col("doc_id")), F.when(bare & F.col("doc_id").isNull(), F.col(row))]
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", row)
    first = rows.select("doc_id", row).join(found, row).groupBy(*[g.alias(f"by{k}") for k, g in enumerate(group)]).agg(F.min(order).alias("least")).select(F.col(f"least.{row}").alias(row))
    return rows.join(first, row, "left_semi").select(*docs.columns)
