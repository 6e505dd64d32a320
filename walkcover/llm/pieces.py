"""SentencePiece encoding and decoding as the shortest path through a weighted transducer.

The transducer is compiled once for each worker from the public model file, into arrays. The normaliser's arcs read a space, or the mark itself, as the
model's mark, and write one mark in front. The pieces' arcs are a trie, whose transitions (state, character) lie in a hash table and whose final states
write a piece. The byte-fallback arc reads any one character that no piece ends on and writes its bytes. Composed with an input, which runs in step
with all other new words, the trie yields the existing arcs alone, and the encoding is the path of least weight in the tropical semiring.

For a unigram model an arc weighs its piece's negative score, and a path's state is its position. A byte-pair model's scores are merge ranks, whose sum means
nothing, so there a state is a position with its last piece, and an arc weighs nothing if its piece can stand behind that one, and is infinite otherwise. Two
pieces can stand side by side if no merge across their border comes before the merges that made them; this is asked backwards in time along the two
pieces' derivations, by ranks alone. One path at most of finite weight leads to each position, and the whole one is the library's encoding.

Two neighbouring characters that no piece joins part the lattice, so paths are found for the parts between such places. The ids of whole words are
remembered by the worker. A part of more than LONG characters is run alone, in time proportional to its length.

Defined results: a null or empty text has no pieces and decodes to the empty text. Rows are encoded one by one, repeated or not; a null doc_id stays
null. An empty table gives an empty result. Columns other than doc_id and text are ignored. Models whose normaliser maps characters are refused.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import bytescan as bs
from .runtime import ship, with_columns
from .wordcache import WordTable, gather
from .worker import coder, tidy

MARK = "▁"
UNIGRAM, PAIRS = 1, 2
#: Bytes of text that are encoded at once, and characters of new words that are composed at once.
SLICE, COMPOSED = 1 << 20, 1 << 19
#: Characters of a part beyond which it is run alone; there would be few others in step with it.
LONG = 64
#: Remembered answers about two neighbouring pieces in such long parts.
CACHE_PAIRS = 200_000
#: Weight of a byte-fallback arc in a unigram model, far heavier than any piece.
FALLBACK = 1e6
_OPEN, _NEVER = -2, np.int64(1) << np.int64(60)


class Transitions:
    """A fixed map from non-negative 64-bit keys to integers by open addressing; -1 for a key that it lacks."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(4 * max(len(keys), 1) - 1).bit_length())
        self.key, self.value = np.full(1 << self.bits, -1, dtype=np.int64), np.full(1 << self.bits, -1, dtype=np.int32)
        left, slot = np.arange(len(keys)), self._slot(keys)
        while len(left):
            free = left[self.key[slot[left]] < 0]
            self.key[slot[free]] = keys[free]
            won = self.key[slot[left]] == keys[left]
            self.value[slot[left[won]]] = values[left[won]]
            left = left[~won]
            slot[left] = (slot[left] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def __getitem__(self, keys: np.ndarray) -> np.ndarray:
        slot = self._slot(keys)
        found = self.key[slot]
        out = np.where(found == keys, self.value[slot], -1)
        at = np.flatnonzero((found != keys) & (found >= 0))
        while len(at):
            slot[at] = (slot[at] + 1) & ((1 << self.bits) - 1)
            found = self.key[slot[at]]
            hit = found == keys[at]
            out[at[hit]] = self.value[slot[at[hit]]]
            at = at[~hit & (found >= 0)]
        return out


class Transducer(WordTable):
    def __init__(self, path: str, kind: int | None = None):
        super().__init__()
        from sentencepiece import sentencepiece_model_pb2 as pb

        model = pb.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        spec = model.normalizer_spec
        if spec.precompiled_charsmap or spec.remove_extra_whitespaces or not spec.escape_whitespaces:
            raise ValueError("only models with an identity normaliser are supported")
        self.prefix = MARK if spec.add_dummy_prefix else ""
        self.kind = kind or model.trainer_spec.model_type
        if self.kind not in (UNIGRAM, PAIRS):
            raise ValueError("only unigram and byte-pair models are supported")
        self.spelled = [p.piece for p in model.pieces]
        unknown = next(i for i, p in enumerate(model.pieces) if p.type == 2)
        byte_ids = {int(p.piece[3:5], 16): i for i, p in enumerate(model.pieces) if p.type == 6}
        self.bytewise = len(byte_ids) == 256
        self.byte_id = np.array([byte_ids.get(b, unknown) for b in range(256)], dtype=np.uint32)
        self.is_byte = np.zeros(len(model.pieces), dtype=bool)
        self.is_byte[list(byte_ids.values())] = True
        self.rank = {p.piece: i for i, p in enumerate(model.pieces) if p.type == 1}
        self.weight = [-p.score for p in model.pieces]
        self.arcs = dict(self.rank)
        if self.kind == PAIRS:
            self._derive()
        self._compile()
        output = [b"" if p.type == 3 else bytes([int(p.piece[3:5], 16)]) if p.type == 6 else p.piece.replace(MARK, " ").encode() for p in model.pieces]
        self.out_size = np.array([len(x) for x in output])
        self.out_first = np.cumsum(self.out_size) - self.out_size
        self.out_flat = np.frombuffer(b"".join(output), dtype=np.uint8)
        self.fits: dict[int, bool] = {}

    def _merged(self, text: str, limit: int) -> list[str]:
        """What merging neighbours, best score and then leftmost first, makes of a few characters, until ``limit`` parts are left."""
        parts = list(text)
        while len(parts) > limit:
            best = min(((self.weight[self.rank[a + b]], k) for k, (a, b) in enumerate(zip(parts, parts[1:], strict=False)) if a + b in self.rank), default=None)
            if best is None:
                break
            k = best[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return parts

    def _derive(self) -> None:
        """Each piece's last merge and its time, and the times of all merges of two pieces. Pieces that merging never makes get no arc."""
        n = len(self.spelled)
        place = {w: k for k, w in enumerate(sorted({self.weight[i] for i in self.rank.values()}))}
        # A merge's time is four times its rank, so that a border's merge can lie between those of the pieces left and right of it.
        self.time = np.full(n, -4, dtype=np.int64)
        self.left, self.right = np.full(n, -1, dtype=np.int64), np.full(n, -1, dtype=np.int64)
        self.unordered = np.zeros(n, dtype=bool)
        for p, i in sorted(self.rank.items(), key=lambda x: len(x[0])):
            if len(p) == 1:
                continue
            two = self._merged(p, 2)
            if len(two) > 2 or any(x not in self.arcs for x in two):
                del self.arcs[p]
                continue
            a, b = (self.rank[x] for x in two)
            self.left[i], self.right[i], self.time[i] = a, b, 4 * place[self.weight[i]]
            # Where a part's merge is not earlier than the whole's, ranks do not tell the order, and such pieces are simulated.
            self.unordered[i] = self.unordered[a] or self.unordered[b] or max(self.time[a], self.time[b]) >= self.time[i]
        keys, times = [], []
        for p, i in self.rank.items():
            for k in range(1, len(p)):
                a, b = self.arcs.get(p[:k]), self.arcs.get(p[k:])
                if a is not None and b is not None:
                    keys.append(a * n + b)
                    times.append(4 * place[self.weight[i]] + 1)
        self.border = Transitions(np.array(keys, dtype=np.int64), np.array(times, dtype=np.int64))

    def _compile(self) -> None:
        chars = sorted({ord(c) for p in self.rank for c in p} | {ord(MARK)})
        self.symbol = np.zeros(max(chars) + 2, dtype=np.int32)
        self.symbol[chars] = np.arange(1, len(chars) + 1)
        self.symbol[ord(" ")] = self.symbol[ord(MARK)]
        self.alphabet = len(chars) + 1
        self.lonely = np.array([b < 128 and self.symbol[b] == 0 for b in range(256)])
        number = self.symbol.tolist()
        trie: dict[int, int] = {}
        final = [-1]
        for p, i in self.arcs.items():
            state = 0
            for c in p:
                state = trie.setdefault(state * self.alphabet + number[ord(c)], len(trie) + 1)
                if state == len(final):
                    final.append(-1)
            final[state] = i
        self.trie, self.states = trie, Transitions(np.array(list(trie), dtype=np.int64), np.array(list(trie.values()), dtype=np.int64))
        self.final, self.longest = np.array(final, dtype=np.int64), max(map(len, self.arcs), default=1)
        pairs = {number[ord(a)] * self.alphabet + number[ord(b)] for p in self.arcs for a, b in zip(p, p[1:], strict=False)}
        self.joined = Transitions(np.array(sorted(pairs), dtype=np.int64), np.zeros(len(pairs), dtype=np.int64))

    def side_by_side(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Whether each pair of pieces can be neighbours in an encoding."""
        out = np.ones(len(left), dtype=bool)
        odd = np.flatnonzero(self.unordered[left] | self.unordered[right])
        for k in odd.tolist():
            a, b = self.spelled[left[k]], self.spelled[right[k]]
            out[k] = self._merged(a + b, 1) == [a, b]
        at = np.flatnonzero(~(self.unordered[left] | self.unordered[right])) if len(odd) else np.arange(len(left))
        x, y, until = left[at], right[at], np.full(len(at), _NEVER)
        while len(at):
            # From ``until`` backwards, x and y stand at the border; the later of their own merges is undone next.
            cross = self.border[x * len(self.spelled) + y]
            stay = (cross < 0) | (cross >= until)
            out[at[~stay]] = False
            tx, ty = self.time[x], self.time[y] + 2
            stay &= (tx >= 0) | (ty >= 0)
            at, x, y, tx, ty = at[stay], x[stay], y[stay], tx[stay], ty[stay]
            first = tx > ty
            x, y, until = np.where(first, self.right[x], x), np.where(first, y, self.left[y]), np.maximum(tx, ty)
        return out

    def _arcs(self, sym: np.ndarray, where: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """First and last character and piece of every arc that begins at one of the places and ends before its part's end."""
        out = []
        state = np.zeros(len(where), dtype=np.int64)
        stop = stop[where]
        for k in range(self.longest):
            state = self.states[state * self.alphabet + sym[where + k]].astype(np.int64)
            on = state >= 0
            where, state, stop = where[on], state[on], stop[on]
            piece = self.final[state]
            hit = np.flatnonzero(piece >= 0)
            out.append((where[hit], where[hit] + k, piece[hit]))
            on = where + k + 1 < stop
            where, state, stop = where[on], state[on], stop[on]
            if not len(where):
                break
        return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (where, where, where)

    def _in_step(self, sym: np.ndarray, begin: np.ndarray, stop: np.ndarray, where: np.ndarray, last: np.ndarray) -> None:
        """Finds the last piece of the lightest path to each place, for all parts at once, from their first characters onwards."""
        index = (np.arange(len(sym)) - begin).astype(np.int16)
        a, e, piece = self._arcs(sym, where, stop)
        order = np.argsort(index[a], kind="stable")
        a, e, piece = a[order], e[order], piece[order]
        steps = int(index[where].max()) + 1
        bound = np.searchsorted(index[a], np.arange(steps + 1))
        places = where[np.argsort(index[where], kind="stable")]
        place_bound = np.searchsorted(index[places], np.arange(steps + 1))
        cost, weight = np.full(len(sym) + 1, np.inf), np.array(self.weight)
        for i in range(steps):
            own = slice(bound[i], bound[i + 1])
            x, y, p = a[own], e[own], piece[own]
            if self.kind == PAIRS:
                new = last[y] == _OPEN
                x, y, p = x[new], y[new], p[new]
                if i:
                    before = last[x - 1]
                    ok = before < 0
                    ask = np.flatnonzero(~ok)
                    ok[ask] = self.side_by_side(before[ask], p[ask])
                    y, p = y[ok], p[ok]
                last[y] = p
            else:
                total = (cost[x - 1] if i else 0.0) + weight[p]
                less = total < cost[y]
                cost[y[less]], last[y[less]] = total[less], p[less]
            here = places[place_bound[i] : place_bound[i + 1]]
            here = here[last[here] == _OPEN]
            last[here] = -1
            cost[here] = (cost[here - 1] if i else 0.0) + FALLBACK

    def _alone(self, sym: list[int]) -> list[int]:
        """The same for one long part."""
        n, trie, k, final = len(sym), self.trie, self.alphabet, self.final.tolist()
        last, cost = [_OPEN] * n, [float("inf")] * n
        pairs, fits = self.kind == PAIRS, self.fits
        for i in range(n):
            state, before = 0, last[i - 1] if i else -1
            for j in range(i, n):
                state = trie.get(state * k + sym[j])
                if state is None:
                    break
                p = final[state]
                if p < 0:
                    continue
                if not pairs:
                    total = (cost[i - 1] if i else 0.0) + self.weight[p]
                    if total < cost[j]:
                        cost[j], last[j] = total, p
                elif last[j] == _OPEN:
                    if before >= 0:
                        ok = fits.get(before << 32 | p)
                        if ok is None:
                            if len(fits) > CACHE_PAIRS:
                                fits.clear()
                            ok = fits[before << 32 | p] = bool(self.side_by_side(np.array([before]), np.array([p]))[0])
                        if not ok:
                            continue
                    last[j] = p
            if last[i] == _OPEN:
                last[i], cost[i] = -1, (cost[i - 1] if i else 0.0) + FALLBACK
        return last

    def compose(self, chars: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of words given as code points, one after another, and the number of ids of each; ``first`` ends with the number of characters."""
        n = len(chars)
        sym = self.symbol[np.minimum(chars, len(self.symbol) - 1)].astype(np.int64)
        opens = np.ones(n + 1, dtype=bool)
        opens[1:n] = self.joined[sym[:-1] * self.alphabet + sym[1:]] < 0
        opens[first] = True
        part = np.flatnonzero(opens)
        size = np.diff(part)
        begin, stop = np.repeat(part[:-1], size), np.repeat(part[1:], size)
        last = np.full(n, _OPEN, dtype=np.int64)
        short = np.repeat(size <= LONG, size)
        where = np.flatnonzero(short)
        if len(where):
            self._in_step(sym, begin, stop, where, last)
        for k in np.flatnonzero(size > LONG).tolist():
            last[part[k] : part[k + 1]] = self._alone(sym[part[k] : part[k + 1]].tolist())
        # Back from the parts' ends: the last characters of the pieces on the path.
        length = np.array([len(p) for p in self.spelled] + [1], dtype=np.int64)
        on, at = np.zeros(n, dtype=bool), part[1:] - 1
        while len(at):
            on[at] = True
            back = at - length[last[at]]
            at = back[back >= begin[at]]
        ends = np.flatnonzero(on)
        ids = last[ends].astype(np.uint32)
        count = np.ones(len(ends), dtype=np.int64)
        fallback = np.flatnonzero(last[ends] < 0)
        if len(fallback):
            spelled = [chr(c).replace(" ", MARK).encode() for c in chars[ends[fallback]].tolist()]
            if not self.bytewise:
                spelled = [b"\0" for _ in spelled]
            count[fallback] = [len(s) for s in spelled]
            wide = np.repeat(ids, count)
            wide[gather((np.cumsum(count) - count)[fallback], count[fallback])] = self.byte_id[np.frombuffer(b"".join(spelled), dtype=np.uint8)]
            ids = wide
        total = np.concatenate([[0], np.cumsum(count)])
        return ids, np.diff(total[np.searchsorted(ends, first)])

    def spell(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        ids, sizes, k = [], [], 0
        total = np.cumsum(end - start)
        while k < len(start):
            stop = max(k + 1, int(np.searchsorted(total, (total[k - 1] if k else 0) + COMPOSED, side="right")))
            size = end[k:stop] - start[k:stop]
            raw = data[gather(start[k:stop], size)]
            lead = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
            got = self.compose(np.frombuffer(raw.tobytes().decode().encode("utf-32-le"), dtype=np.uint32), lead[np.concatenate([[0], np.cumsum(size)])])
            ids.append(got[0])
            sizes.append(got[1])
            k = stop
        return np.concatenate(ids), np.concatenate(sizes)

    def path(self, part: str) -> list[int]:
        """The ids of a few characters, without the mark that a text has in front."""
        chars = np.frombuffer(part.encode("utf-32-le"), dtype=np.uint32)
        return self.compose(chars, np.array([0, len(chars)]))[0].tolist() if part else []

    def normalised(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """A slice's bytes and offsets with each mark spelled as a space and one space before each text that is not empty."""
        mark = MARK.encode()
        raw = data.tobytes()
        if mark in raw:
            texts = [raw[a:b].replace(mark, b" ") for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
            data, offsets = np.frombuffer(b"".join(texts), dtype=np.uint8), np.cumsum([0, *map(len, texts)])
        if self.prefix:
            full = np.diff(offsets) > 0
            data = np.insert(data, offsets[:-1][full], 32)
            offsets = offsets + np.concatenate([[0], np.cumsum(full)])
        return data, offsets

    def encode_slice(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of a slice of normalised texts and where each text's ids begin. A word begins at a first space, and no piece has a character of ``lonely``."""
        opens = np.zeros(len(data), dtype=bool)
        opens[offsets[:-1][np.diff(offsets) > 0]] = True
        space, lonely = data == 32, self.lonely[data]
        opens[1:] |= space[1:] & ~space[:-1] | lonely[1:] | lonely[:-1]
        opens[:1] = True
        return self.ids_of(bs.Runs.covering(data, offsets, np.flatnonzero(opens)))

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """The ids of each text."""
        out = []
        for _, _, data, offsets in bs.slices(pa.array(texts, type=pa.string()), SLICE):
            ids, bound = self.encode_slice(*self.normalised(data, offsets))
            out += [ids[a:b] for a, b in zip(bound[:-1].tolist(), bound[1:].tolist(), strict=True)]
        return out

    def decode_bytes(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The bytes that the ids spell, the prefix included, and where each id's bytes begin."""
        size = self.out_size[ids]
        return self.out_flat[gather(self.out_first[ids], size)], np.concatenate([[0], np.cumsum(size)])

    def decode(self, ids: np.ndarray) -> str:
        raw = self.decode_bytes(ids)[0].tobytes()
        return (raw[1:] if self.prefix and raw[:1] == b" " else raw).decode("utf-8", "replace")


def transducer(path: str) -> Transducer:
    """One for each worker process and file; it lives from task to task."""
    return coder("pieces", path, Transducer)


SCHEMA = "doc_id long, n_pieces long, n_fallback long, ids_crc32 long, round_trip boolean"


def _encode(path: str, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fst = transducer(path)
        for batch in batches:
            for a, b, data, offsets in bs.slices(batch.column(1), SLICE):
                data, offsets = fst.normalised(data, offsets)
                ids, bound = fst.encode_slice(data, offsets)
                raw, first = fst.decode_bytes(ids)
                # The mark itself, where a text holds it, comes back as a space.
                same = np.diff(offsets) == np.diff(first[bound])
                if len(raw) != len(data) or not same.all() or not np.array_equal(raw, data):
                    same = np.array([np.array_equal(raw[first[bound[i]] : first[bound[i + 1]]], data[offsets[i] : offsets[i + 1]]) for i in range(b - a)])
                low = np.concatenate([[0], np.cumsum(fst.is_byte[ids])])[bound]
                wide = ids.astype("<u4")
                values = [
                    pa.array(np.diff(bound)),
                    pa.array(np.diff(low)),
                    pa.array([zlib.crc32(wide[x:y]) for x, y in zip(bound[:-1].tolist(), bound[1:].tolist(), strict=True)], type=pa.int64()),
                    pa.array(same),
                ]
                names = ["doc_id", "n_pieces", "n_fallback", "ids_crc32", "round_trip"]
                if with_ids:
                    values.append(pa.LargeListArray.from_arrays(pa.array(bound), pa.array(ids.astype(np.int32))).cast(pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *values], names)

    return run


def encode(docs: DataFrame, path: str, with_ids: bool = False) -> DataFrame:
    """Each document's number of pieces, of bytes by fallback, its ids' checksum and whether decoding gives the text; ids on demand."""
    ship(docs.sparkSession)
    return with_columns(docs, ["doc_id", "text"]).mapInArrow(tidy(_encode(path, with_ids), "pieces"), SCHEMA + ", ids array<int>" * with_ids)


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id and text of rows with ids; null ids give a null text."""
    ship(encoded.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fst = transducer(path)
        for batch in batches:
            texts = [None if x is None else fst.decode(np.array(x, dtype=np.int32)) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, type=pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(tidy(run, "pieces"), "doc_id long, text string")
