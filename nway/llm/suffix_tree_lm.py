"""Language-model scoring with a probabilistic suffix tree over words.

Symbols are the lower-cased (A-Z) words of a text and one end. The tree grows level by
level: a run of words is looked at as a context if the run without its first word (its
suffix) was retained; it is retained if it was seen `least_count` times or more in the
training part and its next-symbol counts diverge from its suffix's distribution: the sum of
log ratios, each count scored without itself, must reach `least_gain`. What was seen too
seldom for any longer context to reach it (`_leaves`) is looked at no further. Levels end when
nothing more is retained (or at `depth`, if one is set). Distributions are smoothed towards
the suffix's (prior mass `prior`), down to the add-one root, and kept in single precision.
A text is scored with the longest retained suffix at every position.

Documents are cut into chunks that keep their symbols. At every level a chunk sends each
distinct (context, symbol) of its live positions once, with its count and its suffix's
probability, to the bucket of the context's hash; buckets add up, test divergence and send
totals back. So a hot word or passage costs one entry a chunk, contexts stay distributed,
and a bucket holds about `bucket_tokens` positions' entries at most. Symbols and contexts go
by 64-bit hashes. Chunk tables are bucketed by chunk, so they are joined where they lie.

Once a quarter of the tokens or less is live, levels go `reach` at a time: a chunk sends each
distinct (retained context, the words before it, symbol) once to the bucket of the context,
which holds the whole subtree below it and grows it; probabilities go back. What is retained
at the last of these levels goes on in another round, so the depth stays without a bound.
Below a wide context (seen more than `bucket_tokens` times) levels go one at a time until
what is retained is seldom enough, so a subtree fits its bucket.

Defined results: null text is empty and consists of its end; null ids hash as the text
'null'; repeated rows are trained on and scored each; an empty training part gives N = 0
and the uniform root; extra columns are not returned; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nway.llm.arrowtext import LOWER, ODD, buffers, mix, pieces, word_codes, word_spans
from nway.llm.shared import Workspace, documents

END = np.uint64(0x5EEDED0FD0C5)


@dataclass(frozen=True)
class TreeParameters:
    depth: int | None = None
    least_count: int = 2
    prior: float = 500.0
    least_gain: float = 3.0
    chunk_bytes: int = 4 << 20
    bucket_tokens: int = 1 << 19
    reach: int = 16


def held_out(key: str) -> Column:
    return F.pmod(F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("null")).cast("binary")), F.lit(7)) == 2


def _row(**columns) -> pa.RecordBatch:
    """One row; arrays of fixed-width values become binary."""
    held = [pa.array([v.tobytes()], pa.binary()) if isinstance(v, np.ndarray) else pa.array([v]) for v in columns.values()]
    return pa.RecordBatch.from_arrays(held, list(columns))


def _chunks(chunk_bytes: int):
    """One row a piece of documents: keys, parts, lengths, symbol numbers and the piece's distinct symbols."""

    def run(batches):
        task, made = TaskContext.get().partitionId(), 0
        for b in batches:
            keys, held = b.column("key"), b.column("held")
            data, offsets = buffers(b.column("text"))
            for row, last, part, bounds in pieces(data, offsets, chunk_bytes):
                low = LOWER[part]
                start, end = word_spans(low, bounds)
                length = np.diff(np.searchsorted(start, bounds)) + 1
                stop = np.cumsum(length)
                symbols = np.full(int(stop[-1]), END, np.uint64)
                inside = np.ones(len(symbols), bool)
                inside[stop - 1] = False
                symbols[inside] = word_codes(low, start, end)
                known, _, number = _distinct(symbols)
                made += 1
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([(task << 32) + made], pa.int64()), pa.array([keys.slice(row, last - row).to_pylist()], pa.list_(pa.int64())),
                        pa.array([held.slice(row, last - row).to_numpy(zero_copy_only=False).astype(np.int8).tobytes()], pa.binary()),
                        *(pa.array([x.tobytes()], pa.binary()) for x in (length.astype(np.int32), number.astype(np.int32), known)),
                    ],
                    ["chunk", "keys", "held", "length", "number", "known"],
                )

    return run


_CHUNK_SCHEMA = "chunk long, keys array<long>, held binary, length binary, number binary, known binary"


class _Chunk:
    """The symbols of a chunk's documents, end to end. `numbers` are those the symbols have in all chunks, once known."""

    def __init__(self, row: dict):
        self.length = np.frombuffer(row["length"], np.int32)
        self.number = np.frombuffer(row["number"], np.int32)
        self.first = np.cumsum(self.length) - self.length
        self.held = np.frombuffer(row["held"], np.int8)
        if "names" in row:
            self.names = np.frombuffer(row["names"], np.uint64 if row["large"] else np.uint32)
            self.codes = mix(self.names.astype(np.uint64) * ODD)

    @cached_property
    def document(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.length), dtype=np.int32), self.length)

    def place(self, at: np.ndarray) -> np.ndarray:
        """How many words stand before the positions in their documents."""
        return at - self.first[self.document[at]]

    def train(self, at: np.ndarray) -> np.ndarray:
        return np.repeat(self.held == 0, self.length)[at]

    def contexts(self, at: np.ndarray, level: int) -> np.ndarray:
        """Identifiers of the contexts of that length before the positions."""
        found = np.zeros(len(at), np.uint64)
        for back in range(1, level + 1):
            found = mix(found * ODD + self.codes[self.number[at - back]] + np.uint64(back))
        return found

    def words_before(self, at: np.ndarray, end: int, n: np.ndarray) -> np.ndarray:
        """Identifiers of the n words that end `end` words before the positions, from sums over the chunk that every run is a difference of."""
        power = np.multiply.accumulate(np.full(len(self.number), ODD, np.uint64))
        summed = np.append(np.uint64(0), np.cumsum(self.codes[self.number] * power))
        stop = at - end + 1
        return mix((summed[stop] - summed[stop - n]) * power[len(power) - stop] + n.astype(np.uint64))

    def of_documents(self, at: np.ndarray, values: np.ndarray) -> np.ndarray:
        """Sums over the positions of each document."""
        return np.bincount(self.document[at], values, len(self.length))


def _rows(b: pa.RecordBatch):
    """The rows of a batch, one at a time in memory."""
    for i in range(b.num_rows):
        yield b.slice(i, 1).to_pylist()[0]


def _ordered(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stable order of values from 0, and the values in it. Places are packed below the values, as a sort of plain
    numbers is far faster than one of indices; large values keep their upper bits only, if these order them all.
    """
    values = values.astype(np.uint64, copy=False)
    low = max(len(values) - 1, 1).bit_length()
    cut = max(0, int(values.max(initial=0)).bit_length() + low - 64)
    packed = (values >> np.uint64(cut)) << np.uint64(low) | np.arange(len(values), dtype=np.uint64)
    packed.sort()
    order = (packed & np.uint64((1 << low) - 1)).view(np.int64)
    if not cut:
        return order, packed >> np.uint64(low)
    ordered = values[order]
    if (ordered[1:] < ordered[:-1]).any():
        order = np.argsort(values, kind="stable")
        ordered = values[order]
    return order, ordered


def _distinct(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct values, the first index of each and the number of every value's."""
    order, ordered = _ordered(values)
    new = np.ones(len(values), bool)
    new[1:] = ordered[1:] != ordered[:-1]
    of = np.empty(len(values), np.int64)
    of[order] = np.cumsum(new) - 1
    return ordered[new], order[new], of


def _pairs(major: np.ndarray, minor: np.ndarray, kinds: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct pairs of numbers, the second below `kinds`, in order: both numbers, the first index of each and the number of every pair's."""
    bits = np.uint64(max(kinds - 1, 0).bit_length())
    code, some, of = _distinct(major.astype(np.uint64) << bits | minor.astype(np.uint64))
    return (code >> bits).view(np.int64), (code & ((np.uint64(1) << bits) - np.uint64(1))).view(np.int64), some, of


class _Contexts:
    """The distinct contexts before a chunk's live positions, in order, and the number of every position's.

    Only those that `chosen` tells by their identifiers, if given: `at` are their positions, `inside` which of the given ones these are.
    """

    def __init__(self, chunk: _Chunk, at: np.ndarray, level: int, chosen=None):
        if level == 1:  # one sort of the distinct words instead of one of the positions
            word, seen = chunk.number[at - 1], np.zeros(len(chunk.names), bool)
            seen[word] = True
            kinds, rank = np.flatnonzero(seen), np.full(len(chunk.names), -1)
            found = mix(chunk.codes[kinds] + np.uint64(1))
            if chosen:
                picked = chosen(found)
                kinds, found = kinds[picked], found[picked]
            order, self.known = _ordered(found)
            rank[kinds[order]] = np.arange(len(kinds))
            of = rank[word]
            self.inside = of >= 0 if chosen else slice(None)
            self.at, self.of = at[self.inside], of[self.inside]
        else:
            found = chunk.contexts(at, level)
            self.inside = chosen(found) if chosen else slice(None)
            self.at = at[self.inside]
            self.known, _, self.of = _distinct(found[self.inside])


def _bucket(contexts: np.ndarray, buckets: int) -> np.ndarray:
    """Bucket of each context's hash; rises with it."""
    return ((contexts >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)


def _slices(bucket: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct ones of rising buckets and the borders of their slices."""
    head = np.flatnonzero(np.diff(bucket, prepend=-1))
    return bucket[head], np.append(head, len(bucket))


def _cut(values: np.ndarray, edge: np.ndarray) -> pa.Array:
    return pa.array([values[a:z].tobytes() for a, z in zip(edge, edge[1:])], pa.binary())


def _cut_small(values: np.ndarray, edge: np.ndarray) -> pa.Array:
    """Counts of each slice in one byte each where they fit, else in four or eight; the length tells which."""
    slices = [values[a:z] for a, z in zip(edge, edge[1:])]
    kinds = [np.uint8 if x.max(initial=0) < 1 << 8 else np.uint32 if x.max() < 1 << 32 else np.uint64 for x in slices]
    return pa.array([x.astype(kind).tobytes() for x, kind in zip(slices, kinds)], pa.binary())


def _small(held: bytes, n: int) -> np.ndarray:
    return np.frombuffer(held, {n: np.uint8, 4 * n: np.uint32, 8 * n: np.uint64}[len(held)])


def _flags(values: np.ndarray, edge: np.ndarray) -> pa.Array:
    """The truth values of each slice, one bit each."""
    return pa.array([np.packbits(values[a:z]).tobytes() for a, z in zip(edge, edge[1:])], pa.binary())


def _send_symbols(buckets: int):
    """A row for each bucket that a chunk has symbols for."""

    def run(batches):
        for b in batches:
            for row in _rows(b):
                chunk, known = _Chunk(row), np.frombuffer(row["known"], np.uint64)
                some, edge = _slices(_bucket(known, buckets))
                counts = np.bincount(chunk.number[np.repeat(chunk.held == 0, chunk.length)], minlength=len(known)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(np.full(len(some), row["chunk"], np.int64)), _cut(known, edge), _cut(counts, edge)], ["bucket", "chunk", "symbols", "counts"])

    return run


def _by_bucket(flush):
    """Hands the rows of each bucket of a sorted partition to flush(bucket, rows)."""

    def run(batches):
        bucket, rows = None, []
        for b in batches:
            for row in b.to_pylist():
                if row["bucket"] != bucket:
                    if rows:
                        yield flush(bucket, rows)
                    bucket, rows = row["bucket"], []
                rows.append(row)
        if rows:
            yield flush(bucket, rows)

    return run


def _add(buckets: int):
    """The training totals of a bucket's symbols and a number for each, for every chunk that asked; sum and count once."""
    return lambda bucket, rows: _added(buckets, bucket, rows)


def _added(buckets: int, bucket: int, rows: list[dict]) -> pa.RecordBatch:
    column = lambda name, kind: np.concatenate([np.frombuffer(r[name], kind) for r in rows])
    symbols, _, of = _distinct(column("symbols", np.uint64))
    total = np.bincount(of, column("counts", np.int32), len(symbols)).astype(np.int64)
    edge = np.append(0, np.cumsum([len(r["symbols"]) // 8 for r in rows]))
    once = lambda value: pa.array([int(value), *[0] * (len(rows) - 1)], pa.int64())
    return pa.RecordBatch.from_arrays(
        [pa.array([r["chunk"] for r in rows], pa.int64()), pa.array(np.full(len(rows), bucket, np.int64)), _cut(total[of], edge), _cut(of * buckets + bucket, edge), once(total.sum()), once((total > 0).sum())],
        ["chunk", "bucket", "totals", "names", "tokens", "kinds"],
    )


def _root(total: int, kinds: int, least: int):
    """The root's probability and the number of each symbol of a chunk, the positions with a context of one word, and what it gives each document."""

    def run(batches):
        for b in batches:
            for row in _rows(b):
                chunk, got = _Chunk(row), sorted(row["got"], key=lambda x: x["bucket"])
                count, names = (np.concatenate([np.frombuffer(x[c], np.int64) for x in got]) for c in ("totals", "names"))
                p = (count + 1) / (total + kinds + 1)
                on = np.append(False, (count >= least)[chunk.number[:-1]])
                on[chunk.first] = False
                whole = [np.add.reduceat(x[chunk.number], chunk.first) for x in (np.log10(p), (count > 0).astype(np.float64))]
                large = bool(names.max(initial=0) >= (1 << 32) - 1)
                yield _row(chunk=row["chunk"], names=names.astype(np.uint64 if large else np.uint32), large=large, root=p.astype(np.float32), n_known=whole[1], base=whole[0], alive=np.packbits(on), p=np.zeros(0, np.float32), delta=np.zeros(len(chunk.length)), live=int(on.sum()), wide=np.packbits(np.zeros(int(on.sum()), bool)), n_wide=0)

    return run


def _packed(at: np.ndarray, n: int) -> np.ndarray:
    flags = np.zeros(n, bool)
    flags[at] = True
    return np.packbits(flags)


def _live(row: dict, chunk: _Chunk, level: int) -> tuple[np.ndarray, np.ndarray]:
    alive = np.unpackbits(np.frombuffer(row["alive"], np.uint8), count=len(chunk.number))
    at, p = np.flatnonzero(alive), np.frombuffer(row["p"], np.float32)
    return at, p if level > 1 else np.frombuffer(row["root"], np.float32)[chunk.number[at]]


def _wide(row: dict, n: int) -> np.ndarray:
    """Whether the context retained last is wide, of each live position."""
    return np.unpackbits(np.frombuffer(row["wide"], np.uint8), count=n).astype(bool)


def _send(level: int, buckets: int, turn: int, passes: int):
    """A row for each bucket of this pass that a chunk has entries for."""

    def run(batches):
        for b in batches:
            for row in _rows(b):
                chunk = _Chunk(row)
                at, p = _live(row, chunk, level)
                c = _Contexts(chunk, at, level, (lambda found: _bucket(found, buckets) * passes // buckets == turn) if passes > 1 else None)
                if not len(c.at):
                    continue
                context, symbols, one, of = _pairs(c.of, chunk.number[c.at], len(chunk.names))
                counts, width = np.bincount(of[chunk.train(c.at)], minlength=len(one)), np.bincount(context, minlength=len(c.known))
                some, border = _slices(_bucket(c.known, buckets))
                inner = np.append(0, np.cumsum(width))[border]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(some), pa.array(np.full(len(some), row["chunk"], np.int64)), _cut(c.known, border), _cut_small(width, border),
                        _cut_small(chunk.names[symbols], inner), _cut_small(counts, inner), _cut(p[c.inside][one], inner),
                    ],
                    ["bucket", "chunk", "contexts", "width", "symbols", "counts", "p"],
                )

    return run


_SENT = "bucket long, chunk long, contexts binary, width binary, symbols binary, counts binary, p binary"


def _retained(parameters: TreeParameters, c: np.ndarray, p: np.ndarray, owner: np.ndarray, contexts: int) -> tuple[np.ndarray, np.ndarray]:
    """Totals of the contexts and which are retained, by the count and suffix's probability of each (context, symbol)."""
    m, seen = parameters.prior, c > 0
    total = np.bincount(owner, c, contexts).astype(np.int64)
    gain = np.bincount(owner[seen], c[seen] * np.log((c[seen] - 1 + m * p[seen]) / p[seen]), contexts) - total * np.log(np.maximum(total - 1 + m, 1e-300))
    return total, (total >= parameters.least_count) & (gain >= parameters.least_gain)


def _leaves(parameters: TreeParameters) -> np.ndarray:
    """How often a context must have been seen at least for one that adds a word before it to be retained, by how often that one was seen at most; 0 from the last on.

    A symbol seen c times after the longer context, which was seen n times, has a probability of c / (total + prior) or more after the
    shorter one. So the gain is at most n log(((n - 1) / n (total + prior) + prior) / (n - 1 + prior)).
    """
    m, gain, n = parameters.prior, parameters.least_gain, max(parameters.least_count, 1)
    least = [np.inf] * n
    while True:
        bound = ((n - 1 + m) * np.exp(min(gain / n, 500.0)) - m) * n / (n - 1) - m if n > 1 else np.inf if gain > 0 else 0
        least.append(min(least[-1], bound * (1 - 1e-5)))
        if least[-1] <= n:
            return np.array([*least[:-1], 0.0])
        n += 1


def _judge(parameters: TreeParameters):
    """Which contexts a bucket retains, for every chunk that asked; totals and counts of those only."""

    def flush(bucket, rows):
        column = lambda name, kind: np.concatenate([np.frombuffer(r[name], kind) for r in rows])
        size = [len(r["contexts"]) // 8 for r in rows]
        width = np.concatenate([_small(r["width"], n) for r, n in zip(rows, size, strict=True)]).astype(np.int64)
        entries = [len(r["p"]) // 4 for r in rows]
        symbols = np.concatenate([_small(r["symbols"], n).astype(np.uint64) for r, n in zip(rows, entries)])
        contexts, _, context = _distinct(column("contexts", np.uint64))
        of = np.repeat(context, width)
        _, some, entry = _distinct(mix(contexts[of] * ODD + symbols))
        c = np.bincount(entry, np.concatenate([_small(r["counts"], n) for r, n in zip(rows, entries)])).astype(np.int64)
        total, kept = _retained(parameters, c, column("p", np.float32)[some].astype(np.float64), of[some], len(contexts))
        edge = np.append(0, np.cumsum(size))
        inner = np.append(0, np.cumsum(width))[edge]
        held, inside = kept[context], kept[of]
        outer = np.append(0, np.cumsum(held))[edge]
        within = np.append(0, np.cumsum(inside))[inner]
        return pa.RecordBatch.from_arrays(
            [
                pa.array([r["chunk"] for r in rows], pa.int64()), pa.array(np.full(len(rows), bucket, np.int64)), _flags(held, edge),
                _cut_small(total[context[held]], outer), _cut_small(c[entry[inside]], within), pa.array([int(kept.sum()), *[0] * (len(rows) - 1)], pa.int64()),
            ],
            ["chunk", "bucket", "flags", "totals", "counts", "kept"],
        )

    return _by_bucket(flush)


_BACK = "chunk long, bucket long, flags binary, totals binary, counts binary, kept long"
_STATE = "chunk long, alive binary, p binary, delta binary, live long, wide binary, n_wide long"
_ROOT = "chunk long, names binary, large boolean, root binary, n_known binary, base binary"


def _advance(level: int, parameters: TreeParameters, buckets: int):
    """Probabilities at this level where its context was retained; what they add to each document; who may go on."""
    prior, leaves = parameters.prior, _leaves(parameters)

    def run(batches):
        for b in batches:
            for row in _rows(b):
                chunk = _Chunk(row)
                at, before = _live(row, chunk, level)
                got = sorted(row["got"] or (), key=lambda x: x["bucket"])
                c = _Contexts(chunk, at, level)
                _, border = _slices(_bucket(c.known, buckets))
                flags = [np.unpackbits(np.frombuffer(x["flags"], np.uint8), count=n).astype(bool) for x, n in zip(got, np.diff(border), strict=True)]
                edge = np.append(0, np.cumsum([f.sum() for f in flags]))
                retained = np.concatenate([*flags, np.zeros(0, bool)])
                held = np.flatnonzero(retained[c.of])
                at, before, context = at[held], before[held], (np.cumsum(retained) - 1)[c.of[held]]
                entry, _, _, of = _pairs(context, chunk.number[at], len(chunk.names))
                total = np.concatenate([np.zeros(0, np.int64), *(_small(x["totals"], n) for x, n in zip(got, np.diff(edge)))]).astype(np.int64)[context]
                count = np.concatenate([np.zeros(0, np.int64), *(_small(x["counts"], n) for x, n in zip(got, np.diff(np.searchsorted(entry, edge))))]).astype(np.int64)[of]
                p = ((count + prior * before.astype(np.float64)) / (total + prior)).astype(np.float32)
                delta = np.frombuffer(row["delta"], np.float64) + chunk.of_documents(at, np.log10(p / before.astype(np.float64)))
                # the next context is this one's word before it and itself: as often as that word came after its own context
                most = total.copy()
                most[1:] = np.where(at[1:] == at[:-1] + 1, np.minimum(count[:-1], total[1:]), total[1:])
                on = (chunk.place(at) > level) & (total >= leaves[np.minimum(most, len(leaves) - 1)])
                wide = total[on] > parameters.bucket_tokens
                yield _row(chunk=row["chunk"], alive=_packed(at[on], len(chunk.number)), p=p[on], delta=delta, live=int(on.sum()), wide=np.packbits(wide), n_wide=int(wide.sum()))

    return run


class _Paths:
    """The distinct (retained context, `reach` words before it, symbol) of positions of a chunk, in order of context; `some` is a position of each."""

    def __init__(self, chunk: _Chunk, at: np.ndarray, level: int, reach: int):
        self.at, self.place, self.level = at, chunk.place(at), level
        base = chunk.contexts(at, level - 1)
        found = mix(base * ODD + chunk.words_before(at, level, np.clip(self.place - level + 1, 0, reach)))
        _, some, of = _distinct(mix(found * ODD + chunk.codes[chunk.number[at]]))
        order, self.base = _ordered(base[some])
        rank = np.empty(len(some), np.int64)
        rank[order] = np.arange(len(some))
        self.some, self.of = some[order], rank[of]

    def words(self, chunk: _Chunk, reach: int) -> np.ndarray:
        """The numbers of the words before the contexts, from 1; 0 where the document starts."""
        named, at, place = (chunk.names + chunk.names.dtype.type(1))[chunk.number], self.at[self.some], self.place[self.some]
        path = np.zeros((reach, len(at)), named.dtype)
        for r in range(reach):
            there = place >= self.level + r
            path[r, there] = named[at[there] - (self.level + r)]
        return path


def _send_paths(level: int, reach: int, buckets: int):
    """A row for each bucket that a chunk has paths for."""

    def run(batches):
        for b in batches:
            for row in _rows(b):
                chunk = _Chunk(row)
                at, p = _live(row, chunk, level)
                narrow = ~_wide(row, len(at))
                at, p = at[narrow], p[narrow]
                if not len(at):
                    continue
                e = _Paths(chunk, at, level, reach)
                path = e.words(chunk, reach)
                counts = np.bincount(e.of[chunk.train(at)], minlength=len(e.some))
                some, edge = _slices(_bucket(e.base, buckets))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(some), pa.array(np.full(len(some), row["chunk"], np.int64)), _cut(e.base, edge), pa.array([path[:, a:z].tobytes() for a, z in zip(edge, edge[1:])], pa.binary()),
                        _cut_small(chunk.names[chunk.number[at[e.some]]], edge), _cut_small(counts, edge), _cut(p[e.some], edge),
                    ],
                    ["bucket", "chunk", "base", "path", "symbols", "counts", "p"],
                )

    return run


_PATHS = "bucket long, chunk long, base binary, path binary, symbols binary, counts binary, p binary"


def _grow(parameters: TreeParameters, reach: int):
    """The subtrees of a bucket: for every chunk that asked, each path's probability and whether its longest context was retained."""

    def flush(bucket, rows):
        column = lambda name, kind: np.concatenate([np.frombuffer(r[name], kind) for r in rows])
        size = [len(r["p"]) // 4 for r in rows]
        path = np.concatenate([np.frombuffer(r["path"], np.uint32 if len(r["path"]) == 4 * reach * n else np.uint64).reshape(reach, n) for r, n in zip(rows, size)], axis=1)
        known, _, symbol = _distinct(np.concatenate([_small(r["symbols"], n).astype(np.uint64) for r, n in zip(rows, size)]))
        counts = np.concatenate([_small(r["counts"], n).astype(np.int64) for r, n in zip(rows, size)])
        p, context = column("p", np.float32).copy(), column("base", np.uint64)
        at = np.arange(len(p))
        for r in range(reach):
            on = path[r, at] > 0
            at, context = at[on], context[on]
            contexts, _, of = _distinct(mix(context * ODD + path[r, at].astype(np.uint64)))
            _, _, some, entry = _pairs(of, symbol[at], len(known))
            c = np.bincount(entry, counts[at]).astype(np.int64)
            total, kept = _retained(parameters, c, p[at[some]].astype(np.float64), of[some], len(contexts))
            held = np.flatnonzero(kept[of])
            at, of, entry = at[held], of[held], entry[held]
            p[at] = (c[entry] + parameters.prior * p[at].astype(np.float64)) / (total[of] + parameters.prior)
            context = contexts[of]
        alive = np.zeros(len(p), bool)
        alive[at] = True
        edge = np.append(0, np.cumsum(size))
        return pa.RecordBatch.from_arrays([pa.array([r["chunk"] for r in rows], pa.int64()), pa.array(np.full(len(rows), bucket, np.int64)), _cut(p, edge), _flags(alive, edge)], ["chunk", "bucket", "p", "alive"])

    return _by_bucket(flush)


_GROWN = "chunk long, bucket long, p binary, alive binary"


def _leap(level: int, reach: int, buckets: int, ends: bool):
    """Probabilities after these levels; what they add to each document; who may go on, unless the tree ends there. Positions in wide contexts wait."""

    def run(batches):
        for b in batches:
            for row in _rows(b):
                chunk = _Chunk(row)
                live, before = _live(row, chunk, level)
                wide = _wide(row, len(live))
                at, was, waits, p_waits = live[~wide], before[~wide], live[wide], before[wide]
                got = sorted(row["got"] or (), key=lambda x: x["bucket"])
                delta = np.frombuffer(row["delta"], np.float64)
                on, p = np.zeros(0, np.int64), was
                if len(at):
                    e = _Paths(chunk, at, level, reach)
                    p = np.concatenate([np.frombuffer(x["p"], np.float32) for x in got])[e.of]
                    alive = np.concatenate([np.unpackbits(np.frombuffer(x["alive"], np.uint8), count=len(x["p"]) // 4) for x in got])[e.of]
                    delta = delta + chunk.of_documents(at, np.log10(p / was.astype(np.float64)))
                    on = np.flatnonzero((alive > 0) & (e.place >= level + reach) & (not ends))
                after = np.concatenate([at[on], waits])
                order = np.argsort(after)
                yield _row(chunk=row["chunk"], alive=_packed(after, len(chunk.number)), p=np.concatenate([p[on], p_waits])[order], delta=delta, live=len(after), wide=np.packbits(order >= len(on)), n_wide=len(waits))

    return run


def _results(total: int):
    def run(batches):
        for b in batches:
            for row in _rows(b):
                n_known, base, delta = (np.frombuffer(row[c], np.float64) for c in ("n_known", "base", "delta"))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(row["keys"], pa.int64()), pa.array(np.frombuffer(row["held"], np.int8) == 1), pa.array(np.frombuffer(row["length"], np.int32).astype(np.int64)),
                        pa.array(n_known.astype(np.int64)), pa.array(np.full(len(base), total, np.int64)), pa.array(base), pa.array(base + delta),
                    ],
                    ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
                )

    return run


def score(docs: DataFrame, key: str = "doc_id", text: str = "text", parameters: TreeParameters = TreeParameters()) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every document."""
    spark, space = docs.sparkSession, Workspace(docs.sparkSession)
    width = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    by_chunk = {"bucket_by": "chunk", "buckets": width}

    def to_buckets(sent: DataFrame) -> DataFrame:
        return sent.repartition(width, "bucket").sortWithinPartitions("bucket", "chunk")

    slim = docs.select(F.col(key).cast("long").alias("key"), held_out(key).alias("held"), F.col(text).alias("text"))
    chunks = space.write("chunks", slim.mapInArrow(_chunks(parameters.chunk_bytes), _CHUNK_SCHEMA).repartition(width, "chunk"), **by_chunk)
    plain = chunks.drop("keys")
    sent = to_buckets(plain.mapInArrow(_send_symbols(width), "bucket long, chunk long, symbols binary, counts binary"))
    back = sent.mapInArrow(_by_bucket(_add(width)), "chunk long, bucket long, totals binary, names binary, tokens long, kinds long")
    got = space.write("got", back.groupBy("chunk").agg(F.collect_list(F.struct("bucket", "totals", "names")).alias("got"), F.sum("tokens").alias("tokens"), F.sum("kinds").alias("kinds")), **by_chunk)
    total, kinds = space.first(got.agg(F.coalesce(F.sum("tokens"), F.lit(0)), F.coalesce(F.sum("kinds"), F.lit(0))))
    rooted = plain.join(got.select("chunk", "got").hint("shuffle_hash"), "chunk").mapInArrow(_root(total, kinds, parameters.least_count), _ROOT + _STATE.removeprefix("chunk long"))
    root = space.write("root", rooted, **by_chunk)
    space.drop("got")
    state, states, level, buckets = root.select("chunk", "alive", "p", "delta", "live", "wide", "n_wide"), 0, 0, max(1, -(-total // parameters.bucket_tokens))

    def live_chunks(*columns: str) -> DataFrame:
        return plain.drop("known").join(state.hint("shuffle_hash"), "chunk").join(root.select("chunk", "names", "large", *columns).hint("shuffle_hash"), "chunk")

    def moved(live: DataFrame, back: DataFrame, step) -> DataFrame:
        """The next state, from what the buckets sent back."""
        nonlocal states
        got = back.groupBy("chunk").agg(F.collect_list(F.struct(*[c for c in back.columns if c not in ("chunk", "kept")])).alias("got"))
        joined = live.drop("live", "n_wide").join(got.hint("shuffle_hash"), "chunk", "left")
        states += 1
        after = space.write(f"state_{states}", joined.mapInArrow(step, _STATE), **by_chunk)
        space.drop("back", f"state_{states - 1}")
        return after

    def live_counts() -> tuple[int, int]:
        """How many positions are live, and how many of them in wide contexts."""
        return tuple(space.first(state.agg(*[F.coalesce(F.sum(c), F.lit(0)) for c in ("live", "n_wide")])))

    while parameters.depth is None or level < parameters.depth:
        count, wide = live_counts()
        if level and 4 * count <= total:
            deep = level
            while count > wide:
                reach = parameters.reach if parameters.depth is None else min(parameters.reach, parameters.depth - deep)
                few, live = max(1, -(-(count - wide) // parameters.bucket_tokens)), live_chunks()
                back = to_buckets(live.mapInArrow(_send_paths(deep + 1, reach, few), _PATHS)).mapInArrow(_grow(parameters, reach), _GROWN)
                state = moved(live, back, _leap(deep + 1, reach, few, deep + reach == parameters.depth))
                deep += reach
                count, wide = live_counts()
        if not count:
            break
        level += 1
        live = live_chunks(*(["root"] if level == 1 else []))
        # what a level sends goes out in passes of two thirds of all tokens at most, by the contexts' hashes
        turns = range(min(max(1, -(-3 * count // max(2 * total, 1))), buckets))
        back = [space.write("back", to_buckets(live.mapInArrow(_send(level, buckets, i, len(turns)), _SENT)).mapInArrow(_judge(parameters), _BACK)) for i in turns]
        back = reduce(DataFrame.unionByName, back)
        if not space.first(back.agg(F.coalesce(F.sum("kept"), F.lit(0))))[0]:
            space.drop("back")
            break
        state = moved(live, back, _advance(level, parameters, buckets))
    found = root.select("chunk", "n_known", "base").join(state.select("chunk", "delta").hint("shuffle_hash"), "chunk")
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return chunks.select("chunk", "keys", "held", "length").join(found.hint("shuffle_hash"), "chunk").mapInArrow(_results(total), schema)


def op10_suffix_tree_scores(spark, sf_dir: str) -> DataFrame:
    return score(documents(spark, sf_dir))
