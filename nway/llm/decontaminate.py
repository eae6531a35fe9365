"""Benchmark decontamination by q-gram lemma filtering and banded alignment.

Texts and items are compared as UTF-8 bytes with A-Z lowered and white space collapsed. An
item of m bytes that occurs with at most k edits shares at least m - q + 1 - k * q of its
q-grams with the text, on diagonals at most k apart. Shared q-grams are counted in
overlapping diagonal bands (each diagonal is in two, so every run of k + 1 diagonals is
inside one); bands that reach the bound are regions, and regions are verified by a banded
alignment with free ends in the text.

The item index goes to the tasks in parts of at most `PART_BYTES`, one pass over the
documents a part, so its size on an executor is bounded whatever the benchmark's.

Defined results: null or empty texts and items match nothing; items below q bytes (normalised)
identify nothing and are ignored; equal items are reported each; repeated documents are reported
each; extra columns are not returned (see `clean` for a filter that keeps all columns).
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nway.llm.arrowtext import IS_WORD, LOWER, buffers, pieces, rolling
from nway.llm.shared import Workspace, documents, identified, join_measured

Q, BUDGET = 10, 0.06
PART_BYTES = 16 << 20
_PIECE = 1 << 20


def normal(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Normalised bytes, their places in `data`, and the new offsets."""
    gap = ~IS_WORD[data]
    border = np.zeros(len(data) + 1, bool)
    border[offsets] = True
    after_gap = np.ones(len(data), bool)
    after_gap[1:] = gap[:-1]
    place = np.flatnonzero(~(gap & (after_gap | border[:-1])))
    out = LOWER[data[place]]
    out[gap[place]] = 32
    return out, place, np.searchsorted(place, offsets, "left")


def gram_of(m: int, q: int = Q, share: float = BUDGET) -> int:
    """Length of the q-grams of an item of m bytes: shorter for short items, so that the lemma leaves a bound."""
    return min(q, m // (int(m * share) + 1))


def indexes(items: list[tuple[int, str]], q: int = Q, share: float = BUDGET) -> list[ItemIndex]:
    """An index for each length of q-grams that the normalised items need."""
    groups: dict[int, list] = {}
    for key, text in items:
        raw = np.frombuffer((text or "").encode(), np.uint8)
        if len(raw):
            out, _, _ = normal(raw, np.array([0, len(raw)]))
            out = out[:-1] if len(out) and out[-1] == 32 else out
            if len(out) >= q:
                groups.setdefault(gram_of(len(out), q, share), []).append((key, out))
    return [ItemIndex(group, n, share) for n, group in sorted(groups.items())]


class ItemIndex:
    """q-grams of normalised items: sorted hashes with (item, place)."""

    def __init__(self, items: list[tuple[int, np.ndarray]], q: int, share: float):
        self.q, self.ids, self.texts = q, [key for key, _ in items], [out for _, out in items]
        size = np.array([len(t) for t in self.texts], np.int64)
        self.edits = (size * share).astype(np.int64)
        self.bound = size - q + 1 - self.edits * q
        grams = [rolling(t.astype(np.uint64) + np.uint64(1), q) for t in self.texts]
        every = np.concatenate(grams) if grams else np.zeros(0, np.uint64)
        item = np.repeat(np.arange(len(grams)), [len(g) for g in grams]).astype(np.int64)
        place = np.concatenate([np.arange(len(g)) for g in grams]).astype(np.int64) if grams else item
        order = np.argsort(every, kind="stable")
        self.grams, self.item, self.place = every[order], item[order], place[order]
        self.some = np.zeros(1 << 22, bool)
        self.some[(self.grams >> np.uint64(42)).astype(np.int64)] = True

    def regions(self, text: np.ndarray, offsets: np.ndarray):
        """(document, item, first diagonal, diagonals) of the bands that reach their bound."""
        grams = rolling(text.astype(np.uint64) + np.uint64(1), self.q)
        at = np.flatnonzero(self.some[(grams >> np.uint64(42)).astype(np.int64)]) if len(grams) else np.zeros(0, np.int64)
        left, right = np.searchsorted(self.grams, grams[at], "left"), np.searchsorted(self.grams, grams[at], "right")
        doc = np.searchsorted(offsets, at, "right") - 1
        keep = (right > left) & (at + self.q <= offsets[doc + 1])
        at, left, many, doc = at[keep], left[keep], (right - left)[keep], doc[keep]
        if not len(at):
            return
        slot = np.repeat(left, many) + np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
        item, diagonal, doc = self.item[slot], np.repeat(at, many) - self.place[slot], np.repeat(doc, many)
        width = self.edits[item] + 1
        band = np.floor_divide(diagonal, width)
        low = int(band.min()) - 1
        span = int(band.max()) - low + 2
        for shift in (0, 1):  # bands b and b - 1 both hold the diagonal
            key = (doc * len(self.ids) + item) * span + (band - shift - low)
            kind, first, count = np.unique(key, return_index=True, return_counts=True)
            for k, f, n in zip(kind, first, count, strict=True):
                if n >= self.bound[item[f]]:
                    yield int(doc[f]), int(item[f]), int((k % span + low) * width[f]), int(2 * width[f])

    def verify(self, text: np.ndarray, first: int, last: int, item: int, diagonal: int, width: int):
        """Best (edits, start, stop) of an item on these diagonals of text[first:last], or None."""
        pattern, most = self.texts[item], int(self.edits[item])
        m = len(pattern)
        c = np.arange(width + 2 * most + 1)
        base = diagonal - most
        cost = np.where((base + c >= first) & (base + c <= last), 0, m + 1).astype(np.int64)
        begin = base + c
        for i in range(m):
            t = base + i + c
            inside = (t >= first) & (t < last)
            same = np.zeros(len(c), bool)
            same[inside] = text[t[inside]] == pattern[i]
            step = np.where(inside, cost + ~same, m + 1)
            drop = np.append(cost[1:] + 1, m + 1)
            new, origin = np.where(drop < step, drop, step), np.where(drop < step, np.append(begin[1:], 0), begin)
            # skipped text bytes: each costs one and moves one diagonal on
            slope = new - c
            least = np.minimum.accumulate(slope)
            source = np.maximum.accumulate(np.where(slope == least, c, 0))
            cost, begin = least + c, origin[source]
            cost = np.where(t + 1 <= last, cost, m + 1)
            if cost.min() > most:
                return None
        best = int(np.argmin(cost))
        return (int(cost[best]), int(begin[best]), base + m + best) if cost[best] <= most else None


def _hits(items: list[tuple[int, str]], q: int, share: float):
    def run(batches):
        found_by = indexes(items, q, share)
        for b in batches:
            keys = b.column("key").to_numpy(zero_copy_only=False)
            out: list[tuple] = []
            for row, _, data, offsets in pieces(*buffers(b.column("text")), _PIECE):
                if not found_by:
                    break
                text, place, bounds = normal(data, offsets)
                found = set()
                for index in found_by:
                    for doc, item, diagonal, width in index.regions(text, bounds):
                        got = index.verify(text, int(bounds[doc]), int(bounds[doc + 1]), item, diagonal, width)
                        if got:
                            found.add((doc, index.ids[item], *got))
                if found:
                    char = np.cumsum((data & 0xC0) != 0x80)
                    for doc, item, edits, start, stop in sorted(found):
                        zero = char[offsets[doc] - 1] if offsets[doc] else 0
                        a, z = place[start], place[stop - 1]
                        out.append((int(keys[row + doc]), item, int(char[a] - 1 - zero), int(char[z] - zero), edits))
            columns = zip(*out, strict=True) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(list(v), pa.int64()) for v in columns], ["doc_id", "item_id", "start", "stop", "edits"])

    return run


def hits(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text", q: int = Q, budget: float = BUDGET) -> DataFrame:
    """(doc_id, item_id, start, stop, edits): verified occurrences in code points, overlapping bands merged."""
    slim = docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text")).filter("key is not null and text is not null")
    items = benchmark.select(F.col(item_key).cast("long").alias("k"), F.col(item_text).alias("t")).filter("k is not null and t is not null")
    size = items.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0))).first()[0]
    parts = max(1, math.ceil(size / PART_BYTES))
    found = None
    for i in range(parts):
        part = [(r[0], r[1]) for r in items.filter(F.pmod(F.xxhash64("k", "t"), F.lit(parts)) == i).collect()]
        rows = slim.mapInArrow(_hits(part, q, budget), "doc_id long, item_id long, start long, stop long, edits long")
        found = rows if found is None else found.unionByName(rows)
    return found


def contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """One row a (doc_id, item_id): occurrences and the best of them."""
    return hits(docs, benchmark, **options).groupBy("doc_id", "item_id").agg(
        F.count("*").alias("n_regions"), F.min(F.struct("edits", "start", "stop")).alias("best")
    ).select("doc_id", "item_id", "n_regions", "best.edits", "best.start", "best.stop")


def clean(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """docs without the rows that hold a benchmark item; other rows under the same id, or without one, stay."""
    space = Workspace(docs.sparkSession)
    rows, row = identified(space, docs, key)
    bad = space.write("contaminated", hits(rows, benchmark, key=row, **options).select(F.col("doc_id").alias(row)).distinct())
    return join_measured(rows, bad, row, "left_anti", 16).select(*(f"`{c}`" for c in docs.columns))


def op1_decontamination(spark, sf_dir: str) -> DataFrame:
    return contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
