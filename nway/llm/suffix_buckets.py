"""Exact substring deduplication of bytes with bucket-pointer refined suffix arrays.

A string of `width` bytes is represented by its anchor, the run of `gram` bytes inside it
with the least hash; consecutive windows with one anchor form a block. Only blocks whose
anchor occurs again can hold a repeat. Equal blocks collapse to their first occurrence,
the others are covered as a whole. The first occurrences that share an anchor with a
different block go, as byte segments, to the task of their anchor, where the suffixes of
all segments are sorted by bucket-pointer refinement: initial buckets by a q-gram, each
bucket refined by the bucket identifiers at later offsets, and every refinement reused by
the next. Suffixes that end in one bucket at depth `width` are equal windows.

A hot anchor is dealt over several tasks; windows that are first within such a task are
settled by one more aggregation over their content fingerprints, so no group lands in one
task. A byte is removed if a window over it also starts earlier (smaller id, or same id and
earlier start), judged on the input.

Defined results: null text is empty; a null id ranks as the smallest; rows with equal ids
are separate documents, ranked by a hash of their content (equal rows in either order);
extra columns pass through, and the columns added replace columns of those names; an empty
table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nway.llm.arrowtext import BYTE_CODE, BYTE_CODE_2, ODD_2, as_signed, buffers, mix, pieces, rolling, sliding_argmin
from nway.llm.shared import Workspace, documents, fresh, identified

WIDTH, GRAM = 100, 32
#: Segments of one anchor that a task takes before the anchor is dealt over several.
GROUP = 1000
#: Bytes of segments that are sorted together.
SORT_BYTES = 1 << 20
_PIECE = 1 << 20


def _blocks(data: np.ndarray, offsets: np.ndarray, width: int, gram: int):
    """(first window, windows, text, anchor hash) of every block; windows as byte positions."""
    grams = rolling(BYTE_CODE[data], gram)
    anchor = sliding_argmin(grams, width - gram + 1)
    n = len(anchor)
    z = np.zeros(0, np.int64)
    if not n:
        return z, z, z, np.zeros(0, np.uint64)
    # windows that would cross a text's end do not exist
    edge = np.zeros(n + 1, np.int64)
    ends = offsets[1:-1]
    low, high = np.clip(ends - width + 1, 0, n), np.clip(ends, 0, n)
    np.add.at(edge, low, 1)
    np.add.at(edge, high, -1)
    real = np.cumsum(edge)[:n] == 0
    change = np.ones(n, bool)
    change[1:] = (anchor[1:] != anchor[:-1]) | ~real[:-1]
    first = np.flatnonzero(change & real)
    stop = np.flatnonzero(np.append(change[1:] | ~real[1:], True) & real) + 1
    return first, stop - first, np.searchsorted(offsets, first, "right") - 1, grams[anchor[first]]


def _anchors(width: int, gram: int):
    def run(batches):
        for b in batches:
            keys = b.column("key").to_numpy(zero_copy_only=False)
            for row, _, data, offsets in pieces(*buffers(b.column("text")), _PIECE):
                _, _, text, fp = _blocks(data, offsets, width, gram)
                if len(fp):
                    yield pa.RecordBatch.from_arrays([pa.array(as_signed(fp)), pa.array(keys[row + text])], ["fp", "key"])

    return run


def _prefix_hash(data: np.ndarray, code: np.ndarray, base: int):
    """Function giving the polynomial hashes of byte ranges (start, length)."""
    inverse = np.uint64(pow(base, -1, 2**64))
    power = np.full(len(data) + 1, np.uint64(base))
    power[:1] = 1
    power = np.multiply.accumulate(power)
    back = np.full(len(data) + 1, inverse)
    back[:1] = 1
    back = np.multiply.accumulate(back)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(code[data] * power[:-1], out=total[1:])
    return lambda start, length: mix((total[start + length] - total[start]) * back[start] + length.astype(np.uint64))


def _flagged_blocks(width: int, gram: int):
    def run(batches):
        for b in batches:
            keys = b.column("key").to_numpy(zero_copy_only=False)
            lists = b.column("fps")
            bounds, values = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False).view(np.uint64)
            for row, last, data, offsets in pieces(*buffers(b.column("text")), _PIECE):
                first, count, text, fp = _blocks(data, offsets, width, gram)
                if not len(fp):
                    continue
                of = np.repeat(np.arange(last - row), np.diff(bounds[row : last + 1])).astype(np.uint64)
                hit = np.isin(mix(fp + text.astype(np.uint64) * ODD_2), mix(values[bounds[row] : bounds[last]] + of * ODD_2))
                first, count, text, fp = first[hit], count[hit], text[hit], fp[hit]
                span = count + width - 1
                one, two = _prefix_hash(data, BYTE_CODE, 0x9E3779B97F4A7C15), _prefix_hash(data, BYTE_CODE_2, 0xD6E8FEB86659FD93)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(as_signed(fp)), pa.array(as_signed(one(first, span))),
                        pa.array((two(first, span) >> np.uint64(32)).astype(np.uint32).view(np.int32)),
                        pa.array(keys[row + text]), pa.array(first - offsets[text]), pa.array(count),
                    ],
                    ["fp", "b1", "b2", "key", "start", "windows"],
                )

    return run


def _segments(width: int):
    """Bytes of the listed blocks of each text."""

    def run(batches):
        for b in batches:
            keys = b.column("key").to_numpy(zero_copy_only=False)
            data, offsets = buffers(b.column("text"))
            bounds, blocks = b.column("blocks").offsets.to_numpy(), b.column("blocks").values
            row = np.repeat(np.arange(b.num_rows), np.diff(bounds))
            fp, deal, start, windows = (blocks.field(c).to_numpy(zero_copy_only=False)[bounds[0] : bounds[-1]] for c in ("fp", "deal", "start", "windows"))
            begin = offsets[row] + start
            stop = np.minimum(offsets[row + 1], begin + windows + width - 1)
            # a batch out for every few megabytes of segments
            part = np.cumsum(stop - begin) // _PIECE
            edge = np.flatnonzero(np.append(True, part[1:] != part[:-1])) if len(part) else np.zeros(0, np.int64)
            for a, z in zip(edge, np.append(edge[1:], len(part)), strict=True):
                raw = [data[x:y].tobytes() for x, y in zip(begin[a:z], stop[a:z], strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(fp[a:z], pa.int64()), pa.array(deal[a:z], pa.int32()), pa.array(keys[row[a:z]], pa.int64()), pa.array(start[a:z], pa.int64()), pa.array(raw, pa.binary())],
                    ["fp", "deal", "key", "start", "segment"],
                )

    return run


def refine(data: np.ndarray, length_left: np.ndarray, width: int, q: int = 8) -> np.ndarray:
    """Bucket of every position with `width` bytes left (else -1), in lexicographic order of those bytes.

    Buckets by q bytes are refined with the bucket identifiers q, 2q, 4q, ... positions
    later; only positions in buckets of several members are sorted again, and the
    identifiers that a pass writes are what the next pass reads.
    """
    n = len(data)
    bucket = np.full(n, -1, np.int64)
    whole = np.flatnonzero(length_left >= min(q, width))
    if not len(whole):
        return bucket
    depth = min(q, width)
    code = np.zeros(len(whole), np.uint64)
    for k in range(depth):
        code = (code << np.uint64(8)) | data[whole + k]
    bucket[whole] = _numbered(code)
    while depth < width:
        step = min(depth, width - depth)
        whole = np.flatnonzero(length_left >= depth + step)
        own = bucket[whole]
        size = np.bincount(own) if len(own) else np.zeros(0, np.int64)
        many = size[own] > 1
        active = whole[many]
        # identifiers stay in order: a bucket's members get its first place plus their rank in it
        first = np.cumsum(size) - size
        fresh = np.full(n, -1, np.int64)
        fresh[whole[~many]] = first[own[~many]]
        if len(active):
            mine, later = bucket[active], bucket[active + step]
            order = np.argsort(mine * (int(bucket.max()) + 1) + later, kind="stable")
            a, c = mine[order], later[order]
            new = np.ones(len(order), bool)
            new[1:] = (a[1:] != a[:-1]) | (c[1:] != c[:-1])
            place = np.arange(len(order))
            head = np.maximum.accumulate(np.where(new, place, 0))
            start_of = np.maximum.accumulate(np.where(np.append(True, a[1:] != a[:-1]), place, 0))
            fresh[active[order]] = first[a] + head - start_of
        bucket = fresh
        depth += step
    return bucket


def _numbered(code: np.ndarray) -> np.ndarray:
    order = np.argsort(code, kind="stable")
    new = np.ones(len(code), np.int64)
    new[1:] = code[order][1:] != code[order][:-1]
    out = np.empty(len(code), np.int64)
    out[order] = np.cumsum(new) - 1
    return out


def _settle(width: int):
    """Sorts the segments of whole groups; covered runs, and open windows of dealt groups."""

    def flush(fps, keys, starts, raws, dealt):
        sizes = np.array([len(x) for x in raws], np.int64)
        data = np.frombuffer(b"".join(raws), np.uint8)
        begin = np.cumsum(sizes) - sizes
        owner = np.repeat(np.arange(len(raws)), sizes)
        left = (begin + sizes)[owner] - np.arange(len(data))
        bucket = refine(data, left, width)
        at = np.flatnonzero(bucket >= 0)
        own = owner[at]
        key, start = np.array(keys, np.int64)[own], np.array(starts, np.int64)[own] + at - begin[own]
        order = np.lexsort((start, key, bucket[at]))
        b, k, s = bucket[at][order], key[order], start[order]
        lead = np.ones(len(order), bool)
        lead[1:] = b[1:] != b[:-1]
        head = np.maximum.accumulate(np.where(lead, np.arange(len(order)), 0))
        later = (k != k[head]) | (s != s[head])
        open_ = ~later & np.array(dealt, bool)[own[order]]
        ck, cs = k[later], s[later]
        run = np.lexsort((cs, ck))
        ck, cs = ck[run], cs[run]
        border = np.ones(len(ck), bool)
        border[1:] = (ck[1:] != ck[:-1]) | (cs[1:] > cs[:-1] + width)
        first = np.flatnonzero(border)
        last = np.append(first[1:], len(ck)) - 1 if len(ck) else first
        empty = np.zeros(len(first), np.int64)
        yield pa.RecordBatch.from_arrays(
            [pa.array(ck[first]), pa.array(cs[first]), pa.array(cs[last] + width), pa.array([None] * len(first), pa.int64()), pa.array(empty)],
            ["key", "start", "stop", "w1", "w2"],
        )
        if open_.any():
            where = at[order][open_]
            one, two = _prefix_hash(data, BYTE_CODE, 0x9E3779B97F4A7C15), _prefix_hash(data, BYTE_CODE_2, 0xD6E8FEB86659FD93)
            wide = np.full(len(where), width)
            yield pa.RecordBatch.from_arrays(
                [pa.array(k[open_]), pa.array(s[open_]), pa.array(s[open_] + width), pa.array(as_signed(one(where, wide))), pa.array(as_signed(two(where, wide)))],
                ["key", "start", "stop", "w1", "w2"],
            )

    def run(batches):
        held: list[list] = [[], [], [], [], []]
        total, group = 0, None
        for b in batches:
            fps, deals = b.column("fp").to_pylist(), b.column("deal").to_pylist()
            for fp, deal, key, start, raw in zip(fps, deals, b.column("key").to_pylist(), b.column("start").to_pylist(), b.column("segment").to_pylist(), strict=True):
                if total > SORT_BYTES and (fp, deal) != group:
                    yield from flush(*held)
                    held, total = [[], [], [], [], []], 0
                group = (fp, deal)
                for part, v in zip(held, (fp, key, start, raw, deal >= 0), strict=True):
                    part.append(v)
                total += len(raw)
        if held[0]:
            yield from flush(*held)

    return run


def _cut(text_name: str, runs_name: str):
    def run(batches):
        for b in batches:
            lists = b.column(runs_name)
            bounds, runs = lists.offsets.to_numpy(), lists.values
            starts, stops = (runs.field(c).to_numpy(zero_copy_only=False) for c in ("start", "stop"))
            empty = lists.is_null().to_numpy(zero_copy_only=False)
            data, offsets = buffers(b.column(text_name))
            n_removed, n_spans, kept = [], [], []
            for i in range(b.num_rows):
                whole = data[offsets[i] : offsets[i + 1]]
                if empty[i] or bounds[i] == bounds[i + 1]:
                    n_removed.append(0)
                    n_spans.append(0)
                    kept.append(whole.tobytes())
                    continue
                start, stop = starts[bounds[i] : bounds[i + 1]], stops[bounds[i] : bounds[i + 1]]
                order = np.argsort(start, kind="stable")
                start, reach = start[order], np.maximum.accumulate(stop[order])
                lead = np.flatnonzero(np.append(True, start[1:] > reach[:-1]))
                a, z = start[lead], reach[np.append(lead[1:] - 1, len(start) - 1)]
                n_removed.append(int((z - a).sum()))
                n_spans.append(len(a))
                kept.append(b"".join(whole[x:y].tobytes() for x, y in zip(np.append(0, z), np.append(a, len(whole)), strict=True)))
            names = [c for c in b.schema.names if c != runs_name]
            counts = (np.diff(offsets), n_removed, n_spans)
            yield pa.RecordBatch.from_arrays(
                [*(b.column(c) for c in names), *(pa.array(x, pa.int64()) for x in counts), pa.array(kept, pa.binary())],
                [*names, "n_bytes", "n_removed", "n_spans", "kept_bytes"],
            )

    return run


def deduplicate(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = WIDTH, gram: int = GRAM, group: int = GROUP) -> DataFrame:
    """docs with n_bytes, n_removed, n_spans and kept_bytes (binary: a cut may split a character)."""
    added = ("n_bytes", "n_removed", "n_spans", "kept_bytes")
    space = Workspace(docs.sparkSession)
    docs, row = identified(space, docs.drop(*added), key)
    slim = docs.select(F.col(row).alias("key"), F.col(text).alias("text"))
    found = space.write("anchors", slim.mapInArrow(_anchors(width, gram), "fp long, key long"))
    # written on its own, so that the join below can split a hot anchor's partition
    again = space.write("again", found.groupBy("fp").agg(F.count("*").alias("n")).filter("n > 1").select("fp"))
    flagged = space.write("flagged", found.join(again, "fp").groupBy("key").agg(F.collect_set("fp").alias("fps")))
    space.drop("anchors", "again")
    blocks = space.write("blocks", slim.join(flagged, "key").mapInArrow(_flagged_blocks(width, gram), "fp long, b1 long, b2 int, key long, start long, windows long"))
    space.drop("flagged")
    same = ["fp", "b1", "b2"]
    kinds = space.write("kinds", blocks.groupBy(*same).agg(F.count("*").alias("n"), F.min(F.struct("key", "start", "windows")).alias("first")))
    # every occurrence but the first of its kind is covered as a whole
    copies = blocks.join(kinds.filter("n > 1"), same).filter((F.col("key") != F.col("first.key")) | (F.col("start") != F.col("first.start")))
    whole = space.write("whole", copies.select("key", "start", (F.col("start") + F.col("windows") + width - 1).alias("stop")))
    space.drop("blocks")
    shared = kinds.groupBy("fp").agg(F.count("*").alias("kinds")).filter("kinds > 1")
    deals = F.ceil(F.col("kinds") / group).cast("int")
    deal = F.when(deals > 1, F.pmod(F.xxhash64("first.key", "first.start"), deals).cast("int")).otherwise(-1)
    wanted = kinds.join(shared, "fp").select(F.col("first.key").alias("key"), F.struct("fp", deal.alias("deal"), F.col("first.start").alias("start"), F.col("first.windows").alias("windows")).alias("block"))
    lists = space.write("lists", wanted.groupBy("key").agg(F.collect_set("block").alias("blocks")))
    space.drop("kinds")
    segments = slim.join(lists, "key").mapInArrow(_segments(width), "fp long, deal int, key long, start long, segment binary")
    parts = max(docs.sparkSession.sparkContext.defaultParallelism, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    sorted_ = segments.repartition(parts, "fp", "deal").sortWithinPartitions("fp", "deal")
    settled = space.write("settled", sorted_.mapInArrow(_settle(width), "key long, start long, stop long, w1 long, w2 long"))
    space.drop("lists")
    open_ = settled.filter("w1 is not null")
    first = open_.groupBy("w1", "w2").agg(F.count("*").alias("n"), F.min(F.struct("key", "start")).alias("first")).filter("n > 1")
    more = open_.join(first, ["w1", "w2"]).filter((F.col("key") != F.col("first.key")) | (F.col("start") != F.col("first.start"))).select("key", "start", "stop")
    runs = whole.unionByName(settled.filter("w1 is null").select("key", "start", "stop")).unionByName(more)
    at = fresh(docs, "runs")
    lists_of = space.write("runs", runs.groupBy("key").agg(F.collect_set(F.struct("start", "stop")).alias(at)))
    space.drop("whole", "settled")
    own = [f for f in docs.schema.fields if f.name != row]
    schema = T.StructType(list(own))
    for name in added[:3]:
        schema = schema.add(name, "long")
    plain = docs.join(lists_of.withColumnRenamed("key", row), row, "left").select(*(f"`{f.name}`" for f in own), at)
    return plain.mapInArrow(_cut(text, at), schema.add("kept_bytes", "binary"))


def op5_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    cut = deduplicate(documents(spark, sf_dir).select("doc_id", "text"))
    return cut.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept_bytes", 256).alias("kept_sha256"))


def brute_force(rows: list[tuple[int, str | None]], width: int = WIDTH) -> dict[int, tuple[int, int, int, str]]:
    """The definition itself, for tests: {id: (n_bytes, n_removed, n_spans, sha256)}; ids are distinct."""
    seen: set[bytes] = set()
    out = {}
    for key, text in sorted(rows, key=lambda r: r[0]):
        raw = (text or "").encode()
        gone = bytearray(len(raw))
        for i in range(len(raw) - width + 1):
            s = raw[i : i + width]
            if s in seen:
                gone[i : i + width] = b"\x01" * width
            seen.add(s)
        spans = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        out[key] = (len(raw), sum(gone), spans, hashlib.sha256(bytes(c for c, g in zip(raw, gone, strict=True) if not g)).hexdigest())
    return out
