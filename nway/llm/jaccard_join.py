"""Size-aware heavy-light similarity join of shingle sets, up to connected components.

Two sets link when 100 * |A and B| >= percent * |A or B|. Equal sets collapse to a class
first. Classes are split by size at a boundary that the cost model chooses from the size
histogram:

* light: every pair of sizes fixes the overlap it needs, so each light set lists its
  subsets of that size; two sets with a common subset link, no verification needed;
* heavy: heavy sets scan the inverted lists of their shingles. With shingles in one global
  order, only the first |A| - need + 1 lists of a set can hold a partner first; frequent
  shingles (counted over all documents) come last, which keeps passages that many
  documents share out of those lists. Members of overlapping lists meet in the group of
  the lists' least member, split by length band, and are compared there exactly.

A parity sketch of each set is compared in those groups first: two sketches differ in no
more bits than their sets in shingles. Pairs that stay possible span components, and whole
sets meet once, in the group of their component. Large groups are
dealt into tiles of bounded size whose pairs meet in different tasks; a task reports only a
spanning forest of the links it finds, so output stays linear in the members.

Defined results: null or empty text, or text without words, has the empty set and links
with nothing, itself included in its own component; repeated ids are separate rows that
share the id; a null id ranks as the smallest; extra columns are not returned; an empty
table gives no rows.
"""

from __future__ import annotations

import itertools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nway.llm.arrowtext import LOWER, ODD, ODD_2, as_signed, buffers, mix, pieces, rolling, word_hashes, words
from nway.llm.components import components
from nway.llm.fingerprint_log import row_key
from nway.llm.shared import Workspace, documents, identified, join_measured

SHINGLE, PERCENT = 4, 85
#: Share of the shingle space (its lowest hashes, which prefixes come from) whose frequencies are counted.
REGION = 0.2
#: Share of the shingle space that is kept of each set; sets of at most WHOLE shingles are kept whole.
KEPT, WHOLE = 0.3, 256
#: A shingle in more documents than this (copies counted) is frequent, whatever their number: with a share of them, lists would grow with the input.
FREQUENT = 8
#: Most frequent shingles that are listed; the order of the rest does not use their frequency.
FREQUENT_MOST = 1 << 18
#: Members and shingles (by the band's largest size) of a tile.
TILE, TILE_SHINGLES = 1024, 1 << 19
#: Shingles (or 64 bits of sketches) of each side that are compared at a time.
COMPARED = 1 << 16
#: Bytes of text whose sets are built at a time.
BUILT_BYTES = 1 << 19


def need(n: int, m: int, percent: int = PERCENT) -> int:
    """Least overlap of linked sets of these sizes."""
    return -(-percent * (n + m) // (100 + percent))


def _sets(data: np.ndarray, offsets: np.ndarray, k: int):
    """Sorted distinct shingle hashes of each text."""
    low = LOWER[data]
    start, end, text = words(low, offsets)
    hashes = word_hashes(low, start, end)
    grams = rolling(hashes, k)
    bound = np.searchsorted(text, np.arange(len(offsets)), "left")
    for i in range(len(offsets) - 1):
        a, b = int(bound[i]), int(bound[i + 1])
        if b - a >= k:
            yield np.unique(grams[a : b - k + 1])
        elif b > a:
            yield mix(rolling(hashes[a:b], b - a) + np.uint64(b - a))
        else:
            yield np.zeros(0, np.uint64)


def _identity(s: np.ndarray) -> int:
    return int(rolling(s, len(s))[0].view(np.int64)) if len(s) else 0


def _columns(names, kinds, held):
    return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(held, kinds, strict=True)], names)


def _below(s: np.ndarray, share: float) -> np.ndarray:
    return s[: np.searchsorted(s, np.uint64(int(share * 2**64)))]


def _sketch(s: np.ndarray) -> np.ndarray:
    """Parities of the set's shingles by their lowest bits, a power of two of them and one a shingle at least."""
    bits = max(64, 1 << (len(s) - 1).bit_length())
    odd = np.bincount((s & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.uint64)


def _folded(sketch: np.ndarray, length: int) -> np.ndarray:
    """The sketch that the same set has in a shorter length."""
    while len(sketch) > length:
        sketch = sketch[: len(sketch) // 2] ^ sketch[len(sketch) // 2 :]
    return sketch


def _rows(k: int):
    """(key, n, fp, part, sketch) of each text; part is the set, or its lowest hashes if it is large."""

    def run(batches):
        for b in batches:
            for first, last, data, offsets in pieces(*buffers(b.column("text")), BUILT_BYTES):
                n, fp, part, sketch = [], [], [], []
                for s in _sets(data, offsets, k):
                    n.append(len(s))
                    fp.append(_identity(s))
                    part.append((s if len(s) <= WHOLE else _below(s, KEPT)).tobytes())
                    sketch.append(_sketch(s).tobytes())
                yield pa.RecordBatch.from_arrays(
                    [b.column("key").slice(first, last - first), pa.array(n, pa.int64()), pa.array(fp, pa.int64()), pa.array(part, pa.binary()), pa.array(sketch, pa.binary())],
                    ["key", "n", "fp", "part", "sketch"],
                )

    return run


def _parts(b):
    """(fp, n, part) of each set of a batch of rows, equal sets once."""
    seen: set[int] = set()
    for fp, n, part in zip(*(b.column(c).to_pylist() for c in ("fp", "n", "part")), strict=True):
        if n and fp not in seen:
            seen.add(fp)
            yield fp, n, np.frombuffer(part, np.uint64)


def _region_counts(batches):
    for b in batches:
        parts = [_below(np.frombuffer(x, np.uint64), REGION) for x in b.column("part").to_pylist()]
        token, count = np.unique(np.concatenate(parts).astype(np.uint32), return_counts=True) if parts else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(token.view(np.int32)), pa.array(count.astype(np.int32))], ["token", "c"])


def _last(s: np.ndarray, frequent: np.ndarray) -> np.ndarray:
    """Which shingles of s are frequent, by their images in 32 bits."""
    if not len(frequent):
        return np.zeros(len(s), bool)
    image = s.astype(np.uint32)
    return frequent[np.minimum(np.searchsorted(frequent, image), len(frequent) - 1)] == image


def _prefixes(percent: int, frequent: np.ndarray, least: int):
    """(token, fp) of the lists that a set of at least `least` shingles enters; token null if the kept part is too short to tell."""

    def run(batches):
        for b in batches:
            tokens, fps, short = [np.zeros(0, np.uint64)], [], []
            for fp, n, s in _parts(b):
                if n < max(least, 1):
                    continue
                take = n - -(-percent * n // 100) + 1
                late = _last(s, frequent)
                order = s[~late]
                if len(order) < take:
                    if len(s) < n:
                        short.append((None, fp))
                        continue
                    order = np.concatenate([order, s[late]])
                tokens.append(order[:take])
                fps.append(fp)
            width = [len(t) for t in tokens[1:]]
            yield pa.RecordBatch.from_arrays([pa.array(as_signed(np.concatenate(tokens))), pa.array(np.repeat(np.array(fps, np.int64), width))], ["token", "fp"])
            if short:
                yield _columns(["token", "fp"], [pa.int64()] * 2, zip(*short, strict=True))

    return run


def _long_prefixes(percent: int, frequent: np.ndarray):
    """The lists of whole sets (fp, n, tokens)."""

    def run(batches):
        for b in batches:
            for fp, n, held in zip(*(b.column(c).to_pylist() for c in ("fp", "n", "tokens")), strict=True):
                s = np.frombuffer(held, np.uint64)
                late = _last(s, frequent)
                t = as_signed(np.concatenate([s[~late], s[late]])[: n - -(-percent * n // 100) + 1])
                yield pa.RecordBatch.from_arrays([pa.array(t), pa.array(np.full(len(t), fp, np.int64))], ["token", "fp"])

    return run


def _subsets(percent: int, most: int):
    """(part, check, fp, side) of the fixed-size subsets of light sets, by two independent hashes; side 0 and 1 for the smaller and the larger size, 2 for equal ones."""

    def run(batches):
        for b in batches:
            parts, checks, fps, sides = [], [], [], []
            for fp, n, s in _parts(b):
                if n > most:
                    continue
                for m in range(percent * n // 100, most + 1):
                    c = need(n, m, percent)
                    if m < 1 or c > min(n, m) or (n == m == c):
                        continue
                    tag = np.uint64(min(n, m) * 4096 + max(n, m))
                    gone = np.array(list(itertools.combinations(range(n), n - c)), np.int64).reshape(-1, n - c)
                    mask = np.ones((len(gone), n), bool)
                    np.put_along_axis(mask, gone, False, 1)
                    # order-free hash of a subset: sum of mixed members
                    key = mix((mask * mix(s + tag * ODD)).sum(1, dtype=np.uint64) + tag)
                    parts.append(key)
                    checks.append(mix((mask * mix(s * ODD_2 ^ tag)).sum(1, dtype=np.uint64)))
                    fps += [fp] * len(key)
                    sides += [2 if n == m else int(n > m)] * len(key)
            if parts:
                yield pa.RecordBatch.from_arrays([pa.array(as_signed(np.concatenate(parts))), pa.array(as_signed(np.concatenate(checks))), pa.array(fps, pa.int64()), pa.array(sides, pa.int32())], ["part", "check", "fp", "side"])

    return run


def _members(k: int):
    """(fp, n, tokens): the whole set."""

    def run(batches):
        for b in batches:
            want, size = b.column("fp").to_pylist(), b.column("n").to_pylist()
            for first, _, data, offsets in pieces(*buffers(b.column("text")), BUILT_BYTES):
                rows = []
                for i, s in enumerate(_sets(data, offsets, k), first):
                    if _identity(s) == want[i]:  # another text under the same id is not this set
                        rows.append((want[i], size[i], s.tobytes()))
                if rows:
                    yield _columns(["fp", "n", "tokens"], [pa.int64(), pa.int64(), pa.binary()], zip(*rows, strict=True))

    return run


def _runs(sets: list[np.ndarray], first: int):
    """(start, stop) of runs of sets of about COMPARED shingles."""
    run = np.cumsum([len(s) for s in sets]) // COMPARED if sets else np.zeros(0, np.int64)
    edge = np.flatnonzero(np.append(True, run[1:] != run[:-1])) if len(run) else np.zeros(0, np.int64)
    return [(int(x) + first, int(y) + first) for x, y in zip(edge, np.append(edge[1:], len(run)))]


def _linked_by_runs(sets: list[np.ndarray], left: int, within: bool, size: np.ndarray, percent: int, part: bool):
    """_linked() over runs of sets, so that memory is bounded whatever the sets' sizes."""
    mine, others = _runs(sets[:left], 0), _runs(sets[left:], left)
    pairs = [(x, y) for i, x in enumerate(mine) for y in mine[i:]] if within else [(x, y) for x in mine for y in others]
    for (a, z), (c, e) in pairs:
        same = (a, z) == (c, e)
        held = size[a:z] if same else np.concatenate([size[a:z], size[c:e]])
        for i, j in _linked(sets[a:z], None if same else sets[c:e], held, percent, part):
            yield a + i, a + j if same else c + j - (z - a)


def _linked(a: list[np.ndarray], b: list[np.ndarray] | None, size: np.ndarray, percent: int, part: bool):
    """Index pairs of linked sets of two lists (or within one), by counting over inverted lists.

    With `part` the lists hold the sets' sketches: a pair stays possible unless they differ
    in more bits than linked sets may differ in shingles.
    """
    sets = a if b is None else a + b
    if part:
        least = min(len(s) for s in sets)
        wide = np.stack([_folded(s, least) for s in sets])
    else:
        held = np.array([len(s) for s in sets])
        token = np.concatenate(sets)
        owner = np.repeat(np.arange(len(sets)), held)
        _, number, times = np.unique(token, return_inverse=True, return_counts=True)
        met = np.cumsum(times > 1) - 1  # shingles of one set only never count
        owner, number = owner[times[number] > 1], met[number[times[number] > 1]]
        wide = np.zeros((len(sets), int(number.max(initial=0)) // 64 + 1), np.uint64)
        np.bitwise_or.at(wide, (owner, number >> 6), np.uint64(1) << (number & 63).astype(np.uint64))
    for i in range(len(a)):
        other = np.arange(i + 1, len(a)) if b is None else np.arange(len(a), len(sets))
        other = other[(100 * np.minimum(size[i], size[other]) >= percent * np.maximum(size[i], size[other]))]
        if len(other):
            whole = size[i] + size[other]
            if part:
                good = np.bitwise_count(wide[i] ^ wide[other]).sum(1) <= whole - 2 * -(-percent * whole // (100 + percent))
            else:
                common = np.bitwise_count(wide[i] & wide[other]).sum(1)
                good = 100 * common >= percent * (whole - common)
            for j in other[good]:
                yield i, int(j)


def _compare(percent: int, part: bool):
    """Spanning forest of the links within each (pivot, band, tile pair) of a sorted partition.

    With `part`, links are pairs that stay possible.
    """
    names = ["a", "b"]

    def forest(rows):
        left = [r for r in rows if r[0] in (0, 2)]
        right = [r for r in rows if r[0] == 1]
        within = any(r[0] == 2 for r in rows)
        if len(left) + len(right) < 2 or (not within and not (left and right)):
            return []
        every = left + right
        parent = list(range(len(every)))

        def root(x):
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        out = []
        sets = [np.frombuffer(r[2], np.uint64) for r in every]
        size = np.array([r[3] for r in every], np.int64)
        for i, j in _linked_by_runs(sets, len(left), within, size, percent, part):
            x, y = root(i), root(j)
            if x != y:
                parent[max(x, y)] = min(x, y)
                out.append((every[i][1], every[j][1]))
        return out

    def run(batches):
        group, rows, links = None, [], []
        for b in batches:
            for key, role, fp, tokens, n in zip(*(b.column(c).to_pylist() for c in ("place", "role", "fp", "tokens", "n")), strict=True):
                if key != group:
                    links += forest(rows)
                    group, rows = key, []
                rows.append((role, fp, tokens, n))
            if len(links) > 5000:
                yield _columns(names, [pa.int64()] * len(names), zip(*links, strict=True))
                links = []
        links += forest(rows)
        if links:
            yield _columns(names, [pa.int64()] * len(names), zip(*links, strict=True))

    return run


def choose_boundary(histogram: dict[int, int], percent: int = PERCENT, ceiling: int = 40) -> int:
    """Largest light size at least total cost: subsets listed by light sets against lists scanned by heavy ones."""
    total = {n: c for n, c in histogram.items() if n}
    subsets = lambda n, most: sum(math.comb(n, need(n, m, percent)) for m in range(max(1, percent * n // 100), most + 1) if need(n, m, percent) <= min(n, m))
    scans = lambda n: n - -(-percent * n // 100) + 1
    cost = {}
    for s in range(ceiling + 1):
        light = sum(c * subsets(n, s) for n, c in total.items() if n <= s)
        heavy = sum(c * 3 * scans(n) for n, c in total.items() if 100 * n >= percent * (s + 1))
        cost[s] = light + heavy
    return min(cost, key=lambda s: (cost[s], s))


def _dealt(space: Workspace, met: DataFrame, percent: int) -> DataFrame:
    """(fp, place, role) of the members of groups (pivot, fp, n), by length band and pair of tiles."""
    step = math.log(100 / percent)
    band = F.floor(F.log(F.col("n").cast("double")) / step + 1e-9).cast("int")
    # a pair of one band meets in that band's group; the next band's group is for pairs across the two
    both = met.withColumn("at", F.explode(F.array(F.struct(band.alias("band"), F.lit(True).alias("own")), F.struct((band + 1).alias("band"), F.lit(False).alias("own")))))
    groups = space.write("groups", both.select("pivot", "fp", "at.*"))
    sized = space.write("sized", groups.groupBy("pivot", "band").agg(F.count("*").alias("size"), F.bool_or("own").alias("own")).filter("size > 1 and own").drop("own"))
    live = groups.join(sized, ["pivot", "band"]).select("pivot", "band", "fp", "size")
    held = F.greatest(F.lit(16.0), F.least(F.lit(float(TILE)), TILE_SHINGLES / F.exp((F.col("band") + 1) * step)))
    tile = F.pmod(F.xxhash64("fp"), F.col("tiles")).cast("int")
    return (
        live.withColumn("tiles", F.ceil(F.col("size") / held).cast("int")).withColumn("own", tile)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
        .select(
            "fp", F.xxhash64("pivot", "band", F.least("own", "other"), F.greatest("own", "other")).alias("place"),
            F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1).alias("role"),
        )
    )


def _slots(lists: DataFrame, frequent: np.ndarray, width: int) -> DataFrame:
    """(slot, hot, fp) of the lists: a token is its own slot; a frequent one has `width` slots and its token in hot.

    Two tokens in one slot would share a pivot, which adds candidates only.
    """
    images = lists.sparkSession.createDataFrame([(int(x),) for x in frequent], "image long")  # FREQUENT_MOST at most
    salt = F.xxhash64("token", F.pmod(F.xxhash64("fp"), F.lit(width)))
    known = lists.join(F.broadcast(images), F.col("token").bitwiseAND(F.lit(0xFFFFFFFF)) == F.col("image"), "left")
    return known.select(F.when(F.col("image").isNull(), F.col("token")).otherwise(salt).alias("slot"), F.when(F.col("image").isNotNull(), F.col("token")).alias("hot"), "fp")


def _with_pivots(slots: DataFrame) -> DataFrame:
    """(pivot, fp) of the lists of two sets or more: the least set of each token. Slots are bucketed, so no row moves."""
    local = slots.groupBy("slot").agg(F.min("hot").alias("hot"), F.min("fp").alias("low"), F.max("fp").alias("high"))
    whole = local.filter("hot is not null").groupBy("hot").agg(F.min("low").alias("least"), F.max("high").alias("most"))  # a row a frequent token
    ends = local.join(F.broadcast(whole), "hot", "left").select("slot", F.coalesce("least", "low").alias("pivot"), F.coalesce("most", "high").alias("far"))
    return slots.join(ends.filter("pivot < far").hint("merge"), "slot").select("pivot", "fp")


def join_components(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of docs."""
    spark, space = docs.sparkSession, Workspace(docs.sparkSession)
    slim = docs.select(row_key(key).alias("key"), F.col(text).alias("text"))
    sets = space.write("sets", slim.mapInArrow(_rows(shingle), "key long, n long, fp long, part binary, sketch binary"))
    rows = space.write("rows", sets.drop("part"))
    classes = space.write("classes", rows.filter("n > 0").groupBy("fp", "n").agg(F.min("key").alias("key")))
    histogram = {r[0]: r[1] for r in space.rows(classes.groupBy("n").count())}
    boundary = choose_boundary(histogram, percent)
    counts = sets.select("part").mapInArrow(_region_counts, "token int, c int").groupBy("token").agg(F.sum("c").alias("c"))
    # any choice of frequent shingles gives the same links; the limit bounds the list whatever the sets
    often = space.rows(counts.filter(F.col("c") > FREQUENT).orderBy(F.desc("c"), "token").limit(FREQUENT_MOST).select("token"))
    frequent = np.sort(np.array([r[0] for r in often], np.int32).view(np.uint32))
    own = sets.select("fp", "n", "part")
    parts = own.filter(F.col("n") <= boundary).mapInArrow(_subsets(percent, boundary), "part long, check long, fp long, side int")
    light = space.write("light", _light_links(space.write("subsets", parts)))
    space.drop("subsets")

    def whole(asked: DataFrame) -> DataFrame:
        """(fp, n, tokens) of the asked classes, from their texts."""
        asked = space.write("asked", asked.select("fp").distinct().join(classes, "fp"))
        return join_measured(slim, asked, "key", row_bytes=24).select("fp", "n", "text").mapInArrow(_members(shingle), "fp long, n long, tokens binary")

    kind = "token long, fp long"
    lists = space.write("lists", own.mapInArrow(_prefixes(percent, frequent, -(-percent * (boundary + 1) // 100)), kind))
    if space.first(short := lists.filter("token is null")) is not None:
        more = space.write("lists", whole(short).mapInArrow(_long_prefixes(percent, frequent), kind))
        lists = lists.filter("token is not null").unionByName(more)
    space.drop("sets", "asked")
    width = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    slots = space.write("slots", _slots(lists, frequent, width).repartition(width, "slot"), bucket_by="slot", buckets=width)
    space.drop("lists")
    met = _with_pivots(slots).distinct()
    dealt = space.write("dealt", _dealt(space, met.join(classes.select("fp", "n"), "fp"), percent))
    space.drop("slots", "groups", "sized")

    def compared(dealt: DataFrame, members: DataFrame, part: bool) -> DataFrame:
        meeting = dealt.join(members, "fp").select("place", "role", "fp", "tokens", "n").repartition(width, "place").sortWithinPartitions("place")
        return meeting.mapInArrow(_compare(percent, part), "a long, b long")

    # the sketch of each set first: only sets that stay possible there are compared as a whole, each with its component
    asked = space.write("asked", dealt.select("fp").distinct().join(classes, "fp"))
    sketches = join_measured(rows, asked, ["key", "fp", "n"], row_bytes=24).select("fp", "n", F.col("sketch").alias("tokens"))
    possible = space.write("possible", compared(dealt, sketches, True).distinct())
    space.drop("asked", "dealt")
    near = components(space, possible).select(F.col("root").alias("pivot"), F.col("node").alias("fp"))
    dealt = space.write("dealt", _dealt(space, near.join(classes.select("fp", "n"), "fp"), percent))
    space.drop("possible", "edges", "groups", "sized")
    heavy = compared(dealt, space.write("members", whole(dealt)), False)
    links = space.write("links", light.unionByName(heavy).distinct())
    space.drop("light", "dealt", "members", "asked")
    found = components(space, links)
    space.drop("links")
    rooted = classes.join(found.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("key").alias("least"))
    named = space.write("named", rooted.join(least, "root").select("fp", "n", "least"))
    space.drop("classes", "edges")
    return rows.select("key", "n", "fp").join(named, ["fp", "n"], "left").select(
        F.when(F.col("key") == -(2**63), None).otherwise(F.col("key")).alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("least", "key").alias("component_id")
    )


def representatives(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = 5, percent: int = 80) -> DataFrame:
    """docs without the rows that a linked row precedes: the first row of each component stays.

    Rows are ordered by id (null first), rows under one id by their content; rows without words stay.
    """
    space = Workspace(docs.sparkSession)
    rows, row = identified(space, docs, key)
    joined = join_components(rows, row, text, shingle, percent)
    gone = space.write("gone", joined.filter("doc_id <> component_id").select(F.col("doc_id").alias(row)))
    return join_measured(rows, gone, row, "left_anti", 16).select(*(f"`{c}`" for c in docs.columns))


def _light_links(parts: DataFrame) -> DataFrame:
    """Every member of a subset links to the least member of the other size (of its own size, for equal ones)."""
    least = lambda side: F.min(F.when(F.col("side") == side, F.col("fp")))
    ends = parts.groupBy("part", "check").agg(least(0).alias("small"), least(1).alias("large"), least(2).alias("even"), F.min("fp").alias("low"), F.max("fp").alias("high")).filter("low < high")
    partner = F.when(F.col("side") == 0, F.col("large")).when(F.col("side") == 1, F.col("small")).otherwise(F.col("even"))
    return parts.join(ends, ["part", "check"]).select(F.col("fp").alias("a"), partner.alias("b")).filter("b is not null and a <> b").distinct()


def op2_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return join_components(documents(spark, sf_dir))


SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, md5(array_to_string(w[i:i+3], ' ')) AS k FROM w, unnest(range(1, greatest(len(w) - 2, least(len(w), 1) + 1))) AS u(i)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.k = b.k AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT p.a, p.b FROM p JOIN n x ON p.a = x.doc_id JOIN n y ON p.b = y.doc_id WHERE 100 * c >= 85 * (x.n + y.n - c)),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
m AS (SELECT a, min(b) AS component_id FROM r GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, m.component_id FROM documents d JOIN m ON d.doc_id = m.a LEFT JOIN n USING (doc_id)
"""
