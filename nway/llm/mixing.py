"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

Every source gets a target number of words: its share of all words by weight, stopped at
`cap` times its size, the excess reshared among the others by weight (closed form over the
sources ordered by size per weight). A source's documents stand in a random but fixed
order (md5 of the id); the mix takes its words from that sequence, pass after pass, up to
the target, so totals are exact to the word and no document is taken more than `cap` times.

The sequence is cut into blocks. A binary tree over the output shards splits the exact
block quota of each source at every node by a hypergeometric draw, as a global shuffle
would; each leaf is a disjoint range of each source's blocks, shuffled locally.

Positions in a hot source need no single task: documents are dealt into cells by a prefix
of their md5, cells get offsets from a prefix sum over their totals, and only the cell is
ordered as a whole.

Defined results: null text has size 0 and is taken 0 times; a null source is a source of
its own, last in order; repeated rows (equal ids) stand next to each other, ordered by
size and then counted each; extra columns pass through; an empty table gives no rows.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nway.llm.arrowtext import WORD_REGEX
from nway.llm.shared import Workspace, documents, fresh, identified, join_measured

CAP = 3
CELL_ROWS = 1000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD_REGEX)), F.lit(0)).cast("long")


def _source_key(source: Column) -> Column:
    return F.coalesce(F.concat(F.lit("s"), source), F.lit("n"))


def source_targets(sizes: DataFrame, cap: int = CAP) -> DataFrame:
    """(source_key, source_size, target, quota): one row a source; weights 1, 2, 3 repeat by source order."""
    per = sizes.groupBy("source_key").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source_key") == "n", F.col("source_key"))
    weighed = per.withColumn("weight", ((F.row_number().over(order) - 1) % 3 + 1).cast("double"))
    by_room = Window.orderBy(F.col("source_size") / F.col("weight"), "source_key")
    before = by_room.rowsBetween(Window.unboundedPreceding, -1)
    since = by_room.rowsBetween(0, Window.unboundedFollowing)
    level = (F.sum("source_size").over(Window.partitionBy()) - cap * F.coalesce(F.sum("source_size").over(before), F.lit(0))) / F.sum("weight").over(since)
    # a source is full if the level that its predecessors leave exceeds its room; those form a prefix
    full = cap * F.col("source_size") <= F.col("level") * F.col("weight")
    levelled = weighed.withColumn("level", level).withColumn("full", full)
    final = F.min(F.when(~F.col("full"), F.struct(F.col("source_size") / F.col("weight"), F.col("source_key"), F.col("level").alias("level")))).over(Window.partitionBy())
    target = F.when(F.col("full"), (cap * F.col("source_size")).cast("double")).otherwise(F.col("weight") * final["level"])
    return levelled.withColumn("target", target).select(
        "source_key", "source_size", "target",
        F.least(F.floor(F.col("target") + 0.5), cap * F.col("source_size")).cast("long").alias("quota"),
    )


def placed(docs: DataFrame, key: str = "doc_id", source: str = "source", text: str = "text", cap: int = CAP) -> DataFrame:
    """(key, size, source_key, source_size, target, quota, place, taken) of every document; taken is what the quota makes due."""
    return _placed(Workspace(docs.sparkSession), docs, key, source, text, cap)[0]


def _placed(space: Workspace, docs: DataFrame, key: str, source: str, text: str, cap: int, row: str | None = None) -> tuple[DataFrame, DataFrame]:
    """placed(), with the row numbers if the column that holds them is given, and the written source_targets()."""
    columns = [F.col(key).alias("key"), _source_key(F.col(source)).alias("source_key"), word_count(F.col(text)).alias("size")]
    sized = space.write("sizes", docs.select(*columns, *([F.col(row).alias("row")] if row else [])))
    targets = space.write("targets", source_targets(sized, cap).coalesce(1))
    digits = max(1, math.ceil(math.log(max(sized.count() / CELL_ROWS, 1), 16)))
    hashed = sized.withColumn("order", F.md5(F.coalesce(F.col("key").cast("string"), F.lit("")))).withColumn("cell", F.substring("order", 1, digits))
    cells = hashed.groupBy("source_key", "cell").agg(F.sum("size").alias("cell_size"))
    offset = F.sum("cell_size").over(Window.partitionBy("source_key").orderBy("cell")) - F.col("cell_size")
    cells = space.write("cells", cells.select("source_key", "cell", offset.alias("cell_offset")))
    within = Window.partitionBy("source_key", "cell").orderBy("order", "key", "size", *(["row"] if row else [])).rowsBetween(Window.unboundedPreceding, 0)
    local = hashed.withColumn("local", F.sum("size").over(within) - F.col("size"))
    rows = join_measured(join_measured(local, cells, ["source_key", "cell"]), targets, "source_key", row_bytes=64)
    place = F.col("cell_offset") + F.col("local")
    full = F.when(F.col("source_size") > 0, F.floor(F.col("quota") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    rest = F.col("quota") - full * F.col("source_size")
    part = F.least(F.greatest(rest - place, F.lit(0)), F.col("size"))
    return rows.select(*(["row"] if row else []), "key", "size", "source_key", "source_size", "target", "quota", place.alias("place"), (full * F.col("size") + part).alias("taken")), targets


def _draw(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """Hypergeometric draw; beyond the sampler's range its normal limit, kept within the support."""
    if good + bad < 10**9:
        return int(rng.hypergeometric(good, bad, n))
    total = good + bad
    mean = n * good / total
    spread = math.sqrt(max(mean * (bad / total) * ((total - n) / max(total - 1, 1)), 0))
    return int(min(max(round(rng.normal(mean, spread)), max(0, n - bad)), min(n, good)))


def splitting_tree(blocks: dict[str, int], shards: int, seed: int = 7) -> dict[str, list[int]]:
    """Bounds of each source's block range in every shard; node draws depend on seed and node only."""
    names = sorted(blocks)
    leaves: list[dict[str, int]] = [{} for _ in range(shards)]

    def split(node: int, first: int, last: int, have: dict[str, int]) -> None:
        if last - first == 1:
            leaves[first] = have
            return
        middle, total = (first + last) // 2, sum(have.values())
        need = total * (middle - first) // (last - first)
        rng, left, open_total, open_need = np.random.default_rng([seed, node]), {}, total, need
        for name in names:  # marginals of the multivariate law, one source after another
            left[name] = _draw(rng, have[name], open_total - have[name], open_need) if open_need else 0
            open_total -= have[name]
            open_need -= left[name]
        split(2 * node, first, middle, left)
        split(2 * node + 1, middle, last, {k: have[k] - left[k] for k in names})

    split(1, 0, shards, dict(blocks))
    return {k: [0, *np.cumsum([leaf[k] for leaf in leaves]).tolist()] for k in names}


def dealt(docs: DataFrame, key: str = "doc_id", source: str = "source", text: str = "text", shards: int = 16, block_words: int = 256, seed: int = 7, cap: int = CAP) -> DataFrame:
    """placed() with the pieces (pass, shard, from_word, to_word) that the tree's leaves take of every document.

    Pieces follow from the block ranges alone, not from `taken`. The number of sources must
    fit on the driver (one small row a source); documents never go there.
    """
    return _dealt(Workspace(docs.sparkSession), docs, key, source, text, shards, block_words, seed, cap)


def _dealt(space: Workspace, docs: DataFrame, key: str, source: str, text: str, shards: int, block_words: int, seed: int, cap: int, row: str | None = None) -> DataFrame:
    at, targets = _placed(space, docs, key, source, text, cap, row)
    known = {r["source_key"]: r["quota"] for r in targets.collect()}
    bounds = splitting_tree({k: -(-q // block_words) for k, q in known.items()}, shards, seed)
    ranges = docs.sparkSession.createDataFrame([(k, [x * block_words for x in v]) for k, v in bounds.items()] or [("", [0])], "source_key string, bounds array<long>")

    def of_pass(turn: Column) -> Column:
        begin = turn * F.col("source_size") + F.col("place")
        end = F.least(begin + F.col("size"), F.col("quota"))

        def of_shard(i: Column) -> Column:
            since, until = F.greatest(F.col("bounds")[i], begin) - begin, F.least(F.col("bounds")[i + 1], end) - begin
            return F.struct(turn.alias("pass"), i.alias("shard"), since.alias("from_word"), until.alias("to_word"))

        return F.filter(F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), of_shard), lambda x: x["from_word"] < x["to_word"])

    passes = F.filter(F.sequence(F.lit(0), F.lit(cap - 1)), lambda turn: turn * F.col("source_size") + F.col("place") < F.col("quota"))
    pieces = F.flatten(F.transform(passes, of_pass))
    return at.join(F.broadcast(ranges), "source_key").withColumn("pieces", pieces).drop("bounds")


def mix(docs: DataFrame, key: str = "doc_id", source: str = "source", text: str = "text", shards: int = 16, block_words: int = 256, seed: int = 7, cap: int = CAP) -> DataFrame:
    """The mix itself: one row for each piece (document, pass, shard) with its columns and text.

    Adds shard, shuffle_key (order within the shard), pass, from_word and to_word; a piece
    that is not the whole document holds those words joined by a space. Rows with null or
    equal ids are documents of their own.
    """
    space, own = Workspace(docs.sparkSession), ("pass", "shard", "shuffle_key", "from_word", "to_word")
    docs, row = identified(space, docs.drop(*own), key)
    size = fresh(docs, "piece_size")
    pieces = _dealt(space, docs, key, source, text, shards, block_words, seed, cap, row).filter(F.size("pieces") > 0)
    rows = docs.join(pieces.select(F.col("row").alias(row), F.col("size").alias(size), F.inline("pieces")), row)
    words = F.regexp_extract_all(F.col(text), F.lit(WORD_REGEX), F.lit(0))
    whole = (F.col("from_word") == 0) & (F.col("to_word") == F.col(size))
    cut = F.array_join(F.slice(words, F.col("from_word").cast("int") + 1, (F.col("to_word") - F.col("from_word")).cast("int")), " ")
    place = F.md5(F.concat_ws("/", F.lit(str(seed)), "shard", F.coalesce(F.col(key).cast("string"), F.lit("")), "pass", "from_word"))
    return rows.withColumn(text, F.when(whole, F.col(text)).otherwise(cut)).withColumn("shuffle_key", place).drop(row, size)


def op7_mixing(spark, sf_dir: str) -> DataFrame:
    """Each document's share of the mix: the words of its pieces in all shards."""
    words = F.aggregate("pieces", F.lit(0).cast("long"), lambda n, x: n + x["to_word"] - x["from_word"])
    return dealt(documents(spark, sf_dir)).select(F.col("key").alias("doc_id"), "size", "source_size", F.round("target", 6).alias("target"), words.alias("taken"))


SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS z, ((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1)::DOUBLE AS w FROM d GROUP BY source),
f AS (SELECT 0 AS r, source, z, w, false AS cap, (SELECT sum(z) FROM s) * w / (SELECT sum(w) FROM s) AS t FROM s
  UNION ALL
  SELECT r + 1, source, z, w, cap OR t >= 3 * z,
    CASE WHEN cap OR t >= 3 * z THEN 3.0 * z ELSE w * (sum(z) OVER () - coalesce(sum(3 * z) FILTER (cap OR t >= 3 * z) OVER (), 0)) / sum(w) FILTER (NOT (cap OR t >= 3 * z)) OVER () END
  FROM f WHERE r < 40),
g AS (SELECT source, z, t, least(floor(t + 0.5), 3 * z)::BIGINT AS q FROM f WHERE r = 40),
p AS (SELECT d.doc_id, d.size, g.z, g.t, g.q, coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY md5(doc_id::VARCHAR) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pos
  FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, z AS source_size, round(t, 6) AS target,
  (CASE WHEN z > 0 THEN (q // z) * size + least(greatest(q - (q // z) * z - pos, 0), size) ELSE 0 END)::BIGINT AS taken FROM p
"""
