"""Edit-aware token counts: a segment tree over each document's pre-tokens.

A text is cut into pre-tokens by the tokenizer's pattern, and every pre-token is encoded
on its own, so a document's count is a sum. Leaves of the tree hold `LEAF` neighbouring
pre-tokens (their characters and tokens); inner nodes hold sums. The pattern reads forward,
and what a pre-token is depends on at most one character behind it (two behind the
apostrophe of a contraction), so an edit at p leaves every pre-token that ends at p - 2 or
before as it was: scanning restarts at the leaf of the first other one, and stops at the
first old leaf border behind the edit where a new pre-token ends as well. Only that region
is encoded again; leaf sums are replaced and their paths to the root updated.

Defined results: null text is empty, with an empty tree and 0 tokens; edits are applied in
order, each to the text the earlier ones left, clipped to the text; null parts of an edit
count as 0 or as nothing; repeated documents each get all edits of their id; extra columns
pass through, and the columns added replace columns of those names.
"""

from __future__ import annotations

import base64
import functools

import pyarrow as pa
import regex
import tiktoken
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nway.llm.shared import documents

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Fixed value: the published pre-token pattern of that vocabulary.
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
LEAF = 64
_REMEMBER = 400_000


class Counter:
    """Tokens of pre-tokens, remembered up to a bound."""

    def __init__(self, vocabulary: bytes):
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, vocabulary.splitlines()) if a}
        self.encoding = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.pattern, self.known = regex.compile(PATTERN), {}

    def tokens(self, piece: str) -> int:
        n = self.known.get(piece)
        if n is None:
            n = len(self.encoding.encode_ordinary(piece))
            if len(piece) < 64:
                if len(self.known) >= _REMEMBER:
                    self.known.clear()
                self.known[piece] = n
        return n


@functools.lru_cache(2)
def counter_of(vocabulary: bytes) -> Counter:
    return Counter(vocabulary)


class CountTree:
    """Heap-ordered sums of (characters, tokens) over leaves of pre-tokens."""

    def __init__(self, counter: Counter, text: str, leaves: list[tuple[int, int]] | None = None):
        self.counter, self.text = counter, text
        self.recounted = 0
        self._build(self._scan(0, len(text))[0] if leaves is None else leaves)

    @property
    def tokens(self) -> int:
        return self.sums[1][1] if len(self.sums) > 1 else 0

    @property
    def leaves(self) -> list[tuple[int, int]]:
        return self.sums[self.width : self.width + self.used]

    def _scan(self, start: int, stop: int, borders: frozenset = frozenset()) -> tuple[list[tuple[int, int]], int]:
        """Leaves of text[start:...], read until `stop` or a border that a pre-token ends on."""
        out, chars, tokens, n, at = [], 0, 0, 0, start
        count = self.counter.tokens
        for m in self.counter.pattern.finditer(self.text, start):
            piece = m.group()
            chars += len(piece)
            tokens += count(piece)
            n += 1
            at = m.end()
            if n % LEAF == 0:
                out.append((chars, tokens))
                chars = tokens = 0
            if at in borders or at >= stop:
                break
        if chars:
            out.append((chars, tokens))
        self.recounted += n
        return out, at

    def _build(self, leaves: list[tuple[int, int]]) -> None:
        self.used = len(leaves)
        self.width = 1 << max(0, (self.used - 1).bit_length())
        self.sums = [(0, 0)] * self.width + leaves + [(0, 0)] * (self.width - self.used)
        for i in range(self.width - 1, 0, -1):
            a, b = self.sums[2 * i], self.sums[2 * i + 1]
            self.sums[i] = (a[0] + b[0], a[1] + b[1])

    def _leaf_at(self, place: int) -> tuple[int, int]:
        """(leaf, its first character) that holds a character."""
        i, first = 1, 0
        while i < self.width:
            i *= 2
            if place - first >= self.sums[i][0] and self.sums[i + 1][0]:
                first += self.sums[i][0]
                i += 1
        return i - self.width, first

    def edit(self, place: int, deleted: int, inserted: str) -> None:
        place = min(max(place, 0), len(self.text))
        stop = min(place + max(deleted, 0), len(self.text))
        self.text = self.text[:place] + inserted + self.text[stop:]
        if not self.used:
            self._build(self._scan(0, len(self.text))[0])
            return
        shift = len(inserted) - (stop - place)
        leaf, first = self._leaf_at(max(place - 2, 0))
        last, at = leaf, first
        borders = {}
        while last < self.used:  # old leaf borders behind the edit, in new places
            at += self.sums[self.width + last][0]
            last += 1
            if at >= stop:
                borders[at + shift] = last
                if len(borders) >= 4:
                    break
        fresh, end = self._scan(first, len(self.text), frozenset(borders))
        if end not in borders and end < len(self.text):
            raise AssertionError("a scan ended off a border")
        behind = borders.get(end, self.used)
        if end >= len(self.text):
            behind = self.used
        if len(fresh) == behind - leaf:
            for k, value in enumerate(fresh):
                i = self.width + leaf + k
                self.sums[i] = value
                while i > 1:
                    i //= 2
                    a, b = self.sums[2 * i], self.sums[2 * i + 1]
                    self.sums[i] = (a[0] + b[0], a[1] + b[1])
        else:
            self._build(self.leaves[:leaf] + fresh + self.leaves[behind:])


_STATE = T.StructType().add("leaf_chars", T.ArrayType(T.IntegerType())).add("leaf_tokens", T.ArrayType(T.IntegerType())).add("n_tokens", T.LongType())


def vocabulary_bytes(spark: SparkSession, path: str = VOCABULARY) -> bytes:
    """The vocabulary file, read by Spark; executors get it from the driver."""
    return bytes(spark.read.format("binaryFile").load(path).select("content").first()[0])


def build(docs: DataFrame, text: str = "text", vocabulary: str = VOCABULARY) -> DataFrame:
    """docs with each document's tree (leaf_chars, leaf_tokens) and n_tokens."""
    spark = docs.sparkSession
    shipped = spark.sparkContext.broadcast(vocabulary_bytes(spark, vocabulary))
    plain = docs.drop(*_STATE.names)

    def run(batches):
        counter = counter_of(shipped.value)
        for b in batches:
            trees = [CountTree(counter, t or "") for t in b.column(text).to_pylist()]
            chars = pa.array([[c for c, _ in t.leaves] for t in trees], pa.list_(pa.int32()))
            tokens = pa.array([[n for _, n in t.leaves] for t in trees], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*b.columns, chars, tokens, pa.array([t.tokens for t in trees], pa.int64())], [*b.schema.names, *_STATE.names])

    return plain.mapInArrow(run, T.StructType([*plain.schema.fields, *_STATE.fields]))


def update(state: DataFrame, edits: str = "edits", text: str = "text", vocabulary: str = VOCABULARY) -> DataFrame:
    """Applies an array column of (place, deleted, inserted); adds n_recounted (pre-tokens encoded again)."""
    spark = state.sparkSession
    shipped = spark.sparkContext.broadcast(vocabulary_bytes(spark, vocabulary))
    plain = state.drop("n_recounted")

    def run(batches):
        counter = counter_of(shipped.value)
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            lists = zip(b.column(text).to_pylist(), b.column("leaf_chars").to_pylist(), b.column("leaf_tokens").to_pylist(), b.column(edits).to_pylist(), strict=True)
            for body, chars, tokens, todo in lists:
                tree = CountTree(counter, body or "", list(zip(chars or (), tokens or (), strict=True)))
                for e in todo or ():
                    tree.edit(e["place"] or 0, e["deleted"] or 0, e["inserted"] or "")
                for held, v in zip(out, (tree.text, [c for c, _ in tree.leaves], [n for _, n in tree.leaves], tree.tokens, tree.recounted), strict=True):
                    held.append(v)
            new = dict(zip([text, "leaf_chars", "leaf_tokens", "n_tokens", "n_recounted"], out, strict=True))
            kinds = {text: pa.string(), "leaf_chars": pa.list_(pa.int32()), "leaf_tokens": pa.list_(pa.int32())}
            names = [*b.schema.names, "n_recounted"]
            yield pa.RecordBatch.from_arrays([pa.array(new[c], kinds.get(c, pa.int64())) if c in new else b.column(c) for c in names], names)

    return plain.mapInArrow(run, T.StructType([*plain.schema.fields, T.StructField("n_recounted", T.LongType())]))


def apply_edits(state: DataFrame, edits: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """Edits as rows (key, seq, place, deleted, inserted), applied by seq to the trees of their documents."""
    todo = edits.groupBy(key).agg(F.sort_array(F.collect_list(F.struct("seq", "place", "deleted", "inserted"))).alias("edits"))
    return update(state.drop("edits").join(todo, key, "left"), **options).drop("edits")


def op9_token_counts(spark, sf_dir: str) -> DataFrame:
    """Every document's tokens before and after two edits: one in its middle, one at its end."""
    half = F.floor(F.length("text") / 2).cast("int")
    edit = lambda place, deleted, inserted: F.struct(place.alias("place"), F.lit(deleted).alias("deleted"), inserted.alias("inserted"))
    edits = F.array(
        edit(half, 9, F.concat(F.lit("edited 2024, "), F.col("doc_id").cast("string"))),
        edit(F.length("text"), 0, F.concat(F.lit(" the end of "), F.coalesce("source", F.lit("none")))),
    )
    state = build(documents(spark, sf_dir).select("doc_id", "text", "source"))
    done = update(state.withColumn("edits", edits).withColumn("before", F.col("n_tokens")))
    return done.select("doc_id", F.col("before").alias("n_tokens"), F.col("n_tokens").alias("n_tokens_edited"), "n_recounted", F.size("leaf_tokens").cast("long").alias("n_leaves"))
