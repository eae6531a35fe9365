"""Substring deduplication over a log-structured fingerprint index.

Every run of `width` words (a window) is represented by its anchor: the run of `gram`
words inside it with the least hash. Equal windows have equal anchors, and about two in
`width - gram + 2` words are anchors, so the index is a tenth of the text.

`FingerprintLog` keeps immutable runs (fingerprint, occurrences), each sorted in buckets by
fingerprint, and lists them in a manifest beside them, so a later session can open the log
again. A batch becomes a run; it is merge-joined with every older run, bucket by bucket and
without an exchange, to report what it repeats; once there are `fan` runs they are compacted
into one. Anchors that occur at least twice are candidates only: the windows they stand for
are verified by their own 96-bit content fingerprints, over all documents that hold them. A
word is removed if a window that covers it occurs anywhere else, itself judged on the input.

`deduplicate` cuts one table, taken into a log of its own in batches; `deduplicate_next` cuts
a new batch against the documents that a kept log already holds.

Defined results: null or empty text has no words; rows with null or equal ids are separate
documents whose windows count separately, equal rows included; extra columns pass through,
and the columns added replace columns of those names; an empty table gives no rows.
"""

from __future__ import annotations

import uuid
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nway.llm.arrowtext import ODD_2, as_signed, buffers, mix, pieces, rolling, same_text, sliding_argmin, word_hashes, words
from nway.llm.shared import Workspace, documents, fresh, identified, shared_folder, settings_held

WIDTH, GRAM = 35, 18
_MANIFEST = "version long, buckets int, runs array<string>, postings array<string>"


class FingerprintLog:
    """Bucketed, sorted runs of (fp long, n long) in one shared folder, and the manifest of the live ones.

    `buckets` is fixed when the folder is first used. Runs that were compacted away lose
    their files once the manifest no longer names them.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None, buckets: int | None = None, fan: int = 2):
        self.spark, self.fan = spark, fan
        self.folder = folder or f"{shared_folder(spark)}/log-{uuid.uuid4().hex}"
        self.buckets = buckets or max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
        self._database = Workspace(spark).database
        self._version, self.runs, self.postings = self._manifest()

    def _manifest(self) -> tuple[int, list[str], list[str]]:
        try:
            kept = self.spark.read.schema(_MANIFEST).parquet(f"{self.folder}/manifest")
            last = kept.orderBy(F.desc("version")).limit(1).collect()
        except AnalysisException as e:
            if e.getCondition() != "PATH_NOT_FOUND":
                raise
            last = []  # the folder is new
        if not last:
            return 0, [], []
        self.buckets = last[0]["buckets"]
        return last[0]["version"], list(last[0]["runs"]), list(last[0]["postings"])

    def _commit(self, runs: list[str], postings: list[str] | None = None) -> None:
        self._version, self.runs, self.postings = self._version + 1, runs, self.postings if postings is None else postings
        row = self.spark.createDataFrame([(self._version, self.buckets, runs, self.postings)], _MANIFEST)
        row.coalesce(1).write.mode("append").parquet(f"{self.folder}/manifest")

    def _write(self, rows: DataFrame) -> str:
        name = f"run_{uuid.uuid4().hex}"
        writer = rows.groupBy("fp").agg(F.sum("n").alias("n")).write.format("parquet").option("compression", "zstd")
        with settings_held(self.spark):
            writer.bucketBy(self.buckets, "fp").sortBy("fp").option("path", f"{self.folder}/{name}").saveAsTable(f"{self._database}.{name}")
        return name

    def _read(self, name: str) -> DataFrame:
        if not self.spark.catalog.tableExists(f"{self._database}.{name}"):  # written by another session
            self.spark.sql(
                f"CREATE TABLE {self._database}.{name} (fp BIGINT, n BIGINT) USING parquet CLUSTERED BY (fp) SORTED BY (fp) "
                f"INTO {self.buckets} BUCKETS LOCATION '{self.folder}/{name}'"
            )
        return self.spark.table(f"{self._database}.{name}")

    def add(self, batch: DataFrame, keep: bool = True) -> DataFrame:
        """Appends a batch of (fp, key) as a run; returns its fingerprints that history or itself repeats.

        With `keep`, the batch itself stays too, for `where`.
        """
        if len(self.runs) >= self.fan:
            self.compact()
        postings = self.postings
        if keep:
            postings = [*postings, f"postings_{uuid.uuid4().hex}"]
            batch.write.option("compression", "zstd").parquet(f"{self.folder}/{postings[-1]}")
        name = self._write(batch.select("fp", F.lit(1).cast("long").alias("n")))
        found, older = self._read(name).withColumn("old", F.lit(0).cast("long")), self.runs
        for run in older:
            old = self._read(run).withColumnRenamed("n", "more").hint("merge")
            found = found.join(old, "fp", "left").withColumn("old", F.col("old") + F.coalesce("more", F.lit(0))).drop("more")
        self._commit([*older, name], postings)
        return found.filter("n + old > 1").select("fp")

    def compact(self) -> None:
        """Merges all runs into one."""
        if len(self.runs) > 1:
            old = self.runs
            self._commit([self._write(reduce(DataFrame.unionByName, map(self._read, old)))])
            self._forget(old)

    def where(self) -> DataFrame:
        """(fp, key) of all batches that were kept."""
        if not self.postings:
            return self.spark.createDataFrame([], "fp long, key long")
        return self.spark.read.schema("fp long, key long").parquet(*(f"{self.folder}/{p}" for p in self.postings))

    def repeated(self) -> DataFrame:
        """Fingerprints that occur at least twice in all that the log holds."""
        if not self.runs:
            return self.spark.createDataFrame([], "fp long")
        rows = reduce(DataFrame.unionByName, map(self._read, self.runs))
        if len(self.runs) > 1:
            rows = rows.groupBy("fp").agg(F.sum("n").alias("n"))
        return rows.filter("n > 1").select("fp")

    def _forget(self, runs: list[str]) -> None:
        """Empties the folders of runs that the manifest no longer names, and drops their tables."""
        for name in runs:
            self.spark.createDataFrame([], "fp long, n long").write.mode("overwrite").parquet(f"{self.folder}/{name}")
            self.spark.sql(f"DROP TABLE IF EXISTS {self._database}.{name}")

    def drop(self) -> None:
        """Ends the log and frees its runs."""
        old = self.runs
        self._commit([])
        self._forget(old)


def row_key(key: str) -> Column:
    return F.coalesce(F.col(key).cast("long"), F.lit(-(2**63)).cast("long"))


def _windows(data: np.ndarray, offsets: np.ndarray, width: int, gram: int):
    """(window starts as word numbers, text of each, anchor word numbers, gram hashes, word hashes, words)."""
    start, end, text = words(data, offsets)
    hashes = word_hashes(data, start, end)
    grams = rolling(hashes, gram)
    inside = np.flatnonzero(same_text(text, width))
    anchor = sliding_argmin(grams, width - gram + 1)[inside] if len(inside) else inside
    return inside, text, anchor, grams, hashes


def _anchors(width: int, gram: int):
    def run(batches):
        for b in batches:
            keys = b.column("key").to_numpy(zero_copy_only=False)
            for row, _, data, offsets in pieces(*buffers(b.column("text"))):
                inside, text, anchor, grams, _ = _windows(data, offsets, width, gram)
                if len(inside):
                    at = np.unique(anchor)
                    yield pa.RecordBatch.from_arrays([pa.array(as_signed(grams[at])), pa.array(keys[row + text[at]])], ["fp", "key"])

    return run


def _flagged_windows(width: int, gram: int):
    """Content fingerprints of the windows whose anchors are in the row's list."""

    def run(batches):
        for b in batches:
            keys = b.column("key").to_numpy(zero_copy_only=False)
            lists = b.column("fps")
            bounds, values = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False).view(np.uint64)
            for row, last, data, offsets in pieces(*buffers(b.column("text"))):
                inside, text, anchor, grams, hashes = _windows(data, offsets, width, gram)
                if not len(inside):
                    continue
                of = np.repeat(np.arange(last - row), np.diff(bounds[row : last + 1])).astype(np.uint64)
                wanted = mix(values[bounds[row] : bounds[last]] + of * ODD_2)
                hit = np.isin(mix(grams[anchor] + text[inside].astype(np.uint64) * ODD_2), wanted)
                at = inside[hit]
                first = np.searchsorted(text, np.arange(last - row), "left")
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(as_signed(rolling(hashes, width)[at])),
                        pa.array((rolling(mix(hashes ^ ODD_2), width, ODD_2)[at] >> np.uint64(32)).astype(np.uint32).view(np.int32)),
                        pa.array(keys[row + text[at]]),
                        pa.array((at - first[text[at]]).astype(np.int32)),
                    ],
                    ["w1", "w2", "key", "place"],
                )

    return run


def _cut(width: int, text_name: str, places: str):
    def run(batches):
        for b in batches:
            lists = b.column(places)
            bounds, values = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False)
            empty = lists.is_null().to_numpy(zero_copy_only=False)
            data, offsets = buffers(b.column(text_name))
            raw = data.tobytes()
            n_words, n_removed, kept = [], [], []
            for i in range(b.num_rows):
                parts = raw[offsets[i] : offsets[i + 1]].split()
                n = len(parts)
                gone = 0
                if not empty[i] and bounds[i + 1] > bounds[i]:
                    s = values[bounds[i] : bounds[i + 1]]
                    s = s[s + width <= n]
                    edge = np.zeros(n + 1, np.int64)
                    np.add.at(edge, s, 1)
                    np.add.at(edge, s + width, -1)
                    stay = np.cumsum(edge)[:n] == 0
                    gone = n - int(stay.sum())
                    parts = [parts[k] for k in np.flatnonzero(stay)]
                n_words.append(n)
                n_removed.append(gone)
                kept.append(b" ".join(parts))
            names = [c for c in b.schema.names if c != places]
            yield pa.RecordBatch.from_arrays(
                [*(b.column(c) for c in names), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())],
                [*names, "n_words", "n_removed", "kept_text"],
            )

    return run


def anchors(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """(fp, key) of every anchor of docs(key, text)."""
    return docs.mapInArrow(_anchors(width, gram), "fp long, key long")


_ADDED = ("n_words", "n_removed", "kept_text")


def _windows_of(space: Workspace, name: str, found: DataFrame, slim: DataFrame, repeated: DataFrame, width: int, gram: int) -> DataFrame:
    """(w1, w2, key, place) of the windows whose anchors are repeated."""
    lists = space.write("flagged", found.join(repeated, "fp").groupBy("key").agg(F.collect_set("fp").alias("fps")))
    rows = slim.join(lists, "key").mapInArrow(_flagged_windows(width, gram), "w1 long, w2 int, key long, place int")
    return space.write(name, rows)


def _cut_places(docs: DataFrame, row: str, text: str, width: int, places: DataFrame) -> DataFrame:
    """docs, without `row`, with the words of the places' windows removed."""
    at = fresh(docs, "places")
    own = [f for f in docs.schema.fields if f.name != row]
    plain = docs.join(places.select(F.col("key").alias(row), F.col("places").alias(at)), row, "left").select(*(f"`{f.name}`" for f in own), at)
    schema = T.StructType(list(own)).add("n_words", "long").add("n_removed", "long").add("kept_text", "string")
    return plain.mapInArrow(_cut(width, text, at), schema)


def _places(space: Workspace, judged: DataFrame, every: DataFrame) -> DataFrame:
    """(key, places) of the judged windows that occur twice in every window."""
    twice = space.write("twice", every.groupBy("w1", "w2").agg(F.count("*").alias("n")).filter("n > 1").select("w1", "w2"))
    return space.write("places", judged.join(twice, ["w1", "w2"]).groupBy("key").agg(F.collect_set("place").alias("places")))


def deduplicate(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = WIDTH, gram: int = GRAM, batches: int = 3) -> DataFrame:
    """docs with n_words, n_removed and kept_text (kept words joined by one space).

    The documents enter a log of their own in `batches` runs; a fingerprint is a candidate
    once some batch repeats it from the history or from itself.
    """
    space = Workspace(docs.sparkSession)
    docs, row = identified(space, docs.drop(*_ADDED), key)
    slim = docs.select(F.col(row).alias("key"), F.col(text).alias("text"))
    found = space.write("anchors", anchors(slim, width, gram))
    log, hits = FingerprintLog(docs.sparkSession), []
    for i in range(batches):
        part = found.filter(F.pmod(F.crc32(F.col("key").cast("string").cast("binary")), F.lit(batches)) == i)
        # written at once: a later compaction may drop the runs it reads
        hits.append(space.write("hits", log.add(part, keep=False)))
    # written on its own, so that the next join can split a hot fingerprint's partition
    repeated = space.write("repeated", reduce(DataFrame.unionByName, hits).distinct())
    log.drop()
    space.drop("hits")
    checked = _windows_of(space, "windows", found, slim, repeated, width, gram)
    space.drop("anchors", "repeated", "flagged")
    places = _places(space, checked, checked)
    space.drop("windows", "twice")
    return _cut_places(docs, row, text, width, places)


def deduplicate_next(log: FingerprintLog, docs: DataFrame, history: DataFrame, key: str = "doc_id", text: str = "text", width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """A new batch against a kept log: docs as `deduplicate` returns them, where a window is a
    repeat if it also starts elsewhere in docs or in `history`, the documents the log holds.

    The batch is taken into the log. Ids are unique and not null over all batches. History's
    texts are read for verification only, where the log's postings name their ids.
    """
    space = Workspace(docs.sparkSession)
    slim, past = (x.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text")) for x in (docs, history))
    found, known = space.write("anchors", anchors(slim, width, gram)), log.where()
    repeated = space.write("repeated", log.add(found))
    judged = _windows_of(space, "windows", found, slim, repeated, width, gram)
    old = _windows_of(space, "windows", known, past, repeated, width, gram)
    places = _places(space, judged, judged.unionByName(old))
    space.drop("anchors", "repeated", "flagged", "windows", "twice")
    row = fresh(docs, "row_number")
    return _cut_places(docs.drop(*_ADDED).withColumn(row, F.col(key).cast("long")), row, text, width, places)


def op4_substring_dedup(spark, sf_dir: str) -> DataFrame:
    cut = deduplicate(documents(spark, sf_dir).select("doc_id", "text"))
    return cut.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


SQL = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, md5(array_to_string(w[i:i+34], ' ')) AS k FROM w, unnest(range(1, len(w) - 33)) AS u(i)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY k) AS n FROM g) WHERE n > 1),
c AS (SELECT DISTINCT doc_id, i + d AS i FROM r, unnest(range(0, 35)) AS u(d)),
p AS (SELECT doc_id, i, w[i] AS x FROM w, unnest(range(1, len(w) + 1)) AS u(i)),
k AS (SELECT p.doc_id, count(c.i) AS n_removed, string_agg(p.x, ' ' ORDER BY p.i) FILTER (c.i IS NULL) AS kept
      FROM p LEFT JOIN c ON p.doc_id = c.doc_id AND p.i = c.i GROUP BY p.doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM w LEFT JOIN k USING (doc_id)
"""
