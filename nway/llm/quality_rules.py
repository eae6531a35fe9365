"""Quality rules as a short-circuit cascade, in native column expressions only.

Each rule is a rejecting predicate over a text. `plan_cascade` estimates every rule's
cost (seconds a row) and selectivity (share rejected) on a bounded sample and orders the
rules by rejection per cost; `cascade` compiles that order into one lazy CASE chain, so a
row that an early rule rejects never pays for the later ones. The verdict is the
conjunction of all rules and therefore independent of the order.

Defined results: a null or empty text has no words and is rejected by the base rule;
repeated rows are judged each on its own; extra columns pass through untouched, and the
columns added here replace columns of the same name; an empty table gives no rows.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nway.llm.arrowtext import WORD_REGEX
from nway.llm.shared import Workspace, documents, fresh

_SEPARATED = " \t\n\x0b\x0c\r"
#: Fixed value: the characters counted as symbols.
_SYMBOLS = "#*$%&|<>"
_AT = 24  # bits of a packed value that hold a word's number
METRICS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluates `value` once for each row and hands it to `body`."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(WORD_REGEX), F.lit(0))


def count_of(text: Column, characters: str) -> Column:
    return (F.length(text) - F.length(F.translate(text, characters, ""))).cast("long")


def duplicate_lines(text: Column) -> Column:
    """Lines with a word that equal an earlier line."""
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.length(F.translate(x, _SEPARATED, "")) > 0)
    return let(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))


def _covered(starts: Column) -> Column:
    """Words covered by three-word windows that start at these numbers (sorted)."""
    return F.aggregate(
        starts,
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("end")),
        lambda a, p: F.struct((a["n"] + p + 3 - F.greatest(p, a["end"])).alias("n"), (p + 3).alias("end")),
        lambda a: a["n"],
    )


def _exact_starts(words: Column) -> Column:
    """Starts of repeated windows by sorting the windows themselves; the way beyond hash ties."""
    at = F.sequence(F.lit(0).cast("long"), (F.size(words) - 3).cast("long"))
    rows = F.array_sort(F.transform(at, lambda i: F.struct(F.slice(words, i.cast("int") + 1, 3).alias("w"), i.alias("i"))))
    return let(
        rows,
        lambda r: F.array_sort(F.array_distinct(F.flatten(F.transform(
            F.filter(F.sequence(F.lit(1), F.size(r) - 1), lambda k: r[k]["w"] == r[k - 1]["w"]),
            lambda k: F.array(r[k - 1]["i"], r[k]["i"]),
        )))),
    )


def repeated_words(words: Column) -> Column:
    """Words inside three-word windows that occur at least twice in the text.

    Windows are sorted as packed (hash, number) longs, which stays linear-logarithmic in
    the text; neighbours with equal hashes are compared word by word, and a text in which
    a hash tie joins different windows is done again on the windows themselves.
    """
    low = (1 << _AT) - 1

    def of_packed(p: Column, w: Column) -> Column:
        near = F.filter(F.sequence(F.lit(1), F.size(p) - 1), lambda k: F.shiftrightunsigned(p[k].bitwiseXOR(p[k - 1]), _AT) == 0)
        pairs = F.transform(near, lambda k: F.struct(p[k - 1].bitwiseAND(low).cast("int").alias("a"), p[k].bitwiseAND(low).cast("int").alias("b")))
        same = lambda x: (w[x["a"]] == w[x["b"]]) & (w[x["a"] + 1] == w[x["b"] + 1]) & (w[x["a"] + 2] == w[x["b"] + 2])
        return let(
            pairs,
            lambda x: F.when(F.size(x) == 0, F.lit(0).cast("long"))
            .when(F.forall(x, same), _covered(F.array_sort(F.array_distinct(F.flatten(F.transform(x, lambda y: F.array(y["a"].cast("long"), y["b"].cast("long"))))))))
            .otherwise(_covered(_exact_starts(w))),
        )

    def of_words(w: Column) -> Column:
        packed = lambda h: F.sort_array(F.transform(
            F.sequence(F.lit(0), F.size(h) - 3),
            lambda i: F.xxhash64(h[i], h[i + 1], h[i + 2]).bitwiseAND(~low).bitwiseOR(i.cast("long")),
        ))
        by_hash = let(F.transform(w, lambda x: F.xxhash64(x)), lambda h: let(packed(h), lambda p: of_packed(p, w)))
        return F.when(F.size(w) < 4, F.lit(0).cast("long")).when(F.size(w) > low, _covered(_exact_starts(w))).otherwise(by_hash)

    return of_words(words)


def with_metrics(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds the base columns: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed."""
    t = F.coalesce(F.col(text), F.lit(""))
    name = fresh(docs, "words")
    named = docs.withColumn(name, words_of(F.col(text)))
    w = F.col(name)
    return named.withColumns({
        "n_words": F.size(w).cast("long"),
        "word_chars": F.length(F.translate(t, _SEPARATED, "")).cast("long"),
        "n_symbols": count_of(t, _SYMBOLS),
        "n_dup_lines": duplicate_lines(t),
        "n_repeat_words": repeated_words(w),
    }).withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))).drop(name)


@dataclass(frozen=True)
class Rule:
    """A named predicate that is true for texts to reject; it may use the metric columns."""

    name: str
    rejects: Callable[[Column], Column]


def _letters(t: Column) -> Column:
    return F.length(F.regexp_replace(t, r"[^\p{L}]+", ""))


def default_rules() -> list[Rule]:
    n = F.col("n_words")
    return [
        Rule("symbols", lambda t: 10 * F.col("n_symbols") > n),
        Rule("duplicate_lines", lambda t: (10 * F.col("n_dup_lines") > 3 * F.size(F.split(t, "\n", -1))) & (F.col("n_dup_lines") > 3)),
        Rule("word_length", lambda t: (F.col("word_chars") < 2 * n) | (F.col("word_chars") > 14 * n)),
        Rule("upper_case", lambda t: 10 * F.length(F.regexp_replace(t, r"[^\p{Lu}]+", "")) > 4 * _letters(t)),
        Rule("few_letters", lambda t: 2 * _letters(t) < F.col("word_chars")),
        Rule("exclamation", lambda t: 5 * count_of(t, "!") > n),
        Rule("few_distinct_words", lambda t: 20 * F.size(F.array_distinct(F.regexp_extract_all(F.lower(t), F.lit(WORD_REGEX), F.lit(0)))) < n),
    ]


@dataclass(frozen=True)
class Estimate:
    rule: Rule
    seconds: float
    rejected: float

    @property
    def rank(self) -> float:
        return self.rejected / max(self.seconds, 1e-9)


def plan_cascade(docs: DataFrame, rules: list[Rule], text: str = "text", sample_rows: int = 400, seed: int = 17) -> list[Estimate]:
    """Rules by rejection per cost, estimated on at most `sample_rows` rows (a documented bound).

    The order never changes a verdict, so the sample bounds planning effort only.
    """
    space = Workspace(docs.sparkSession)
    # few rows of each partition, as the limit brings what is drawn into one task
    share = docs.select(text).sample(min(1.0, 2 * sample_rows / max(docs.count(), 1)), seed).limit(sample_rows)
    base = space.write("sample", with_metrics(share, text)).coalesce(1)
    found = []
    for rule in rules:
        began = time.perf_counter()
        n, hit = base.select(F.count("*"), F.count_if(rule.rejects(F.coalesce(F.col(text), F.lit(""))))).first()
        found.append(Estimate(rule, (time.perf_counter() - began) / max(n, 1), (hit or 0) / max(n, 1)))
    space.close()
    return sorted(found, key=lambda e: (-e.rank, e.seconds, e.rule.name))


def cascade(docs: DataFrame, order: list[Rule], text: str = "text") -> DataFrame:
    """Adds the metrics, base_failed and kept; `order` is the order of evaluation."""
    t = F.coalesce(F.col(text), F.lit(""))
    verdict = F.when(F.col("base_failed"), False)
    for rule in order:
        verdict = verdict.when(rule.rejects(t), False)
    return with_metrics(docs, text).withColumn("kept", verdict.otherwise(True))


def quality_filter(docs: DataFrame, text: str = "text", rules: list[Rule] | None = None, sample_rows: int = 400) -> DataFrame:
    """The planned cascade over all rows."""
    estimates = plan_cascade(docs, rules or default_rules(), text, sample_rows)
    return cascade(docs, [e.rule for e in estimates], text)


def kept_documents(docs: DataFrame, text: str = "text", rules: list[Rule] | None = None, sample_rows: int = 400) -> DataFrame:
    """The documents the cascade keeps, with their own columns.

    Verdicts are written before they are used: a filter right above the cascade would be
    pushed below it, and the optimiser would then repeat the metrics inside its condition.
    """
    judged = quality_filter(docs.withColumnRenamed("kept", "__kept") if "kept" in docs.columns else docs, text, rules, sample_rows)
    names = ["__kept" if c == "kept" else c for c in docs.columns]
    own = judged.select(*names, F.col("kept").alias("__verdict"))
    return Workspace(docs.sparkSession).write("judged", own).filter("__verdict").select(*[F.col(n).alias(c) for n, c in zip(names, docs.columns, strict=True)])


def op3_quality_rules(spark, sf_dir: str) -> DataFrame:
    return quality_filter(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", *METRICS, "base_failed", "kept")


SQL = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS x FROM documents),
w AS (SELECT doc_id, x, regexp_extract_all(x, '[^\x20\x09-\x0D]+') AS w FROM t),
g AS (SELECT doc_id, i, w[i] || ' ' || w[i+1] || ' ' || w[i+2] AS k FROM w, unnest(range(1, len(w) - 1)) AS u(i)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS n FROM g) WHERE n > 1),
c AS (SELECT doc_id, count(DISTINCT i + d) AS n FROM r, unnest(range(0, 3)) AS u(d) GROUP BY doc_id),
l AS (SELECT doc_id, count(*) - count(DISTINCT s) AS n FROM (SELECT doc_id, unnest(string_split(x, chr(10))) AS s FROM t)
      WHERE regexp_matches(s, '[^\x20\x09-\x0D]') GROUP BY doc_id),
m AS (SELECT w.doc_id, x, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
      length(regexp_replace(x, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
      coalesce(l.n, 0)::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words
      FROM w LEFT JOIN l USING (doc_id) LEFT JOIN c USING (doc_id)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
      length(regexp_replace(x, '[^\p{L}]+', '', 'g')) AS letters FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT (base_failed OR 10 * n_symbols > n_words
    OR (10 * n_dup_lines > 3 * len(string_split(x, chr(10))) AND n_dup_lines > 3)
    OR word_chars < 2 * n_words OR word_chars > 14 * n_words
    OR 10 * length(regexp_replace(x, '[^\p{Lu}]+', '', 'g')) > 4 * letters
    OR 2 * letters < word_chars
    OR 5 * length(regexp_replace(x, '[^!]+', '', 'g')) > n_words
    OR 20 * len(list_distinct(regexp_extract_all(lower(x), '[^\x20\x09-\x0D]+'))) < n_words) AS kept
FROM b
"""
