"""Secret scans through a trigram inverted index, in native column expressions only.

A Boolean trigram query is derived from each rule's regular expression: every text that
can match satisfies it. The index holds one posting (trigram, document) for each indexed
trigram that a text contains; the postings of a query are intersected by document, and
only the candidates are verified with the regular expression. A rule whose expression has
no mandatory trigram (hexadecimal runs) scans every text.

Defined results: null text counts as empty and has no spans; repeated rows are scanned
each on its own (postings are keyed by a hash of id and text, so equal rows share them,
and a hash tie could only add a candidate); extra columns pass through.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nway.llm.quality_rules import let
from nway.llm.shared import Workspace, documents, fresh, join_measured

_parse = re._parser.parse
#: Literal alternatives that a derivation may hold before it settles for less.
_MOST = 64


@dataclass(frozen=True)
class SecretRule:
    """kind, expression, and the group whose least length decides."""

    kind: str
    regex: str
    group: int = 0
    least: int = 1
    ignore_case: bool = False

    @property
    def java(self) -> str:
        return ("(?i)" if self.ignore_case else "") + self.regex


#: The three base kinds in their order.
BASE_RULES = (
    SecretRule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8, True),
    SecretRule("access", r"AKIA[A-Z0-9]{12,}"),
    SecretRule("hex", r"[0-9a-f]{32,}"),
)
MORE_RULES = (
    SecretRule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    SecretRule("chat", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    SecretRule("cloud", r"AIza[A-Za-z0-9_-]{35}"),
    SecretRule("pay", r"[sr]k_live_[A-Za-z0-9]{16,}"),
    SecretRule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"),
    SecretRule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
)


# ---- Boolean trigram queries: True, a trigram, ("and", parts) or ("or", parts) ----


def _all(parts):
    kept = {p for p in parts if p is not True}
    return True if not kept else next(iter(kept)) if len(kept) == 1 else ("and", frozenset(kept))


def _any(parts):
    kept = set(parts)
    if True in kept or not kept:
        return True
    grams = lambda q: frozenset({q}) if isinstance(q, str) else q[1] if q[0] == "and" and all(isinstance(x, str) for x in q[1]) else None
    weaker = [g for g in map(grams, kept) if g is not None]
    kept = {q for q in kept if (g := grams(q)) is None or not any(w < g for w in weaker)}
    return next(iter(kept)) if len(kept) == 1 else ("or", frozenset(kept))


def _of_strings(strings: set[str]):
    """Query satisfied by every text that contains one of these strings."""
    return _any(_all(s[i : i + 3] for i in range(len(s) - 2)) if len(s) > 2 else True for s in strings)


def _symbols(items) -> set[str] | None:
    found: set[str] = set()
    for op, value in items:
        name = str(op)
        if name == "LITERAL":
            found.add(chr(value))
        elif name == "RANGE" and value[1] - value[0] < 8:
            found |= {chr(c) for c in range(value[0], value[1] + 1)}
        else:
            return None
    return {c.lower() for c in found}


def _walk(tokens):
    """(strings that are exactly what the tokens match, or None; query of what they match)."""
    held, parts, exact = {""}, [], True
    for op, value in tokens:
        name, strings, query = str(op), None, True
        if name == "LITERAL":
            strings = {chr(value).lower()}
        elif name == "IN":
            strings = _symbols(value)
        elif name == "SUBPATTERN":
            strings, query = _walk(value[3])
        elif name == "BRANCH":
            each = [_walk(x) for x in value[1]]
            if all(s is not None for s, _ in each):
                strings = set().union(*(s for s, _ in each))
            query = _any(_of_strings(s) if s is not None else q for s, q in each)
        elif name in ("MAX_REPEAT", "MIN_REPEAT", "POSSESSIVE_REPEAT"):
            low, high, inner = value
            s, q = _walk(inner)
            if (low, high) == (0, 1) and s is not None:
                strings = s | {""}
            elif low and s is not None and high == low and len(s) ** low <= _MOST:
                strings = reduce(lambda a, _: {x + y for x in a for y in s}, range(low), {""})
            elif low:
                query = _of_strings(s) if s is not None else q
        if strings is not None and len(held) * len(strings) <= _MOST:
            held = {a + b for a in held for b in strings}
            continue
        parts += [_of_strings(held), _of_strings(strings) if strings is not None else query]
        held, exact = {""}, False
    if exact:
        return held, _of_strings(held)
    return None, _all([*parts, _of_strings(held)])


def trigram_query(regex: str):
    """The query of a regular expression over lower-cased trigrams; True if none is mandatory."""
    return _walk(list(_parse(regex)))[1]


def trigrams(query) -> set[str]:
    if query is True:
        return set()
    return {query} if isinstance(query, str) else set().union(*(trigrams(p) for p in query[1]))


def _satisfied(query, present: Column) -> Column:
    if query is True:
        return F.lit(True)
    if isinstance(query, str):
        return F.array_contains(present, query)
    return reduce((lambda a, b: a & b) if query[0] == "and" else (lambda a, b: a | b), (_satisfied(p, present) for p in sorted(query[1], key=str)))


# ---- index, intersection, verification ----


def postings(docs: DataFrame, key: Column, text: Column, grams: list[str]) -> DataFrame:
    """The inverted index of these trigrams: rows (gram, key), one for each text that has it."""
    low = F.lower(text)
    have = let(low, lambda x: F.array_compact(F.array(*[F.when(F.contains(x, F.lit(g)), F.lit(g)) for g in grams])))
    return docs.select(key.alias("key"), F.explode(have).alias("gram")).select("gram", "key")


def candidates(index: DataFrame, rules: list[SecretRule]) -> DataFrame:
    """Rows (key, kinds): the rules whose queries the intersected postings satisfy."""
    queries = {r.kind: trigram_query(r.regex) for r in rules}
    present = index.groupBy("key").agg(F.collect_set("gram").alias("present"))
    kinds = F.array_compact(F.array(*[F.when(_satisfied(q, F.col("present")), F.lit(k)) for k, q in queries.items()]))
    return present.select("key", kinds.alias("kinds")).filter(F.size("kinds") > 0)


def _spans(text: Column, rule: SecretRule, rank: int) -> Column:
    """Leftmost disjoint matches whose group is long enough, as (start, rank, end) in code points."""
    empty = F.array().cast("array<struct<start:int,rank:int,end:int>>")
    regex = F.lit(rule.java)
    lengths = lambda x: F.transform(x, lambda y: F.length(y))

    def place(m: Column, gaps: Column, held: Column) -> Column:
        step = lambda a, i: F.struct(
            (a["at"] + gaps[i] + m[i]).alias("at"),
            F.when(
                held[i] >= rule.least,
                F.concat(a["out"], F.array(F.struct((a["at"] + gaps[i]).alias("start"), F.lit(rank).alias("rank"), (a["at"] + gaps[i] + m[i]).alias("end")))),
            ).otherwise(a["out"]).alias("out"),
        )
        return F.aggregate(F.sequence(F.lit(0), F.size(m) - 1), F.struct(F.lit(0).alias("at"), empty.alias("out")), step, lambda a: a["out"])

    found = let(
        lengths(F.regexp_extract_all(text, regex, F.lit(0))),
        lambda m: let(
            lengths(F.split(text, rule.java, -1)),
            lambda gaps: let(lengths(F.regexp_extract_all(text, regex, F.lit(rule.group))) if rule.group else m, lambda held: place(m, gaps, held)),
        ),
    )
    return F.when(F.regexp_like(text, regex), found).otherwise(empty)


def scan(docs: DataFrame, rules: tuple[SecretRule, ...] = BASE_RULES + MORE_RULES, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Adds `secret_spans`: array of (start, rank, end), ordered; rank is the rule's number."""
    indexed = [r for r in rules if trigram_query(r.regex) is not True]
    t = F.coalesce(F.col(text), F.lit(""))
    row_key = F.xxhash64(F.col(key), t)
    grams = sorted(set().union(*(trigrams(trigram_query(r.regex)) for r in indexed)))
    found = Workspace(docs.sparkSession).write("candidates", candidates(postings(docs, row_key, t, grams), indexed))
    own, found_kinds = fresh(docs, "row_hash"), fresh(docs, "found_kinds")
    known = found.select(F.col("key").alias(own), F.col("kinds").alias(found_kinds))
    rows = join_measured(docs.withColumn(own, row_key), known, own, "left", 64)
    kinds = F.coalesce(F.col(found_kinds), F.array().cast("array<string>"))
    empty = F.array().cast("array<struct<start:int,rank:int,end:int>>")
    each = [
        F.when(F.array_contains(kinds, r.kind), _spans(t, r, i)).otherwise(empty) if r in indexed else _spans(t, r, i)
        for i, r in enumerate(rules)
    ]
    return rows.withColumn("secret_spans", F.array_sort(F.concat(*each))).drop(own, found_kinds)


def spans_text(spans: Column, rules: tuple[SecretRule, ...]) -> Column:
    names = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", names[s["rank"]], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redacted(docs: DataFrame, rules: tuple[SecretRule, ...] = BASE_RULES + MORE_RULES, key: str = "doc_id", text: str = "text", mask: str = "[SECRET]") -> DataFrame:
    """Texts with each span (overlaps merged) replaced by a mask; rows without spans are unchanged."""
    s, t = F.col("secret_spans"), F.col(text)
    cut = F.aggregate(
        s,
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda a, x: F.struct(
            F.greatest(a["at"], x["end"]).alias("at"),
            F.when(x["start"] < a["at"], a["out"]).otherwise(F.concat(a["out"], F.substring(t, a["at"] + 1, x["start"] - a["at"]), F.lit(mask))).alias("out"),
        ),
        lambda a: F.concat(a["out"], F.substring(t, a["at"] + 1, F.length(t))),
    )
    return scan(docs, rules, key, text).withColumn(text, F.when(F.size(s) > 0, cut).otherwise(t)).drop("secret_spans")


def op6_secret_scan(spark, sf_dir: str) -> DataFrame:
    rules = BASE_RULES + MORE_RULES
    found = scan(documents(spark, sf_dir).select("doc_id", "text"), rules)
    s = F.col("secret_spans")
    count = lambda rank: F.size(F.filter(s, lambda x: x["rank"] == rank)).cast("long")
    return found.select(
        "doc_id",
        *[count(i).alias(f"n_{r.kind}") for i, r in enumerate(BASE_RULES)],
        F.sha2(spans_text(F.filter(s, lambda x: x["rank"] < len(BASE_RULES)), rules), 256).alias("base_sha256"),
        spans_text(s, rules).alias("spans"),
    )


def _sql() -> str:
    fold = lambda m: "".join(f"[{c.upper()}{c}]" for c in m[0])
    arms = []
    for i, r in enumerate(BASE_RULES + MORE_RULES):
        regex = r.regex
        if r.ignore_case:
            head, tail = regex.split(")", 1)
            regex = re.sub("[a-z]", fold, head) + ")" + tail
        quoted = "'" + regex.replace("'", "''") + "'"
        arms.append(
            f"SELECT doc_id, {i} AS k, '{r.kind}' AS kind, string_split_regex(x, {quoted}) AS p, regexp_extract_all(x, {quoted}) AS m, "
            f"regexp_extract_all(x, {quoted}, {r.group}) AS g, {r.least} AS least FROM t WHERE regexp_matches(x, {quoted})"
        )
    return (
        "WITH t AS (SELECT doc_id, coalesce(text, '') AS x FROM documents), a AS (" + " UNION ALL ".join(arms) + "), s AS ("
        "SELECT doc_id, k, kind, coalesce(list_sum(list_transform(p[1:i], lambda z: length(z))), 0)::BIGINT + coalesce(list_sum(list_transform(m[1:i-1], lambda z: length(z))), 0)::BIGINT AS b, "
        "length(m[i]) AS n FROM a, unnest(range(1, len(m) + 1)) AS u(i) WHERE length(g[i]) >= least), "
        "j AS (SELECT doc_id, count(*) FILTER (k = 0) AS n_assign, count(*) FILTER (k = 1) AS n_access, count(*) FILTER (k = 2) AS n_hex, "
        "coalesce(string_agg(kind || ':' || b || ':' || (b + n), ',' ORDER BY b, k) FILTER (k < 3), '') AS base, "
        "string_agg(kind || ':' || b || ':' || (b + n), ',' ORDER BY b, k) AS spans FROM s GROUP BY doc_id) "
        "SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, "
        "sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM t LEFT JOIN j USING (doc_id)"
    )


SQL = _sql()
