"""Main-text extraction with templates deduced from token equivalence classes.

A page is read as tokens told apart by their place in the tag tree: tags, and whole text
blocks. Tokens of a host that have the same occurrence vector over its pages form an
equivalence class; the vector is never built, its fingerprint (a sum over pages of page
hash times count) is aggregated instead, so a hot host costs a partial sum a task. Large
classes that occur on enough pages are valid; ordered by their tree places they nest into
the host's template. Text tokens in a valid class are the template's own words; the slots
left are filled from page to page.

A page's main text is what its slots hold, of every page, checked by roles: inside the
article (or main) element if there is one, and without menus, headers, footers, side bars,
notices, adverts, forms and reader comments. Where a host gives no template (too few pages,
or no text that varies) roles alone decide. A page that is the only one of its
host and has no such element gives the place with most characters. A block is the text between two block-level tag boundaries; inline tags add nothing,
a line break is white space.

Defined results: null html is empty and gives empty text; a null or odd url belongs to the
host ''; repeated rows count as further pages and are extracted each; unclosed and
misnested tags follow the usual implied ends; extra columns pass through, and text and
n_chars replace columns of those names; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_right
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nway.llm.shared import BROADCAST_BYTES, Workspace, fresh

#: Element names by role.
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea iframe svg title select".split())
ASIDE = frozenset("nav footer aside form button dialog menu head".split())
CLOSES_P = BLOCK - {"body", "html", "caption", "tbody", "td", "tfoot", "th", "thead", "tr", "option", "legend", "summary"}
SAME_LEVEL = {"li": {"li"}, "dd": {"dd", "dt"}, "dt": {"dd", "dt"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
SIDE_WORDS = frozenset("ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert newsletter subscribe subscription popup modal overlay sidebar widget menu nav navbar navigation breadcrumb breadcrumbs footer header masthead topbar comment comments reply replies disqus respond related recommended share sharing social toolbar pagination pager login signup search skip copyright legal disclaimer".split())
#: Inside an article these are parts of it, and the next ones say nothing of a role.
OWN_WORDS = frozenset("header masthead legal alert search skip overlay reply".split())
PLAIN_WORDS = frozenset("article area bar block bottom box button buttons container content div form inline inner items left link links list page post right section site slot text top unit wrap wrapper".split())
SIDE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar note".split())

_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)")
_TO_EDGE = re.compile(r"""[^>"']*""")
_ATTRIBUTE = re.compile(r"""(class|id|role|hidden|itemprop)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_LETTERS = re.compile(r"[a-z]+")
#: Least pages for a class to be valid, and its least share of the host's pages.
SUPPORT, SHARE = 3, 0.5


#: A longer path is replaced by its hash, so that paths stay short however deep a page nests.
_PATH_LIMIT, _STEP_LIMIT = 512, 64


class _Element:
    __slots__ = ("name", "path", "side", "main", "link")

    def __init__(self, name, path, side, main, link):
        self.name, self.path, self.side, self.main, self.link = name, path, side, main, link


def _side_class(value: str, inside: bool) -> bool:
    """Whether a class or id names a part beside the text; inside an article all its words must allow that."""
    if not inside:
        return bool(SIDE_WORDS.intersection(_LETTERS.findall(value)))
    for name in value.split():
        words = set(_LETTERS.findall(name))
        if words & (SIDE_WORDS - OWN_WORDS) and words <= SIDE_WORDS | PLAIN_WORDS:
            return True
    return False


def _opened(name: str, attributes: str, parent: _Element) -> _Element:
    label, side, main = "", parent.side, parent.main
    article = parent.main == 2
    if attributes:
        for key, value in _ATTRIBUTE.findall(attributes):
            key, value = key.lower(), value.strip("\"'").lower()
            if key == "hidden" and not value:
                side = True
            elif key == "role":
                side |= value in SIDE_ROLES
                main = max(main, int(value == "main"))
            elif key in ("class", "id"):
                words = _LETTERS.findall(value)
                label = label or "".join(words[:2])
                if name == "article":
                    side |= bool({"comment", "reply", "teaser", "related"}.intersection(words))
                elif name not in ("body", "html", "main"):
                    side |= _side_class(value, article)
            elif key == "itemprop" and value == "articlebody":
                main = 2
    if name in ASIDE or (name == "header" and not article):
        side = True
    if name == "article":
        main = 2
    elif name == "main":
        main = max(main, 1)
    step = f"{name}.{label}" if label else name
    path = f"{parent.path}/{step if len(step) <= _STEP_LIMIT else f'{_hash(step):x}'}"
    return _Element(name, path if len(path) <= _PATH_LIMIT else f"/{_hash(path):x}", side, main, parent.link or name == "a")


class _Reader:
    """Tokens of a page, each found in time linear in what it covers."""

    def __init__(self, html: str):
        self.html, self.dead, self.none = html, set(), {}

    def _find(self, what: str, at: int) -> int:
        if at >= self.none.get(what, len(self.html) + 1):
            return -1
        found = self.html.find(what, at)
        if found < 0:
            self.none[what] = at
        return found

    def tag_end(self, at: int) -> int:
        """Place of the > that ends a tag, outside quotes; the next > at all if quotes never close; -1 if there is none."""
        if (least := self._find(">", at)) < 0:
            return -1
        place, seen = at, []
        while place not in self.dead:
            seen.append(place)
            edge = _TO_EDGE.match(self.html, place).end()
            if edge >= len(self.html):
                break
            if self.html[edge] == ">":
                return edge
            place = self._find(self.html[edge], edge + 1) + 1
            if not place:
                break
        self.dead.update(seen)  # from these places no tag ends
        return least

    def tokens(self, skip):
        """(text before, kind, name, attributes) of each token; `skip` gives the end of what a raw element holds."""
        html, at, said = self.html, 0, 0
        while (found := html.find("<", at)) >= 0:
            begin = found
            if html.startswith("<!--", begin):
                end = self._find("-->", begin + 4)
                kind, name, attributes, at = "", "", "", end + 3 if end >= 0 else len(html)
            elif html.startswith("<![CDATA[", begin):
                end = self._find("]]>", begin)
                kind, name, attributes, at = "text", "", html[begin + 9 : end if end >= 0 else len(html)], end + 3 if end >= 0 else len(html)
            elif html.startswith(("<!", "<?"), begin):
                end = self._find(">", begin)
                if end < 0:
                    at = begin + 1
                    continue
                kind, name, attributes, at = "", "", "", end + 1
            else:
                m = _TAG.match(html, begin)
                end = self.tag_end(m.end()) if m else -1
                if end < 0:
                    at = begin + 1
                    continue
                kind, name, attributes, at = "close" if m.group(1) else "open", m.group(2).lower(), html[m.end() : end], end + 1
            yield html[said:begin], kind, name, attributes
            if kind == "open" and name in RAW and not attributes.rstrip().endswith("/"):
                at = skip(name, at)
            said = at
        yield html[said:], "", "", ""


class _Stack:
    """Open elements, with the places of each name and of block-level elements."""

    def __init__(self):
        self.open, self.places, self.blocks = [_Element("", "", False, 0, False)], {}, [0]

    def push(self, element: _Element) -> None:
        self.places.setdefault(element.name, []).append(len(self.open))
        if element.name in BLOCK:
            self.blocks.append(len(self.open))
        self.open.append(element)

    def last(self, *names: str) -> int:
        return max((self.places[n][-1] for n in names if self.places.get(n)), default=0)

    def cut(self, depth: int) -> bool:
        """Closes all from that depth on; whether a block-level element was among them."""
        block = False
        while len(self.open) > depth:
            name = self.open.pop().name
            self.places[name].pop()
            if name in BLOCK:
                self.blocks.pop()
                block = True
        return block


def blocks_of(html: str) -> tuple[list[tuple[str, str, bool, int, int]], list[str]]:
    """Text blocks (text, path, aside, main level, characters in links) and the path of every tag."""
    stack, reader = _Stack(), _Reader(html)
    out, tags, held, linked = [], [], [], 0
    owner, low = stack.open[0], None

    def flush():
        nonlocal held, linked
        if held:
            text = " ".join("".join(held).split())
            if text:
                out.append((text, owner.path, owner.side, owner.main, linked))
            held, linked = [], 0

    def say(text):
        nonlocal owner, linked
        if not held:
            owner = stack.open[stack.blocks[-1]]
        text = unescape(text) if "&" in text else text
        held.append(text)
        if stack.open[-1].link:
            linked += len(text)

    def skip(name, at):
        nonlocal low
        low = low if low is not None else html.lower()
        end = low.find(f"</{name}", at)
        return low.find(">", end) + 1 or len(html) if end >= 0 else len(html)

    for text, kind, name, attributes in reader.tokens(skip):
        if text:
            say(text)
        if kind == "text":
            say(attributes)
        elif kind == "close":
            if name == "br":
                held.append(" ")
            depth = stack.last(name)
            if depth and stack.cut(depth):
                flush()
        elif kind == "open" and name == "br":
            if held:
                held.append(" ")
        elif kind == "open" and (name not in RAW or attributes.rstrip().endswith("/")):
            if name in BLOCK:
                flush()
                if name in CLOSES_P and stack.open[stack.blocks[-1]].name == "p":
                    stack.cut(stack.blocks[-1])
                if name in SAME_LEVEL:
                    barrier = stack.last("ul", "ol", "dl", "table", "select", "menu")
                    same = [at for x in SAME_LEVEL[name] for at in stack.places.get(x, ())[bisect_right(stack.places.get(x, ()), barrier) :]]
                    if same:
                        stack.cut(min(same))
            element = _opened(name, attributes, stack.open[-1])
            tags.append(element.path)
            if name not in VOID and not attributes.rstrip().endswith("/"):
                stack.push(element)
    flush()
    return out, tags


def _hash(s: str) -> int:
    return int.from_bytes(hashlib.blake2b(s.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "big")


def host_of(url: Column) -> Column:
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))


_WRAP = (1 << 64) - 1


def _tokens(batches):
    """Partial sums a (host, token): kind 0 tag, 1 text, 2 slot; vector fingerprint, pages, occurrences, unmarked characters."""
    for b in batches:
        sums: dict[tuple, list] = {}
        for i, (host, html, key) in enumerate(zip(b.column("host").to_pylist(), b.column("html").to_pylist(), b.column("page").to_pylist(), strict=True)):
            blocks, tags = blocks_of(html or "")
            seen: dict[tuple, list] = {}
            for path in tags:
                seen.setdefault((host, 0, path, 0), [0, 0])[0] += 1
            for text, path, side, _, links in blocks:
                got = seen.setdefault((host, 1, path, _hash(text) >> 1), [0, 0])
                got[0] += 1
                if not side:
                    got[1] += len(text)
                if not side and 2 * links < len(text):
                    slot = path.rsplit("/", 1)[0]
                    got = seen.setdefault((host, 2, slot, 0), [0, 0])
                    got[0] += 1
                    got[1] += len(text)
            page = _hash(f"{key}/{i}") | 1
            for token, (count, chars) in seen.items():
                got = sums.setdefault(token, [0, 0, 0, 0])
                got[0] = (got[0] + page * count) & _WRAP
                got[1] += 1
                got[2] += count
                got[3] += chars
        rows = [(*k, v[0] & 0xFFFFFFFF, v[0] >> 32, *v[1:]) for k, v in sums.items()]
        kinds = (pa.string(), pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
        names = ["host", "kind", "path", "word", "low", "high", "pages", "times", "chars"]
        columns = list(zip(*rows, strict=True)) or [[]] * len(names)
        yield pa.RecordBatch.from_arrays([pa.array(list(v), t) for v, t in zip(columns, kinds, strict=True)], names)


def occurrence_classes(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """(host, kind, path, word, low, high, pages, times, chars): tokens with their vectors' fingerprints.

    Page identity is a hash of the url and the row's place in its batch.
    """
    rows = pages.select(host_of(F.col(url)).alias("host"), F.col(html).alias("html"), F.coalesce(F.col(url), F.lit("")).alias("page"))
    found = rows.mapInArrow(_tokens, "host string, kind int, path string, word long, low long, high long, pages long, times long, chars long")
    wrap = F.lit(1 << 32)
    return found.groupBy("host", "kind", "path", "word").agg(
        F.sum("low").alias("low"), F.sum("high").alias("high"), F.sum("pages").alias("pages"), F.sum("times").alias("times"), F.sum("chars").alias("chars")
    ).select("host", "kind", "path", "word", F.pmod("low", wrap).alias("low"), F.pmod(F.col("high") + F.floor(F.col("low") / wrap), wrap).alias("high"), "pages", "times", "chars")


def templates(tokens: DataFrame, support: int = SUPPORT, share: float = SHARE) -> DataFrame:
    """(host, words, slot): text tokens (path and word hash) of the nested template, and a lone page's main slot.

    Each text token belongs to the class whose vector it shares. words is null where no
    class is valid, or where the template would take all unmarked text of the host.
    """
    size = tokens.filter((F.col("kind") == 0)).groupBy("host").agg(F.max("pages").alias("all_pages"))
    valid = template_classes(tokens, support, share).select("host", "class_id", F.lit(True).alias("own")).distinct()
    texts = tokens.filter("kind = 1").withColumn("class_id", F.xxhash64("low", "high")).join(valid, ["host", "class_id"], "left")
    known = texts.groupBy("host").agg(
        F.collect_set(F.when(F.col("own"), F.concat_ws(" ", "path", F.col("word").cast("string")))).alias("words"),
        F.bool_or(F.col("own").isNull() & (F.col("chars") > 0)).alias("varies"),
    ).join(valid.select("host").distinct(), "host", "left_semi")
    words = known.filter("varies").select("host", "words")
    alone = size.filter("all_pages = 1").select("host")
    slots = tokens.filter("kind = 2").join(alone, "host", "left_semi").groupBy("host").agg(F.max(F.struct("chars", "path"))["path"].alias("slot"))
    return size.select("host").join(words, "host", "left").join(slots, "host", "left")


def template_classes(tokens: DataFrame, support: int = SUPPORT, share: float = SHARE) -> DataFrame:
    """(host, class_id, pages, paths, parent): the valid classes and the class each is nested in."""
    size = tokens.filter("kind = 0").groupBy("host").agg(F.max("pages").alias("all_pages"))
    tags = tokens.filter((F.col("kind") == 0) & (F.col("pages") >= support)).join(size, "host").filter(F.col("pages") >= share * F.col("all_pages"))
    named = tags.withColumn("class_id", F.xxhash64("low", "high"))
    classes = named.groupBy("host", "class_id").agg(F.max("pages").alias("pages"), F.sort_array(F.collect_set("path")).alias("paths"))
    top = classes.withColumn("above", F.regexp_replace(F.col("paths")[0], r"/[^/]*$", ""))
    return top.join(named.select("host", F.col("path").alias("above"), F.col("class_id").alias("parent")), ["host", "above"], "left").drop("above")


def main_text(html: str, words: frozenset | None, slot: str | None) -> str:
    """Text of the blocks in slots (all blocks if words is None: no template), checked by their roles."""
    blocks, _ = blocks_of(html)
    level = max((b[3] for b in blocks if not b[2]), default=0)
    filled = [b for b in blocks if not b[2] and (words is None or f"{b[1]} {_hash(b[0]) >> 1}" not in words)]
    if level:
        return "\n".join(b[0] for b in filled if b[3] == level)
    # without a template a block of links alone counts as a menu
    kept = filled if words is not None else [b for b in filled if 2 * b[4] <= len(b[0])]
    inside = [b for b in kept if slot and b[1].startswith(slot + "/")]
    return "\n".join(b[0] for b in inside or kept)


def _extract(html_name: str, host_name: str, words_name: str, slot_name: str):
    def run(batches):
        for b in batches:
            sets: dict = {}
            out = []
            for html, host, words, slot in zip(b.column(html_name).to_pylist(), b.column(host_name).to_pylist(), b.column(words_name), b.column(slot_name).to_pylist(), strict=True):
                if host not in sets:
                    sets[host] = frozenset(words.as_py()) if words.is_valid else None
                out.append(main_text(html or "", sets[host], slot))
            names = [c for c in b.schema.names if c not in (host_name, words_name, slot_name)]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), pa.array(out, pa.string()), pa.array(np.array([len(t) for t in out], np.int64))], [*names, "text", "n_chars"])

    return run


def extract(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """pages with text and n_chars."""
    space = Workspace(pages.sparkSession)
    known = space.write("templates", templates(space.write("tokens", occurrence_classes(pages, url, html))))
    space.drop("tokens")
    plain = pages.drop("text", "n_chars")
    host, words, slot = (fresh(plain, c) for c in ("host", "words", "slot"))
    known = known.select(F.col("host").alias(host), F.col("words").alias(words), F.col("slot").alias(slot))
    size = space.first(known.agg(F.coalesce(F.sum(64 + F.coalesce(F.length(F.concat_ws(" ", words)), F.lit(0)) + F.coalesce(F.length(slot), F.lit(0))), F.lit(0))))[0]
    rows = plain.withColumn(host, host_of(F.col(url))).join(F.broadcast(known) if size <= BROADCAST_BYTES else known, host, "left")
    schema = T.StructType(list(plain.schema.fields)).add("text", "string").add("n_chars", "long")
    return rows.select(*(f"`{c}`" for c in plain.columns), host, words, slot).mapInArrow(_extract(html, host, words, slot), schema)


def op8_html_extraction(spark, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet")).select("page_id", "url", "text", "n_chars")
