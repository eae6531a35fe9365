"""The training-data operators against brute force, on rows with nulls, ties, repeats and long texts."""

import math
import random
import re
import time
from collections import Counter
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from nway.llm import arrowtext, decontaminate, fingerprint_log, html_template, jaccard_join, mixing, quality_rules, secret_scan, suffix_buckets, suffix_tree_lm, token_counts

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def corpus():
    r = random.Random(11)
    words = ["".join(r.choice("abcdeé") for _ in range(r.randrange(1, 7))) for _ in range(300)]
    say = lambda n: " ".join(r.choice(words) for _ in range(n))
    passage, base = say(60), say(80)
    texts = [None, "", " \n\t ", "one", "Two words", say(3000), passage, passage, say(30) + " " + passage + " " + say(20), say(40) + "\n" + passage, base, base.replace(base.split()[5], "zz", 1), base + " end", "a b c d e f g", "a b c d e f", "A b\tc d e f g", say(15) * 3]
    return [(i, t, ["s0", "s1", None][i % 3]) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, s, None, 7) for i, t, s in corpus()]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, n_words string, kept int")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def test_quality(docs, empty):
    got = {r["doc_id"]: r for r in quality_rules.quality_filter(docs).collect()}
    for i, t, _ in corpus():
        w = WORD.findall(t or "")
        grams = Counter(zip(w, w[1:], w[2:]))
        hit = {k for j in range(len(w) - 2) if grams[tuple(w[j : j + 3])] > 1 for k in range(j, j + 3)}
        assert (got[i]["n_words"], got[i]["n_repeat_words"]) == (len(w), len(hit))
        assert got[i]["base_failed"] == (len(w) < 50 or 100 * len(hit) > 50 * len(w))
    assert quality_rules.kept_documents(docs).columns == docs.columns
    assert quality_rules.quality_filter(empty).count() == 0


def test_substring_log(docs, empty):
    got = {r["doc_id"]: r for r in fingerprint_log.deduplicate(docs).collect()}
    words = {i: WORD.findall(t or "") for i, t, _ in corpus()}
    seen = Counter(tuple(w[j : j + 35]) for w in words.values() for j in range(len(w) - 34))
    for i, w in words.items():
        gone = {k for j in range(len(w) - 34) if seen[tuple(w[j : j + 35])] > 1 for k in range(j, j + 35)}
        assert (got[i]["n_removed"], got[i]["kept_text"]) == (len(gone), " ".join(x for k, x in enumerate(w) if k not in gone))
    assert fingerprint_log.deduplicate(empty).count() == 0
    twice = fingerprint_log.deduplicate(docs.filter("doc_id = 8").union(docs.filter("doc_id = 8"))).select("n_removed").collect()
    assert [r[0] for r in twice] == [110, 110]


@pytest.mark.parametrize("group", [1, 1000])
def test_suffix_buckets(docs, group):
    got = {r[0]: tuple(r[1:]) for r in suffix_buckets.deduplicate(docs, group=group).selectExpr("doc_id", "n_bytes", "n_removed", "n_spans", "sha2(kept_bytes, 256)").collect()}
    assert got == suffix_buckets.brute_force([(i, t) for i, t, _ in corpus()])


def test_jaccard(docs, empty):
    sets = {}
    for i, t, _ in corpus():
        w = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {tuple(w[j : j + 4]) for j in range(len(w) - 3)} or ({tuple(w)} if w else set())
    root = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                    root[a] = root[b] = min(root[a], root[b])
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join_components(docs).collect()}
    assert got == {i: (len(s), root[i]) for i, s in sets.items()}
    assert jaccard_join.join_components(empty).count() == 0


def test_jaccard_sketches_lose_no_link_and_drop_most_other_pairs():
    draw = np.random.default_rng(7).integers(0, 2**64, 4000, np.uint64)
    for n, gone in ((40, 3), (400, 32), (400, 120), (1000, 79), (1023, 85)):  # the last pair has sketches of two lengths
        a, b = np.sort(draw[:n]), np.sort(draw[gone : n + gone])
        longer = np.sort(draw[: n + gone])
        for other in (b, longer):
            sets, size = [a, other], np.array([len(a), len(other)])
            linked = list(jaccard_join._linked(sets, None, size, 85, False))
            possible = list(jaccard_join._linked([jaccard_join._sketch(s) for s in sets], None, size, 85, True))
            assert not linked or possible
            assert not possible or gone < 120
    # sets that share 70 % of their shingles stayed possible in a fifth of the shingle space
    assert len(jaccard_join._sketch(draw[:400]).tobytes()) * 2 <= 400 * 0.4


def test_jaccard_sets_leave_a_worker_piece_by_piece():
    texts = [" ".join(f"w{i}x{j}" for j in range(12_000)) for i in range(20)] + [None, ""]
    batch = pa.RecordBatch.from_arrays([pa.array(range(22), pa.int64()), pa.array(texts, pa.string())], ["key", "text"])
    made = list(jaccard_join._rows(4)([batch]))
    assert len(made) > 2 and max(b.num_rows for b in made) <= 8
    assert [k for b in made for k in b.column("key").to_pylist()] == list(range(22))
    assert [n for b in made for n in b.column("n").to_pylist()] == [11_997] * 20 + [0, 0]


def test_jaccard_of_long_texts_that_share_most_shingles(spark):
    """The kept part of these sets holds too few rare shingles, so their lists come from the whole text."""
    r = random.Random(5)
    body = [f"w{i}" for i in range(500)]
    texts = [" ".join([*body, *(f"x{i // 2}y{j}" for j in range(150))]) for i in range(30)]  # pairs of equal tails
    texts = [t + f" z{i}" for i, t in enumerate(texts)]
    rows = [(i // 2 if i < 2 else i, t, r.random()) for i, t in enumerate(texts)]  # two texts share one id
    got = jaccard_join.join_components(spark.createDataFrame(rows, "doc_id long, text string, other double")).collect()
    assert sorted((x.doc_id, x.n_shingles, x.component_id) for x in got) == sorted((i, 648, 0 if i < 2 else i // 2 * 2) for i, _, _ in rows)


def test_decontamination(spark, docs):
    r = random.Random(2)
    item = "".join(r.choice("pqrst uvw") for _ in range(200)).strip()
    edited = item[:50] + "X" + item[51:120] + item[122:]
    rows = [(100, "é " + item.upper()), (101, "x " + edited + " y"), (102, item[:90]), (103, None), (104, item.replace(" ", "\n  "))]
    found = decontaminate.contaminated(docs.select("doc_id", "text").union(spark.createDataFrame(rows, "doc_id long, text string")), spark.createDataFrame([(1, item), (2, None), (3, "x")], "item_id long, text string")).collect()
    assert {(x["doc_id"], x["item_id"]) for x in found} == {(100, 1), (101, 1), (104, 1)}
    assert next(x for x in found if x["doc_id"] == 100)["start"] == 2


def test_secrets(spark):
    text = 'é Token: "abcdefgh12" AKIAABCDEFGHIJKL ' + "0123456789abcdef" * 2 + " password=short secret=token:abcdefghij"
    rows = [(1, text), (2, None), (3, ""), (3, "nothing"), (4, "ghp_" + "z" * 36)]
    got = secret_scan.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    spans = sorted(tuple(s) for r in got if r["doc_id"] == 1 for s in r["secret_spans"])
    assert [(text[a:z]) for a, _, z in spans] == ['Token: "abcdefgh12', "AKIAABCDEFGHIJKL", "0123456789abcdef" * 2]
    assert sum(len(r["secret_spans"]) for r in got) == 4
    for rule in secret_scan.BASE_RULES + secret_scan.MORE_RULES:
        assert (secret_scan.trigram_query(rule.regex) is True) == (rule.kind == "hex")


def test_mixing(spark, docs, empty):
    at = mixing.placed(docs).collect()
    per = {}
    for r in at:
        per.setdefault(r["source_key"], []).append(r)
        assert 0 <= r["taken"] <= 3 * r["size"]
    for rows in per.values():
        assert sum(r["taken"] for r in rows) == rows[0]["quota"]
    pieces = mixing.mix(docs, shards=4, block_words=16)
    words = pieces.agg(F.sum(F.col("to_word") - F.col("from_word"))).first()[0]
    assert words == sum(r["taken"] for r in at) == pieces.agg(F.sum(mixing.word_count(F.col("text")))).first()[0]
    bounds = mixing.splitting_tree({"a": 100, "b": 37}, 5)
    assert [b[-1] for b in bounds.values()] == [100, 37] and bounds == mixing.splitting_tree({"a": 100, "b": 37}, 5)
    assert mixing.mix(empty).count() == 0


def test_mixing_query_takes_what_the_tree_deals(spark, tmp_path, monkeypatch):
    rows = [(i, " ".join(["w"] * (17 * i % 60)), f"s{i * i % 3}") for i in range(90)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    read = lambda: {r["doc_id"]: r["taken"] for r in mixing.op7_mixing(spark, str(tmp_path)).collect()}
    due = {r["key"]: r["taken"] for r in mixing.placed(docs).collect()}
    emitted = dict(mixing.mix(docs).groupBy("doc_id").agg(F.sum(F.col("to_word") - F.col("from_word"))).collect())
    assert read() == due == {i: emitted.get(i, 0) for i in due}
    tree = mixing.splitting_tree  # a tree that loses its last shard must show in the query
    monkeypatch.setattr(mixing, "splitting_tree", lambda *a: {k: [*v[:-1], v[-2]] for k, v in tree(*a).items()})
    assert sum(read().values()) < sum(due.values())


def test_extraction(spark):
    page = "<html><body><nav><a href=x>menu</a></nav><div class='cookie-banner'>ok?</div>{}<footer>f</footer>"
    rows = [
        (1, "http://h/1", page.format("<article><h1>T&amp;T</h1><p>a <b>b</b>c<p>d<br>e<script>x('</p>')</script></article>")),
        (2, "http://h/2", None), (3, None, ""), (4, "http://h/4", page.format("<main><p>x  y</p><section class=comments><p>no</p></section></main>")),
        (5, "http://p/1", "<body><div id=page><p>" + "long text " * 30 + "</p></div><p>same</p>"),
    ]
    got = {r["page_id"]: r["text"] for r in html_template.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {1: "T&T\na bc\nd e", 2: "", 3: "", 4: "x y", 5: ("long text " * 30).strip()}


def test_template_text_is_dropped(spark):
    rows = [(i, f"http://h/{i}", f"<body><div id=a><p>Same words on each page</p></div><div id=a><p>{i} own {'text ' * 20}</p></div>") for i in range(5)]
    got = html_template.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert all("Same" not in r["text"] and "own" in r["text"] for r in got)


def test_template_text_inside_articles_is_dropped(spark):
    """Also beside a page that lacks it; pages that are all alike give no template."""
    note = "<div class=b><p>Read more of us</p></div>"
    rows = [(i, f"http://h/{i}", f"<body><article><h1>T{i}</h1>{note if i else ''}<p>own {i}</p></article></body>") for i in range(5)]
    rows += [(10 + i, f"http://k/{i}", "<body><article><p>all alike</p></article></body>") for i in range(4)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in html_template.extract(pages).collect()}
    assert got == {i: f"T{i}\nown {i}" for i in range(5)} | {10 + i: "all alike" for i in range(4)}
    classes = {tuple(r["paths"]): r for r in html_template.template_classes(html_template.occurrence_classes(pages)).filter("host = 'h'").collect()}
    whole, part = classes["/body", "/body/article", "/body/article/h1", "/body/article/p"], classes["/body/article/div.b", "/body/article/div.b/p"]
    assert (whole["pages"], part["pages"], part["parent"]) == (5, 4, whole["class_id"])


def test_every_slot_of_pages_without_article_is_kept(spark):
    post = "<body><div class=post><h2>T{0}</h2><div class=body><p>b {0} {1}</p></div></div><div class=more><p>m {0}</p></div><p>same</p></body>"
    other = "<body><section><p>o {0} {1}</p></section></body>"
    rows = [(i, f"http://h/{i}", (other if i > 3 else post).format(i, "long " * 20)) for i in range(6)]
    rows += [(10 + i, f"http://two/{i}", post.format(i, "long " * 20)) for i in range(2)]
    got = {r["page_id"]: r["text"].split("\n") for r in html_template.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    body = lambda x, i: f"{x} {i} " + ("long " * 20).strip()
    want = {i: [f"T{i}", body("b", i), f"m {i}"] if i < 4 else [body("o", i)] for i in range(6)}
    assert got == want | {10 + i: [f"T{i}", body("b", i), f"m {i}", "same"] for i in range(2)}


def test_count_tree(docs):
    counter = token_counts.counter_of(open(token_counts.VOCABULARY, "rb").read())
    full = lambda t: len(counter.encoding.encode_ordinary(t))
    r = random.Random(4)
    for _ in range(60):
        tree = token_counts.CountTree(counter, "".join(r.choice(["a", " ", "\n", "'s", "1", "!", "é", "word "]) for _ in range(r.choice([0, 3, 900]))))
        for _ in range(6):
            tree.edit(r.randrange(len(tree.text) + 1), r.choice([0, 1, 200]), "".join(r.choice(["a", " ", "'", "x y"]) for _ in range(r.choice([0, 2, 200]))))
            assert tree.tokens == full(tree.text)
    state = token_counts.build(docs)
    edits = docs.select("doc_id", F.lit(1).alias("seq"), F.lit(3).alias("place"), F.lit(2).alias("deleted"), F.lit(" new ").alias("inserted"))
    for row in token_counts.apply_edits(state, edits).select("text", "n_tokens").collect():
        assert row["n_tokens"] == full(row["text"])


def test_suffix_tree(docs, empty):
    rows = {r["doc_id"]: r for r in suffix_tree_lm.score(docs).collect()}
    for i, t, _ in corpus():
        assert rows[i]["n_tokens"] == len(WORD.findall(t or "")) + 1
        assert rows[i]["score"] < 0 and rows[i]["base_score"] < 0
    # contexts of a repeated passage make it likelier than single words do
    assert rows[6]["score"] >= rows[6]["base_score"] or rows[6]["held_out"]
    assert suffix_tree_lm.score(empty).count() == 0


def plain_tree(said, held, least=2, prior=500.0, least_gain=3.0):
    """Scores of the tree by its definition: {document: log10 probability}, and the retained contexts."""
    train = [w for i, w in said.items() if not held[i]]
    single = Counter(x for w in train for x in w)
    chance = {(): lambda sym: (single[sym] + 1) / (sum(single.values()) + len(single) + 1)}
    kept, level, p_of = {()}, 0, {}

    def p(ctx, sym):
        while ctx not in kept:
            ctx = ctx[1:]
        if not ctx:
            return chance[()](sym)
        if (ctx, sym) not in p_of:
            below = float(np.float32(p(ctx[1:], sym)))
            p_of[ctx, sym] = float(np.float32((after[ctx][sym] + prior * below) / (sum(after[ctx].values()) + prior)))
        return p_of[ctx, sym]

    after = {}
    while True:
        level += 1
        seen = {}
        for w in train:
            for j in range(level, len(w)):
                if (ctx := tuple(w[j - level : j]))[1:] in kept:
                    seen.setdefault(ctx, Counter())[w[j]] += 1
        new = set()
        for ctx, symbols in seen.items():
            n = sum(symbols.values())
            below = {x: float(np.float32(p(ctx[1:], x))) for x in symbols}
            gain = sum(c * math.log((c - 1 + prior * below[x]) / (n - 1 + prior) / below[x]) for x, c in symbols.items())
            if n >= least and gain >= least_gain:
                new.add(ctx)
        if not new:
            break
        after |= {c: seen[c] for c in new}
        kept |= new
    return {i: sum(math.log10(p(tuple(w[max(0, j - level) : j]), w[j])) for j in range(len(w))) for i, w in said.items()}, kept


def longest(kept):
    return max(map(len, kept))


def test_suffix_tree_against_a_plain_tree(spark):
    """100,000 tokens in several chunks: rare words are contexts whatever the corpus, repeated passages give deep ones."""
    r = random.Random(8)
    passage = [f"p{i}" for i in range(12)]
    texts = [" ".join(r.choice("abcdefghijklmnopqrst") for _ in range(2500)) for _ in range(40)]
    texts += [" ".join([r.choice("abc"), *passage, r.choice("abc")]) for _ in range(40)]
    texts += [f"rare pair follows {r.choice('abc')}" for _ in range(6)] + [None, "", "rare pair follows"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    small = suffix_tree_lm.TreeParameters(chunk_bytes=20_000, bucket_tokens=7_000)
    got = {x["doc_id"]: x for x in suffix_tree_lm.score(docs, parameters=small).collect()}
    said = {i: [*(t or "").split(), None] for i, t in enumerate(texts)}
    want, kept = plain_tree(said, {i: got[i]["held_out"] for i in said})
    assert ("rare",) in kept and longest(kept) > 3
    for i in said:
        assert got[i]["score"] == pytest.approx(want[i], rel=1e-7)  # the root is in double precision
    single = Counter(x for i, w in said.items() if not got[i]["held_out"] for x in w)
    n, v = sum(single.values()), len(single)
    for i, w in said.items():
        assert got[i]["base_score"] == pytest.approx(sum(math.log10((single[x] + 1) / (n + v + 1)) for x in w), rel=1e-12)
        assert (got[i]["n_known"], got[i]["train_tokens"]) == (sum(single[x] > 0 for x in w), n)
    shallow = suffix_tree_lm.TreeParameters(depth=1)
    assert sum(x["score"] for x in suffix_tree_lm.score(docs, parameters=shallow).collect()) < sum(x["score"] for x in got.values())


def test_deep_contexts_of_a_suffix_tree_take_few_exchanges(spark, monkeypatch):
    """Levels with few live positions go several at a time, in one round or in many, with the scores of the plain tree."""
    r = random.Random(9)
    passage = [f"p{i}" for i in range(14)]
    texts = [" ".join(r.choice("abcdefghijklmnopqrst") for _ in range(1000)) for _ in range(30)]
    texts += [" ".join([r.choice("abc"), *passage, r.choice("abc")]) for _ in range(60)] + [" ".join(passage[:9]), None]
    texts += [" ".join([r.choice("abc"), *(f"q{i}" for i in range(8)), r.choice("abc")]) for _ in range(12)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    states, write = [], suffix_tree_lm.Workspace.write
    monkeypatch.setattr(suffix_tree_lm.Workspace, "write", lambda self, name, *a, **b: (states.append(name), write(self, name, *a, **b))[1])
    got = {x["doc_id"]: x for x in suffix_tree_lm.score(docs, parameters=suffix_tree_lm.TreeParameters(chunk_bytes=20_000, bucket_tokens=5_000)).collect()}
    said = {i: [*(t or "").split(), None] for i, t in enumerate(texts)}
    want, kept = plain_tree(said, {i: got[i]["held_out"] for i in said})
    assert longest(kept) > 7
    assert sum(x.startswith("state_") for x in states) < longest(kept) - 2
    rounds = suffix_tree_lm.TreeParameters(chunk_bytes=20_000, bucket_tokens=5_000, reach=3)
    again = {x["doc_id"]: x["score"] for x in suffix_tree_lm.score(docs, parameters=rounds).collect()}
    # contexts seen more than 20 times go one level at a time, beside those seen seldom
    wide = suffix_tree_lm.TreeParameters(chunk_bytes=20_000, bucket_tokens=20, reach=3)
    split = {x["doc_id"]: x["score"] for x in suffix_tree_lm.score(docs, parameters=wide).collect()}
    for i in said:
        assert got[i]["score"] == pytest.approx(want[i], rel=1e-7)
        assert again[i] == pytest.approx(want[i], rel=1e-7)
        assert split[i] == pytest.approx(want[i], rel=1e-7)


def first_level(monkeypatch, said):
    """The root's row, what the first level sends and the state after it, of texts in one chunk; and the lengths that were sorted by index."""
    asked = []
    monkeypatch.setattr(suffix_tree_lm, "TaskContext", SimpleNamespace(get=lambda: SimpleNamespace(partitionId=lambda: 0)))
    docs = pa.RecordBatch.from_arrays([pa.array(range(len(said))), pa.array([False] * len(said)), pa.array(said)], ["key", "held", "text"])
    joined = lambda *rows: pa.RecordBatch.from_pylist([{k: v for x in rows for k, v in x.items()}])
    (chunk,) = [x for b in suffix_tree_lm._chunks(1 << 20)(iter([docs])) for x in b.to_pylist()]
    (symbols,) = suffix_tree_lm._send_symbols(1)(iter([joined(chunk)]))
    got = suffix_tree_lm._added(1, 0, symbols.to_pylist()).to_pylist()
    (root,) = [x for b in suffix_tree_lm._root(got[0]["tokens"], got[0]["kinds"], 2)(iter([joined(chunk, {"got": got})])) for x in b.to_pylist()]
    for name in ("unique", "argsort"):
        plain = getattr(np, name)
        monkeypatch.setattr(np, name, lambda x, *a, plain=plain, **b: (asked.append(len(x)), plain(x, *a, **b))[1])
    (sent,) = suffix_tree_lm._send(1, 1, 0, 1)(iter([joined(chunk, root)]))
    back = suffix_tree_lm._judge(suffix_tree_lm.TreeParameters())(iter([sent]))
    row = joined({k: v for k, v in (chunk | root).items() if k not in ("live", "n_wide")}, {"got": next(back).to_pylist()})
    (after,) = suffix_tree_lm._advance(1, suffix_tree_lm.TreeParameters(), 1)(iter([row]))
    return root, sent.to_pylist()[0], after.to_pylist()[0], asked


def test_suffix_tree_sorts_no_positions_indirectly(monkeypatch):
    """A level of a chunk: no index sort of all positions, no empty halves of symbol numbers."""
    r = random.Random(10)
    root, sent, _, asked = first_level(monkeypatch, [" ".join(r.choice("abcdefghij") + r.choice("klmnopqrst") for _ in range(400)) for _ in range(50)])
    assert root["live"] > 19_000 and max(asked, default=0) < 1_000
    assert sum(len(x) for x in sent.values() if isinstance(x, bytes)) <= 13 * len(sent["p"]) // 4 + 9 * len(sent["contexts"]) // 8


def test_contexts_seen_seldom_are_leaves_of_the_suffix_tree(monkeypatch):
    """Nothing below a context seen five times gains enough, so its positions rest; below one seen six times something may."""
    few, more = [f"f{i}" for i in range(2000)], [f"m{i}" for i in range(2000)]
    _, _, after, _ = first_level(monkeypatch, [" ".join(few)] * 5)
    assert after["live"] == 0
    _, _, after, _ = first_level(monkeypatch, [" ".join(more)] * 6)
    assert after["live"] == 6 * 1999
    for parameters in (suffix_tree_lm.TreeParameters(), suffix_tree_lm.TreeParameters(prior=3.0, least_gain=1.0), suffix_tree_lm.TreeParameters(prior=40.0, least_gain=0.5, least_count=1)):
        leaves, r = suffix_tree_lm._leaves(parameters), random.Random(12)
        for _ in range(3000):
            longer = [r.randrange(1, 8) for _ in range(r.randrange(1, 4))]  # counts of symbols after the longer context
            shorter = [c + r.choice([0, 0, r.randrange(3000)]) for c in longer]
            total = sum(shorter) + r.choice([0, 0, 5])
            p = np.array([(c + parameters.prior * r.choice([1e-9, 1e-4])) / (total + parameters.prior) for c in shorter])
            _, kept = suffix_tree_lm._retained(parameters, np.array(longer), p, np.zeros(len(longer), np.int64), 1)
            assert not kept[0] or total >= leaves[min(sum(longer), len(leaves) - 1)]


def test_packed_order_is_that_of_an_indirect_sort():
    """Also of values that differ in their lowest bits only, which give way to the places."""
    r = np.random.default_rng(11)
    near = np.uint64(1 << 63) + r.integers(0, 40, 5000, dtype=np.uint64)
    for values in (near, r.integers(0, 1 << 64, 5000, dtype=np.uint64), r.integers(0, 9, 5000), np.zeros(0, np.int64), np.array([7]), np.full(3, 2**64 - 1, np.uint64)):
        known, some, of = suffix_tree_lm._distinct(values)
        want, first, number = np.unique(values, return_index=True, return_inverse=True)
        assert (known == want).all() and (some == first).all() and (of == number).all()


def test_word_codes_tell_words_apart():
    """Words of all lengths, also with a common start or end and at the end of the text, hash by their bytes alone."""
    known = sorted({"ab" * (n // 2) + x + "c" * (n % 7) for n in range(60) for x in ("", "x", "y", "\0", "\0\0")} - {""})
    data = np.frombuffer(" ".join([*known, *known[::-1]]).encode(), np.uint8)
    start, end = arrowtext.word_spans(data, np.array([0, len(data)]))
    codes = arrowtext.word_codes(data, start, end)
    assert len(set(codes.tolist())) == len(known) and (codes[: len(known)] == codes[len(known) :][::-1]).all()
    assert arrowtext.word_codes(data[:0], start[:0], end[:0]).tolist() == []


def test_equal_and_null_ids_are_separate_documents(spark):
    x, unique = " ".join(f"c{i}" for i in range(60)), " ".join(f"u{i}" for i in range(70))
    rows = [(5, x + " tail one", 1), (5, unique, 2), (6, x, 3), (None, x, 4), (None, "zz", 5), (6, x, 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, row_number int")
    cut = fingerprint_log.deduplicate(docs)
    assert {(r["row_number"], r["n_removed"]) for r in cut.collect()} == {(1, 60), (2, 0), (3, 60), (4, 60), (5, 0), (6, 60)}
    assert cut.columns == [*docs.columns, "n_words", "n_removed", "kept_text"]
    bytes_ = {r["row_number"]: r["n_removed"] for r in suffix_buckets.deduplicate(docs).collect()}
    assert bytes_ == {1: len(x), 2: 0, 3: len(x), 4: 0, 5: 0, 6: len(x)}
    assert suffix_buckets.deduplicate(docs.limit(0)).count() == 0


def test_kept_log_cuts_later_batches(spark, tmp_path):
    """Three batches in turn, the log opened anew for the last, against one pass over all that came so far."""
    r = random.Random(3)
    say = lambda n: " ".join(f"w{r.randrange(400)}" for _ in range(n))
    shared = [say(60) for _ in range(3)]
    rows = [(i, say(r.randrange(20, 80)) + " " + r.choice([say(50), *shared]) + " " + say(30)) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    folder = str(tmp_path / "log")
    log = fingerprint_log.FingerprintLog(spark, folder, buckets=3)
    for first, last in ((0, 20), (20, 40), (40, 60)):
        if first == 40:
            log.compact()
            assert len(log.runs) == 1
            for run in log.runs:  # another session knows the folder only
                spark.sql(f"DROP TABLE {log._database}.{run}")
            log = fingerprint_log.FingerprintLog(spark, folder)
            assert (log.buckets, len(log.runs)) == (3, 1)
        history, batch = docs.filter(F.col("doc_id") < first), docs.filter(F.col("doc_id").between(first, last - 1))
        got = {x["doc_id"]: x["kept_text"] for x in fingerprint_log.deduplicate_next(log, batch, history).collect()}
        want = {x["doc_id"]: x["kept_text"] for x in fingerprint_log.deduplicate(docs.filter(F.col("doc_id") < last)).collect()}
        assert got == {i: want[i] for i in range(first, last)}
    plan = log._read(log.runs[0]).join(log._read(log.runs[1]).withColumnRenamed("n", "m").hint("merge"), "fp")._jdf.queryExecution().toString()
    assert "SortMergeJoin" in plan and "Exchange hash" not in plan
    assert log.repeated().count() > 0


def test_edits_at_leaf_borders(monkeypatch):
    monkeypatch.setattr(token_counts, "LEAF", 1)
    counter = token_counts.counter_of(open(token_counts.VOCABULARY, "rb").read())
    full = lambda t: len(counter.encoding.encode_ordinary(t))
    for text in ("a 'l", "a 'r b", "x  b", "'", "y'v", "a   b"):
        for place in range(len(text) + 1):
            for deleted, inserted in ((0, "l"), (0, "e"), (1, ""), (0, " "), (1, "'"), (2, "ll")):
                tree = token_counts.CountTree(counter, text)
                tree.edit(place, deleted, inserted)
                assert tree.tokens == full(tree.text), (text, place, deleted, inserted)


def test_classes_inside_articles(spark):
    page = "<body><div class='header'>top</div><article><div class='post-header'><h1>T{0}</h1></div><p class=share-price>9 {0}</p><p class=legal>l {0}</p><math><mi>x{0}</mi></math><div class='share-buttons'>share {0}</div><div class='ad-slot'>buy {0}</div><p>end {0}</p></article><div class=footer>f</div></body>"
    rows = [(i, f"http://h{i}/", page.format(i), "x", "y") for i in range(2)] + [(9, None, None, None, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, host string, words string")
    got = {r["page_id"]: r for r in html_template.extract(pages).collect()}
    assert [got[i]["text"].split("\n") for i in range(2)] == [[f"T{i}", f"9 {i}", f"l {i}", f"x{i}", f"end {i}"] for i in range(2)]
    assert (got[0]["host"], got[0]["words"], got[9]["text"], got[9]["n_chars"]) == ("x", "y", "", 0)
    assert html_template.extract(pages.limit(0)).count() == 0


@pytest.mark.parametrize("part", ['<a href=\\"x ', '<a href="x ', '<b ">" ', "<b ", "<!x", "<div>", "</x><b>", "<b>x<hr>", "<div><li>", "<td><p>", "<b '>", "<![CDATA[", "&amp"])
def test_broken_pages_take_time_in_proportion(part):
    page = part * (400_000 // len(part))
    began = time.perf_counter()
    html_template.blocks_of(page)
    html_template.blocks_of(page + ">")
    assert time.perf_counter() - began < 20
