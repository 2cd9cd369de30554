"""The operators against independent computations, past each old limit, and on hostile input."""

import random
import re
from collections import Counter, defaultdict
from html import unescape
from math import log

import numpy as np
import pytest
from pyspark.sql import functions as F

from igtlake.llm import ann, chat_format, common, exact_topk, html_extract, language_id, near_dedup, packing, queries, toxicity, url_filter


def docs(spark, *rows):
    return spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, component_id string")


# ---- common


def test_pieces_are_bounded_by_bytes():
    import pyarrow as pa

    batch = pa.RecordBatch.from_arrays([pa.array(range(7)), pa.array(["a" * 10, None, "b" * 100, "c" * 40, "d" * 40, "", "e" * 300])], names=["i", "t"])
    got = [p.column(0).to_pylist() for p in common.pieces([batch], 1000, 90)]
    assert got == [[0, 1], [2], [3, 4, 5], [6]]
    assert [p.num_rows for p in common.pieces([batch], 3, 1 << 20)] == [3, 3, 1]


def test_salted_join_loses_nothing(spark, monkeypatch):
    monkeypatch.setattr(common, "HOT", 10)
    big = spark.createDataFrame([(1, i) for i in range(200)] + [(k, k) for k in range(2, 40)], "k long, i long")
    small = spark.createDataFrame([(k, f"v{k}") for k in range(30)], "k long, v string")
    assert sorted(common.salted_join(big, small, ["k"], "i").collect()) == sorted(big.join(small, "k").collect())


# ---- 1


def test_url_filter_without_hosts_and_clashing_columns(spark):
    rows = [(i, None if i % 3 == 0 else "nothing", "x", "y") for i in range(30)] + [(30, "http://A.com/" + "p" * 100_000, "x", "y"), (30, "HTTP://A.com/q", "x", "y")]
    pages = spark.createDataFrame(rows, "page_id long, url string, rule string, host string")
    rules = spark.createDataFrame([("com", "/p", "block")], "host string, path string, verdict string")
    got = url_filter.url_filter(spark, pages, rules).collect()
    assert len(got) == 32 and {(r["rule"], r["verdict"]) for r in got if r["host"]} == {("com/p", "block"), (None, "allow")}
    assert all(r["host"] == "" and r["path"] == "" and r["verdict"] == "allow" for r in got if r["page_id"] < 30)


# ---- 2


def test_letters_are_of_category_l():
    for text in ("\u00b2", "\u00bd 12", "\u2460", "\u2167", "!!", " "):
        assert language_id.features(text) is None
    assert language_id.features("\u00e9") is not None


def test_more_than_64_languages(spark):
    rng, rows = random.Random(5), []
    for k in range(70):
        parts = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(3)) for _ in range(12)]
        rows += [(100 * k + i, " ".join(rng.choice(parts) + rng.choice(parts) for _ in range(40)), f"x{k:02}") for i in range(12)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("lang_pred", F.lit("clash"))
    model = language_id.fit(frame, F.col("doc_id") % 4 != 1)
    found = language_id.language_id(spark, frame, model).join(frame.select("doc_id", "lang"), "doc_id").where("doc_id % 4 = 1").toPandas()
    assert len(model.langs) == 70 and (found["lang_pred"] == found["lang"]).mean() > 0.9


# ---- 3


def test_doc_ids_that_are_missing_or_have_two_texts(spark):
    rows = [(None, "a b c d e f"), (None, "a b c d e f"), (1, "a b c d e f"), (2, "z y x w v u"), (2, "a b c d e f"), (3, "z y x w v u"), (3, "z y x w v u"), (4, None), (4, "q")]
    got = Counter((r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in near_dedup.near_duplicates(spark, docs(spark, *rows)).collect())
    # 2 is what the smallest of its texts says, so it goes with 1; 3 stays alone
    assert got == {(None, 2, None, True): 2, (1, 2, 1, True): 1, (2, 2, 1, False): 2, (3, 2, 3, True): 2, (4, 1, 4, True): 2}


def test_near_dedup_of_long_copies(spark):
    """Near copies of a long text: pieces hold few of them at a time."""
    rng = random.Random(6)
    base = [f"w{rng.randrange(10**6)}" for _ in range(20_000)]
    rows = []
    for i in range(60):
        w = list(base)
        for _ in range(300):
            w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    assert {r["component_id"] for r in near_dedup.near_duplicates(spark, docs(spark, *rows)).collect()} == {0}


# ---- 4


def test_rows_of_one_turn_come_by_role_then_text(spark):
    rows = [(1, 0, "user", "d"), (1, 0, "user", "b"), (1, 0, "user", "a"), (1, 0, "assistant", "c"), (1, 0, "user", "b"), (2, 0, "user", "x" * 200_000)]
    got = chat_format.chat_format(spark, spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).where("action <> 'insert'").collect()
    own = [(r["source_role"], r["text"]) for r in sorted((r for r in got if r["conv_id"] == 1), key=lambda r: (r["out_turn"], r["part"]))]
    assert own == [("assistant", "c"), ("user", "a"), ("user", "b"), ("user", "b"), ("user", "d")]
    assert [len(r["text"]) for r in got if r["conv_id"] == 2] == [200_000]


# ---- 5


def clusters(n, d=8, groups=12, seed=3):
    rng = np.random.default_rng(seed)
    centres = rng.normal(size=(groups, d))
    centres /= np.linalg.norm(centres, axis=1)[:, None]
    x = centres[np.arange(n) % groups] + 0.005 * rng.normal(size=(n, d))
    return x / np.linalg.norm(x, axis=1)[:, None]


def test_bounds_exclude_most_rows_of_clusters():
    """Rows sent to groups of queries, as the plan of the operator says, and that none needed is kept back."""
    x = np.floor(256 * clusters(3000))
    bound = (x**2).sum(1).max()
    p = x[np.random.default_rng(1).choice(len(x), 30, replace=False)]
    lift = lambda v, last: np.column_stack([v, last])
    pivots = lift(p, np.sqrt(bound - (p**2).sum(1)))
    away = lambda v: np.sqrt(np.maximum(((v[:, None] - pivots[None]) ** 2).sum(-1), 0))
    data, asked = away(lift(x, np.sqrt(np.maximum(bound - (x**2).sum(1), 0)))), away(lift(x, np.zeros(len(x))))[::50]
    cell, r, qcell, qr = data.argmin(1), data.min(1), asked.argmin(1), asked.min(1)
    k = 5
    near = [(c, v) for c in range(30) for v in np.sort(r[cell == c])[: k + 1]]
    bins = [(c, v, (cell == c).sum() / exact_topk.BINS) for c in range(30) if (cell == c).any() for v in np.quantile(r[cell == c], (np.arange(exact_topk.BINS) + 0.5) / exact_topk.BINS)]
    cells = [(int(c), float(qr[qcell == c].max()), int((qcell == c).sum())) for c in np.unique(qcell)]
    plan = exact_topk.Plan(cells, away(pivots), tuple(np.array(v) for v in zip(*near, strict=True)), tuple(np.array(v) for v in zip(*bins, strict=True)), k, 1e-6 * (1 + bound**0.5))
    sent = plan.send(cell, r)
    assert sent.mean() < 0.35, (plan.groups, sent.mean())
    group = {q: first for q, first, *_ in plan.cells}
    for i, c in enumerate(qcell):
        best = np.argsort(-(x @ x[50 * i]), kind="stable")[: k + 1]
        assert sent[best, group[c]].all()


# ---- 7


def test_near_neighbours_are_found_in_few_rows(spark):
    x = clusters(6000, 64, 300)
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = defaultdict(set)
    for r in ann.approximate_neighbours(spark, frame, F.col("vec_id") % 100 == 0, 10).collect():
        got[r["query_id"]].add(r["vec_id"])
    hits = 0
    for q in range(0, 6000, 100):
        away = ((x - x[q]) ** 2).sum(1)
        away[q] = np.inf
        hits += len(got[q] & set(np.argsort(away, kind="stable")[:10].tolist()))
    assert hits / 600 >= 0.9
    model = ann.Codes(x[:4000])
    codes = model.pack(x)
    index = ann.Index(codes)
    assert np.mean([len(index.probe(codes[q], ann.REACH)) / 6000 for q in range(0, 6000, 100)]) < 0.05
    sure = [model.limit(np.sort(((x - x[q]) ** 2).sum(1))[10:11] ** 0.5)[0] <= ann.FIRST for q in range(0, 6000, 100)]
    assert np.mean(sure) > 0.9  # these end after the first round


# ---- 6


def test_best_fit_equals_the_naive_one():
    rng = random.Random(2)
    for n in (0, 1, 30, 200):
        sizes, sources, groups = [rng.randrange(1, 100) for _ in range(n)], [rng.choice(["a", "b", "c", None]) for _ in range(n)], [rng.choice([*range(40), None]) for _ in range(n)]
        bins: list = []
        want = [None] * n
        for i in sorted(range(n), key=lambda i: -sizes[i]):
            fits = [(100 - sum(b["sizes"]), j) for j, b in enumerate(bins) if 100 - sum(b["sizes"]) >= sizes[i] and (sources[i] is None or sources[i] not in b["s"]) and (groups[i] is None or groups[i] not in b["c"])]
            if fits:
                j = min(fits)[1]
            else:
                j = len(bins)
                bins.append({"sizes": [], "s": set(), "c": set()})
            want[i] = (j, sum(bins[j]["sizes"]))
            bins[j]["sizes"].append(sizes[i])
            bins[j]["s"].add(sources[i])
            bins[j]["c"].add(groups[i])
        assert packing.best_fit(sizes, sources, groups, 100) == want


def test_packing_query_against_the_naive_best_fit(spark):
    """The whole query on a table of one shard, by sizes and clusters counted here."""
    rows = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()
    items = []
    for r in rows:
        w = re.findall(r"[^\x20\x09-\x0d]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in r["text"] or ""))
        rest = len(w) % packing.CAPACITY
        items.append((rest, r["source"], " ".join(w), r["doc_id"])) if rest else None
    got = queries.op6_packing(spark, "/root/testdata/sf0.001").where(f"n_tokens > 0 and n_tokens < {packing.CAPACITY}").collect()
    assert sorted((r["doc_id"], r["n_tokens"]) for r in got) == sorted((i[3], i[0]) for i in items)
    found = {r["doc_id"]: (r["bin_id"], r["n_tokens"]) for r in got}
    held = defaultdict(list)
    for n, s, w, i in items:
        held[found[i][0]].append((n, s, w))
    for b in held.values():
        assert sum(x[0] for x in b) <= packing.CAPACITY and len({x[1] for x in b}) == len(b) == len({x[2] for x in b})
    bins: list = []
    for n, s, w, _ in sorted(items, key=lambda x: (-x[0], x[3])):
        fits = [b for b in bins if b[0] >= n and s not in b[1] and w not in b[2]]
        b = min(fits, key=lambda b: b[0]) if fits else [packing.CAPACITY, set(), set()]
        if not fits:
            bins.append(b)
        b[0] -= n
        b[1].add(s)
        b[2].add(w)
    assert sorted(packing.CAPACITY - b[0] for b in bins) == sorted(sum(x[0] for x in b) for b in held.values())


# ---- 8

LONG = "The committee met on Tuesday to discuss the new proposal for the river crossing, and after three hours of debate it agreed to fund a second study of the site before any work begins."


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<article><h1>T</h1><p title=it's>One two.</p><p>It's three.</p></article>", "T\nOne two.\nIt's three."),
        ('<article><p title="never closed>One.</p><p>Two.</p></article>', "One.\nTwo."),
        ("<article><p data-x='a>b' title=\"c>d\">One.</p></article>", "One."),
        (f"<article><section class=related-work><h2>Related work</h2><p>{LONG}</p></section></article>", f"Related work\n{LONG}"),
        (f"<article><p class='comments-on-method'>{LONG}</p></article>", LONG),
        (f"<article><p id=share>{LONG}</p><div class=share-buttons><a href=x>Send</a> <a href=y>Mail</a></div></article>", LONG),
        (f"<article><div id=legal><p>{LONG}</p></div></article>", LONG),
        (f"<article><p>{LONG}</p><section class=comments><h3>Comments</h3><div class=comment><p>{LONG} I disagree.</p></div></section></article>", LONG),
        (f"<article><p>{LONG}</p><ul class=related-posts><li><a href=x>Another story</a></li></ul></article>", LONG),
        (f"<div class='cookie-notice'><p>{LONG}</p></div><main><p>Text.</p></main>", "Text."),
        ("<article><p>Let <math><mi>x</mi><mo>=</mo><mn>2</mn></math> be so.</p></article>", "Let x=2 be so."),
        ("<article><p>See <object data=x>one</object>, <canvas>two</canvas>, <audio>three</audio>, <video>four</video>.</p></article>", "See one, two, three, four."),
        ("<article><p>a <svg><text>no</text></svg> b</p><p hidden>no</p><p style='display: none'>no</p></article>", "a b"),
        ("<body><header><h1>Site</h1></header><article><header><h1>Title</h1></header><p>Body.</p></article></body>", "Title\nBody."),
        ("<article><p>One <my-el>two</my-el> &lt;three&gt; 4 < 5</p></article>", "One two <three> 4 < 5"),
    ],
)
def test_hostile_pages(page, text):
    assert html_extract.extract(page) == text


def test_the_cut_decides_where_a_block_alone_cannot():
    """Blocks that their own costs put on the wrong side, among neighbours that are sure."""
    page = f"<div><ul><li><a href=1>Home</a></li><li><a href=2>News</a></li><li>Weather and traffic, the markets and the arts, food and travel.</li><li><a href=3>Sport</a></li><li><a href=4>Mail</a></li></ul></div><div><div>{LONG}</div><div><a href=5>The report</a></div><div>{LONG}</div></div>"
    found = html_extract.blocks(page)
    alone = [a < b for a, b in (map(float, html_extract.costs(x)) for x in found)]
    cut = html_extract.label(found)
    assert [x.text for x, k in zip(found, cut, strict=True) if k] == [LONG, "The report", LONG]
    assert [x.text for x, k, a in zip(found, cut, alone, strict=True) if k != a] == [found[2].text, "The report"]


def test_pages_against_their_template(spark):
    """Of the given pages, whose article stands between two tags, by regular expressions alone."""
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    want = {}
    for r in pages.collect():
        body = re.search(r"<article>(.*?)(?:</article>|<footer>|$)", r["html"], re.S)[1]
        parts = re.split(r"</?(?:p|h1|article)>", re.sub(r"<br>", " ", body))
        want[r["page_id"]] = "\n".join(t for p in parts if (t := " ".join(unescape(re.sub(r"</?b>", "", p)).split())))
    got = {r["page_id"]: r["text"] for r in html_extract.main_text(pages).collect()}
    assert got == want


def test_html_table_cases(spark):
    pages = spark.createDataFrame([(1, None, "<p>a</p>", "x"), (1, None, "<p>a</p>", "x"), (2, "u", None, "x")], "page_id long, url string, html string, text string")
    got = sorted((r["page_id"], r["url"] or "", r["text"], r["n_chars"]) for r in html_extract.main_text(pages).collect())
    assert got == [(1, "", html_extract.extract("<p>a</p>"), len(html_extract.extract("<p>a</p>")))] * 2 + [(2, "u", "", 0)]
    assert html_extract.main_text(pages.limit(0)).count() == 0


# ---- 9


def test_bpe_table_cases(spark):
    from igtlake.llm import bpe

    path, pattern = queries._tokenizer_assets.path("byte_bpe_50k.tiktoken"), queries._tokenizer_assets.PATTERN
    frame = spark.createDataFrame([(1, None, 7), (2, "a b", 7), (2, "a b", 7)], "doc_id long, text string, n_tokens long")
    assert sorted((r["doc_id"], r["n_tokens"]) for r in bpe.digests(spark, frame, path, pattern).collect()) == [(1, 0), (2, 2), (2, 2)]
    assert bpe.digests(spark, frame.limit(0), path, pattern).count() == 0


# ---- 10


def test_held_out_toxicity(spark):
    """Recall of at least 0.85 at a precision of at least 0.9 on rows whose labels were not learned."""
    d = "/root/testdata/sf0.1"
    found = queries.op10_toxicity(spark, d).join(spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "toxic"), "doc_id").where("held_out").toPandas()
    hits = ((found["predicted"] == 1) & (found["toxic"] == 1)).sum()
    assert hits / (found["toxic"] == 1).sum() >= 0.85 and hits / (found["predicted"] == 1).sum() >= 0.9


def test_ratios_equal_a_plain_kneser_ney(spark):
    """Modified discounts over a shared hierarchy of continuation counts, by dictionaries."""
    rng = random.Random(7)
    words = {"".join(rng.choice("abc") for _ in range(rng.randrange(1, 12))): (rng.randrange(4), rng.randrange(4)) for _ in range(150)}
    order, drop = toxicity.ORDER, toxicity.DISCOUNT
    count = defaultdict(lambda: [0, 0])
    for w, (t, o) in words.items():
        b = (" " + w + " ").encode()
        for i in range(1, len(b)):
            if t + o:
                count[b[max(i - order + 1, 0) : i + 1]][0] += t
                count[b[max(i - order + 1, 0) : i + 1]][1] += o
    levels, above = {}, set(count)
    for n in range(order - 1, 0, -1):
        types = defaultdict(set)
        for g in above:
            types[g[-n:]].add(g)
        levels[n], above = {g: len(x) for g, x in types.items()}, set(types)
    # a short expression (at a word's start) is its own suffix on every level that is as long as it
    def shared(g, n):
        if n == 0:
            return 1 / 256
        g = g[-n:]
        context = [x for x in levels[n] if x[:-1] == g[:-1]]
        if g not in levels[n]:
            return 1 / 256 if not context else None
        low = shared(g, n - 1) if n > 1 else 1 / 256
        return (max(levels[n][g] - drop, 0) + drop * len(context) * low) / sum(levels[n][x] for x in context)

    cuts = [toxicity.discounts([sum(c[k] == i for c in count.values()) for i in (1, 2, 3, 4)]) for k in (0, 1)]
    cut = lambda v, k: 0 if v == 0 else cuts[k][min(v, 3) - 1]
    want = {}
    for g, c in count.items():
        p, same = shared(g, order - 1), [x for x in count if x[:-1] == g[:-1]]
        probs = []
        for k in (0, 1):
            total = sum(count[x][k] for x in same)
            probs.append(p if not total else (c[k] - cut(c[k], k) + sum(cut(count[x][k], k) for x in same) * p) / total)
        want[int.from_bytes(g, "big")] = log(probs[0] / probs[1])
    rows = [(int.from_bytes(g, "big"), *c) for g, c in count.items()]
    assert all(r[0] < 1 << 63 for r in rows)
    got = {r["code"]: r["llr"] for r in toxicity.ratios(common.Workspace(spark, "kn"), spark.createDataFrame(rows, "code long, t long, o long")).collect() if r["code"] >= 0}
    assert got.keys() == want.keys()
    for g in want:
        assert got[g] == pytest.approx(want[g], rel=1e-9)


def test_letter_words():
    import pyarrow as pa

    offsets, index, words = toxicity.letter_words(pa.array(["Ab### ab 12", None, "", "É!!é x-y", "..."]))
    plain = words.to_pylist()
    assert [[plain[i] for i in index[a:b]] for a, b in zip(offsets, offsets[1:], strict=False)] == [["ab", "ab"], [], [], ["é", "é", "x", "y"], []]


# ---- pipeline


def test_pipeline_equals_its_stages_by_brute_force(spark):
    """A whole run: what each stage keeps, from the operators' own rows and brute force, on the rows that the stage before kept."""
    import corpus_pipeline as cp

    from .test_operators import brute_dedup

    d = "/root/testdata/sf0.001"
    rows = {r["doc_id"]: r for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    toxic = {r["doc_id"] for r in queries.op10_toxicity(spark, d).where("predicted = 1").collect()}
    unknown = {r["doc_id"] for r in queries.op2_language_id(spark, d).where("lang_pred = 'und'").collect()}
    left = {i: r for i, r in rows.items() if i not in toxic | unknown}
    kept = {i for i, (_, _, k) in brute_dedup([(i, r["text"]) for i, r in left.items()]).items() if k}
    out = cp.run(spark, d).collect()
    sizes = defaultdict(int)
    for r in out:
        sizes[r["doc_id"]] += r["n_tokens"]
    assert dict(sizes) == {i: len(re.findall(r"[^\x20\x09-\x0d]+", rows[i]["text"])) for i in kept}
    bins = defaultdict(list)
    for r in out:
        bins[r["bin_id"]].append((r["offset"], r["n_tokens"], rows[r["doc_id"]]["source"]))
    for held in bins.values():
        at = 0
        for offset, n, _ in sorted(held):
            assert offset == at
            at += n
        assert at <= packing.CAPACITY and len({s for *_, s in held}) == len(held)


def test_pipeline_stages_on_hostile_rows(spark):
    import corpus_pipeline as cp

    d = "/root/testdata/sf0.001"
    schema = spark.read.parquet(f"{d}/documents.parquet").schema
    rows = [(None, "some words here", "en", "s", 1), (1, None, None, None, None), (2, "", "en", "s", 0), (3, "a b c", "en", "s", 5), (3, "a b c", "en", "s", 5), (4, "A B  C", None, None, None), (5, "word " * 50_000, "en", "s", 1)]
    frame = spark.createDataFrame(rows, schema).withColumn("predicted", F.lit(1)).withColumn("kept", F.lit("x")).withColumn("lang_pred", F.lit("und")).withColumn("bin_id", F.lit("x"))
    ids = lambda f: sorted(str(r["doc_id"]) for r in f.collect())
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, frame, d)
        assert out.columns == frame.columns and stage(spark, frame.limit(0), d).count() == 0
        assert ids(out) == {"toxicity": ["1", "2", "3", "3", "4", "5", "None"], "language_id": ["3", "3", "4", "5", "None"], "near_dedup": ["1", "2", "3", "5", "None"]}[name], name
    last = cp.STAGES[-1][1](spark, frame, d)
    assert last.where("doc_id = 5").agg(F.sum("n_tokens")).first()[0] == 50_000 and cp.STAGES[-1][1](spark, frame.limit(0), d).count() == 0
