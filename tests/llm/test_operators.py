import hashlib
import math
import random
import re
from collections import Counter

import numpy as np
from igtlake import _tokenizer_assets
import pytest
import regex
import tiktoken
from pyspark.sql import functions as F

from igtlake.llm import ann, bpe, chat_format, common, exact_topk, html_extract, language_id, near_dedup, packing, queries, toxicity, url_filter

DOC = "doc_id long, text string, lang string, source string, n_chars long, extra string"


def docs(spark, *rows):
    return spark.createDataFrame([(i, t, None, None, None, None) for i, t in rows], DOC)


# ---- 1 URL filter


def test_url_filter_cases(spark):
    rules = spark.createDataFrame(queries.RULES, "host string, path string, verdict string")
    urls = {
        1: "http://WWW.Example.com/en/a?b#c", 2: "https://x.www.example.com/en/", 3: "https://m.example.com/en/1", 4: "http://a.com", 5: "http://a.com/", 6: None, 7: "a.com/en/", 8: "http://b.net/es/1?x=/fr/",
        9: "http://notexample.com/en/", 10: "ftp://b.net:80/es/", 11: "http://net/fr/", 12: "http://ÄB.com/é", 13: "", 14: "http://x.net/espagne/", 15: "http://a.com/en/\nhttp://b.net/es/",
    }
    pages = spark.createDataFrame([(i, u, "h", "clash") for i, u in urls.items()] + [(3, urls[3], "h", "clash")], "page_id long, url string, rule string, host string")
    got = sorted((r["page_id"], r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.url_filter(spark, pages, rules).collect())
    brute = []
    for i, u in [*urls.items(), (3, urls[3])]:
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", u or "")
        host, path = ("".join(c.lower() if "A" <= c <= "Z" else c for c in m[1]), m[2]) if m else ("", "")
        fit = [(len(h), len(p), h + p, v) for h, p, v in queries.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fit, default=(0, 0, None, "allow"))
        brute.append((i, host, path, best[2], best[3]))
    assert got == sorted(brute, key=lambda x: (x[0],))
    assert url_filter.url_filter(spark, pages.limit(0), rules).count() == 0
    assert {r["verdict"] for r in url_filter.url_filter(spark, pages, rules.limit(0)).collect()} == {"allow"}


def test_bloom_has_no_false_negatives(spark):
    for n in (3000, 40_000):
        rules, blocks = spark.range(n).select(F.concat(F.lit("h"), "id", F.lit(".org/")).alias("rule")), url_filter.block_count(n)
        table = url_filter.bloom(rules, blocks)
        passed = lambda x: x.withColumn("block", url_filter._block(F.col("rule"), blocks)).withColumn("bits", url_filter._bits(F.col("rule"))).join(table, "block").where(F.col("filter").bitwiseAND(F.col("bits")) == F.col("bits")).count()  # noqa: B023,E731
        assert passed(rules) == n
        assert passed(rules.select(F.concat(F.lit("other"), "rule").alias("rule"))) < n / 20


# ---- 2 language identification


def test_language_id_held_out(spark):
    found = queries.op2_language_id(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert (found["lang"] == found["lang_pred"]).mean() > 0.97 and found["score"].between(0, 1).all()


def test_language_id_cases(spark):
    train = spark.createDataFrame([(i, f"the cat and the dog number {i}", "en") for i in range(20)] + [(100 + i, f"el gato y el perro numero {i}", "es") for i in range(20)] + [(200 + i, f"der hund und die katze nummer {i}", "de") for i in range(20)], "doc_id long, text string, lang string")
    model = language_id.fit(train, F.lit(True))
    assert model.langs == ["de", "en", "es"]
    rows = docs(spark, (1, None), (2, ""), (3, "123 !?"), (4, "the dog and the cat"), (4, "the dog and the cat"), (5, "der hund und die katze " * 20_000))
    got = sorted((r["doc_id"], r["lang_pred"], r["score"] > 0) for r in language_id.language_id(spark, rows, model).collect())
    assert got == [(1, "und", False), (2, "und", False), (3, "und", False), (4, "en", True), (4, "en", True), (5, "de", True)]
    none = language_id.fit(train, F.lit(False))
    assert {r["lang_pred"] for r in language_id.language_id(spark, rows, none).collect()} == {"und"}
    one = language_id.fit(train.where("lang = 'en'"), F.lit(True))
    assert {r["lang_pred"] for r in language_id.language_id(spark, rows.where("doc_id > 3"), one).collect()} == {"en"}
    assert language_id.language_id(spark, rows.limit(0), model).count() == 0


# ---- 3 near-duplicates


def brute_dedup(rows):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                n = len(sets[a] & sets[b])
                if 100 * n >= 75 * (len(sets[a]) + len(sets[b]) - n):
                    x, y = find(a), find(b)
                    root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i), find(i) == i) for i in sets}


def check_dedup(spark, rows):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in near_dedup.near_duplicates(spark, docs(spark, *rows)).collect()}
    assert got == brute_dedup(rows)


def test_near_dedup_against_brute_force(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    rows = [(1, None), (2, ""), (3, "a b"), (4, "A  b"), (5, "a b c"), (6, " \t\n"), (7, "a b c d e"), (8, "a\x1cb c d e")]
    n = 10
    for size in (12, 60, 300):
        base = [word() for _ in range(size)]
        for edits in (0, 0, 1, 1, 2, 4, 8, 16, 16, 30):
            w = list(base)
            for _ in range(edits * size // 200 + (edits > 0)):
                w[rng.randrange(size)] = word()
            rows.append((n, " ".join(w)))
            n += 1
    chain = [word() for _ in range(80)]
    for i in range(25):  # each near the next, the ends far apart: one component
        rows.append((n, " ".join(chain)))
        n += 1
        at = (3 * i) % 80
        chain[at : at + 2] = [word(), word()]
    check_dedup(spark, rows)


@pytest.mark.parametrize("hot", [4, 1 << 20])
def test_near_dedup_large_group(spark, monkeypatch, hot):
    """Buckets of many members in blocks smaller than they are, dealt as hot ones or not."""
    monkeypatch.setattr(near_dedup, "BLOCK", 16)
    monkeypatch.setattr(near_dedup, "BLOCK_SHINGLES", 2000)
    monkeypatch.setattr(near_dedup, "HOT", hot)
    monkeypatch.setattr(common, "HOT", hot)
    rng = random.Random(9)
    base = [f"w{rng.randrange(10**6)}" for _ in range(100)]
    rows = []
    for i in range(150):
        w = list(base)
        for _ in range(rng.randrange(7)):
            w[rng.randrange(100)] = f"x{rng.randrange(10**6)}"
        rows.append((1000 - i, " ".join(w)))
    check_dedup(spark, rows)


def test_near_dedup_empty_and_repeated_rows(spark):
    assert near_dedup.near_duplicates(spark, docs(spark, (1, "a")).limit(0)).count() == 0
    got = near_dedup.near_duplicates(spark, docs(spark, (1, "a b"), (1, "a b"), (2, "a b"))).collect()
    assert sorted((r["doc_id"], r["component_id"], r["kept"]) for r in got) == [(1, 1, True), (1, 1, True), (2, 1, False)]


def test_registers_estimate_jaccard():
    rng = np.random.default_rng(1)
    both, a, b = (rng.integers(0, 2**63, n).astype(np.uint64) for n in (600, 100, 100))
    x, y = np.unique(np.concatenate([both, a])), np.unique(np.concatenate([both, b]))
    r = near_dedup.registers([x, y, np.zeros(0, np.uint64)])
    est = near_dedup.estimate(np.array([(r[0] == r[1]).sum()]), np.array([700]), np.array([700]))[0]
    assert abs(est - 0.75) < 0.15
    assert near_dedup.compress(np.array([2**63, 2**62 + 2**61], np.uint64)).tolist() == [0, (1 << 10) | (1 << 9)]
    assert 0 < near_dedup.expected_collisions(500.0, 500.0) < 0.01


# ---- 4 chat formatting


def brute_cost(roles):
    """Least cost by enumerating, from the rules as stated, what is done with each row and where empty turns stand."""
    from itertools import product

    legal = re.compile(r"s?(ua)+")

    def gaps(turns):
        """Fewest empty turns that make the sequence legal."""
        if turns.count("s") > 1 or "s" in turns[1:]:  # at most one system turn, in front
            return 1 << 40
        for n in range(len(turns) + 3):
            for at in product(range(len(turns) + 1), repeat=n):
                if list(at) == sorted(at):
                    for names in product("sua", repeat=n):
                        whole = ""
                        for i in range(len(turns) + 1):
                            whole += "".join(x for x, j in zip(names, at, strict=True) if j == i) + (turns[i] if i < len(turns) else "")
                        if legal.fullmatch(whole):
                            return n
        raise AssertionError

    known: dict = {}
    best = 1 << 60
    for what in product("msua", repeat=len(roles)):
        if what[0] == "m":
            continue
        cost, turns = 0, []
        for r, w in zip(roles, what, strict=True):
            own = r[:1]
            if w == "m":
                cost += chat_format.MERGE if own == turns[-1] else chat_format.MERGE_OTHER
            else:
                turns.append(w)
                cost += 0 if own == w else chat_format.RELABEL
        if cost < best:
            key = "".join(turns)
            known[key] = known[key] if key in known else gaps(turns)
            best = min(best, cost + chat_format.INSERT * known[key])
    return best


def test_repair_costs_the_least():
    rng = random.Random(8)
    for _ in range(60):
        roles = [rng.choice(["user", "assistant", "system", ""]) for _ in range(rng.randrange(1, 4))]
        assert chat_format.repair(roles)[0][0] == brute_cost(roles), roles


def rendering(rows):
    return "".join(r["rendered"] for r in sorted(rows, key=lambda r: (r["out_turn"], r["part"])))


def test_chat_repair(spark):
    conv = {
        1: ["user", "assistant"], 2: ["system", "user", "assistant", "user"], 3: ["assistant"], 4: ["user", "user", "assistant", "assistant"], 5: ["system", "system", "assistant"], 6: [None, "tool"], 7: ["Human", "GPT"],
    }
    rows = [(c, i, r, f"t{i}", "x") for c, rs in conv.items() for i, r in enumerate(rs)] + [(8, None, "user", None, "x"), (8, 1, "assistant", "b", "x"), (None, 0, "user", "a", "x")]
    got = chat_format.chat_format(spark, spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, rendered string")).collect()
    by = {}
    for r in got:
        by.setdefault(r["conv_id"], []).append(r)
    for c, rs in conv.items():
        assert {r["cost"] for r in by[c]} == {brute_cost([chat_format.role_of(r) for r in rs])}
    assert rendering(by[1]) == "<|im_start|>user\nt0<|im_end|>\n<|im_start|>assistant\nt1<|im_end|>\n"
    assert rendering(by[4]) == "<|im_start|>user\nt0\nt1<|im_end|>\n<|im_start|>assistant\nt2\nt3<|im_end|>\n"
    assert rendering(by[3]) == "<|im_start|>user\n<|im_end|>\n<|im_start|>assistant\nt0<|im_end|>\n"
    assert rendering(by[2]).endswith("user\nt3<|im_end|>\n<|im_start|>assistant\n<|im_end|>\n")
    for rs in by.values():
        turns = re.findall(r"<\|im_start\|>(\w+)\n", rendering(rs))
        assert turns[-1] == "assistant" and all(b in chat_format.NEXT[a] for a, b in zip(["", *turns], turns, strict=False))
    assert sum(r["action"] != "insert" for r in got) == len(rows)
    assert chat_format.chat_format(spark, spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_chat_chunks_equal_whole(spark, monkeypatch):
    rng = random.Random(3)
    rows = [(1, i, rng.choice(["user", "assistant", "system", "other"]), f"t{i}") for i in range(300)] + [(2, 0, "user", "a"), (2, 1, "assistant", "b")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    whole = {c: rendering([r for r in chat_format.chat_format(spark, df, partitions=1).collect() if r["conv_id"] == c]) for c in (1, 2)}
    cost = chat_format.repair([chat_format.role_of(r) for c, _, r, _ in rows if c == 1])[0][0]
    monkeypatch.setattr(chat_format, "CHUNK", 7)
    parts = chat_format.chat_format(spark, df, partitions=5).collect()
    assert {r["cost"] for r in parts if r["conv_id"] == 1} == {cost}
    text = rendering([r for r in parts if r["conv_id"] == 1])
    assert rendering([r for r in parts if r["conv_id"] == 2]) == whole[2]
    assert len(re.findall("im_start", text)) == len(re.findall("im_end", text)) == len(re.findall("im_start", whole[1]))


# ---- 5 and 7 vectors


def vectors(spark, rows):
    return spark.createDataFrame([(i, v, 0, "x") for i, v in rows], "vec_id long, embedding array<float>, label int, score string")


def test_exact_topk_cases(spark):
    nan, inf = float("nan"), float("inf")
    rng = random.Random(2)
    rows = [(i, [rng.gauss(0, 1) for _ in range(6)]) for i in range(220)] + [(300 + i, [1.0] * 6) for i in range(40)] + [(400, None), (401, [nan] * 6), (402, [inf] + [0.0] * 5), (403, [None] + [0.0] * 5), (404, [0.0] * 6), (450, [1.0]), (405, [2.0]), (406, [3.0]), (350, [0.5] * 6), (350, [0.5] * 6)]
    got = {}
    for r in exact_topk.exact_topk(spark, vectors(spark, rows), F.col("vec_id") % 50 == 0, 5).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    ok = {i: [math.floor(256 * float(np.float32(x))) for x in v] for i, v in rows if v is not None and len(v) == 6 and all(x is not None and math.isfinite(x) for x in v)}
    for q in (i for i in ok if i % 50 == 0):
        s = sorted(((-sum(a * b for a, b in zip(ok[q], ok[j], strict=True)), j) for j in ok if j != q))[:5]
        assert sorted(got[q]) == [(k + 1, j, -v) for k, (v, j) in enumerate(s)]
    assert got.pop(450) == [(1, 406, 256 * 768), (2, 405, 256 * 512)]  # of its own length
    assert set(got) == {i for i in ok if i % 50 == 0}
    assert exact_topk.exact_topk(spark, vectors(spark, rows).limit(0), F.col("vec_id") % 50 == 0, 5).count() == 0
    assert exact_topk.exact_topk(spark, vectors(spark, [(0, [1.0]), (1, [2.0])]), F.col("vec_id") % 50 == 0, 5).count() == 1


def test_neighbours_recall_and_cases(spark):
    e = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    p = e.toPandas().sort_values("vec_id")
    ids, x = p["vec_id"].to_numpy(), np.array(p["embedding"].tolist(), dtype=np.float64)
    got = {}
    for r in ann.approximate_neighbours(spark, e, F.col("vec_id") % 100 == 0, 10).collect():
        got.setdefault(r["query_id"], {})[r["vec_id"]] = r["score"]
    hits = total = 0
    for i in np.flatnonzero(ids % 100 == 0):
        away = np.sqrt(((x - x[i]) ** 2).sum(axis=1))
        away[i] = np.inf
        near = ids[np.lexsort((ids, away))[:10]]
        hits, total = hits + len(set(near) & set(got[ids[i]])), total + 10
        assert all(abs(away[np.searchsorted(ids, j)] - s) < 1e-12 for j, s in got[ids[i]].items())
    assert hits / total >= 0.9
    odd = vectors(spark, [(0, [1.0, 0.0]), (1, [0.0, 0.0]), (2, None), (3, [float("nan"), 1.0]), (4, [1.0, 0.0]), (5, [2.0, 0.0]), (5, [3.0, 0.0]), (100, [1.0]), (101, [4.0])])
    found = sorted((r["rank"], r["vec_id"], r["score"]) for r in ann.approximate_neighbours(spark, odd, F.col("vec_id") % 100 == 0, 10).collect())
    assert found == [(1, 4, 0.0), (1, 101, 3.0), (2, 5, 1.0)]
    assert ann.approximate_neighbours(spark, odd.limit(0), F.col("vec_id") % 100 == 0, 10).count() == 0


def test_multi_index_finds_all_within_radius():
    rng = np.random.default_rng(0)
    codes = rng.integers(0, 256, (500, 16), dtype=np.uint8)
    codes[1:40] = codes[0] ^ (rng.random((39, 16)) < 0.2).astype(np.uint8)
    index = ann.Index(codes)
    for r in (0, 3, 7, 15, 17, 23, 40, 60):
        assert index.within(codes[0], r).tolist() == np.flatnonzero(ann.hamming(codes, codes[0]) <= r).tolist()


# ---- 6 packing


def test_best_fit_conflicts_and_bounds():
    rng = random.Random(1)
    n = 400
    sizes, sources, clusters = [rng.randrange(1, 60) for _ in range(n)], [rng.choice("abcd") if rng.random() < 0.8 else None for _ in range(n)], [rng.choice(range(90)) for _ in range(n)]
    bins: dict = {}
    for i, (b, o) in enumerate(packing.best_fit(sizes, sources, clusters, 100)):
        bins.setdefault(b, []).append((o, sizes[i], sources[i], clusters[i]))
    for held in bins.values():
        at = 0
        for o, s, *_ in sorted(held):
            assert o == at
            at += s
        assert at <= 100
        named = [x[2] for x in held if x[2] is not None]
        assert len(set(named)) == len(named) and len({x[3] for x in held}) == len(held)
    assert packing.best_fit([60, 50, 40, 50], [None] * 4, [None] * 4, 100) == [(0, 0), (1, 0), (0, 60), (1, 50)]
    assert packing.best_fit([60, 40], ["a", "a"], [1, 2], 100) == [(0, 0), (1, 0)]


def test_packing_cases(spark):
    rows = spark.createDataFrame([(1, "a " * 5000, "s"), (2, None, "s"), (3, "", None), (4, "b c", "s"), (4, "b c", "s"), (5, "d", None), (6, "x " * 2048, "t")], "doc_id long, text string, source string").withColumn("bin_id", F.lit("clash"))
    got = packing.pack(spark, rows).collect()
    per = Counter((r["doc_id"], r["piece"]) for r in got)
    assert per == {(1, 0): 1, (1, 1): 1, (1, 2): 1, (2, 0): 1, (3, 0): 1, (4, 0): 2, (5, 0): 1, (6, 0): 1}
    assert {r["doc_id"]: r["n_tokens"] for r in got if r["doc_id"] != 1} == {2: 0, 3: 0, 4: 2, 5: 1, 6: 2048}
    assert sum(r["n_tokens"] for r in got if r["doc_id"] == 1) == 5000
    assert all((r["bin_id"] is None) == (r["n_tokens"] == 0) for r in got)
    assert len({r["bin_id"] for r in got if r["doc_id"] == 4}) == 2
    assert packing.pack(spark, rows.limit(0)).count() == 0


def test_packing_query_holds_every_word(spark):
    docs_ = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    want = {r["doc_id"]: len(r["text"].split()) for r in docs_.collect()}
    got = Counter()
    load = Counter()
    for r in queries.op6_packing(spark, "/root/testdata/sf0.001").collect():
        got[r["doc_id"]] += r["n_tokens"]
        load[r["bin_id"]] += r["n_tokens"]
    assert got == want and max(load.values()) <= packing.CAPACITY


# ---- 8 HTML


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (None, ""), ("", ""), ("plain words", "plain words"),
        ("<html><body><nav><a href='/x'>Menu</a></nav><article><h1>A &amp; B</h1><p>First  part,\n long enough to be <b>read</b> by anyone who likes it.<p>Second&nbsp;one</article><footer>&copy; us</footer>", "A & B\nFirst part, long enough to be read by anyone who likes it.\nSecond one"),
        ("<body><script>var a='<p>no</p>'</script><style>p{}</style><!-- <p>no</p> --><article><p>Yes, this is the text that matters here.</p></article><aside>Side</aside>", "Yes, this is the text that matters here."),
        ("<article><p>The text of the story goes on for a good while here.</p><div class='comments'><p>I disagree with all of it, and at length.</p></div><form><p>Your mail</p></form></article>", "The text of the story goes on for a good while here."),
        ("<main><p>Body of the page, which is long enough to count as text.</p><div class='ad'>Buy now</div><p>More of the body of the page follows after it.</p></main>", "Body of the page, which is long enough to count as text.\nMore of the body of the page follows after it."),
        ("<article><p>unclosed &am", "unclosed &am"),
    ],
)
def test_html_cases(page, text):
    assert html_extract.extract(page) == text


def test_html_pages(spark):
    for r in html_extract.main_text(spark.read.parquet("/root/testdata/sf0.001/pages.parquet")).join(spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("page_id", "html"), "page_id").collect():
        assert r["n_chars"] == len(r["text"]) > 0 and "<p>" not in r["text"] and "©" not in r["text"]
    assert html_extract.extract("<article>" + "<p>word</p>" * 20_000 + "</article>").count("\n") == 19_999


def test_cut_is_minimal():
    """Against all labellings of small pages."""
    from itertools import product

    page = "<body><nav><p>a</p></nav><article><p>one text that is here</p><p>b</p></article><div class='related'><p>c is some text</p></div><p>tail of it</p></body>"
    found = html_extract.blocks(page)

    def total(labels):
        cost = sum(html_extract.costs(b)[0] if keep else html_extract.costs(b)[1] for b, keep in zip(found, labels, strict=True))
        last, edges = {}, set()
        for i, b in enumerate(found):
            near = {i - 1} if i else set()
            if id(b.node.parent) in last:
                near.add(last[id(b.node.parent)])
            last[id(b.node.parent)] = i
            edges |= {(i, j) for j in near}
        return cost + sum(html_extract.SMOOTH / (1 + html_extract._distance(found[i].node, found[j].node)) * (labels[i] != labels[j]) for i, j in edges)

    assert total(html_extract.label(found)) == pytest.approx(min(total(x) for x in product([True, False], repeat=len(found))))


# ---- 9 BPE


@pytest.fixture(scope="module")
def coders():
    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    return bpe.Codec(bpe.Bpe(ranks), _tokenizer_assets.PATTERN), tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


TRICKY = ["", " ", "  a", "a  ", "it's we'll 'S", "x\n\n y", "é日本\x1c\x85 z", "a" * 3000, "<|endoftext|>", "١٢ Ⅷ²", "՘'s", "ab" * 700, "\U0001f600 ‍", None]


def test_bpe_equals_the_library(coders):
    codec, enc = coders
    for t in TRICKY:
        want = enc.encode_ordinary(t or "")
        assert codec.encode(t or "") == want and codec.decode(want) == (t or "").encode()


def test_bpe_query_round_trip(spark, coders):
    _, enc = coders
    rows = docs(spark, *enumerate(TRICKY))
    got = {r["doc_id"]: r for r in bpe.digests(spark, rows, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN).collect()}
    for i, t in enumerate(TRICKY):
        ids = enc.encode_ordinary(t or "")
        assert (got[i]["n_tokens"], got[i]["ids_sha256"], got[i]["decoded_sha256"]) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest())
    encoded = bpe.encode(spark, rows, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    back = bpe.decode(spark, encoded, _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    assert {r["doc_id"]: bytes(r["bytes"]) for r in back.collect()} == {i: (t or "").encode() for i, t in enumerate(TRICKY)}


def test_prefix_table_grows_and_is_edited(coders):
    codec, _ = coders
    p = bpe.Prefix(codec.bpe)
    for part in (b" inter", b"national", b"isation"):
        p.append(part)
    assert p.tokens() == bpe.Prefix(codec.bpe, b" internationalisation").tokens() == codec.bpe.encode_piece(b" internationalisation")
    p.replace(6, 14, b"x")
    assert p.tokens() == bpe.Prefix(codec.bpe, b" interisation"[:6] + b"x" + b" internationalisation"[14:]).tokens()


# ---- 10 toxicity


def test_toxicity_separates(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice(["ta", "ri", "no", "el", "su"]) for _ in range(3))
    rows, labels = [], []
    for i in range(400):
        w = [word() for _ in range(60)]
        bad = i % 5 == 0
        if bad:
            for _ in range(3):
                w[rng.randrange(60)] = rng.choice(["grobian", "scumbag"])
        rows.append((i, " ".join(w)))
        if i < 330:
            labels.append((i, int(bad)))
    rows += [(1000, None), (1001, ""), (1002, "ta"), (1003, "scumbag " * 30_000), (5, rows[5][1])]
    train = F.col("doc_id") < 330
    frame = spark.createDataFrame(labels, "doc_id long, toxic int")
    got = [(r["doc_id"], r["predicted"], r["score"], r["held_out"]) for r in toxicity.toxicity(spark, docs(spark, *rows), frame, train=train, fold=F.col("doc_id") % 4 == 1).collect()]
    assert len(got) == len(rows) and all(0 <= s <= 1 for _, _, s, _ in got)
    held = [(p, int(i % 5 == 0)) for i, p, _, h in got if h and i < 400]
    assert len(held) == 70 and sum(p == y for p, y in held) >= 68
    assert {i: p for i, p, _, _ in got if i >= 1000} == {1000: 0, 1001: 0, 1002: 0, 1003: 1}
    none = toxicity.toxicity(spark, docs(spark, *rows[:5]), frame.limit(0), train=train, fold=F.col("doc_id") % 4 == 1).collect()
    assert {r["score"] for r in none} == {0.0}
    assert toxicity.toxicity(spark, docs(spark, *rows[:5]).limit(0), frame, train=train, fold=F.col("doc_id") % 4 == 1).count() == 0


def test_toxicity_keeps_every_expression(spark, monkeypatch):
    """Features from all ratios by brute force, however little is broadcast."""
    d = "/root/testdata/sf0.01"
    texts, labels = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "toxic")
    train, fold = queries.remainder(5) != 0, queries.remainder(5) == 1
    counted = texts.join(labels.where(train & ~fold).dropna().dropDuplicates(["doc_id"]), "doc_id").select("text", F.col("toxic").cast("int")).mapInArrow(toxicity._counting, "code long, t long, o long")
    table = {r["code"]: r["llr"] for r in toxicity.ratios(toxicity.Workspace(spark, "test"), counted).collect()}

    def ratio(word):
        b = b" " + word.encode() + b" "
        codes = [int.from_bytes(b[max(i - 7, 0) : i + 1], "big") for i in range(1, len(b))]
        signed = lambda c: c - (1 << 64) if c >> 63 else c
        return sum(table.get(signed(c), table.get(signed((c >> 8) + toxicity.CONTEXT), 0.0)) for c in codes)

    want = {}
    for r in texts.collect():
        w = regex.findall(r"[\pL\pM]+", (r["text"] or "").lower())
        s = [ratio(x) for x in w]
        want.setdefault(r["doc_id"], []).append([sum(s) / (sum(len(x.encode()) + 1 for x in w) + toxicity.NEUTRAL), max([0.0, *s]), math.log1p(sum(max(v - toxicity.STRONG, 0) for v in s))])
    for whole, common in ((1 << 22, 0), (0, 1 << 21), (0, 1000), (0, 0)):
        monkeypatch.setattr(toxicity, "WHOLE", whole, raising=False)
        monkeypatch.setattr(toxicity, "COMMON", common, raising=False)
        got = {}
        for r in toxicity.toxicity(spark, texts, labels, train=train, fold=fold).collect():
            got.setdefault(r["doc_id"], []).append([r["mean_llr"], r["top_llr"], r["strong_llr"]])
        assert got.keys() == want.keys()
        for k in want:
            np.testing.assert_allclose(sorted(got[k]), sorted(want[k]), rtol=1e-5, atol=1e-6)


def test_discounts():
    a, b, c = toxicity.discounts([1000, 300, 150, 90])
    assert 0 < a < 1 and a < b < 2 and b < c < 3
    assert toxicity.discounts([5, 0, 0, 0]) == (0.75, 1.5, 2.25)


# ---- pipeline


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    d = "/root/testdata/sf0.001"
    docs_ = spark.read.parquet(f"{d}/documents.parquet")
    assert [n for n, _ in cp.STAGES] == ["toxicity", "language_id", "near_dedup", "best_fit_packing"]
    for _, stage in cp.STAGES[:-1]:
        assert stage(spark, docs_, d).columns == docs_.columns
    kept = {r["doc_id"] for r in cp.one_of_each(spark, docs_, d).select("doc_id").collect()}
    want = brute_dedup([(r["doc_id"], r["text"]) for r in docs_.collect()])
    assert kept == {i for i, (_, _, k) in want.items() if k}
    out = cp.run(spark, d)
    assert set(out.columns) == {"doc_id", "piece", "n_tokens", "bin_id", "offset"} and 0 < out.select("doc_id").distinct().count() <= len(kept)
    with_letters = spark.createDataFrame([(1, "??", "x", "s", 2), (2, None, "x", "s", 0), (3, "words here", "x", "s", 10)], docs_.schema)
    assert [r["doc_id"] for r in cp.known_language(spark, with_letters, d).collect()] == [3]
