"""HTML, lines, quality rules, decontamination, perplexity."""

import html
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from foldtrace.llm import decontam, lines, perplexity, rules
from foldtrace.llm import html as pages

PAGE = "page_id bigint, url string, html string"


# html ------------------------------------------------------------------------------------------------


def _direct(page):
    m = re.search(r"<article>(.*?)</article>", page or "", re.S)
    parts = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", x.replace("<br>", " "))).split()) for x in re.split(r"</?(?:p|h1)>", m[1] if m else "")]
    return "\n\n".join(x for x in parts if x)


def test_main_text_is_the_article(spark, sf):
    table = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r.page_id: r for r in pages.extract(table).collect()}
    for r in table.collect():
        assert got[r.page_id].text == _direct(r.html)
        assert got[r.page_id].n_chars == len(_direct(r.html))


def test_chrome_is_left_out(spark):
    def page(k, cls):
        return (
            f"<html><head><title>t{k}</title></head><body><header>top</header><nav><ul><li><a href=/>menu</a></ul></nav><div class='cookie-notice'>we use</div>"
            f"<main><h1>Title &amp; {k}</h1><p>First   text\n{k}<p>Second <b>bold</b><br>line<form><input>name</form><script>var a='<p>no</p>'</script><style>p{{}}</style>"
            f"<div class='{cls}'><p>a reader says {k}</p></div></main><aside>side</aside><footer>&copy; end</footer>"
        )

    rows = [(k, f"http://h.example/{k}", page(k, "comments")) for k in range(5)]
    got = {r.page_id: r.text for r in pages.extract(spark.createDataFrame(rows, PAGE)).collect()}
    assert got == {k: f"Title & {k}\n\nFirst text {k}\n\nSecond bold line" for k in range(5)}


def test_pages_at_the_edge(spark):
    long = "<p>" + "word " * 200_000
    rows = [(1, "http://a/x", None), (2, None, ""), (3, "nonsense", "plain text < only"), (None, "http://a/y", long), (4, "http://a/z", "<p>x</p>"), (4, "http://a/z", "<p>x</p>"), (5, "http://b/", "<!-- never closed")]
    got = sorted(((r.page_id, r.text) for r in pages.extract(spark.createDataFrame(rows, PAGE)).collect()), key=str)
    assert (1, "") in got and (2, "") in got and (5, "") in got and (3, "plain text < only") in got
    assert got.count((4, "x")) == 2
    assert len(dict(got)[None]) == 200_000 * 5 - 1
    assert pages.extract(spark.createDataFrame([], PAGE)).count() == 0


def test_odd_pages_leave_the_template(spark):
    """Pages with none or two of the container and pages without html, among 40."""
    page = "<body><div class=c1>x{k}</div><article>" + "<p>body of page {k} with its own words</p>" * 9 + "</article></body>"
    given = [page.format(k=k) for k in range(40)] + [None, "", "<body><p>odd</p></body>", "<body><article><p>one</p></article><article><p>two</p></article></body>"]
    rows = [(k, "http://h.example/", p) for k, p in enumerate(given)]
    got = {r.page_id: r.text for r in pages.extract(spark.createDataFrame(rows, PAGE)).collect()}
    assert all(got[k] == "\n\n".join([f"body of page {k} with its own words"] * 9) for k in range(40))
    assert [got[k] for k in range(40, 44)] == ["", "", "odd", "one\n\ntwo"]


def test_constant_slots_are_left_out(spark):
    """A menu and an advert with neutral names, the same on every page, one inside the article."""
    page = "<body><div class=c7>home products about us and much more of it</div><article><p>text {k} of this page<div class=box>buy the thing now</div><p>end {k}</article></body>"
    rows = [(k, "http://h.example/", page.format(k=k)) for k in range(20)]
    rows += [(20 + k, "http://same.example/", "<body><p>all pages alike</p></body>") for k in range(5)]
    got = {r.page_id: r.text for r in pages.extract(spark.createDataFrame(rows, PAGE)).collect()}
    assert all(got[k] == f"text {k} of this page\n\nend {k}" for k in range(20))
    assert all(got[k] == "all pages alike" for k in range(20, 25))


def test_equal_vectors_make_classes():
    token = lambda t, sig, chars=0, chrome=False: {"token": t, "sig1": sig, "sig2": 0, "chars": chars, "links": 0, "chrome": chrome, "constant": False}
    made = pages.deduce([token("#page", 1), token(">body", 1), token(">body>nav", 1, 50, True), token(">body>nav>li", 2, 40, True), token(">body>article", 1), token(">body>article>p", 3, 500), token(">body>article>p>b", 4, 10)])
    assert made["main"] == ">body>article" and made["classes"] == 4 and made["valid"] == 4


def test_written_paths_make_the_template_of_numbers():
    """The same tokens by number, as a page gives them, and by written path; the page's own text, one slot and the inline element in it are constant."""
    page = "Site<body><nav>menu</nav><article class=a><p>own text of this page <b>in bold</b></p><div class=ad>buy <i>now</i></div></article></body>"
    written = ["#page", ">body", ">body>nav", ">body>article.a", ">body>article.a>p", ">body>article.a>p>b", ">body>article.a>div.ad", ">body>article.a>div.ad>i"]
    names = [c.split()[0] for c in pages.TOKEN.split(", ")]
    numbers = [{**dict(zip(names, t, strict=True)), "sig1": 1, "sig2": 0, "pages": 1, "once": 1, "constant": ".ad" in w or w == "#page"} for t, w in zip(pages.page_tokens(page), written, strict=True)]
    paths = [{k: t[k] for k in ("sig1", "sig2", "chars", "links", "chrome", "constant")} | {"token": w} for t, w in zip(numbers, written, strict=True)]
    by_number, by_path = pages.deduce(numbers), pages.deduce(paths)
    name = dict(zip([t["token"] for t in numbers], written, strict=True))
    assert by_path["main"] == name[by_number["main"]] == ">body>article.a"
    assert by_path["fixed"] == sorted(name[t] for t in by_number["fixed"]) == ["#page", *written[6:]]
    assert (by_path["classes"], by_path["valid"]) == (by_number["classes"], by_number["valid"]) == (1, 1)


# lines -----------------------------------------------------------------------------------------------


def test_boilerplate_goes_and_content_stays(make):
    texts = [f"own line {k}\nCookies here\n\nmore of {k} " + "x" * 30 for k in range(40)]
    out = {r.doc_id: r for r in lines.drop_boilerplate(make(texts)).collect()}
    assert all(out[k].text == f"own line {k}\n\nmore of {k} " + "x" * 30 and out[k].n_dropped == 1 and out[k].n_lines == 4 for k in range(40))


def test_short_pages_lose_their_boilerplate(make):
    """The site line is most of the page, but the page has a line of its own."""
    site = "this line is on all the pages of the site and long"
    got = [r.text for r in lines.drop_boilerplate(make([f"own {k}\n{site}" for k in range(20)] + [site])).collect()]
    assert sorted(got) == sorted([f"own {k}" for k in range(20)] + [site])


def test_copies_of_a_page_are_left_whole(make):
    texts = ["the same\npage as\nothers"] * 30 + [f"another {k}" for k in range(30)]
    assert lines.drop_boilerplate(make(texts)).filter("n_dropped > 0").count() == 0


def test_joined_instead_of_broadcast(make):
    docs = make([f"own {k} {'y' * 40}\nshared" for k in range(20)])
    a = lines.drop_boilerplate(docs).orderBy("doc_id").collect()
    assert a == lines.drop_boilerplate(docs, broadcast_lines=-1).orderBy("doc_id").collect()
    assert all(r.n_dropped == 1 for r in a)


def test_lines_at_the_edge(spark, make, clashing):
    docs = clashing(make([None, "", "\n\n", "a\r\nb", "x" * 1_000_000, "x" * 1_000_000])).withColumn("source", F.lit(None).cast("string"))
    out = lines.drop_boilerplate(docs, report=False)
    assert out.columns == docs.columns and out.count() == 6
    assert out.exceptAll(docs).count() == 0
    assert lines.drop_boilerplate(make([])).count() == 0


# quality rules -----------------------------------------------------------------------------------------


def _stats(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    c = Counter(zip(w, w[1:], w[2:]))
    marked = {x for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for x in (i, i + 1, i + 2)}
    solid = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), sum(x in "#*$%&|<>" for x in t or ""), len(solid) - len(set(solid)), len(marked)


def test_statistics(spark, sf, make):
    odd = [None, "", " \t ", "a", "a b", "a b c a b c", "a a a a", "\x0b\x0c\r#|<", "é😀 ü x", "l\nl\n \nl", "a b c d " * 3000]
    docs = make(odd + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()])
    for r in rules.base_stats(docs).collect():
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == _stats(r.text)


def test_covering_finds_the_rule():
    rows = [({"a": k / 10, "b": float(k % 7)}, k / 10 > 6 and k % 7 >= 3) for k in range(100)]
    found = rules.learn(rows, ["a", "b"], min_precision=0.9)
    assert found and {f for r in found for f, _, _ in r.terms} == {"a", "b"}
    assert sum(any(r.holds(x) for r in found) == bad for x, bad in rows) >= 98
    assert all(sum(b for x, b in rows if r.holds(x)) >= 0.9 * sum(r.holds(x) for x, _ in rows) for r in found)
    assert rules.learn([(x, False) for x, _ in rows], ["a", "b"]) == []
    assert rules.learn([], ["a"]) == []


def test_verdicts_follow_labels(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    out = rules.apply_rules(docs.select("doc_id", "text"), labels, min_cover=2).filter("not base_failed").join(labels, "doc_id")
    assert out.filter((F.col("quality") == 1) & ~F.col("kept")).count() == 0
    assert out.filter((F.col("quality") == 0) & F.col("kept")).count() <= 2


def test_rules_at_the_edge(spark, make):
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    docs = make([None, "", "w " * 30, " ".join(f"w{k}" for k in range(60))])
    out = {r.doc_id: (r.base_failed, r.kept) for r in rules.apply_rules(docs, labels).collect()}
    assert out == {0: (True, False), 1: (True, False), 2: (True, False), 3: (False, True)}
    assert rules.apply_rules(make([]), labels).count() == 0


# decontamination ----------------------------------------------------------------------------------------


def _words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def _hits(text, items, window=10):
    w, hit, found = _words(text), set(), set()
    for i, t in items:
        own = _words(t)
        m = min(window, len(own))
        grams = {tuple(own[k : k + m]) for k in range(len(own) - m + 1)} if own else set()
        for k in range(len(w) - m + 1):
            if m and tuple(w[k : k + m]) in grams:
                hit |= set(range(k, k + m))
                found.add(i)
    return len(w), hit, found


@pytest.mark.parametrize("block_words", [1_000_000, 20])
def test_hits_against_brute_force(spark, make, prose, block_words):
    items = [(1, prose(30, 1)), (2, prose(30, 1)[40:] + " Tail, end"), (3, "Short: one two"), (4, None), (5, ""), (6, "a b a b a b a b a b a b c"), (3, "Short: one two"), (7, "é")]
    w = prose(30, 1).split()
    texts = [prose(50, 9), prose(5, 8) + " " + " ".join(w[3:20]).upper() + ", " + prose(5, 7), " ".join(w[:9]), "x short ONE-two y short one", "b a b a b a b a b a b a b a b", None, "", " ".join(w + w), "dé é e", "z " * 5000 + " ".join(w[:10])]
    got = decontam.find_hits(make(texts), spark.createDataFrame(items, "item_id bigint, text string"), block_words=block_words).collect()
    for r in got:
        n, hit, found = _hits(texts[r.doc_id], [i for i in items])
        assert r.n_words == n
        assert {x for h in r.hit_words for x in range(h.start, h.stop)} == hit, r
        assert r["items"] == sorted(found)


def test_passages_are_cut_out(spark, make, prose, clashing):
    bench = spark.createDataFrame([(1, prose(40, 1))], "item_id bigint, text string")
    texts = ["Before it: é " + prose(40, 1) + "; and after. " + prose(60, 2), prose(40, 1) + " x", "clean", None, ""]
    docs = clashing(make(texts))
    out = decontam.decontaminate(docs, bench)
    got = {r.doc_id: r.text for r in out.collect()}
    assert out.columns == docs.columns
    assert got == {0: "Before it: é ; and after. " + prose(60, 2), 2: "clean", 3: None, 4: ""}
    assert decontam.find_hits(make([]), bench).count() == 0
    assert decontam.find_hits(make(["a"]), bench.filter("false")).first().hit_words == []


# perplexity ----------------------------------------------------------------------------------------------


def _kneser_ney(texts, order):
    """Interpolated modified Kneser-Ney by its definition; gives log p(byte | context bytes)."""
    import math

    counts = [None] * (order + 1)
    counts[order] = Counter()
    for t in texts:
        data = b"\n" * (order - 1) + (t or "").encode()
        counts[order].update(data[i : i + order] for i in range(len(data) - order + 1))
    for n in range(order - 1, 0, -1):
        counts[n] = Counter(g[1:] for g in counts[n + 1])
    disc = [None] * (order + 1)
    for n in range(1, order + 1):
        of = Counter(counts[n].values())
        n1, n2, n3, n4 = (of[k] for k in (1, 2, 3, 4))
        if not n1 or not n2:
            disc[n] = (0.5, 0.5, 0.5)
            continue
        y = n1 / (n1 + 2 * n2)
        d = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 2 - 3 * y * n3 / n2)
        disc[n] = tuple(min(max(x, 0.05), k) for k, x in enumerate(d, 1))

    def p(ctx, b):
        n = len(ctx) + 1
        lower = p(ctx[1:], b) if ctx else 1 / 256
        after = {g: c for g, c in counts[n].items() if g[:-1] == ctx}
        total = sum(after.values())
        if not total:
            return lower if ctx else lower
        cut = lambda c: disc[n][min(c, 3) - 1]
        c = after.get(ctx + bytes([b]), 0)
        return (max(c - cut(c), 0) if c else 0) / total + sum(cut(x) for x in after.values()) / total * lower

    return lambda ctx, b: math.log(p(ctx, b))


@pytest.mark.parametrize("shard_rows", [2_000_000, 40])
def test_model_against_its_definition(make, shard_rows):
    trusted, seen = ["abc abd abc", "bca é", "", None, "cab abc"], ["abc", "zé", None, "", "abd abd q" * 3]
    order = 3
    logp = _kneser_ney(trusted, order)
    model = perplexity.train(make(trusted).select("text"), order)
    got = {r.doc_id: (r.n_bytes, r.log_prob) for r in perplexity.score(make(seen).select("doc_id", "text"), model, "text", order, shard_rows).collect()}
    for k, t in enumerate(seen):
        data = b"\n" * (order - 1) + (t or "").encode()
        want = sum(logp(data[i - order + 1 : i], data[i]) for i in range(order - 1, len(data)))
        assert got[k][0] == len((t or "").encode()) and got[k][1] == pytest.approx(want, abs=1e-9)


def test_long_texts_come_in_pieces(monkeypatch):
    import numpy as np

    t = ["ab" * 50, None, "x", "cd" * 10]
    one = [(g.copy(), o, f) for g, o, f in perplexity._pieces(t, 3)]
    small = list(perplexity._pieces(t, 3, 16))
    assert len(small) > 3
    assert np.array_equal(np.concatenate([g for g, _, _ in one]), np.concatenate([g for g, _, _ in small]))


def test_held_out_quality(spark, sf):
    """Labels of one half are not used: the other half's verdicts still agree with them."""
    sf = sf.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    known = labels.filter("doc_id % 2 = 0")
    out = perplexity.classify(docs, known).join(labels.filter("doc_id % 2 = 1 and toxic = 0"), "doc_id").filter("n_bytes >= 40")
    good, bad = out.filter("quality = 1"), out.filter("quality = 0")
    assert good.filter("kept").count() >= 0.9 * good.count()
    assert bad.filter("not kept").count() >= 0.7 * bad.count()


def test_perplexity_at_the_edge(spark, make, clashing):
    none = spark.createDataFrame([], "doc_id bigint, quality int")
    out = {r.doc_id: r.kept for r in perplexity.classify(clashing(make([None, "", "fine text"])), none).collect()}
    assert out == {0: False, 1: False, 2: True}
    assert perplexity.classify(make([]), none).count() == 0


@pytest.mark.parametrize("page", ["<div>" * 100_000 + "deep", "<a " * 100_000, '<a "' * 100_000 + ">", "<p>x" * 50_000 + "</q>" * 50_000, "<" * 300_000, "<script>" + "x" * 300_000])
def test_odd_pages_take_time_in_proportion(page):
    import time

    began = time.process_time()
    pages.page_tokens(page)
    pages.blocks(page, None)
    assert time.process_time() - began < 30


def test_constant_slots_go_whatever_their_names(spark, clashing):
    rows = [(k, "http://h/x", f"<body><div class=x1>same words here</div><div class=x2><p>text {k} of its own</p></div><div class=x3>imprint</div></body>") for k in range(8)]
    df = clashing(spark.createDataFrame(rows, "page_id bigint, url string, html string"))
    assert {r.page_id: r.text for r in pages.extract(df).collect()} == {k: f"text {k} of its own" for k in range(8)}


def test_rules_with_clashing_names_and_repeated_ids(spark, make, clashing):
    docs = make([" ".join(f"w{k}" for k in range(60))] * 6 + ["# " * 60] * 6).withColumn("doc_id", F.col("doc_id") % 4)
    labels = spark.createDataFrame([(k % 4, int(k < 6), 0) for k in range(12)] + [(None, 1, 0)], "doc_id bigint, quality int, toxic int")
    assert rules.apply_rules(clashing(docs), labels).count() == 12
