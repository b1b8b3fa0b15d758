"""The pipeline, stage by stage, against brute force on what the stage before it kept."""

import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from foldtrace.llm import packing

from .test_corpus_operators import _classes
from .test_text_operators import _hits, _kneser_ney

STAGE = dict(corpus_pipeline.STAGES)
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def _lines(rows, ratio=0.05, least=5):
    """(doc_id, source, text) -> doc_id: text without the lines of over ratio of the source's pages."""
    pages, seen = Counter(s or "" for _, s, _ in rows), Counter()
    for _, s, t in rows:
        seen.update({(s or "", x.strip(" ")) for x in (t or "").split("\n") if x.strip(" ")})
    out = {}
    for k, s, t in rows:
        common = lambda x, s=s or "": seen[s, x.strip(" ")] >= least and seen[s, x.strip(" ")] > ratio * pages[s]
        kept = [x for x in (t or "").split("\n") if not common(x)]
        out[k] = "\n".join(kept) if t is not None and any(x.strip(" ") for x in kept) else t
    return out


def _without_passages(text, items):
    """The text without hit words and what stands between them; None where over half of its words are hit."""
    n, hit, _ = _hits(text, items)
    if len(hit) > 0.5 * n:
        return None
    lower = re.sub("[A-Z]", lambda m: m[0].lower(), text)  # the words are those of the lower-cased text
    place, out, at = [m.span() for m in WORD.finditer(lower)], [], 0
    for k in sorted(hit):
        if k - 1 not in hit:
            out.append(text[at : place[k][0]])
        at = place[k][1]
    return "".join([*out, text[at:]])


@pytest.fixture(scope="module")
def tables(spark, sf, tmp_path_factory):
    """The smallest tables, with rows for each stage: copies, near copies, site lines, passages, nulls."""
    path = str(tmp_path_factory.mktemp("tables"))
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [tuple(r) for r in docs.collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    long = [r for r in rows if r[1] and len(r[1].split()) > 150][:12]
    more, site = [], "All rights belong to the site"
    for k, (_, text, lang, source, _) in enumerate(long):
        words = text.split()
        passage = max((t or "" for _, t in items[k * 3 : k * 3 + 3]), key=len)
        for j, t in enumerate((text, " ".join([*words[:-1], "changed"]), f"{site}\n{text[: len(text) // 2]} {k}\n{site}", f"{' '.join(words[:90])}. {passage} ; {' '.join(words[90:])}", passage)):
            more.append((10_000 + 10 * k + j, t, lang, "site" if j == 2 else source, len(t)))
    more += [(20_000, None, "en", "site", None), (20_001, "", None, None, 0), (20_002, "short clean note", "en", None, 16)]
    spark.createDataFrame(rows + more, docs.schema).write.parquet(f"{path}/documents.parquet")
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{path}/{t}.parquet")
    return path, items


def test_stages_against_brute_force(spark, tables, tmp_path):
    from tokenizers import Tokenizer

    path, items = tables
    docs, kept = spark.read.parquet(f"{path}/documents.parquet"), {}
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, path).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        kept[name] = docs.collect()
        assert name == "packing" or docs.columns == columns
    texts = {name: {r.doc_id: r.text for r in rows} for name, rows in kept.items() if name != "packing"}
    assert all(r.n_chars == len(r.text) for name in texts if name != "quality" for r in kept[name])
    assert all(texts["quality"].values())

    before = [(r.doc_id, r.source, r.text) for r in kept["quality"]]
    assert texts["lines"] == _lines(before)
    assert any(texts["lines"][k] != t for k, _, t in before)

    classes, _ = _classes(list(texts["lines"].items()), 5, 80)
    assert texts["near_copies"] == {k: t for k, t in texts["lines"].items() if classes[k] == k}
    assert len(texts["near_copies"]) < len(texts["lines"])

    cut = {k: _without_passages(t, items) for k, t in texts["near_copies"].items()}
    assert texts["benchmark_passages"] == {k: t for k, t in cut.items() if t is not None}
    assert any(cut[k] != t for k, t in texts["near_copies"].items())

    tok, pieces = Tokenizer.from_file(packing.tokenizer_path()), defaultdict(list)
    for r in kept["packing"]:
        pieces[r.doc_id].append(r)
    assert pieces.keys() == texts["benchmark_passages"].keys()
    for k, t in texts["benchmark_passages"].items():
        ids, at = np.array([*tok.encode(t, add_special_tokens=False).ids, 1], dtype="<u4"), 0
        for r in sorted(pieces[k], key=lambda r: r.start):
            assert (r.start, r.doc_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids[at : at + r.length]))
            at += r.length
        assert at == len(ids)


def test_quality_stage_against_its_definition(spark, make, prose, tmp_path, order=5, prior=50):
    texts = [prose(9, k) for k in range(14)] + [" ".join(f"#{k}{j}%" for j in range(12)) for k in range(6)] + [prose(6, 50), "99 #31% $$ 07 @@ 55 ~~ 18 ^^", "", None]
    labels = {k: 1 for k in range(14)} | {k: 0 for k in range(14, 18)}
    docs = make(texts)
    spark.createDataFrame([(k, q, 0) for k, q in labels.items()], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    got = {r.doc_id for r in corpus_pipeline.quality(spark, docs, str(tmp_path)).collect()}

    even = {r.doc_id for r in docs.filter(F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0).collect()}
    trusted = [k for k, q in labels.items() if q == 1]

    def score(model, k):
        data = b"\n" * (order - 1) + texts[k].encode()
        return sum(model(data[i - order + 1 : i], data[i]) for i in range(order - 1, len(data)))

    full, half = _kneser_ney([texts[k] for k in trusted], order), _kneser_ney([texts[k] for k in trusted if k in even], order)
    size = {k: len(t.encode()) for k, t in enumerate(texts) if t}
    logs = {k: score(full, k) for k in size}
    usual = sum(logs[k] for k in trusted) / sum(size[k] for k in trusted)
    smooth = lambda log, n: math.exp(-(log + prior * usual) / (n + prior))
    unseen = sorted(smooth(score(half, k), size[k]) for k in trusted if k not in even)
    bad = sorted(smooth(logs[k], size[k]) for k, q in labels.items() if q == 0)
    hi, lo = unseen[math.ceil(0.99 * len(unseen)) - 1], bad[math.ceil(0.05 * len(bad)) - 1]
    limit = math.sqrt(lo * hi) if lo > hi else hi
    assert got == {k for k in size if smooth(logs[k], size[k]) <= limit}
    assert set(trusted) - got == set() and not got & set(range(14, 20))


@pytest.mark.parametrize("name", list(STAGE))
def test_stages_at_the_edge(spark, make, tables, clashing, name):
    path, _ = tables
    empty = STAGE[name](spark, make([]), path)
    assert empty.count() == 0
    rows = [(1, "Some text that stays here", "en", "a", 25), (1, "Some text that stays here", "en", "a", 25), (None, "another one of no id", None, None, None), (2, None, "en", "a", 0), (3, "", "en", None, 0), (4, "long words " * 30_000, "en", "a", 330_000)]
    docs = clashing(spark.createDataFrame(rows, make([]).schema))
    out = STAGE[name](spark, docs, path)
    got = Counter(r.doc_id for r in out.collect())
    if name == "packing":
        assert set(got) == {1, 2, 3, 4, None}
        return
    assert out.columns == docs.columns
    if name == "quality":
        assert not {2, 3} & set(got)
    else:
        assert {1, 2, 4, None} <= set(got)
    assert got[1] == (1 if name == "near_copies" else got[1])
