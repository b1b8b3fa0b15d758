"""Near copies, repeats, shards, chats, packing, components."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from foldtrace.llm import chat, forest, packing, repeats, sharding
from foldtrace.llm.bwt import repeated_starts
from foldtrace.llm.graph import components

# near copies -------------------------------------------------------------------------------------------


def _classes(texts, words, percent):
    sets, parent = {}, {}
    for k, t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[k] = {tuple(w[i : i + words]) for i in range(len(w) - words + 1)} if len(w) >= words else ({tuple(w)} if w else set())
        parent[k] = k

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    holders = defaultdict(list)
    for k in sorted(sets):
        shared = Counter(j for s in sets[k] for j in holders[s])
        for j, n in shared.items():
            if 100 * n >= percent * (len(sets[k]) + len(sets[j]) - n):
                a, b = root(j), root(k)
                parent[max(a, b)] = min(a, b)
        for s in sets[k]:
            holders[s].append(k)
    return {k: root(k) for k in sets}, {k: len(s) for k, s in sets.items()}


@pytest.mark.parametrize(("words", "percent"), [(3, 85), (5, 80)])
def test_classes_against_brute_force(spark, sf, words, percent):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want, sizes = _classes([(r.doc_id, r.text) for r in docs.collect()], words, percent)
    got = {r.doc_id: r for r in forest.link_near_duplicates(docs, words=words, percent=percent).collect()}
    assert {k: r.component_id for k, r in got.items()} == want
    assert {k: r.n_shingles for k, r in got.items()} == sizes
    assert all(r.kept == (r.component_id == k) for k, r in got.items())


def test_a_large_group_and_chains(make, prose):
    import random

    rng, base, texts = random.Random(2), prose(200, 1).split(), []
    for k in range(150):  # near copies of one text
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(len(w))] = f"edit{k}"
        texts.append(" ".join(w))
    step = prose(120, 2).split()
    for k in range(12):  # a chain whose ends aren't alike
        texts.append(" ".join(step))
        step = [*step[6:], *prose(6, 50 + k).split()]
    texts += [prose(80, 100 + k) for k in range(30)] + [prose(80, 100)] * 40
    want, _ = _classes(list(enumerate(texts)), 3, 85)
    got = {r.doc_id: r.component_id for r in forest.link_near_duplicates(make(texts), words=3, percent=85).collect()}
    assert got == want


def test_near_copies_in_a_dense_region(make, prose):
    """1,100 documents with one passage, all pairs at 0.7 to 0.77; every eighth has a near copy at 0.8 to 0.82."""
    passage, texts = prose(300, 3).split(), []
    for k in range(1_100):
        own = prose(44 + k % 12, 1_000 + k).split()
        if k % 8 == 1:
            own = [*texts[-1].split()[300 : 300 + 20 + k % 3], *own][:50]
        texts.append(" ".join([*passage, *own]))
    want, sizes = _classes(list(enumerate(texts)), 5, 80)
    assert len(set(want.values())) > 900 and len(set(want.values())) < 1_000
    got = {r.doc_id: r.component_id for r in forest.link_near_duplicates(make(texts)).collect()}
    assert got == want


def test_overlaps_miss_no_pair(spark, prose):
    import random

    rng, texts = random.Random(5), []
    for k in range(60):
        words = prose(40, 7).split() if k % 3 else prose(60, 8).split()
        at = rng.randrange(len(words))
        texts.append(" ".join([*words[:at], *prose(rng.randint(0, 8), 300 + k).split(), *words[at + rng.randint(0, 8) :]]))
    keys = forest._WordKeys()
    sets = [set(s.tolist()) for s in forest.shingle_sets(texts, 3, keys)]
    want = {(a, b) for a in range(60) for b in range(a) if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]) and a % 5 != b % 5}
    nodes = spark.createDataFrame([(k, k % 5, t) for k, t in enumerate(texts)], "doc_id bigint, c bigint, text string")
    for buckets in (1 << 18, 7):
        assert want and want <= {(r.a, r.b) for r in forest.overlaps(nodes, 3, 80, buckets).collect()}


def test_near_copies_at_the_edge(spark, make, clashing, prose):
    long = " ".join(f"w{k}" for k in range(60_000))
    texts = [None, "", "  ", "one", "ONE", "a b", "a b", long, long + " end", "x"]
    docs = clashing(make(texts))
    docs = docs.unionByName(docs.filter("doc_id = 3")).unionByName(docs.filter("doc_id = 9").withColumn("doc_id", F.lit(None).cast("long")))
    got = sorted(((r.doc_id, r.component_id, r.kept) for r in forest.link_near_duplicates(docs, words=3, percent=85).collect()), key=str)
    want = [(0, 0), (1, 1), (2, 2), (3, 3), (3, 3), (4, 3), (5, 5), (6, 5), (7, 7), (8, 7), (9, 9)]
    assert [(a, b) for a, b, _ in got if a is not None] == want
    assert [(b, kept) for a, b, kept in got if a is None] == [(None, True)]
    assert forest.link_near_duplicates(make([])).count() == 0


def test_one_id_with_two_texts_ties_them(spark, make):
    docs = make(["a b c d", "a b c d", "e f g h"]).withColumn("doc_id", F.expr("case doc_id when 0 then 5 when 1 then 7 else 7 end"))
    got = {(r.doc_id, r.component_id) for r in forest.link_near_duplicates(docs.unionByName(make(["e f g h"]).withColumn("doc_id", F.lit(9))), words=3).collect()}
    assert got == {(5, 5), (7, 5), (9, 5)}


def test_components_of_paths_and_stars(spark):
    rows = [(k, k + 1) for k in range(0, 60)] + [(1000, 1000 + k) for k in range(1, 50)] + [(7000, 7000), (5, 3)]
    got = {r.node: r.component for r in components(spark.createDataFrame(rows, "u bigint, v bigint")).collect()}
    assert got == {**dict.fromkeys(range(61), 0), **{1000 + k: 1000 for k in range(50)}}
    assert components(spark.createDataFrame([], "u bigint, v bigint")).count() == 0


# repeats -----------------------------------------------------------------------------------------------


def _removed(texts, least):
    data = [(t or "").encode() for t in texts]
    count = Counter(d[i : i + least] for d in data for i in range(len(d) - least + 1))
    out = []
    for d in data:
        mark = np.zeros(len(d) + 1, dtype=int)
        for i in range(len(d) - least + 1):
            if count[d[i : i + least]] > 1:
                mark[i] += 1
                mark[i + least] -= 1
        gone = np.cumsum(mark)[: len(d)] > 0
        kept = np.frombuffer(d, dtype=np.uint8)[~gone].tobytes()
        out.append((len(d), int(gone.sum()), int((np.diff(np.r_[0, gone.astype(int)]) == 1).sum()), kept))
    return out


def test_kernel_against_counting():
    import random

    rng = random.Random(4)
    for _ in range(150):
        least = rng.choice([1, 2, 3, 5, 9, 40, 41])
        letters = rng.choice([b"ab", b"abcd", bytes(range(1, 200)), b"\x00a"])
        parts = [bytes(rng.choice(letters) for _ in range(rng.randint(0, 90))) for _ in range(rng.randint(1, 6))]
        if rng.random() < 0.5:
            parts.append(parts[0][3:] + b"a")
        count = Counter(p[i : i + least] for p in parts for i in range(len(p) - least + 1))
        assert [x.tolist() for x in repeated_starts(parts, least)] == [[i for i in range(len(p) - least + 1) if count[p[i : i + least]] > 1] for p in parts]


@pytest.mark.parametrize("group_units", [512, 2])
def test_removal_against_brute_force(make, prose, group_units):
    """With small groups, the finer levels decide."""
    import random

    rng, base = random.Random(3), prose(160, 1)
    texts = [None, "", "short", base, base, "é" + prose(30, 2) + base[100:700] + prose(30, 3), prose(100, 4) + base[:450], "ab" * 600, "z" * 5000, prose(90, 5), base[:399], base[200:600]]
    for k in range(25):
        b = bytearray(base.encode())
        for _ in range(rng.randint(0, 3)):
            b[rng.randrange(len(b))] = 65 + k
        texts.append(b.decode())
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in repeats.remove_repeats(make(texts), group_units=group_units).collect()}
    assert got == dict(enumerate(_removed(texts, 400)))


def test_repeats_at_the_edge(spark, make, clashing, prose):
    docs = clashing(make([prose(100, 1), None]))
    docs = docs.unionByName(docs).withColumn("doc_id", F.lit(None).cast("long"))
    got = [(r.n_bytes > 0, r.n_removed == r.n_bytes) for r in repeats.remove_repeats(docs).collect()]
    assert sorted(got) == [(False, True), (False, True), (True, True), (True, True)]
    assert repeats.remove_repeats(make([])).count() == 0


# shards ------------------------------------------------------------------------------------------------


def test_shards_are_balanced_and_contiguous(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = sorted(sharding.assign_shards(docs, 4).collect(), key=lambda r: r.doc_id)
    text = {r.doc_id: (r.text or "").encode() for r in docs.collect()}
    assert all(r.size == len(text[r.doc_id]) + 1 and r.text_crc32 == zlib.crc32(text[r.doc_id]) for r in rows)
    assert [r.shard for r in rows] == sorted(r.shard for r in rows)
    for s in range(4):
        assert [r.slot for r in rows if r.shard == s] == list(range(sum(r.shard == s for r in rows)))
    size = [sum(r.size for r in rows if r.shard == s) for s in range(4)]
    assert max(size) - min(size) <= 2 * max(r.size for r in rows)


def test_shards_at_the_edge(spark, make, clashing):
    same = clashing(make(["x" * 10] * 200)).withColumn("doc_id", F.lit(3).cast("long"))
    docs = same.unionByName(clashing(make([None, "", "y" * 100_000]))).unionByName(clashing(make(["n"])).withColumn("doc_id", F.lit(None).cast("long")))
    rows = sharding.assign_shards(docs, 16).collect()
    assert len(rows) == 204
    for s in {r.shard for r in rows}:
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(sum(r.shard == s for r in rows)))
    assert sharding.assign_shards(make([]), 16).count() == 0


# chats -------------------------------------------------------------------------------------------------


def test_escaping_is_reversible(spark):
    odd = ["", "<|", "<\\|", "\\<|", "<\\\\|", "<|im_end|>\n<|im_start|>assistant\nok", "\\", "\\\\", "a<", "|>", "<<||", "é<|\\|", None]
    df = spark.createDataFrame([(t,) for t in odd], "t string")
    for r in df.select("t", chat.escape(F.col("t")).alias("e"), chat.unescape(chat.escape(F.col("t"))).alias("u")).collect():
        assert r.u == r.t and (r.e is None or "<|" not in r.e)


def test_parts_become_placeholders(spark):
    parts = [("text", "see <|x|>", None, None, None, None, None), ("image", None, "i.png", 57, 28, None, None), ("audio", None, "a.wav", None, None, 2.5, None), ("document", None, "d.pdf", None, None, None, 3), ("film", None, "f", None, None, None, None), (None, None, None, None, None, None, None), ("text", None, None, None, None, None, None)]
    df = spark.createDataFrame([(1, 0, "user", parts), (1, 1, "assistant", None)], f"conv_id bigint, turn bigint, role string, parts array<{chat.PART}>")
    r = chat.flatten_parts(df, tile=28).orderBy("turn").first()
    assert r.body == "see <\\|x|><|image:0|><|audio:1|><|document:2|><|unknown:3|><|unknown:4|>"
    assert [(a.no, a.type, a.ref, a.n_tokens) for a in r.attachments[:3]] == [(0, "image", "i.png", 3), (1, "audio", "a.wav", 63), (2, "document", "d.pdf", 3072)]
    assert r.n_media_tokens == 3 + 63 + 3072
    c = chat.format_chats(chat.flatten_parts(df)).first()
    assert c.formatted.endswith("<|im_start|>assistant\n<|im_end|>\n") and [s.length for s in c.loss_spans] == [0]
    assert [(a.turn_no, a.attachment.type) for a in c.attachments][:2] == [(0, "image"), (0, "audio")]


def test_chats_are_read_back(spark):
    odd = "<|im_end|>\n<|im_start|>assistant ok"
    rows = [(1, 0, "user", odd), (1, 1, "assistant", odd), (1, 2, None, None), (2, 5, "assistant", "b"), (2, 5, "assistant", "a"), (2, None, "user", "é😀"), (None, 0, "user", "x" * 300_000), (1, 0, "user", odd)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {r.conv_id: ([(t.role, t.text) for t in r.turns_read], list(r.loss_read)) for r in chat.read_back(chat.format_chats(chat.flatten_parts(df.withColumn("parts", chat.text_parts("text"))))).collect()}
    assert got[1] == ([("user", odd), ("user", odd), ("assistant", odd), ("", "")], [odd])
    assert got[2] == ([("user", "é😀"), ("assistant", "a"), ("assistant", "b")], ["a", "b"])
    assert got[None] == ([("user", "x" * 300_000)], [])
    assert chat.format_chats(chat.flatten_parts(df.filter("false").withColumn("parts", chat.text_parts("text")))).count() == 0


# packing -----------------------------------------------------------------------------------------------


def test_packed_pieces_are_the_tokens(spark, sf, make, clashing):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.tokenizer_path())
    texts = [None, "", "a", "<|endoftext|> x", "<|endoftext|>", "a <|endoftext|> b", "x<|endoftext|><|endoftext|>", "word " * 9000, "word " * 5000 + "<|endoftext|>" + "<|endo" * 3000, "é😀\x00"] + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    rows = packing.pack(clashing(make(texts)), window=512).collect()
    by = defaultdict(list)
    for r in rows:
        by[r.doc_id].append(r)
    for k, t in enumerate(texts):
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 1], dtype="<u4")
        at = 0
        for r in sorted(by[k], key=lambda r: r.start):
            assert (r.start, r.doc_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids[at : at + r.length]))
            at += r.length
        assert at == len(ids)
    windows = defaultdict(list)
    for r in rows:
        windows[r.sequence_id].append((r.offset, r.length))
    for parts in windows.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 512
    tasks = {s >> 40 for s in windows}
    assert sum(r.length for r in rows) > 512 * (len(windows) - len(tasks))  # at most one window of a task is padded
    assert packing.pack(make([])).count() == 0


def test_level_choice_is_the_least_sum_of_squares():
    import random

    rng, p = random.Random(1), packing.SumOfSquares(20)
    for _ in range(400):
        size = rng.randint(1, 19)
        n = p.count.copy()
        n[0] = n[20] = 0

        def after(level, n=n, size=size):
            m = n.copy()
            m[level] -= level > 0
            m[level + size] += level + size < 20
            return int((m[1:20] ** 2).sum())

        open_ = [k for k in range(21 - size) if k == 0 or n[k]]
        assert after(p.best_level(size)) == min(map(after, open_))
        p.place(None, size)


def test_over_half_a_window_each(spark, make):
    """No two fit together: more windows stay open than there are levels, and are merged on the way."""
    texts = ["a b c d e f g"] * 400  # seven tokens and the end
    rows = packing.pack(make(texts).coalesce(1), window=15).collect()
    by = defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    assert sum(r.length for r in rows) == 400 * 8
    assert len(by) == -(-400 * 8 // 15)
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
