"""Quality by perplexity under an interpolated modified Kneser-Ney model of trusted text.

The model is over UTF-8 bytes, of order 5 by default. Counting covers every trusted document: tasks count
the n-grams of their rows, Spark adds the counts. Lower orders, discounts, contexts and the interpolated
probabilities are joins and aggregations of the count tables. The finished model (a probability for each
n-gram, a back-off weight for each context) is cut into shards by the two bytes before the predicted one,
which all longer n-grams and their contexts share, so each position of a text is scored by one shard.
Shards hold at most ``shard_rows`` rows each and are broadcast; documents are scored in place by one shard
after the other, never shuffled, and their partial log probabilities add up.

A document is rejected if its perplexity is over its language's threshold: the geometric mean of a high
quantile of the trusted documents (those of one half, under a model of the other) and a low quantile of the distrusted ones, or, where a language has too
few of either, those of all languages.

A text of few bytes says little: its mean log probability is drawn towards that of all trusted text as if
``prior_bytes`` more bytes of usual text had been read.

Defined cases: a null or empty text has no perplexity and is rejected; a null language is a language of its
own; without trusted documents nothing is rejected but empty texts; repeated rows are scored each.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import frozen, in_slices, rows_with

CHUNK = 1 << 21


def _pieces(texts: list[str | None], order: int, chunk: int = CHUNK) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(n-grams as numbers, index of the text of each piece, first n-gram of each piece), in chunks of about
    chunk bytes. Each text follows order-1 line breaks; long texts come in several pieces."""
    pad = b"\n" * (order - 1)
    parts, owner, size = [], [], 0

    def flush():
        sizes = np.array([len(p) for p in parts])
        raw = np.frombuffer(b"".join(parts), dtype=np.uint8)
        gram = np.zeros(len(raw) - order + 1, dtype=np.uint64)
        for k in range(order):
            gram |= raw[k : len(raw) - order + 1 + k].astype(np.uint64) << np.uint64(8 * (order - 1 - k))
        keep = np.ones(len(raw), dtype=bool)
        ends = np.cumsum(sizes)
        for k in range(1, order):
            keep[ends - k] = False
        counts = sizes - order + 1
        return gram[keep[: len(gram)]], np.array(owner), np.cumsum(counts) - counts

    for k, text in enumerate(texts):
        data = pad + (text or "").encode("utf-8", "surrogatepass")
        for at in range(0, len(data) - order + 1, chunk):
            parts.append(data[at : at + chunk + order - 1])
            owner.append(k)
            size += len(parts[-1])
            if size >= chunk:
                yield flush()
                parts, owner, size = [], [], 0
    if parts:
        yield flush()


def count_grams(texts: DataFrame, order: int) -> DataFrame:
    """gram, n, n_even over a table of text and even (a boolean): all counts, and those of the rows with even."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches, 1024):
            even = np.array(batch.column(1).to_pylist(), dtype=bool)
            for grams, owner, first in _pieces(batch.column(0).to_pylist(), order):
                mark = np.repeat(even[owner], np.diff(np.append(first, len(grams))))
                found, place, n = np.unique(grams, return_inverse=True, return_counts=True)
                part = np.bincount(place[mark], minlength=len(found))
                yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in (found, n, part)], names=["gram", "n", "n_even"])

    return texts.select("text", "even").mapInArrow(run, "gram bigint, n bigint, n_even bigint").groupBy("gram").agg(F.sum("n").alias("n"), F.sum("n_even").alias("n_even"))


def _discounts(n1: int, n2: int, n3: int, n4: int) -> tuple[float, float, float]:
    """For counts of one, two, and three or more, from the counts of counts."""
    if not n1 or not n2:
        return 0.5, 0.5, 0.5
    y = n1 / (n1 + 2 * n2)
    raw = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 2 - 3 * y * n3 / n2)
    return tuple(min(max(d, 0.05), k) for k, d in enumerate(raw, 1))


def train(texts: DataFrame, order: int = 5) -> DataFrame:
    """The model of all rows of a text column: kind, key, value."""
    grams = count_grams(texts.select("text", F.lit(False).alias("even")), order)
    return models_of(grams.select(F.lit(0).alias("m"), "gram", "n"), order).drop("m")


def models_of(grams: DataFrame, order: int) -> DataFrame:
    """From counts (m, gram, n) of one or two models m (0, 1): m, kind, key, value, for kind 1..order the natural log of
    the n-gram's probability, for kind -1..-(order-1) the log of the context's back-off weight. Kind 1 has all 256 bytes."""
    spark = grams.sparkSession
    level = grams.select("m", "gram", "n")
    every = level.select("m", F.lit(order).alias("kind"), "gram", "n")
    for n in range(order - 1, 0, -1):  # in how many different places of the next order an n-gram stands
        level = level.groupBy("m", F.col("gram").bitwiseAND(256**n - 1).alias("gram")).agg(F.count("*").alias("n"))
        every = every.unionByName(level.select("m", F.lit(n).alias("kind"), "gram", "n"))
    every = frozen(every)
    of = every.groupBy("m", "kind").agg(*[F.count(F.when(F.col("n") == k, 1)).alias(f"n{k}") for k in (1, 2, 3, 4)])
    found = {(r["m"], r["kind"]): _discounts(r["n1"], r["n2"], r["n3"], r["n4"]) for r in of.collect()}  # a row a model and order
    model = prob = None
    for n in range(1, order + 1):
        counts = every.filter(F.col("kind") == n).select("m", "gram", "n")
        both = [found.get((m, n), (0.5, 0.5, 0.5)) for m in (0, 1)]
        d1, d2, d3 = (F.when(F.col("m") == 0, x).otherwise(y) for x, y in zip(*both, strict=True))
        cut = F.when(F.col("n") == 1, d1).when(F.col("n") == 2, d2).otherwise(d3)
        ctx = F.shiftright("gram", 8)
        stats = counts.groupBy("m", ctx.alias("ctx")).agg(F.sum("n").alias("total"), F.sum(cut).alias("mass"))
        less = F.greatest(F.col("n") - cut, F.lit(0.0))
        if n == 1:
            base = spark.range(256).select(F.explode(F.array(F.lit(0), F.lit(1))).alias("m"), F.col("id").alias("gram"), F.lit(0).cast("long").alias("ctx"))
            own = base.join(F.broadcast(counts), ["m", "gram"], "left").join(F.broadcast(stats), ["m", "ctx"], "left")  # 512 rows at most
            p = F.coalesce(less / F.col("total"), F.lit(0.0)) + F.coalesce(F.col("mass") / F.col("total"), F.lit(1.0)) / 256
            prob = frozen(own.select("m", "gram", p.alias("p")))
        else:
            lower = prob.select("m", F.col("gram").alias("suffix"), F.col("p").alias("lower"))
            own = counts.withColumns({"ctx": ctx, "suffix": F.col("gram").bitwiseAND(256 ** (n - 1) - 1)}).join(stats, ["m", "ctx"]).join(lower, ["m", "suffix"])
            prob = frozen(own.select("m", "gram", (less / F.col("total") + F.col("mass") / F.col("total") * F.col("lower")).alias("p")))
            weights = stats.select("m", F.lit(1 - n).alias("kind"), F.col("ctx").alias("key"), F.log(F.col("mass") / F.col("total")).alias("value"))
            model = weights if model is None else model.unionByName(weights)
        rows = prob.select("m", F.lit(n).alias("kind"), F.col("gram").alias("key"), F.log("p").alias("value"))
        model = rows if model is None else model.unionByName(rows)
    return frozen(model)


def _cell(order_key: str = "key"):
    """The two bytes before the predicted one, for n-grams of three bytes or more and contexts of two or more."""
    key = F.col(order_key)
    gram = F.shiftright(key, 8).bitwiseAND(0xFFFF)
    return F.when(F.col("kind") > 0, gram).otherwise(key.bitwiseAND(0xFFFF))


def _spread(cell):
    """Shuffles cells, so that common byte pairs don't meet in one shard."""
    return (cell * 40503) % 65536


def shards(model: DataFrame, shard_rows: int) -> Iterator[tuple[int, int, dict[int, tuple[np.ndarray, np.ndarray]]]]:
    """(number of shards, shard, kind -> sorted keys and values)."""
    n = max(1, math.ceil(model.count() / shard_rows))
    placed = model.withColumn("shard", F.when(F.col("kind").isin(1, 2, -1), -1).otherwise(_spread(_cell()) % n))
    for s in range(n):
        t = placed.filter(F.col("shard").isin(-1, s)).select("kind", "key", "value").toArrow()
        kind, key, value = (t.column(c).to_numpy() for c in ("kind", "key", "value"))
        out = {}
        for k in np.unique(kind):
            at = np.flatnonzero(kind == k)
            at = at[np.argsort(key[at])]
            out[int(k)] = (key[at].astype(np.uint64), value[at])
        yield n, s, out


def _look(table: tuple[np.ndarray, np.ndarray] | None, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if table is None or not len(table[0]):
        return np.zeros(len(keys), dtype=bool), np.zeros(len(keys))
    at = np.minimum(np.searchsorted(table[0], keys), len(table[0]) - 1)
    return table[0][at] == keys, table[1][at]


def gram_scores(parts: dict[int, tuple[np.ndarray, np.ndarray]], grams: np.ndarray, order: int) -> np.ndarray:
    """Log probability of the last byte of each n-gram, given the bytes before it."""
    out, open_ = np.zeros(len(grams)), np.arange(len(grams))
    for n in range(order, 0, -1):
        key = grams[open_] & np.uint64(256**n - 1)
        hit, value = _look(parts.get(n), key)
        out[open_[hit]] += value[hit]
        open_, key = open_[~hit], key[~hit]
        if not len(open_):
            break
        if n > 1:
            hit, value = _look(parts.get(1 - n), key >> np.uint64(8))
            out[open_[hit]] += value[hit]
    return out


def score(docs: DataFrame, model: DataFrame, text_col: str = "text", order: int = 5, shard_rows: int = 2_000_000) -> DataFrame:
    """docs without their text, with n_bytes and log_prob (natural, of the whole text)."""
    sc = docs.sparkSession.sparkContext
    others = [c for c in docs.columns if c != text_col]
    out = docs.select(*others, F.col(text_col).alias("_text"), F.lit(0).cast("long").alias("n_bytes"), F.lit(0.0).alias("log_prob"))
    for n, s, parts in shards(model, shard_rows):
        shared = sc.broadcast(parts)

        def run(batches: Iterator[pa.RecordBatch], n=n, s=s, shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in in_slices(batches):
                texts = batch.column(len(others)).to_pylist()
                total = batch.column(len(others) + 2).to_numpy(zero_copy_only=False).copy()
                for grams, owner, first in _pieces(texts, order, CHUNK // 4):
                    if not len(grams):
                        continue
                    found, place = np.unique(grams, return_inverse=True)
                    values = gram_scores(shared.value, found, order)
                    if n > 1:
                        cell = (found >> np.uint64(8)) & np.uint64(0xFFFF)
                        values[(cell * np.uint64(40503)) % np.uint64(65536) % np.uint64(n) != np.uint64(s)] = 0
                    np.add.at(total, owner, np.add.reduceat(values[place], first))
                cols = {c: batch.column(k) for k, c in enumerate(batch.schema.names)}
                cols["n_bytes"] = pa.array([len(t.encode("utf-8", "surrogatepass")) if t else 0 for t in texts], pa.int64())
                cols["log_prob"] = pa.array(total)
                yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))

        out = out.mapInArrow(run, out.schema)
    return out.drop("_text")


def classify(
    docs: DataFrame,
    labels: DataFrame,
    order: int = 5,
    trusted_quantile: float = 0.99,
    distrusted_quantile: float = 0.05,
    min_labelled: int = 20,
    prior_bytes: int = 50,
    shard_rows: int = 2_000_000,
    with_key: bool = False,
) -> DataFrame:
    """doc_id, lang, n_bytes, log_prob, perplexity (a byte), threshold, kept for documents with doc_id, text and lang;
    labels have doc_id, quality and, if at all, toxic. With with_key
    also text_key, the hash of the text: a row's verdict holds for rows of that id and text, whatever other rows have its id."""
    toxic = F.coalesce(F.col("toxic"), F.lit(0)) if "toxic" in labels.columns else F.lit(0)
    marks = labels.filter(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min(F.when((F.col("quality") == 1) & (toxic == 0), 1).when(F.col("quality") == 0, 0).otherwise(2)).alias("mark"))
    marks = frozen(marks)
    good = marks.filter("mark = 1").select("doc_id")
    even = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
    grams = count_grams(rows_with(docs.select("doc_id", "text"), good).withColumn("even", even), order)
    each = F.explode(F.array(F.struct(F.lit(0).alias("m"), F.col("n")), F.struct(F.lit(1).alias("m"), F.col("n_even").alias("n")))).alias("x")
    models = models_of(grams.select("gram", each).filter("x.n > 0").select("x.m", "gram", "x.n"), order)
    model, half = (models.filter(F.col("m") == m).drop("m") for m in (0, 1))
    lang = F.coalesce(F.col("lang"), F.lit(""))
    plain = docs.select("doc_id", lang.alias("lang"), F.xxhash64("text").alias("text_key"), "text")
    scored = frozen(score(plain, model, "text", order, shard_rows))
    # trusted documents look better to a model that has seen them: their quantile is that of one half of them under
    # the model of the other half
    unseen = rows_with(plain, good.filter(~even))
    unseen = frozen(score(unseen, half, "text", order, shard_rows))
    usual = scored.join(marks.filter("mark = 1"), "doc_id", "left_semi").agg((F.sum("log_prob") / F.sum("n_bytes")).alias("m")).head()["m"] or 0.0
    mean_log = (F.col("log_prob") + prior_bytes * usual) / (F.col("n_bytes") + prior_bytes)
    scored = scored.withColumn("perplexity", F.when(F.col("n_bytes") > 0, F.exp(-mean_log)))
    unseen = unseen.withColumn("perplexity", F.when(F.col("n_bytes") > 0, F.exp(-mean_log))).withColumn("mark", F.lit(1))
    bad = scored.join(marks.filter("mark = 0"), "doc_id")
    seen = unseen.select("lang", "perplexity", "mark").unionByName(bad.select("lang", "perplexity", "mark")).filter(F.col("perplexity").isNotNull())
    cut = [
        F.percentile_approx(F.when(F.col("mark") == 1, F.col("perplexity")), trusted_quantile, 10000).alias("hi"),
        F.percentile_approx(F.when(F.col("mark") == 0, F.col("perplexity")), distrusted_quantile, 10000).alias("lo"),
        F.count(F.when(F.col("mark") == 1, 1)).alias("n_hi"),
        F.count(F.when(F.col("mark") == 0, 1)).alias("n_lo"),
    ]
    every = seen.agg(*cut).head()
    known = frozen(seen.groupBy("lang").agg(*cut))
    hi_all = F.lit(every["hi"]).cast("double")
    lo_all = F.lit(every["lo"]).cast("double")
    hi = F.when(F.col("n_hi") >= min_labelled, F.col("hi")).otherwise(hi_all)
    lo = F.when(F.col("n_lo") >= min_labelled, F.col("lo")).otherwise(lo_all)
    threshold = F.when(lo > hi, F.sqrt(lo * hi)).otherwise(hi)
    side = F.broadcast(known) if known.count() <= 10_000 else known
    out = scored.join(side, "lang", "left").withColumn("threshold", threshold)
    good = F.col("perplexity").isNotNull() & (F.col("threshold").isNull() | (F.col("perplexity") <= F.col("threshold")))
    return out.select("doc_id", "lang", "n_bytes", "log_prob", "perplexity", "threshold", good.alias("kept"), *(["text_key"] if with_key else []))
