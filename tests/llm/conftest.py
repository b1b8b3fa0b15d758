import os
import random

import pytest

SF = "/root/testdata/sf0.001"
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="session")
def sf():
    if not os.path.isdir(SF):
        pytest.skip("no test tables here")
    return SF


@pytest.fixture(scope="session")
def make(spark):
    """Documents from texts; ids count from 0."""

    def documents(texts, **more):
        rows = [(k, t, more.get("lang", "en"), more.get("source", "a"), len(t) if t is not None else None) for k, t in enumerate(texts)]
        return spark.createDataFrame(rows, DOCS)

    return documents


@pytest.fixture(scope="session")
def prose():
    """Random sentences over a vocabulary; the same for the same seed."""

    def text(n_words, seed):
        rng = random.Random(seed)
        words = ["".join(rng.choice("etaoinshrdlucm") for _ in range(rng.randint(2, 9))) for _ in range(n_words)]
        return " ".join(words)

    return text


#: A column of each name that operators use inside, to clash with them.
CLASHING = ("host", "drop", "kept", "whole", "line", "lines", "n_lines", "n_dropped", "hit_words", "hit_bytes", "items", "n_words", "__x", "k", "key", "rep", "component", "near", "_text")


@pytest.fixture(scope="session")
def clashing():
    from pyspark.sql import functions as F

    return lambda df: df.withColumns({c: F.lit(f"own {c}") for c in CLASHING})
