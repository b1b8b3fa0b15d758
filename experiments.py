"""Experiments that measure seconds: run time with and without tracing, and coding against writing.

python experiments.py [sf_dir]: one JSON line for each.
"""

from __future__ import annotations

import json
import sys
import time

from pyspark.sql import functions as F

from bench import session
from foldtrace.functions.storage import cut
from foldtrace.operators import measures, signature, timing
from foldtrace.plans import workloads as w
from foldtrace.plans.fold import fold
from foldtrace.sources import adapters as src


def seconds(df) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def overhead(spark, sf: str):
    """Normalised run time of a computation over calls with folding beside it, for light and heavy computation; it
    falls as the computation gets heavier, and with more iterations."""
    for work in (1, 40):
        for iters in (20, 100):
            calls = cut(w.mesh2d(w.processes(spark, sf, "supplier"), *[w.side_of(w.processes(spark, sf, "supplier").count())] * 2, iters))
            value = F.col("dur")
            for k in range(work):
                value = F.sin(value) + F.cos(F.col("seq") + k)
            compute = calls.groupBy("rank").agg(F.sum(value).alias("v"))
            plain = min(seconds(compute) for _ in range(3))
            began = time.perf_counter()
            fold(calls)
            traced = plain + time.perf_counter() - began
            yield {"experiment": "overhead", "work": work, "iterations": iters, "plain_s": round(plain, 3), "normalised": round(traced / plain, 3)}


def codecs(spark, sf: str):
    """Seconds to code a stream of durations, ratio, and what writing costs with and without."""
    spec = src.Spec(**{**src.EVENTS.__dict__, "params": ()})
    e = signature.compose(src.as_calls(src.read(spark, sf, "events"), spec))
    v = cut(e.select("rank", "seq", F.col("sig").alias("key"), F.col("dur").alias("value")))
    for codec, param in (("lossless", 0.0), ("predictive", 0.1), ("block", 10.0)):
        for clustered in (False, True):
            coded = timing.encode(v, codec, param, clustered)
            s = min(seconds(coded) for _ in range(2))
            ratio = measures.ratio(coded).first()["ratio"]
            yield {"experiment": "codec", "codec": codec, "clustered": clustered, "seconds": round(s, 3), "ratio": round(ratio, 3)}


def main() -> None:
    sf = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1"
    spark = session("8")
    for experiment in (overhead, codecs):
        for row in experiment(spark, sf):
            print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main()
