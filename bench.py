"""Headline queries on the bench tables: one JSON line with their seconds, and what the experiments measure."""

from __future__ import annotations

import json
import os
import sys
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
TEXTS = 100
LONGEST = {"title": 20, "author": 6}


def main() -> None:
    from pyspark.sql import functions as F

    from segmatch.catalog import queries
    from segmatch.catalog.common import index_of
    from segmatch.functions.text import word_rows
    from segmatch.operators import batch, cost, held
    from segmatch.plans import workloads
    from segmatch.session import local_session
    from segmatch.sources.tables import stored

    spark = local_session(CPUS, max(8, CPUS), "16g")
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    measures: dict[str, object] = {}

    def timed(name: str, work):
        began = time.time()
        out = work()
        seconds[name] = round(time.time() - began, 3)
        print(name, seconds[name], file=sys.stderr, flush=True)
        return out

    noop = lambda df: df.write.format("noop").mode("overwrite").save()
    rows = lambda df: [{k: round(v, 4) if isinstance(v, float) else v for k, v in r.asDict().items()} for r in df.collect()]
    texts = {"articles": stored(workloads.article_words(spark, SF, TEXTS), "bench-texts"), "citations": stored(word_rows(workloads.citations(spark, SF, TEXTS, 28)), "bench-texts")}
    texts = {k: stored(d.repartition(CPUS, "text_id"), "bench-texts") for k, d in texts.items()}
    for name in LONGEST:
        timed(f"build_{name}", lambda name=name: held.held(index_of(spark, SF, name)))
    # The published comparison: a hundred texts, the whole dictionary, threshold 0.5, ten matches.
    for source, name in (("articles", "title"), ("articles", "author"), ("citations", "title")):
        ix = index_of(spark, SF, name)
        for method in ("segmented", "iterative", "progressive"):
            timed(f"batch_{method}_{source}_{name}", lambda m=method, s=source, ix=ix, n=name: noop(batch.METHODS[m](texts[s], ix, 10, 0.5, LONGEST[n])))
        got = stored(held.measure(texts[source], ix, ["iterative", "progressive", "segmented", "by_rule", "lower_bound"], 10, 0.5, LONGEST[name]), "measured")
        measures[f"ratios_{source}_{name}"] = {r["pair"]: [round(r["mean"], 3), round(r["greatest"], 3), round(r["total"], 3)] for r in cost.ratios(got).collect()}
        units = cost.with_units(got).groupBy("method").agg(F.round(F.avg("ms"), 3).alias("ms"), F.round(F.avg("units")).alias("units"))
        measures[f"per_text_{source}_{name}"] = {r["method"]: [r["ms"], r["units"]] for r in units.collect()}
    sweep: dict[str, object] = {}
    per_method = lambda got: {r["method"]: round(r["ms"], 3) for r in got.groupBy("method").agg(F.avg("ms").alias("ms")).collect()}
    for percent in (10, 50, 100):
        ix = index_of(spark, SF, "title", percent)
        sweep[f"size_{percent}"] = timed(f"sweep_size_{percent}", lambda ix=ix: per_method(held.measure(texts["articles"], ix, ["iterative", "segmented", "lower_bound"], 10, 0.5, 20)))
    for eps in (0.3, 0.7, 0.9):
        ix = index_of(spark, SF, "title")
        sweep[f"eps_{eps}"] = timed(f"sweep_eps_{eps}", lambda ix=ix, eps=eps: per_method(held.measure(texts["articles"], ix, ["iterative", "segmented", "lower_bound"], 10, eps, 20)))
    measures["sweeps_ms"] = sweep
    for name in ("inference_cost", "inference_by_dbsize", "accuracy_by_eps"):
        measures[name] = timed(name, lambda name=name: rows(queries()[name](spark, SF)))
    for name in ("dict_profile", "strong_profile", "contamination_spans", "batch_segmented_conv", "page_spans", "extract_segmented", "extract_bounded", "join_broadcast_star"):
        timed(name, lambda name=name: noop(queries()[name](spark, SF)))
    spark.stop()
    base = os.path.basename(SF.rstrip("/"))
    sf = float(base.removeprefix("sf")) if base.startswith("sf") else SF
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf, "cpus": CPUS, "measures": measures}))


if __name__ == "__main__":
    sys.exit(main())
