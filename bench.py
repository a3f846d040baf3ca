"""Headline timings: one JSON line.  BENCH_SF_DIR and BENCH_CPUS choose the input and the threads.

Test inputs are derived from the given tables and filters are stored first; what is timed is the step itself.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from reclink.functions import bloom  # noqa: E402
from reclink.operators import baselines, blocking, evaluate, linkage, preprocess, prune  # noqa: E402
from reclink.plans import fixtures, linkqueries  # noqa: E402
from reclink.sources import flat  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Left rows of the largest published sample that was timed on several machines, and its right rows.
SAMPLE_LEFT, SAMPLE_RIGHT = 367_892, 147


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    folder = tempfile.mkdtemp(prefix="reclink-bench-")
    try:
        print(json.dumps(run(spark, folder)))
    finally:
        spark.stop()
        shutil.rmtree(folder, ignore_errors=True)


def run(spark: SparkSession, folder: str) -> dict:
    def stored(df, name: str, files: int = int(CPUS)):
        df.repartition(files).write.mode("overwrite").parquet(f"{folder}/{name}")
        return spark.read.parquet(f"{folder}/{name}")

    seconds: dict[str, float] = {}

    def timed(name: str, df) -> float:
        seconds[name] = round(evaluate.timed(df), 3)
        return seconds[name]

    raw = {n: stored(fixtures.build(spark, SF, n), n) for n in ("registry", "admitted", "admissions")}
    rows = stored(preprocess.standardised(raw["registry"], linkqueries.PERSON, linkqueries.SPEC, "person_id", ("birth",)), "rows")
    left, right = stored(linkqueries.filters(raw["registry"], "person_id"), "left"), stored(linkqueries.filters(raw["admitted"], "admission_id"), "right")
    samples = {n: [stored(x, f"sample-{n}-{k}") for k, x in enumerate(linkqueries.sample(spark, SF, r))] for n, r in (("a", 0), ("b", 1), ("c", 2))}
    stage = {
        "standardise": timed("standardise", preprocess.standardised(raw["registry"], linkqueries.PERSON, linkqueries.SPEC, "person_id", ("birth",))),
        "anonymise": timed("anonymise", bloom.anonymise(rows, linkqueries.SPEC, "id", F.col("city"), linkqueries.SECRET)),
        "block": timed("block", blocking.stats(left, right)),
        "link": timed("link", linkage.probabilistic(left, right)),
    }
    pairs = stored(linkage.assign(linkage.probabilistic(left, right, missing="wildcard", policy="pairwise_drop").where("class = 'match'"), "best").select("id_l", "id_r"), "pairs")
    from reclink.operators import cohort

    stage["recover"] = timed("recover", cohort.recover(pairs, raw["registry"], raw["admitted"], "person_id", "admission_id"))
    timed("preprocess", linkqueries.filters(raw["registry"], "person_id"))
    timed("link_wildcard_drop", linkage.probabilistic(left, right, missing="wildcard", policy="pairwise_drop"))
    timed("link_fallback_shuffled", linkage.probabilistic(left, right, strategy="shuffle"))
    compared = {}
    for n, (l, r) in samples.items():
        compared[n] = l.count() * r.count()
        timed(f"sample_{n}_exhaustive", baselines.exhaustive(l, r))
    for name in ("quality_registry_missing", "standardize_documents", "tb_mart", "incidence_by_benefit", "document_links"):
        timed(name, linkqueries.QUERIES[name](spark, SF))
    # comparison rates at the size of the published sample
    copies = spark.range(max(1, -(-SAMPLE_LEFT // max(1, left.count())))).select((F.col("id") * 10_000_000).alias("shift"))
    wide = stored(left.crossJoin(F.broadcast(copies)).withColumn("id", F.col("id") + F.col("shift")).drop("shift").limit(SAMPLE_LEFT), "wide")
    few = stored(right.limit(SAMPLE_RIGHT), "few", 1)
    n = wide.count() * few.count()
    ways = {
        "broadcast": lambda: baselines.exhaustive(wide, few), "broadcast_pruned": lambda: linkage.probabilistic(wide, few, blocking="exhaustive", strategy="broadcast"),
        "multibit": lambda: prune.multibit(wide, few), "by_length": lambda: prune.by_length(wide, few), "dense_kernel": lambda: baselines.dense_kernel(wide, few),
    }
    rates = {name: round(evaluate.rate(n, timed(f"sample_size_{name}", make()))) for name, make in ways.items()}
    left_over = {r["way"]: r["candidates"] for r in prune.candidates(wide, few).collect()}
    # the kernel on files of bits against the plan, by number of tasks at once
    for side, df in (("l", wide), ("r", few)):
        flat.write_bits(bloom.to_bits(df, linkqueries.SPEC), f"{folder}/bits-{side}")
    threads = [t for t in (1, 2, 4, 8) if t <= int(CPUS)]
    dealt = {t: stored(wide, f"wide-{t}", t) for t in threads}
    kernel = {t: timed(f"bit_files_{t}_threads", baselines.dense_kernel_files(spark, f"{folder}/bits-l", f"{folder}/bits-r", threads=t)) for t in threads}
    plan = {t: timed(f"broadcast_{t}_threads", baselines.exhaustive(dealt[t].coalesce(t), few)) for t in threads}
    return {
        "metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "comparisons": n, "sample_comparisons": compared,
        "comparisons_per_second": rates, "candidates": left_over, "stage_times": stage,
        "scaling": {"bit_files": evaluate.scaling(kernel), "broadcast": evaluate.scaling(plan)}, "sf": SF, "cpus": CPUS,
    }


if __name__ == "__main__":
    main()
