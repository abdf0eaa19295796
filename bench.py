"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. Times are wall seconds of a warm run."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
#: Planes of one batch, as in the published experiments.
PLANES = 100


def session():
    from pyspark.sql import SparkSession

    folder = tempfile.mkdtemp(prefix="bench-")
    builder = SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", str(max(8, int(CPUS)))).config("spark.driver.memory", "6g")
    builder = builder.config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
    spark = builder.config("spark.checkpoint.dir", f"file://{folder}").config("spark.sql.warehouse.dir", f"{folder}/warehouse").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    spark = session()
    from hyperladder.operators import baselines, metrics
    from hyperladder.operators.index import LadderIndex
    from hyperladder.operators.params import IndexParams
    from hyperladder.operators.scan import linear_scan
    from hyperladder.operators.search import ladder_search
    from hyperladder.plans.queries import vector_set
    from hyperladder.sources import planes
    from hyperladder.sources.scratch import scratch

    took, recalls, read = {}, {}, {}

    def clock(name, run, warm=True):
        if warm:
            run()
        began = time.perf_counter()
        out = run()
        took[name] = round(time.perf_counter() - began, 3)
        return out

    for kind, params in (("emb", IndexParams.small()), ("emb_mix", IndexParams.small()), ("doc_hash", IndexParams.small())):
        path = scratch(spark, kind)
        vector_set(spark, SF_DIR, kind).write.parquet(path)
        df = spark.read.parquet(path)
        d = len(df.select("vec").first()[0])
        asked = planes.random_planes(df, d, PLANES).cache()
        truth = clock(f"{kind}_linear_scan", lambda df=df, asked=asked: linear_scan(df, asked, 10).collect())
        truth = spark.createDataFrame(truth).cache()
        index = clock(f"{kind}_build", lambda df=df, params=params: LadderIndex.build(df, params).materialized(scratch(spark, "ix"), int(CPUS)), warm=False)
        took[f"{kind}_train"], took[f"{kind}_encode"] = round(index.stats["train_s"], 3), round(index.stats["encode_s"], 3)
        seeds = max(30, df.count() // 100)
        held, last = index.bytes_on_disk(), index.params.levels
        codes = sum(n for c, n in held.items() if c not in ("vec", "total") and (c[0] != "h" or c == f"h{last}"))
        read[kind] = {"raw_vectors": held["vec"], "codes_of_all_rungs": codes, "codes_of_rung_1": held["id"] + held["cell"] + held["rho0"] + held["q1"] + held["gain1"] + held["rho1"]}
        for name, options in (("approx", {"mode": "approx", "delta": 0.4}), ("packed", {"mode": "approx", "delta": 0.4, "form": "packed", "seed_rung": 1}), ("recall", {"mode": "recall", "delta": 0.5, "l0": 3}), ("exact", {"mode": "exact", "probe": "safe"})):
            rows = clock(f"{kind}_ladder_{name}", lambda index=index, asked=asked, options=options, seeds=seeds: ladder_search(index, asked, 10, seed_size=seeds, **options).topk.collect())
            recalls[f"{kind}_{name}"] = round(metrics.recall(spark.createDataFrame(rows), truth).first()["recall"], 2)
        if kind == "emb":
            lift = clock(f"{kind}_fn_lift_build", lambda df=df: baselines.LiftIndex(df, scratch(spark, "lift"), baselines.LiftParams(), far=True), warm=False)
            rivals = {"flat_code": lambda: baselines.flat_code_rerank(index, asked, 10, 2 * seeds), "bilinear": lambda: baselines.bilinear_hash(df, asked, 10, 6, 32), "fn_lift": lambda: lift.search(asked, 10, df.count() // 5)}
            for name, run in rivals.items():
                rows = clock(f"{kind}_{name}", lambda run=run: run().collect())
                recalls[f"{kind}_{name}"] = round(metrics.recall(spark.createDataFrame(rows), truth).first()["recall"], 2)
    ms = {k: round(v * 1000 / PLANES, 2) for k, v in took.items() if k.split("_", 1)[-1] not in ("build", "train", "encode") and not k.endswith(("_build", "_train", "_encode"))}
    print(json.dumps({"metric": "ladder_approx_seconds_for_100_planes", "value": took["emb_ladder_approx"], "unit": "sec", "queries": took, "sf": Path(SF_DIR).name.removeprefix("sf"), "recall_percent": recalls, "ms_per_plane": ms, "bytes_on_disk": read}))
    spark.stop()


if __name__ == "__main__":
    main()
