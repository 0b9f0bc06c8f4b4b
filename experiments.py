"""

    python experiments.py [sf_dir] [seeds] [name ...]
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def sweeps(spark, sf_dir: str, seeds: tuple[str, ...]):
    from pyspark.sql import functions as F

    from mgsketch.plans import metrics, workloads

    def summary(df, *by):
        rows = df.groupBy("stream", "label", "method", *by).agg(F.avg("error").alias("mean"), F.max("error").alias("worst"), F.count("*").alias("runs"))
        return [(r["stream"], r["label"], r["method"], round(r["mean"], 5), round(r["worst"], 5), r["runs"]) for r in rows.orderBy("stream", "label", "method").collect()]

    def degree(f):
        def run():
            out = None
            for s in seeds:
                df = f(spark, sf_dir, seed=s)
                out = df if out is None else out.union(df)
            return summary(out)

        return run

    def growth():
        df = workloads.moment_by_size(spark, sf_dir, z=1.2, sizes=(10_000, 100_000, 1_000_000, 10_000_000), seeds=seeds, methods=("min-wise", "min-wise, full degree", "tug-of-war")).cache()
        by_size = df.groupBy("method", "label").agg(F.avg("error").alias("error"))
        slopes = {m: round(metrics.growth_slope(by_size.where(F.col("method") == m), "label", "error").first()["slope"], 4) for m in ("min-wise", "min-wise, full degree")}
        return {"errors": summary(df), "growth_exponent": slopes}

    def updates():
        out = {}
        for z in (0.0, 0.5, 1.0, 1.5, 2.0):
            e = workloads.zipf_edges(spark, sf_dir, z).cache()
            out[z] = {k: round(v, 2) for k, v in workloads.update_seconds(e).items()}
            e.unpersist()
        return out

    return {
        "moment_by_skew": lambda: summary(workloads.moment_by_skew(spark, sf_dir, seeds=seeds)),
        "moment_by_space": lambda: summary(workloads.moment_by_space(spark, sf_dir, seeds=seeds)),
        "moment_by_size": growth,
        "degree_by_skew": degree(workloads.degree_by_skew),
        "degree_by_space": degree(workloads.degree_by_space),
        "degree_by_size": degree(lambda s, d, seed: workloads.degree_by_size(s, d, sizes=(100_000, 1_000_000, 10_000_000), seed=seed)),
        "update_seconds_per_million": updates,
    }


def main() -> None:
    from pyspark.sql import SparkSession

    args = sys.argv[1:]
    sf_dir = args[0] if args else "/root/testdata/sf0.1"
    seeds = tuple(f"s{i}/" for i in range(int(args[1]) if len(args) > 1 else 3))
    spark = (
        SparkSession.builder.master("local[*]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for name, f in sweeps(spark, sf_dir, seeds).items():
        if len(args) > 2 and name not in args[2:]:
            continue
        t = time.time()
        print(json.dumps({"sweep": name, "rows": f(), "seconds": round(time.time() - t, 1), "sf": sf_dir}), flush=True)


if __name__ == "__main__":
    main()
