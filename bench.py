"""Headline timings at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line.

After a warm-up each query is run once and collected. Two streams: W2, the rows of lineitem with a discount (some 570,000 at
sf0.1), and a Zipf stream of 10^6 rows over 10^5 items, the published kind. Sketches and samplers that stand side by side
run on the same stream in the same bytes (EQUAL); `per_million` has seconds per 10^6 rows, `ratios` the sampler's time over
the sketch's and the variance sketch's over the mean sketch's, beside the published 30, 1 and 4.
"""

from __future__ import annotations

import json
import os
import sys
import time

EQUAL, ROWS, ITEMS, WORLDS = 128 << 10, 1_000_000, 100_000, 62


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    here = os.path.dirname(os.path.abspath(__file__))
    sys.path.insert(0, here)
    os.environ["PYTHONPATH"] = here + os.pathsep + os.environ.get("PYTHONPATH", "")
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.sql.files.maxPartitionBytes", "2m").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from probagg import catalogue
    from probagg.model import UncertainStream
    from probagg.operators import cum_sketch, exact, occ_sketch, point, suffix_sampler, worlds
    from probagg.plans import planner
    from probagg.sources import workloads as W
    from probagg.sources import zipf_source
    from probagg.sources.shared import materialise

    zipf_source.register(spark)
    source = spark.read.format("zipf_uncertain").option("rows", str(ROWS)).option("z", "1").option("items", str(ITEMS)).option("parts", cpus).load()
    # streams as files with a part for each core, as a cluster would have them
    zipf = UncertainStream(materialise(source.select("item", "p", "row_id")))
    w1, w2 = (UncertainStream(materialise(W.load(spark, sf, n, True).df.repartition(int(cpus)))) for n in ("W1", "W2"))
    rows = {"zipf": ROWS, "w1": w1.df.count(), "w2": w2.df.count()}
    fit = planner.plan_equal_space(EQUAL, worlds=WORLDS)
    runs = {
        "flagship_exact": (None, lambda: catalogue.flagship(spark, sf)),
        "f0_exact_w2": ("w2", lambda: exact.f0_exact(w2)),
        "f2_exact_w1": ("w1", lambda: exact.f2_exact(w1)),
        "heavy_hitters_exact_w2": ("w2", lambda: point.heavy_hitters_exact(w2, 0.0001)),
        "join_size_exact_w1": ("w1", lambda: exact.join_size_exact(w1, W.load(spark, sf, "W8"))),
    }
    for name, us in (("w2", w2), ("zipf", zipf)):
        runs |= {
            f"f0_occurrence_sketch_{name}": (name, lambda us=us: occ_sketch.occ_build(us, fit["occurrence_copies"]).variance()),
            f"f0_world_sampler_{name}": (name, lambda us=us: worlds.world_sampler(us, "f0", WORLDS, "fm", copies=fit["fm_copies"])),
            f"f2_mean_sketch_{name}": (name, lambda us=us: cum_sketch.cum_build(us, 5, fit["f2_mean_buckets"], kinds="A").f2_mean()),
            f"f2_variance_sketch_{name}": (name, lambda us=us: cum_sketch.cum_build(us, 5, fit["cumulant_buckets"], kinds="ABCD").f2_variance()),
            f"f2_world_sampler_{name}": (name, lambda us=us: worlds.world_sampler(us, "f2", WORLDS, "tow", buckets=fit["tow_buckets"])),
        }
    runs |= {
        "f0_occurrence_sketch_1024_copies_w2": ("w2", lambda: occ_sketch.occ_build(w2, 1024).variance()),
        "f0_stochastic_average_1024_w2": ("w2", lambda: occ_sketch.stochastic_average(w2, 1024)),
        "f1_world_sampler_100_zipf": ("zipf", lambda: worlds.world_sampler(zipf, "f1", 100)),
        "f3_sketch_zipf": ("zipf", lambda: suffix_sampler.f3_mean(zipf, 5, 1024, 500)),
        "space_saving_1000_zipf": ("zipf", lambda: point.space_saving(zipf, 1000)),
    }
    runs["f0_exact_w2"][1]().collect()  # starts the executors' code and the Python workers
    occ_sketch.occ_build(w2, 8).log_variance().collect()
    seconds = {}
    for name, (_, run) in runs.items():
        began = time.perf_counter()
        run().collect()
        seconds[name] = round(time.perf_counter() - began, 3)
    per = {name: round(seconds[name] * 1e6 / rows[stream], 3) for name, (stream, _) in runs.items() if stream}
    over = lambda a, b: round(seconds[a] / seconds[b], 2)
    ratios = {f"sampler_over_sketch_f0_{n} (published 30)": over(f"f0_world_sampler_{n}", f"f0_occurrence_sketch_{n}") for n in ("w2", "zipf")}
    ratios |= {f"sampler_over_sketch_f2_{n} (published 1)": over(f"f2_world_sampler_{n}", f"f2_mean_sketch_{n}") for n in ("w2", "zipf")}
    ratios |= {f"variance_over_mean_f2_{n} (published 4)": over(f"f2_variance_sketch_{n}", f"f2_mean_sketch_{n}") for n in ("w2", "zipf")}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf, "rows": rows, "bytes": EQUAL, "per_million": per, "ratios": ratios}))
    spark.stop()


if __name__ == "__main__":
    main()
