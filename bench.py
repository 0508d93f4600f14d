"""Headline timings: one JSON line. BENCH_SF_DIR (default sf0.1) on local[BENCH_CPUS]."""

from __future__ import annotations

import contextlib
import io
import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH")]))  # for Python workers, wherever this starts


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from coanomaly import workloads as w
    from coanomaly.operators import discs
    from coanomaly.plans import scan
    from coanomaly.sources import fixtures as fx
    from coanomaly.topics import model, words

    def done(df):
        df.write.format("noop").mode("overwrite").save()

    def training():
        """Topic fusion over users as regions (1,500 documents at sf 0.1), 60 + 96 words."""
        inst = fx.event_instances(spark, sf, by_user=True)
        cells = words.category_by_interval(inst.where("source = 'C'"), list(fx.TEN)).unionByName(words.flow_by_halfhour(inst.where("source = 'A'"), ["in", "out"]))
        wide = inst.groupBy("region_id").pivot("source", ["A", "B", "C"]).count().fillna(0)
        features = words.standardised(wide, "region_id", ["A", "B", "C"]).withColumnRenamed("region_id", "doc_id")
        model.fit(words.pack(cells, features, ["C", "A"]).repartition(int(cpus)), ["C", "A"], [60, 96], k=10, sampler="cell", rounds=10, optimise_every=5, evaluations=5)

    def disc_search():
        """Disc sets of the users' lattice."""
        done(discs.disc_sets(fx.users(spark, sf), 600.0))

    def city_scan(delta):
        def run():
            seeds = scan.seed(scan.entry_evidence(fx.event_scored(spark, sf), fx.EVENT_CONFIG), discs.disc_sets(fx.nations(spark, sf), delta), fx.EVENT_CONFIG)
            done(scan.run(seeds, fx.EVENT_CONFIG)[0])

        return run

    def brute():
        seeds = scan.seed(scan.entry_evidence(fx.event_scored(spark, sf), fx.EVENT_CONFIG), discs.disc_sets(fx.nations(spark, sf), 600.0), fx.EVENT_CONFIG)
        done(scan.brute_force(seeds, fx.EVENT_CONFIG))

    jobs = {"warm_up": lambda: done(w.QUERIES["entry_counts"](spark, sf)), "topic_training": training, "disc_search": disc_search}
    jobs |= {f"scan_{d}": city_scan(float(d)) for d in (300, 500, 600)} | {"scan_600_brute": brute}
    for name in ("entry_counts", "source_stats", "fit_zip_mle", "allocate_rates", "lrt_gaussian_matched", "lrt_poisson_group", "band_three_sigma", "base_multi_any", "skyline_vectors", "flow_edges"):
        jobs[name] = lambda name=name: done(w.QUERIES[name](spark, sf))
    with contextlib.suppress(ModuleNotFoundError):
        from coanomaly.llm import registry

        for name in ("op1_ngram_join", "op2_decontamination", "op3_language_id", "op4_pii", "op5_suffix_dedup", "op6_toxicity", "op7_packing", "op8_license_scan", "op9_html_text", "op10_top_k"):
            jobs[name] = lambda name=name: done(registry.QUERIES[name](spark, sf))
    took = {}
    for name, job in jobs.items():
        start = time.perf_counter()
        with contextlib.redirect_stdout(io.StringIO()):
            job()
        took[name] = round(time.perf_counter() - start, 3)
    took.pop("warm_up")
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
