"""Times headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

HEADLINES = ["ppm_identify", "mms_identify", "two_part_border_ppm", "segment_any_ppm", "segment_space_ppm", "segment_any_mms", "page_segments", "embedded_passage_found"]


def timed(run) -> float:
    t = time.time()
    run()
    return round(time.time() - t, 3)


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "6g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from langseg.plans import catalog

    sink = lambda df: df.write.format("noop").mode("overwrite").save()
    s = catalog.setup(spark, sf_dir)
    queries = {"training": timed(lambda: (s.parts, s.train, s.ppm_models, s.mms_models))}
    for name in HEADLINES:
        queries[name] = timed(lambda: sink(catalog.QUERIES[name](spark, sf_dir)))
    # seconds per text against its length, one text at a time in one task, among 4 and 240 languages: the published measure
    per_text = {f"{r['langs']} languages, {r['n_chars']}": r["seconds"] for r in sorted(catalog.QUERIES["speed_by_length"](spark, sf_dir).collect())}
    fit = {r["langs"]: [r["seconds_per_1000"], r["r2"]] for r in catalog.QUERIES["speed_fit"](spark, sf_dir).collect()}
    print(json.dumps({"metric": "headline queries", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "seconds_per_text": per_text, "seconds_per_1000_characters_and_r2": fit, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
