"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Each query is run once to warm up at the small size, then timed into a noop sink. Times go to the
standard error as they come, so that a run that is stopped still shows them."""

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

HEADLINE = ("m23", "m24", "m26_forest", "m29_sparse", "m30_wide", "m31", "m34", "b1", "b2", "b3", "b3a", "b3b", "m43", "w3")


def main() -> None:
    from tandem.queries import QUERIES
    from tandem.session import build

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = build(f"local[{os.environ.get('BENCH_CPUS', '8')}]", 8, "8g")
    spark.sparkContext.setLogLevel("ERROR")
    small = os.path.join(os.path.dirname(sf_dir.rstrip("/")), "sf0.001")
    took = {}
    for name in sys.argv[1:] or HEADLINE:
        warm = time.time()
        if os.path.isdir(small):
            QUERIES[name](spark, small).write.format("noop").mode("overwrite").save()
        warm = round(time.time() - warm, 3)
        began = time.time()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
        print(f"{name}: warm-up {warm} s, {took[name]} s", file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
