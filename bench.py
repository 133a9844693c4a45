"""Headline queries at BENCH_SF_DIR on local[BENCH_CPUS]; prints one JSON line.

Each method and layout mines the stand-ins of the published data sets at one common threshold per
workload. Seconds are of mining from encoded transactions into the ``noop`` sink; encoding is
timed apart, and the numbers of itemsets are reported beside the times; ``with_encoding`` adds it, for
baselines that start from raw baskets. HARD are lower thresholds, for the two methods that
differ most. BENCH_GRID=1 also runs one, two and four cores and reports speed-ups; BENCH_ONLY names
workloads to keep.
"""

from __future__ import annotations

import json
import os
import shutil
import subprocess
import sys
import tempfile
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", os.cpu_count() or 4))
WORKLOADS = {"cust_brand": (1, 2), "line_record": (1, 20), "en_words": (3, 5), "en_words_star": (2, 5)}
HARD = {"cust_brand": (2, 5), "cust_mix": (3, 5)}
LAYOUTS = ("tidset", "bitmask", "diffset")
BASELINES = ("horizontal", "fpgrowth", "serial")
ONLY = set(os.environ.get("BENCH_ONLY", "").split(",")) - {""}


def run(cpus: int) -> dict:
    from pyspark.sql import SparkSession

    from itemspark import baselines
    from itemspark.apriori import mine_levels
    from itemspark.baskets import Threshold, encode
    from itemspark.eclat import mine_classes
    from itemspark.measures import exchange_bytes
    from itemspark.workloads import MAKE

    shared = tempfile.mkdtemp()
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", "8g")
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", f"file://{shared}")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    sets: dict[str, int] = {}
    moved: dict[str, int] = {}

    def timed(name: str, make) -> None:
        held: dict[str, int] = {}

        def go() -> None:
            t = time.perf_counter()
            held["n"] = make().count()
            seconds[name] = round(time.perf_counter() - t, 2)

        moved[name] = exchange_bytes(spark, go)
        sets[name] = held["n"]

    MAKE["toy"](spark, SF).n  # starts the workers
    for w, (num, den) in WORKLOADS.items():
        held: dict = {}
        if ONLY and w not in ONLY:
            continue
        b = MAKE[w](spark, SF)
        t = Threshold(num=num, den=den)

        def make_encoded():
            held["e"] = encode(b, t)
            return held["e"].pairs

        timed(f"encode_{w}", make_encoded)
        for layout in LAYOUTS:
            timed(f"apriori_{layout}_{w}", lambda: mine_levels(held["e"], layout)[0])
            timed(f"eclat_{layout}_{w}", lambda: mine_classes(held["e"], layout))
        if w == "cust_brand":
            timed(f"horizontal_{w}", lambda: baselines.apriori_horizontal(b, t))
            timed(f"fpgrowth_{w}", lambda: baselines.fpgrowth(b, t))
            timed(f"serial_{w}", lambda: baselines.serial(b, t))
    for w, (num, den) in HARD.items():
        if ONLY and w not in ONLY:
            continue
        held = {}
        b, t = MAKE[w](spark, SF), Threshold(num=num, den=den)

        def make_encoded():
            held["e"] = encode(b, t)
            return held["e"].pairs

        timed(f"encode_hard_{w}", make_encoded)
        timed(f"apriori_diffset_hard_{w}", lambda: mine_levels(held["e"], "diffset")[0])
        timed(f"eclat_diffset_hard_{w}", lambda: mine_classes(held["e"], "diffset"))
        timed(f"fpgrowth_hard_{w}", lambda: baselines.fpgrowth(b, t))
    spark.stop()
    shutil.rmtree(shared, ignore_errors=True)
    return {"seconds": seconds, "sets": sets, "shuffled_bytes": moved}


def main() -> None:
    if sys.argv[1:2] == ["--cpus"]:
        print("RESULT " + json.dumps(run(int(sys.argv[2]))))
        return
    got = run(CPUS)
    out = {"metric": "mining_total", "value": round(sum(got["seconds"].values()), 2), "unit": "sec", "queries": got["seconds"], "sf": os.path.basename(SF.rstrip("/")), "cpus": CPUS, "sets": got["sets"], "shuffled_bytes": got["shuffled_bytes"]}
    out["with_encoding"] = {q: round(s + (0 if q.startswith(BASELINES) else got["seconds"].get("encode_" + q.split("_", 2)[-1] if "hard" not in q else "encode_hard_" + q.split("hard_")[1], 0)), 2) for q, s in got["seconds"].items() if not q.startswith("encode")}
    if os.environ.get("BENCH_GRID"):
        grid = {}
        for cpus in (1, 2, 4):
            text = subprocess.run([sys.executable, __file__, "--cpus", str(cpus)], capture_output=True, text=True, check=True).stdout
            grid[cpus] = json.loads(text.split("RESULT ", 1)[1])["seconds"]
        out["speedup"] = {q: {c: round(grid[1][q] / s[q], 2) for c, s in grid.items()} for q in grid[1]}
    print(json.dumps(out))


if __name__ == "__main__":
    main()
