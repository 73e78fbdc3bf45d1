"""Wall-clock speed-up: a fit of the mixture by 1 to 6 workers, each in a process of its own with as many cores.

``python speedup.py [sf_dir] [patches]`` prints a JSON line a number of workers. Only the fit is timed, over stored points and after
a first fit that starts the Python workers; engine ``barrier``, in which workers exchange statistics among themselves.
"""

from __future__ import annotations

import json
import subprocess
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

WORKERS = (1, 2, 3, 4, 5, 6)


def child(workers: int, sf_dir: str, patches: int) -> None:
    from pyspark.sql import SparkSession

    from protoclust.operators import evaluate
    from protoclust.plans import parallel
    from protoclust.sources import fixtures

    spark = (
        SparkSession.builder.master(f"local[{workers}]")
        .config("spark.sql.shuffle.partitions", workers)
        .config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    pts = fixtures.stored_clouds11(spark, sf_dir, patches)
    seconds = []
    for _ in range(3):
        fit, ms = evaluate.timed(lambda: parallel.fit_parallel_patch_ng(pts, 11, workers, patches, engine="barrier", key="row_key", order="given", **parallel.STEADY))
        seconds.append(round(ms / 1000, 3))
    accuracy = evaluate.accuracy(pts, fit.centers, evaluate.label_prototypes(pts, fit.centers)).first().accuracy
    print(json.dumps({"workers": workers, "seconds": min(seconds[1:]), "all_seconds": seconds, "accuracy": round(accuracy, 5)}))
    spark.stop()


def main() -> None:
    sf_dir = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1"
    patches = int(sys.argv[2]) if len(sys.argv) > 2 else 60
    one = None
    for c in WORKERS:
        began = time.perf_counter()
        done = subprocess.run([sys.executable, __file__, "--child", str(c), sf_dir, str(patches)], capture_output=True, text=True, check=True)
        row = json.loads(done.stdout.strip().splitlines()[-1])
        one = one or row["seconds"]
        print(json.dumps(row | {"speedup": round(one / row["seconds"], 3), "efficiency": round(one / row["seconds"] / c, 3), "process_seconds": round(time.perf_counter() - began, 1)}), flush=True)


if __name__ == "__main__":
    if sys.argv[1:2] == ["--child"]:
        child(int(sys.argv[2]), sys.argv[3], int(sys.argv[4]))
    else:
        main()
