"""Rates of SCAN, SUM and COMP per core at growing numbers of threads: one JSON line.

Every number of threads is a process of its own, as a session's master cannot change. BENCH_THREADS lists them,
BENCH_VALUES is the size of a column in million values for each thread.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys


def main() -> None:
    here = os.path.dirname(os.path.abspath(__file__))
    out = {}
    for threads in os.environ.get("BENCH_THREADS", "1,2,4,8").split(","):
        values = float(os.environ.get("BENCH_VALUES", "3")) * int(threads)
        env = os.environ | {"BENCH_CPUS": threads, "BENCH_ONLY_SCANS": "1", "BENCH_COMPETING": "0", "BENCH_VALUES": str(values)}
        run = subprocess.run([sys.executable, os.path.join(here, "bench.py")], env=env, capture_output=True, text=True, check=True)
        line = json.loads(run.stdout.strip().splitlines()[-1])
        out[threads] = {k: line[k] for k in ("million_values_per_second_core", "million_values_per_cpu_second")}
    print(json.dumps({"metric": "million_values_per_second_core", "threads": out}))


if __name__ == "__main__":
    main()
