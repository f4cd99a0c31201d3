"""Relative speedup over numbers of cores: ``bench.py`` on the named queries with 1, 2, 4 and 8 of them, one run each.

``python scaling.py laplacian_block multi_bfs`` reads $BENCH_SF_DIR and prints a line for each query and number of cores.
A run's first query also pays for its session's start, so a small query that is not measured goes first.
"""

import json
import os
import subprocess
import sys

FIRST = "simple_edges_order_part"
CORES = (1, 2, 4, 8)


def main() -> None:
    names, base = sys.argv[1:] or ["laplacian_block"], {}
    for cores in CORES:
        done = subprocess.run([sys.executable, "bench.py", FIRST, *names], env=os.environ | {"BENCH_CPUS": str(cores)}, capture_output=True, text=True, check=True)
        seconds = json.loads(done.stdout.strip().splitlines()[-1])["queries"]
        for name in names:
            base.setdefault(name, seconds[name])
            print(json.dumps({"query": name, "cores": cores, "seconds": seconds[name], "speedup": round(base[name] / seconds[name], 2)}), flush=True)


if __name__ == "__main__":
    main()
