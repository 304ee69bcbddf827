"""Measures the cost weights on simulated case reads: python experiments/calibrate.py [pallets] [folder]."""

from __future__ import annotations

import json
import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

import bench  # noqa: E402
from experiments.benchmark import RULES, Database, build  # noqa: E402
from seqclean.plans.cost import calibrated  # noqa: E402


def main() -> None:
    pallets = next((int(a) for a in sys.argv[1:] if a.isdigit()), 2_000)
    home = next((a for a in sys.argv[1:] if "/" in a), "/tmp/seqclean-benchmark") + f"/{pallets}"
    spark = bench.session()
    build(spark, pallets, home)
    reads = Database(spark, home, 10).cases
    print(json.dumps(calibrated(reads, RULES[:3], reads.where("epc % 50 = 0").select("epc").distinct())))
    spark.stop()


if __name__ == "__main__":
    main()
