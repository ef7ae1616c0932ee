"""The experiments over 360 people: ``python experiments.py [--sf DIR] [--step N] [--seeds 1,2,3] [NAME ...]`` prints a row a point.

The registered queries w1 to w5 take the full lists on a smaller roster; this runs
the same grids in one block of 360 people. ``--step`` is the stride of k between 240
and 480, ``--full`` takes all values of the lists instead of every few.
"""

from __future__ import annotations

import argparse
import itertools
import json
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from silocard import workloads as W  # noqa: E402
from silocard.sources.tables import write_curve  # noqa: E402

NONE = 1000.0


def points(name: str, full: bool, spoilt: bool) -> list[tuple[str, float, float, float, float]]:
    flips = W.FLIPS if full else (0.0, 0.02, 0.04, 0.06, 0.08, 0.1, 0.16, 0.24, 0.32)
    fractions = W.FRACTIONS if full else (0.1, 0.3, 0.5, 1.0)
    few = W.FLIPS if full else (0.02, 0.04, 0.06, 0.08, 0.1)
    if name == "flip_by_fraction":
        return [("federated", f, p, NONE, NONE) for f, p in itertools.product(fractions, flips)] + [("central", 1.0, p, NONE, NONE) for p in flips]
    if name == "flip_by_eps_ldp":
        return [(m, f, p, e, NONE) for (m, f), p, e in itertools.product((("central", 1.0), ("federated", 0.1), ("federated", 0.5)), few, W.EPS)]
    if name == "fraction_by_eps_ldp":
        return [("federated", f, 0.06 if spoilt else 0.04, e, NONE) for f, e in itertools.product(fractions, W.EPS)]
    if name == "fraction_by_eps_fed":
        return [("federated", f, 0.08 if spoilt else 0.04, NONE, e) for f, e in itertools.product(fractions, W.EPS)]
    if name == "flip_by_eps_fed":
        return [("federated", 0.1, p, e, f) for p, e, f in itertools.product(few, (10.0, 4.0), W.EPS)]
    raise KeyError(name)


NAMES = ("flip_by_fraction", "flip_by_eps_ldp", "fraction_by_eps_ldp", "fraction_by_eps_fed", "flip_by_eps_fed")


def main() -> None:
    ask = argparse.ArgumentParser()
    ask.add_argument("names", nargs="*", default=list(NAMES))
    ask.add_argument("--sf", default="/root/testdata/sf0.01")
    ask.add_argument("--step", type=int, default=20)
    ask.add_argument("--seeds", default="1")
    ask.add_argument("--full", action="store_true")
    ask.add_argument("--out", help="folder for the rows as JSON lines, one folder an experiment and seed")
    asked = ask.parse_args()
    spark = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "8g")
        .config("spark.driver.maxResultSize", "4g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    ks = range(240, 481, asked.step)
    for name, seed, spoilt in itertools.product(asked.names or NAMES, map(int, asked.seeds.split(",")), (False, True)):
        began = time.time()
        found = W.with_error(W.measured(spark, asked.sf, W.EXPERIMENT_PEOPLE, spoilt, ks, points(name, asked.full, spoilt), seed=seed))
        rows = found.collect()
        if asked.out:
            write_curve(found, f"{asked.out}/{name}-{seed}-{'corrupted' if spoilt else 'clean'}")
        took = round(time.time() - began, 1)
        for r in rows:
            print(json.dumps({"experiment": name, "seed": seed, "seconds": took, **r.asDict()}), flush=True)


if __name__ == "__main__":
    main()
