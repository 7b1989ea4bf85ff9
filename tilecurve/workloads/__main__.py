"""python -m tilecurve.workloads EXPERIMENT [--cores N] [--sf DIR] [--sizes n,n,...]

Runs one of the experiments in a session of N cores and prints its rows; call it with 1 to 4
cores for the scaling curves.
"""

from __future__ import annotations

import argparse
import inspect

from pyspark.sql import SparkSession

from tilecurve.workloads import experiments


def main() -> None:
    names = [n for n, f in vars(experiments).items() if inspect.isfunction(f) and f.__module__ == experiments.__name__ and not n.startswith("_")]
    parser = argparse.ArgumentParser(description=__doc__)
    parser.add_argument("experiment", choices=names)
    parser.add_argument("--cores", default="*")
    parser.add_argument("--sf", default="/root/testdata/sf0.01")
    parser.add_argument("--sizes")
    args = parser.parse_args()
    spark = (
        SparkSession.builder.master(f"local[{args.cores}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    run = getattr(experiments, args.experiment)
    wanted = inspect.signature(run).parameters
    options = {"sf_dir": args.sf} if "sf_dir" in wanted else {}
    if args.sizes:
        sizes = tuple(int(x) for x in args.sizes.split(","))
        many = next((p for p in ("ns", "ms", "sizes", "tiles") if p in wanted), None)
        options[many or "n"] = sizes if many else sizes[0]
    out = run(spark, **options)
    print(out) if isinstance(out, str) else out.show(1000, truncate=False)


if __name__ == "__main__":
    main()
