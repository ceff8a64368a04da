"""The published experiments on the given tables: one JSON line a row.

    python experiments.py [--what rate,external,roots,passes] [--sizes 8,9,..] [--trials 10] [--cores 1,2,4,8] [--sf DIR]

rate: four-step against the one-task library (Tables 1 and 2: kernels of the numeric library, and our own), and with more
cores its speedup and efficiency (Table 3).
external: minimal scratch with its store in memory and in files (Table 4), and two passes (Table 5), with the cells of
scratch of the model.
roots: seconds with full, evaluated and dynamic roots, and the largest error of the products.
passes: radix 2, 4 and 8 against the four-step, with the exchanges of their plans.

Each figure is the mean of the trials, with its standard deviation, after one run that isn't counted; methods take turns,
so that none is always first. CPU seconds are of the engine and all its Python workers.
"""

from __future__ import annotations

import argparse
import json
import subprocess
import sys

import bench


def vector(spark, n: int):
    """n complex points: quantity and discount of the line items, for longer vectors four measures one after the other."""
    from pyspark.sql import functions as F

    from spectra.operators.store import materialize
    from spectra.sources import signals

    columns = [*signals.LINE_ORDER, "l_discount", "l_tax"]
    lines = materialize(signals.with_dense_index(signals.load_table(spark, bench.SF, "lineitem", columns), signals.LINE_ORDER))
    have = lines.count()
    if n <= have:
        points = signals.signal_from_table(lines.where(F.col("idx") < n), F.col("idx"), F.col("l_quantity"), F.round(F.col("l_discount") * 100))
    else:
        parts = [signals.signal_from_table(lines, F.col("idx") + i * have, F.col(c)) for i, c in enumerate(("l_quantity", "l_extendedprice", "l_discount", "l_tax"))]
        points = parts[0].unionAll(parts[1]).unionAll(parts[2]).unionAll(parts[3])
        points = points.where(F.col("idx") < n) if n <= 4 * have else signals.fit_length(points, n)
    return materialize(points)


def one(cores: int, sizes: list[int], trials: int, what: str, only: list[str]) -> None:
    from spectra.functions.roots import root_error
    from spectra.operators import methods
    from spectra.plans import cost, measures

    spark = bench.session(str(cores))
    for m in sizes:
        n = 1 << m
        points = vector(spark, n)
        row: dict = {"bench": what, "cores": cores, "m": m, "trials": trials}
        if what == "rate":
            runs = {"four_step": (methods.four_step, {"kernel": "library"}), "own_kernel": (methods.four_step, {"kernel": "radix8"}), "library": (methods.library_fft, {})}
        elif what == "external":
            runs = {name: (methods.minimal_scratch, {"kernel": "library", "store": name, "physical": False}) for name in ("memory", "parquet")} | {"two_pass": (methods.two_pass, {"kernel": "library"})}
            row["scratch_cells"] = cost.table_scratch(m)
        elif what == "roots":
            runs = {name: (methods.four_step, {"kernel": "library", "root_scheme": name}) for name in ("full", "direct", "dynamic")}
            worst, rms = root_error(1 << -(-m // 2), 1 << m // 2, min(64, 1 << -(-m // 2)), min(64, 1 << m // 2))
            row |= {"max_error": worst, "rms_error": rms}
        elif m <= 12:
            runs = {f"radix{r}": (methods.radix_passes, {"radix": r}) for r in (2, 4, 8)} | {"four_step": (methods.four_step, {})}
            row["exchanges"] = {f"radix{r}": cost.exchanges("radix", m, r) for r in (2, 4, 8)} | {"four_step": 2}
        else:
            continue
        runs = {name: run for name, run in runs.items() if not only or name in only}
        took = measures.time_methods(points, n, runs, trials, spark.catalog.clearCache)
        row |= {name: {k: round(v, 4) for k, v in x.items()} | {"mflops": round(measures.mflops(m, x["mean"]), 2)} for name, x in took.items()}
        print(json.dumps(row), flush=True)
    spark.stop()


def main() -> None:
    p = argparse.ArgumentParser()
    p.add_argument("--what", default="rate,external,roots,passes")
    p.add_argument("--sizes", default="")
    p.add_argument("--trials", type=int, default=10)
    p.add_argument("--cores", default="1,2,4,8")
    p.add_argument("--sf", default=bench.SF)
    p.add_argument("--only", default="", help="methods to time, all if empty")
    p.add_argument("--one", default="")
    a = p.parse_args()
    bench.SF = a.sf
    if a.one:
        return one(int(a.cores), [int(x) for x in a.sizes.split(",")], a.trials, a.one, [x for x in a.only.split(",") if x])
    usual = {"rate": range(8, 21), "external": range(16, 23), "roots": (16, 18, 20), "passes": (9, 12)}
    most = a.cores.split(",")[-1]
    for what in a.what.split(","):
        sizes = a.sizes or ",".join(map(str, usual[what]))
        for cores in a.cores.split(",") if what == "rate" else [most]:
            subprocess.run([sys.executable, __file__, "--one", what, "--cores", cores, "--sizes", sizes, "--trials", str(a.trials), "--sf", a.sf, "--only", a.only], check=True)
    return None


if __name__ == "__main__":
    main()
