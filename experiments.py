"""The published experiments at reduced order: job counts, accuracy, ablations, scaling, competitor.

    python experiments.py [--quick] [cores ...]     (default 1 2 4; --quick: the smallest matrix once)

Orders keep the published ratio of order to leaf bound, so pipelines have as many jobs. Each core
count runs in a process of its own. Prints one table per experiment.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

os.environ.setdefault("OMP_NUM_THREADS", "1")

#: stand-in for matrix, order, leaf bound
MATRICES = (("M5", 256, 50), ("M1", 320, 50), ("M2", 512, 50), ("M3", 640, 50))
REPEAT = 2
if os.environ.get("EXPERIMENTS_QUICK"):
    MATRICES, REPEAT = MATRICES[:1], 1


def session(cores: int):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(max(2, cores))).config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def child(cores: int) -> None:
    import numpy as np

    from blockinv.functions import kernels
    from blockinv.operators import accuracy, baselines, inverse, tiles
    from blockinv.plans import planner
    from blockinv.sources import builders

    spark = session(cores)

    def best(f) -> float:
        out = []
        for _ in range(REPEAT):
            began = time.time()
            f().df.write.format("noop").mode("overwrite").save()
            out.append(time.time() - began)
        return min(out)

    rows = []
    for name, n, nb in MATRICES:
        a = tiles.from_cells(builders.hash_matrix(spark, n), n, planner.default_tile(n, nb))
        a = a.with_df(a.df.persist())
        seconds = best(lambda: inverse.invert(a, nb))
        residual = accuracy.residual(a, inverse.invert(a, nb)).first()
        rows.append({"what": "run", "matrix": name, "n": n, "cores": cores, "seconds": seconds, "jobs": planner.job_count(n, nb)["total"], "residual": residual.max_abs, "ok": residual.ok})
        if name == "M5":
            for option, value in (("store", "combined"), ("mult", "strip")):
                rows.append({"what": "ablation", "option": f"{option}={value}", "cores": cores, "ratio": best(lambda: inverse.invert(a, nb, **{option: value})) / seconds})
        if name in ("M5", "M2"):
            rows.append({"what": "competitor", "matrix": name, "cores": cores, "ratio": best(lambda: baselines.block_cyclic_inverse(a)) / seconds})
    if cores == 1:
        x = np.random.default_rng(0).random((512, 512))
        y = np.asfortranarray(x)
        took = []
        for held in (x, y):  # rows of the second operand contiguous, and strided
            began = time.time()
            for j in range(0, 512, 8):
                np.array([x[i] @ held[j] if held is x else x[i] @ x[:, j] for i in range(512)])
            took.append(time.time() - began)
        rows.append({"what": "ablation", "option": "upper=N (element access)", "cores": 1, "ratio": took[1] / took[0]})
        assert np.allclose(kernels.gemm(x, x), x @ x.T)
    print("ROWS " + json.dumps(rows))
    spark.stop()


def main(cores: list[int]) -> None:
    rows = []
    for c in cores:
        out = subprocess.run([sys.executable, __file__, "--child", str(c)], capture_output=True, text=True, cwd=os.path.dirname(os.path.abspath(__file__)))
        found = [line for line in out.stdout.splitlines() if line.startswith("ROWS ")]
        if not found:
            sys.exit(out.stderr[-2000:])
        rows += json.loads(found[0][5:])
    print("matrix  order  jobs  cores  seconds  efficiency  residual  below 1e-5")
    first: dict[str, tuple[int, float]] = {}
    for r in (r for r in rows if r["what"] == "run"):
        c, s = first.setdefault(r["matrix"], (r["cores"], r["seconds"]))
        print(f"{r['matrix']:6}  {r['n']:5}  {r['jobs']:4}  {r['cores']:5}  {r['seconds']:7.2f}  {s * c / r['cores'] / r['seconds']:10.2f}  {r['residual']:8.1e}  {r['ok']}")
    for r in rows:
        if r["what"] == "ablation":
            print(f"ablation {r['option']} on {r['cores']} cores: {r['ratio']:.2f} x the time")
        if r["what"] == "competitor":
            print(f"block-cyclic stand-in over ours, {r['matrix']} on {r['cores']} cores: {r['ratio']:.2f}")


if __name__ == "__main__":
    if sys.argv[1:2] == ["--child"]:
        child(int(sys.argv[2]))
    else:
        if "--quick" in sys.argv:
            os.environ["EXPERIMENTS_QUICK"] = "1"
        main([int(x) for x in sys.argv[1:] if x != "--quick"] or [1, 2, 4])
