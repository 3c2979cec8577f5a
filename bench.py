"""Headline timings. Prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS choose the input and the
cores. Index and weight building is timed apart from sampling where it serves many
samples; every sampling time includes the draw of all its results.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from evendraw.functions.keep import release_all
    from evendraw.operators import baselines, cyclic, descend, levels, reverse
    from evendraw.operators.descend import Rng
    from evendraw.plans import topology
    from evendraw.plans import workloads as wl

    times: dict[str, float] = {}

    def timed(name: str, f):
        began = time.time()
        out = f()
        times[name] = round(time.time() - began, 3)
        return out

    def indexed(name: str, root: str):
        """Builds weights and guide indexes, and returns a draw of n results."""
        q = wl.ALL[name](spark, SF_DIR)
        lv = levels.weigh(q, topology.join_tree(q, root), keep=True)
        for a in lv.tree.preorder():
            lv.guide(a).count()
        return lambda n, seed: descend.walk_down(lv, descend.numbered(spark, n), Rng(seed)).count()

    n = 1_000_000
    for name, root in (("q3", "c"), ("qx", "n"), ("qf", "A")):
        draw = timed(f"{name}_ew_index", lambda name=name, root=root: indexed(name, root))
        timed(f"{name}_ew_1e3", lambda draw=draw: draw(1000, 1))
        timed(f"{name}_ew_1e6", lambda draw=draw: draw(n, 2))
        release_all()
    timed("q3_rs_1e6", lambda: reverse.sample(wl.q3(spark, SF_DIR), "l", n, Rng(3)).df.count())
    timed("q3_eo_1e5", lambda: cyclic.sample(wl.q3(spark, SF_DIR), 100_000, Rng(4), "eo", root="c").df.count())
    release_all()
    timed("q3_fj", lambda: baselines.full_join(wl.q3(spark, SF_DIR)).count())
    timed("qx_fj", lambda: baselines.full_join(wl.qx(spark, SF_DIR)).count())
    q = wl.qy(spark, SF_DIR)
    cut = next(c for c in topology.cuts_by_relation(q) if c.residual == ("c1",))
    timed("qy_ew_1e5", lambda: cyclic.sample(q, 100_000, Rng(5), "ew", cut).df.count())
    release_all()
    for name, gone in (("qt", "C"), ("qs", "D")):
        g = wl.ALL[name](spark, SF_DIR)
        c = next(c for c in topology.cuts_by_relation(g) if c.residual == (gone,))
        timed(f"{name}_ew_1e5", lambda g=g, c=c: cyclic.sample(g, 100_000, Rng(6), "ew", c).df.count())
        release_all()
    timed("q3_oe_1e4", lambda: cyclic.sample(wl.q3(spark, SF_DIR), 10_000, Rng(7), "oe", root="c").df.count())
    release_all()
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/"))}))


if __name__ == "__main__":
    main()
