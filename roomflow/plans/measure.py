"""Runs the thirteen experiments at each of their settings with every method and tells what each
run took and did: python -m roomflow.plans.measure SF_DIR [REPEATS] [NAME...]. The name
interval_walkers, only on request, stands for the experiment over 10 to 50 thousand generated walkers."""

from __future__ import annotations

import statistics
import sys
import time

from pyspark.sql import SparkSession

from .. import metrics
from . import workloads as wl

WAYS = {"instant": {"exhaustive": {}, "bounded": {}}, "interval": {"exhaustive": {}, "coarse": {"boxes": "coarse"}, "fine": {"boxes": "fine"}}}


def runs(spark: SparkSession, sf_dir: str, repeats: int = 3, names: list[str] | None = None):
    """A dict for each (experiment, setting, method): median seconds of `repeats` runs after one that
    is not counted for each experiment and method; of bounded runs what they opened, evaluated and
    pruned; of exhaustive ones what their plan read and shuffled. Indexes are built beforehand."""
    for name in names or wl.EXPERIMENTS:
        settings = wl.EXPERIMENTS[name][1] if name in wl.EXPERIMENTS else wl.WALKERS
        kind = "instant" if "instant" in name else "interval"
        for way, how in WAYS[kind].items():
            warm = False
            for s in settings:
                w, given = wl.at_setting(spark, sf_dir, name, s)
                w.store  # noqa: B018 (built once, not timed)

                def run(w=w, given=given, way=way, how=how):
                    if way == "exhaustive":
                        return metrics.collected_io((w.snapshot if kind == "instant" else w.interval)(**given))[1]
                    work = (w.snapshot_work if kind == "instant" else w.interval_work)(**{"percent": wl.SHARE, **given}, **how)
                    return {"places": work.places, "groups": work.groups, "opened": work.opened, "lists": work.lists, "evaluated": work.evaluated, "rounds": work.rounds}

                if not warm:
                    run()
                    warm = True
                took = []
                for _ in range(repeats):
                    began = time.perf_counter()
                    did = run()
                    took.append(time.perf_counter() - began)
                yield {"experiment": name, "setting": s, "method": way, "seconds": round(statistics.median(took), 2), **did}


def main() -> None:
    spark = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    sf_dir, repeats, names = sys.argv[1], int(sys.argv[2]) if len(sys.argv) > 2 else 3, sys.argv[3:]
    for r in runs(spark, sf_dir, repeats, names):
        print(" ".join(f"{k}={v}" for k, v in r.items() if v is not None), flush=True)


if __name__ == "__main__":
    main()
