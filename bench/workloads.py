"""The experiment grids: python bench/workloads.py NAME [sf_dir]. Prints a JSON line for each cell, and keeps them in bench/results/NAME-<sf>.jsonl.

methods    every counter, and the row cursor, on four views at two or three supports, time by pass (W1, W2)
couplings  five couplings on the same grid (W7)
shortcut   enumerate_join with and without the pass-2 shortcut (W4)
prefilter  stored baskets with and without infrequent items (W3)
length     merged orders: longer baskets, same rows and items (W6)
scale      tid-hash fractions of the largest view, and first-L-items baskets (W8, W9)
hybrid     adaptive, with typical and calibrated units, against each pure method: regret (W18)
sampling   couplings, fractions and threshold factors (W13)
space      space model, and bytes that each strategy wrote (W12)
synthetic  generated baskets of 100,000 items, 10,000 to 300,000 of them (W10)
growth     pass 2 of tid-lists against frequent items, of enumeration against basket length: exponents (W17)
"""

from __future__ import annotations

import json
import os
import sys
import time
from math import log

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

from pyspark.sql import functions as F  # noqa: E402

from rulemill.config import MiningConfig  # noqa: E402
from rulemill.counting import COUNTERS, EnumerateJoin  # noqa: E402
from rulemill.coupling.kernels import COUPLINGS, mine_cursor  # noqa: E402
from rulemill.model import Baskets, MiningResult  # noqa: E402
from rulemill.plans.adaptive import Adaptive  # noqa: E402
from rulemill.plans.metrics import data_passes, itemsets_counted, sampling_floor, space_model, timeline  # noqa: E402
from rulemill.plans.mining import mine  # noqa: E402
from rulemill.plans.sampling import mine_by_sample  # noqa: E402
from rulemill.session import local_session  # noqa: E402
from rulemill.sources import views  # noqa: E402

GRID = {"order_brand": ("0.02", "0.01", "0.005"), "order_type": ("0.1", "0.05", "0.01"), "cust_brand": ("0.7", "0.65"), "custyear_brand": ("0.05", "0.02", "0.01")}
#: double_group and row_walk match every item of every candidate: a hundred times the rows of the others on these cells.
HEAVY = {("double_group", "custyear_brand"), ("row_walk", "custyear_brand"), ("double_group", "order_brand"), ("row_walk", "order_brand")}


class Record:
    """Prints cells and keeps them in a file."""

    def __init__(self, name: str, d: str):
        folder = os.path.join(os.path.dirname(os.path.abspath(__file__)), "results")
        os.makedirs(folder, exist_ok=True)
        self.path = os.path.join(folder, f"{name}-{os.path.basename(d.rstrip('/'))}.jsonl")
        open(self.path, "w").close()

    def put(self, **cell) -> None:
        line = json.dumps(cell)
        print(line, flush=True)
        with open(self.path, "a") as f:
            f.write(line + "\n")

    def timed(self, label: dict, run) -> MiningResult:
        began = time.perf_counter()
        result = run()
        seconds = round(time.perf_counter() - began, 2)
        by_pass = [{k: round(v, 2) if isinstance(v, float) else v for k, v in p.items()} for p in timeline(result)]
        self.put(**label, seconds=seconds, passes=data_passes(result), counted=itemsets_counted(result), frequent=[p.n_frequent for p in result.passes], timeline=by_pass, choices=result.choices, bytes=result.written)
        result.seconds = seconds
        return result


def slope(points: list[tuple[float, float]]) -> float:
    """Exponent of y in x, by least squares on logarithms."""
    xs, ys = [log(x) for x, _ in points], [log(max(y, 1e-3)) for _, y in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)


def main(name: str, d: str) -> None:
    spark = local_session(os.environ.get("BENCH_CPUS", "8"), "workloads", "12g")
    spark.sparkContext.setLogLevel("ERROR")
    baskets = lambda v: Baskets.of(views.view(spark, d, v))
    mine(baskets("order_type"), MiningConfig("0.3"))  # warm-up
    out = Record(name, d)
    if name == "methods":
        for v, supports in GRID.items():
            for s in supports:
                for m in COUNTERS:
                    if (m, v) not in HEAVY:
                        out.timed({"view": v, "support": s, "method": m}, lambda m=m, v=v, s=s: mine(baskets(v), MiningConfig(s), m))
                out.timed({"view": v, "support": s, "method": "cursor"}, lambda v=v, s=s: mine_cursor(baskets(v), MiningConfig(s)))
    elif name == "couplings":
        for v, supports in GRID.items():
            for s in supports:
                for m, run in COUPLINGS.items():
                    out.timed({"view": v, "support": s, "coupling": m}, lambda run=run, v=v, s=s: run(baskets(v), MiningConfig(s)))
    elif name == "hybrid":
        for v, supports in GRID.items():
            for s in supports:
                runs = {"adaptive": Adaptive(), "adaptive, calibrated": Adaptive(calibrate=True)} | {m: m for m in ("enumerate_join", "enumerate_tally", "tidlist")}
                took = {m: out.timed({"view": v, "support": s, "method": m}, lambda c=c, v=v, s=s: mine(baskets(v), MiningConfig(s), c)).seconds for m, c in runs.items()}
                best = min(took[m] for m in ("enumerate_join", "enumerate_tally", "tidlist"))
                out.put(view=v, support=s, regret=round(took["adaptive"] / best, 2), regret_calibrated=round(took["adaptive, calibrated"] / best, 2))
    elif name == "shortcut":
        for v in ("cust_supp", "order_part"):
            for on in (True, False):
                out.timed({"view": v, "shortcut": on}, lambda v=v, on=on: mine(baskets(v), MiningConfig(views.VIEWS[v].support, max_len=2), EnumerateJoin(on)))
    elif name == "prefilter":
        for on in (True, False):
            out.timed({"prefilter": on}, lambda on=on: mine(baskets("cust_supp"), MiningConfig("0.33", max_len=2), "stored_baskets", prefilter=on))
    elif name == "length":
        for g in (1, 2, 4, 8):
            for m in ("tidlist", "enumerate_join"):
                out.timed({"merged": g, "method": m}, lambda g=g, m=m: mine(Baskets.of(views.longer_baskets(views.view(spark, d, "order_part"), g)), MiningConfig("0.0001", max_len=2), m))
    elif name == "scale":
        for percent in (10, 30, 100):
            part = views.view(spark, d, "order_brand").where(F.pmod(F.xxhash64("tid"), F.lit(100)) < percent)
            for m in ("sql", "cached", "inengine"):
                out.timed({"percent": percent, "coupling": m}, lambda m=m, part=part: COUPLINGS[m](Baskets.of(part), MiningConfig("0.005")))
        for length in (3, 5, 10, 20, 30, 50):
            out.timed({"length": length}, lambda n=length: mine(Baskets.of(views.first_items(baskets("cust_supp").df, n)), MiningConfig("0.1"), "adaptive"))
    elif name == "sampling":
        for v in ("order_brand", "cust_brand"):
            for c in COUPLINGS:
                whole = out.timed({"view": v, "coupling": c, "percent": 100}, lambda v=v, c=c: COUPLINGS[c](baskets(v), MiningConfig(views.VIEWS[v].support)))
                for percent in (5, 10, 25):
                    for factor in ("1.0", "0.8"):
                        sampled = out.timed({"view": v, "coupling": c, "percent": percent, "factor": factor}, lambda v=v, c=c, p=percent, f=factor: mine_by_sample(baskets(v), MiningConfig(views.VIEWS[v].support), p, f, coupling=c))
                        out.put(view=v, coupling=c, percent=percent, factor=factor, of_whole=round(sampled.seconds / whole.seconds, 2), floor_seconds=round(sampling_floor(whole), 2))
    elif name == "space":
        for v in ("order_brand", "cust_supp"):
            b = baskets(v)
            r, i = b.df.agg(F.count("*"), F.countDistinct("item")).first()
            out.put(view=v, rows=r, model_integers=space_model(r, b.n_tx, i))
            for m in ("tidlist", "stored_baskets", "enumerate_join"):
                out.put(view=v, method=m, bytes=mine(b, MiningConfig(views.VIEWS[v].support), m).written)
            for c in ("cached", "inengine"):
                out.put(view=v, coupling=c, bytes=COUPLINGS[c](b, MiningConfig(views.VIEWS[v].support)).written)
    elif name == "synthetic":
        for n in (10_000, 50_000, 100_000, 300_000):
            for c in ("sql", "cached", "inengine"):
                out.timed({"baskets": n, "coupling": c}, lambda n=n, c=c: COUPLINGS[c](Baskets.of(views.synthetic(spark, n, 10, 100_000)), MiningConfig("0.004")))
    elif name == "growth":
        points = []
        for n_items in (200, 400, 800, 1600):
            r = out.timed({"method": "tidlist", "items": n_items}, lambda n=n_items: mine(Baskets.of(views.synthetic(spark, 40_000, 10, n, n_patterns=1)), MiningConfig("0.001", max_len=2), "tidlist"))
            points.append((r.passes[0].n_frequent, r.passes[-1].s_count))
        out.put(law="pass 2 of tidlist against frequent items", points=points, exponent=round(slope(points[1:]), 2), expected=2)
        points = []
        for length in (20, 40, 80, 160):
            r = out.timed({"method": "enumerate_join", "length": length}, lambda n=length: mine(Baskets.of(views.synthetic(spark, 100_000, n, 1000, n_patterns=250)), MiningConfig("0.001", max_len=2), EnumerateJoin()))
            points.append((length, r.passes[-1].s_count))
        out.put(law="pass 2 of enumerate_join against basket length", points=points, exponent=round(slope(points[1:]), 2), expected=2)
    else:
        sys.exit(__doc__)


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "", sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01")
