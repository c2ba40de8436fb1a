"""Times the sieves with matching on the workload settings and prints one JSON line.

BENCH_SF_DIR: folder of tables (default /root/testdata/sf0.1); BENCH_CPUS: local threads (default 8); BENCH_SETTINGS:
settings by name, with commas (default all).
The first setting's plans run once unmeasured; then the plans of every setting run in rounds, each in an order of its
own, and the least time of a plan counts. Blocks and profiles are written before; a measured run goes from blocks to
match decisions, and counts the comparisons that it makes.
"""

from __future__ import annotations

import json
import os
import random
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [HERE, os.environ.get("PYTHONPATH")]))

#: Settings, and rounds for each; S2 offers 54 million pairs at sf0.1.
ROUNDS = {"S3": 3, "S1": 2, "S4": 3, "S4d": 3, "S5": 2, "S2": 1}
SIEVES = ("bloom", "scalable", "common_block", "hash_set", "nothing")


def main() -> None:
    from pyspark.sql import Observation, SparkSession
    from pyspark.sql import functions as F

    from pairsieve.operators import match, sieves
    from pairsieve.operators.blocking import with_token_hashes
    from pairsieve.plans import presets
    from pairsieve.plans.measures import gain
    from pairsieve.plans.scratch import written
    from pairsieve.plans.settings import SETTINGS

    folder, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    conf = {
        "spark.sql.shuffle.partitions": cpus, "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false",
        "spark.sql.session.timeZone": "UTC", "spark.driver.memory": os.environ.get("BENCH_MEMORY", "8g"),
    }
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    rng = random.Random(7)
    layers = {"bloom": presets.bloom_star(), "scalable": presets.scalable_star(), "common_block": sieves.CommonBlock(), "hash_set": sieves.HashSet(), "nothing": sieves.Nothing()}
    out: dict = {"queries": {}, "offered": {}, "executed": {}, "megabytes": {}, "to_nothing": {}, "gain": {}}

    def decided(accepted, profiles, mode, *args):
        seen = Observation()
        return match.decide(accepted.observe(seen, F.count(F.lit(1)).alias("n")), profiles, *args, mode=mode).where("is_match"), seen

    def seconds(make) -> tuple[float, int | None]:
        """(seconds, comparisons) of a plan, with what is built for it; make() gives it, and what counts its comparisons."""
        began = time.time()
        df, seen = make()
        df.write.format("noop").mode("overwrite").save()
        return time.time() - began, seen.get["n"] if seen else None

    def rounds(setting: str, plans: dict, n: int, suffix: str = "") -> dict[str, float]:
        best: dict[str, float] = {}
        for turn in range(n):
            for kind in rng.sample(list(plans), len(plans)):
                took, n_made = seconds(plans[kind])
                best[kind] = min(best.get(kind, 1e9), took)
                if n_made is not None and not suffix:
                    out["executed"].setdefault(setting, {})[kind] = n_made
        for kind, x in best.items():
            out["queries"][f"{setting.lower()}_{kind}{suffix}"] = round(x, 3)
        print(setting, suffix, {k: round(v, 2) for k, v in best.items()}, file=sys.stderr, flush=True)
        return best

    wanted = os.environ.get("BENCH_SETTINGS", ",".join(ROUNDS)).split(",")
    for name, n in ((k, v) for k, v in ROUNDS.items() if k in wanted):
        s = SETTINGS[name]
        profiles = written(with_token_hashes(s.profiles(spark, folder)).select("entity_id", "side", "tokens"), "profiles")
        off = s.offered(spark, folder)
        out["offered"][name] = off.total
        plans = {k: (lambda k=k: decided(layers[k].select(off), profiles, s.mode)) for k in SIEVES}
        if not out["queries"]:
            rounds(name, plans, 1, "_warm_up")
            out["queries"].clear()
        best = rounds(name, plans, n)
        if off.total < 10**7:
            out["megabytes"][name] = {k: round(layers[k].space(off).first()["bytes"] / 1e6, 3) for k in SIEVES}
        out["to_nothing"][name] = {k: round(v / best["nothing"], 3) for k, v in best.items()}
        out["gain"][name] = round(gain(min(best["bloom"], best["scalable"]), [best["common_block"], best["hash_set"]]), 3)
        if name == "S3":
            bare = rounds(name, {k: (lambda k=k: (layers[k].select(off), None)) for k in ("bloom", "hash_set", "nothing")}, 3, "_no_match")
            pair = off.total * 1e-6
            out["unit_costs"] = {"us_a_lookup": round((bare["bloom"] - bare["nothing"]) / pair, 3), "us_a_match": round((best["nothing"] - bare["nothing"]) / pair, 3)}
        if name == "S4d":
            grid = {}
            cells = [("bloom", 1.0, q) for q in presets.GRID["bloom"]] + [("scalable", f, q) for f, q in presets.GRID["scalable"]]
            for kind, f, q in cells:
                sieve = sieves.Bloom(q) if kind == "bloom" else sieves.Scalable(f, q)
                took, n_made = seconds(lambda sieve=sieve: decided(sieve.select(off), profiles, s.mode))
                grid[f"{kind}_{f}_{q}"] = [round(took, 3), n_made]
            out.setdefault("grid_seconds_executed", {})[name] = grid
    off = SETTINGS["S7"].offered(spark, folder)
    out["offered"]["S7"] = off.total
    rounds("S7", {k: (lambda k=k: (layers[k].select(off), None)) for k in ("bloom", "scalable", "hash_set", "nothing")}, 3, "_no_match")
    head = {"metric": "total seconds of all sieves with matching", "value": round(sum(out["queries"].values()), 3), "unit": "sec", "queries": out.pop("queries"), "sf": os.path.basename(folder.rstrip("/")).removeprefix("sf")}
    print(json.dumps(head | out))


if __name__ == "__main__":
    main()
