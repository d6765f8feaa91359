"""Times the headline queries; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from dataclasses import replace

from pyspark.sql import SparkSession

from nbrmine import workloads
from nbrmine.model import Encoded, encode
from nbrmine.operators import baselines, clique, measures, star
from nbrmine.sources import datagen, maps
from nbrmine.sources.io import force

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
SF = os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    scale = (0.01 / float(SF)) ** 0.5 if SF.replace(".", "").isdigit() else 1.0  # keeps the neighbours of an object alike
    enc: dict[str, Encoded] = {}

    def of(name: str) -> Encoded:
        if name not in enc:
            enc[name] = encode(maps.MAPS[name](spark, SF_DIR))
        return enc[name]

    def planted(name: str, spec: datagen.MapSpec) -> Encoded:
        if name not in enc:
            e = encode(datagen.planted_map(spark, spec))
            enc[name] = Encoded(e.points.persist(), e.features, e.totals)
            enc[name].points.count()
        return enc[name]

    s, c = datagen.STAR, datagen.CLIQUE
    runs = {
        "planted_star_one_pass": lambda: star.rules(planted("star", s), s.eps, s.theta),
        "planted_star_micro": lambda: star.rules(planted("star", s), s.eps, s.theta, engine="micro"),
        "planted_star_sweep": lambda: star.rules(planted("star", s), s.eps, s.theta, engine="sweep"),
        "planted_star_level_wise": lambda: star.as_rules(baselines.levelwise_star(planted("star", s), s.eps, s.theta), planted("star", s), s.theta),
        "planted_clique_one_pass": lambda: clique.mine(planted("clique", c), c.eps, c.theta, "confidence", prefilter="off"),
        "planted_clique_adjacency": lambda: clique.mine(planted("clique", c), c.eps, c.theta, "confidence", engine="adjacency", prefilter="off"),
        "planted_clique_prefilter": lambda: clique.mine(planted("clique", c), c.eps, c.theta, "confidence", prefilter="on"),
        "planted_clique_both_measures": lambda: measures.at_thresholds(clique.mine(planted("clique", c), c.eps, 0.0, prefilter="off"), [0.05, 0.1, 0.2, 0.3]),
        "planted_clique_lw_prevalent": lambda: measures.catalog(baselines.levelwise_prevalent(planted("clique", c), c.eps, c.theta), planted("clique", c)),
        "planted_clique_lw_confident": lambda: measures.catalog(baselines.levelwise_confident(planted("clique", c), c.eps, c.theta), planted("clique", c)),
    }
    # how the one-pass miners grow with the objects, and that they hardly react to how many features are confident
    varied = {f"{kind}_{n // 1000}k": replace(spec, n_points=n) for kind, spec in (("star", s), ("clique", c)) for n in (10_000, 50_000)}
    varied |= {f"clique_m{m}": replace(c, confident=m) for m in (1, 9)}
    for name, spec in {"star": s, "clique": c, **varied}.items():
        planted(name, spec)  # the maps are made before the clock starts
    for name, spec in varied.items():
        if name.startswith("star"):
            runs[f"planted_{name}"] = lambda n=name, p=spec: star.rules(planted(n, p), p.eps, p.theta)
        else:
            runs[f"planted_{name}"] = lambda n=name, p=spec: clique.mine(planted(n, p), p.eps, p.theta, "confidence", prefilter="off")
    for name in ("line6", "ord5", "part6", "svc5"):
        eps, theta = maps.DEFAULTS[name]
        runs[f"star_{name}"] = lambda n=name, e=eps, t=theta: star.rules(of(n), e * scale, t)
    for name in ("svc5", "part6"):
        eps, theta = maps.DEFAULTS[name]
        runs[f"clique_{name}"] = lambda n=name, e=eps, t=theta: clique.mine(of(n), e * scale, t, "prevalence")
    assert set(workloads.cases()) == {f"W-{i:02d}" for i in range(1, 18)}
    seconds = {}
    for name in ("planted_star_one_pass", "planted_clique_one_pass"):
        force(runs[name]())  # starts the engine's code paths and the Python workers
    for name, make in runs.items():
        t = time.perf_counter()
        force(make())
        seconds[name] = round(time.perf_counter() - t, 3)
        print(name, seconds[name], file=sys.stderr)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": float(SF) if SF.replace(".", "").isdigit() else SF}))
    spark.stop()


if __name__ == "__main__":
    main()
