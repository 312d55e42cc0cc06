"""The experiments as workloads: sweeps of support, threshold, k and dimensions, the small network, the ablation.

The registered queries run small sweeps and give what each algorithm found, which SQL can say as well. `report_*`
queries give what a run counted. `python -m tierules.workloads SF_DIR [FIGURE ...]` runs the full sweeps and prints a
JSON line for each run: seconds, keys examined, where they stopped, final threshold and shuffled bytes.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import cache, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierules import baselines, oracles
from tierules.cuboid import Cuboid
from tierules.plans.local import LOCAL_ROWS
from tierules.plans.mine import LIFT_KEYS, Report, mine

Setting = tuple[str, tuple[str, ...], tuple[str, ...], tuple[str, ...]]
#: the widest four node attributes, eight dimensions
WIDE: Setting = ("follow", ("NATION", "REGION", "SEGMENT", "BALANCE"), (), ("NATION", "REGION", "SEGMENT", "BALANCE"))
SMALL: Setting = ("follow", ("SEGMENT", "REGION", "BALANCE"), (), ("SEGMENT", "REGION", "BALANCE"))
PARTS: Setting = ("copurchase", ("TYPE", "SIZEBAND"), ("STRENGTH",), ("TYPE", "SIZEBAND"))
#: in the order in which attributes join a growing network
ATTRIBUTES = ("SEGMENT", "REGION", "BALANCE", "ACTIVITY", "PREFPRIO", "NATION")
MIN_SUPP, THRESHOLD, K = 50, 0.25, 100

Miner = Callable[[Cuboid, int, float, int | None, Report], DataFrame]
ALGORITHMS: dict[str, Miner] = {
    "rising": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, k, lift_keys=1_000 if cube.n_rows <= LOCAL_ROWS else LIFT_KEYS, local_rows=0, report=report),
    "fixed": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, k, dynamic=False, local_rows=0, report=report),
    "wide": lambda cube, supp, threshold, k, report: baselines.wide_iceberg(cube, supp, threshold, k, report=report),
    "split": lambda cube, supp, threshold, k, report: baselines.split_iceberg(cube, supp, threshold, k, report=report),
}
#: constraints added one by one; the first three don't limit the number of rules
ABLATION: dict[str, Miner] = {
    "support": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, None, dynamic=False, generality=False, prune=False, report=report),
    "support, preference": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, None, dynamic=False, generality=False, report=report),
    "support, preference, generality": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, None, dynamic=False, report=report),
    "support, preference, generality, k": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, k, lift_keys=0, local_rows=0, report=report),
}


def counted_once(cube_of, spark: SparkSession, sf: str) -> Callable[[Setting], Cuboid]:
    """The cuboid of a setting, the same one for all runs of a sweep."""
    return cache(lambda setting: cube_of(spark, sf, *setting))


def summary(rules: DataFrame, parameter: str, value: float, algorithm: str) -> DataFrame:
    """One row about what an algorithm found."""
    found = rules.agg(F.count("*").alias("rules"), F.max("score").alias("best"), F.min("score").alias("least"), F.sum("supp").alias("supp"))
    return found.select(F.lit(parameter).alias("parameter"), F.lit(float(value)).alias("value"), F.lit(algorithm).alias("algorithm"), "rules", "best", "least", "supp")


def points(cube_of, spark: SparkSession, sf: str, sweep: list[tuple]) -> DataFrame:
    """sweep: (parameter, value, setting, algorithms, min_supp, threshold, k)."""
    parts = []
    cuboid = counted_once(cube_of, spark, sf)
    for parameter, value, setting, algorithms, supp, threshold, k in sweep:
        cube = cuboid(setting)
        parts += [summary(f(cube, supp, threshold, k, Report()), parameter, value, name) for name, f in algorithms.items()]
    return reduce(DataFrame.unionByName, parts)


def points_sql(sweep: list[tuple]) -> str:
    def one(parameter, value, setting, algorithms, supp, threshold, k) -> str:
        parts = []
        for name in algorithms:
            options = {"generality": False} if name in ("support", "support, preference") else {}
            most = k if name not in ABLATION or name.endswith(", k") else None
            rules = oracles.topk(*setting, supp, threshold, most, **options)
            parts.append(
                f"SELECT '{parameter}' AS parameter, CAST({value} AS DOUBLE) AS value, '{name}' AS algorithm, count(*) AS rules, max(score) AS best, min(score) AS least, CAST(sum(supp) AS BIGINT) AS supp FROM ({rules})"
            )
        # all algorithms of a point give the same rules; only the ablation differs
        if not set(algorithms) & set(ABLATION):
            names = ", ".join(f"'{n}'" for n in algorithms)
            return f"SELECT * REPLACE (a.name AS algorithm) FROM ({parts[0]}) CROSS JOIN (SELECT unnest([{names}]) AS name) a"
        return " UNION ALL ".join(parts)

    return " UNION ALL ".join(f"SELECT parameter, value, algorithm, rules, best, least, supp FROM ({one(*p)})" for p in sweep)


RISING = {"rising": ALGORITHMS["rising"]}
ONE_TASK: dict[str, Miner] = {"one task": lambda cube, supp, threshold, k, report: mine(cube, supp, threshold, k, report=report)}
PRUNED = {n: ALGORITHMS[n] for n in ("rising", "fixed")}
SWEEPS: dict[str, list[tuple]] = {
    "workload_support": [("min_supp", s, SMALL, ALGORITHMS, s, THRESHOLD, K) for s in (5, 200)],
    "workload_threshold": [("threshold", t, SMALL, ALGORITHMS, MIN_SUPP, t, K) for t in (0.1, 0.25)],
    "workload_k": [(f"k at {t}", k, SMALL, RISING, MIN_SUPP, t, k) for t in (0.1, 0.25) for k in (1, 20, 100)],
    "workload_dims": [("node attributes", n, ("follow", ATTRIBUTES[:n], (), ATTRIBUTES[:n]), ALGORITHMS if n < 3 else PRUNED, MIN_SUPP, 0.2, K) for n in (2, 3)],
    "workload_small": [(f"min_supp at {t}", s, PARTS, ONE_TASK, s, t, 20) for s in (20, 231) for t in (0.15, 0.25)],
    "workload_ablation": [("constraints", 4, SMALL, ABLATION, MIN_SUPP, THRESHOLD, K)],
}


def counted(report: Report, algorithm: str, parameter: str, value: float) -> dict:
    return {
        "parameter": parameter, "value": float(value), "algorithm": algorithm, "examined": report.examined, "trivial": report.trivial_examined, "fringe": report.fringe, **report.stopped(),
        "peak_frontier": report.peak_frontier, "threshold": report.threshold,
    }


def examined(cube_of, spark: SparkSession, sf: str, sweep: list[tuple]) -> DataFrame:
    """What each run of a sweep counted."""
    rows = []
    cuboid = counted_once(cube_of, spark, sf)
    for parameter, value, setting, algorithms, supp, threshold, k in sweep:
        for name, f in algorithms.items():
            report = Report()
            f(cuboid(setting), supp, threshold, k, report)
            c = counted(report, name, parameter, value)
            rows.append(tuple(c[x] for x in ("parameter", "value", "algorithm", "examined", "trivial", "fringe", "rare", "weak", "peak_frontier", "threshold")))
    return spark.createDataFrame(rows, "parameter string, value double, algorithm string, examined long, trivial long, fringe long, rare long, weak long, peak_frontier long, threshold double")


def register(add, cube_of) -> None:
    for name, sweep in SWEEPS.items():
        add(name, lambda spark, sf, s=sweep: points(cube_of, spark, sf, s), points_sql(sweep))
    add("report_examined", lambda spark, sf: examined(cube_of, spark, sf, SWEEPS["workload_support"][:1]))
    add("report_ablation", lambda spark, sf: examined(cube_of, spark, sf, SWEEPS["workload_ablation"]))


FULL: dict[str, list[tuple]] = {
    "support": [("min_supp", s, WIDE, ALGORITHMS, s, THRESHOLD, K) for s in (2, 10, 50, 200, 1000)],
    "threshold": [("threshold", t, WIDE, ALGORITHMS, MIN_SUPP, t, K) for t in (0.0, 0.1, 0.25, 0.5, 0.75, 1.0)],
    "k": [(f"k at {t}", k, WIDE, RISING, MIN_SUPP, t, k) for t in (0.0, 0.1, 0.25, 0.5) for k in (1, 10, 100, 1000)],
    "dims": [("node attributes", n, ("follow", ATTRIBUTES[:n], (), ATTRIBUTES[:n]), ALGORITHMS if n < 5 else PRUNED, MIN_SUPP, THRESHOLD, K) for n in range(2, 7)],
    "small": [(f"min_supp at {t}", s, PARTS, ONE_TASK, s, t, 20) for s in (20, 50, 231) for t in (0.15, 0.25, 0.5)],
    "ablation": [("constraints", 4, WIDE, ABLATION, MIN_SUPP, THRESHOLD, K)],
}


def main(args: list[str]) -> None:
    import json
    import time

    from tierules.queries import cube_of

    spark = SparkSession.builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")

    def shuffled() -> int:
        written = spark.sparkContext._jsc.sc().statusStore().executorList(False)
        return sum(written.apply(i).totalShuffleWrite() for i in range(written.size()))

    sf, figures = args[0], args[1:] or list(FULL)
    cuboid = counted_once(cube_of, spark, sf)
    for figure in figures:
        for parameter, value, setting, algorithms, supp, threshold, k in FULL[figure]:
            cube = cuboid(setting)
            for name, f in algorithms.items():
                report, began, before = Report(), time.time(), shuffled()
                rules = len(f(cube, supp, threshold, k, report).collect())
                print(json.dumps({"figure": figure, "seconds": round(time.time() - began, 2), "rules": rules, "shuffle_mb": round((shuffled() - before) / 1e6, 1), **counted(report, name, parameter, value)}), flush=True)


if __name__ == "__main__":
    import sys

    main(sys.argv[1:])
