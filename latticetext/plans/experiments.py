"""The experiments as a program: python -m latticetext.plans.experiments NAME SF_DIR [RUNS [full]].

NAME is one of EXPERIMENTS. Sizes are small() unless `full` asks for those of Config(). Tables of scores are printed as means over RUNS.
"""

from __future__ import annotations

import sys
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from latticetext.config import Config, small
from latticetext.operators import metrics
from latticetext.plans import joint, workloads

FIVE = ("dictionary", "subword", "subword_samp", "joint_sp", "joint_unsp")
TASKS = ("three_way_en", "three_way_twin", "role", "balanced", "hotel", "title", "title_twin", "language", "language_twin")
SIX = tuple(f"joint_{start}{option}" for start in ("sp", "unsp") for option in ("_nosamp", "_samp", ""))


def _scores(tasks: tuple[str, ...], methods: tuple[str, ...]) -> Callable[[SparkSession, str, Config, int], DataFrame]:
    return lambda spark, d, config, runs: metrics.summarise_runs(workloads.score_table(spark, d, tasks, methods, config, runs))


def _case_study(spark: SparkSession, d: str, config: Config, runs: int) -> DataFrame:
    df, labels = workloads.task(spark, d, "balanced")
    train, valid, test = workloads.parts(df)
    return joint.compare_cuts(joint.fit_joint(train, valid, config, labels), test)


def _stems(spark: SparkSession, d: str, config: Config, runs: int) -> DataFrame:
    df, labels = workloads.task(spark, d, "title")
    return workloads.stem_change(*workloads.parts(df), labels, config)


EXPERIMENTS = {
    **{f"scores_{t}": _scores((t,), FIVE) for t in TASKS},
    **{f"options_{t}": _scores((t,), SIX) for t in TASKS},
    **{f"doubled_{t}": _scores((t,), ("subword_samp", "joint_sp", "joint_sp_x2", "joint_unsp", "joint_unsp_x2")) for t in ("hotel", "three_way_twin", "title_twin")},
    **{f"sweep_{t}": lambda spark, d, config, runs, t=t: workloads.cache_sweep(spark, d, t, config) for t in ("hotel", "three_way_twin", "title_twin")},
    "vocabulary": lambda spark, d, config, runs: workloads.initial_vocabulary(spark, d, TASKS, config),
    "byte_pairs": _scores(("title",), ("byte_pair",)),
    "averaging": lambda spark, d, config, runs: _scores(("title", "role"), ("dictionary", "joint_sp"))(spark, d, config.with_(net={"encoder": "averaging"}), runs),
    "case_study": _case_study,
    "stems": _stems,
}


def main(name: str, sf_dir: str, runs: int = 2, size: str = "small") -> None:
    from latticetext.shipping import ship

    spark = SparkSession.builder.appName(f"latticetext-{name}").getOrCreate()
    ship(spark)
    EXPERIMENTS[name](spark, sf_dir, Config() if size == "full" else small(), int(runs)).show(200, truncate=False)


if __name__ == "__main__":
    main(*sys.argv[1:])
