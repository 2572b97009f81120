"""Times the headline queries: one JSON line. BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 8)."""

from __future__ import annotations

import json
import os
import sys
import time


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("latticetext-bench").config("spark.sql.shuffle.partitions", str(4 * int(cpus))).config("spark.driver.memory", "10g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from latticetext import config
    from latticetext.operators import gibbs, lattice, lm, metrics
    from latticetext.operators.chunks import distinct_chunks
    from latticetext.plans import catalog_lm as L
    from latticetext.plans import joint, workloads
    from latticetext.registry import queries
    from latticetext.shipping import ship
    from latticetext.sources.store import staged

    ship(spark)
    out: dict[str, float] = {}

    def measure(name: str, run) -> None:
        t = time.perf_counter()
        metrics.timed(run)
        out[name] = round(time.perf_counter() - t, 3)
        print(f"{name} {out[name]}", file=sys.stderr, flush=True)

    known = queries()
    known["lm_char_counts"](spark, "/root/testdata/sf0.001" if os.path.isdir("/root/testdata/sf0.001") else sf).count()  # starts the executors
    for name in ("lm_token_counts", "lm_token_prob", "star_weighted_tokens", "asof_snapshot", "metric_oov", "top_tokens_per_lang", "cut_best"):
        measure(name, lambda n=name: known[n](spark, sf))
    counts = staged(L.counts(spark, sf))
    model = lm.NestedUnigramModel.from_counts(counts)
    places = staged(L.chunks(spark, sf))
    lats = staged(lattice.model_lattices(distinct_chunks(places), model))
    n, m = places.count(), lats.count()
    measure("best_path_over_staged_lattices", lambda: lattice.best_cut(lats))
    measure("forward_over_staged_lattices", lambda: lattice.forward_table(lats).select("chunk", "a"))
    fwd = staged(lattice.forward_table(lats).select("chunk", "n", "ps", "a"))
    measure("draws_over_staged_lattices", lambda: lattice.sample_cut(fwd, 1, 1, ["chunk"]).select("cut"))
    measure("posteriors_over_staged_lattices", lambda: lattice.span_marginals(lats))
    measure("gibbs_collapsed_epoch", lambda: gibbs.collapsed_epoch(distinct_chunks(places), counts))
    small_sf = f"{os.path.dirname(sf.rstrip('/'))}/sf0.001"
    if os.path.isdir(small_sf):  # one epoch each where every sentence is drawn in Python
        measure("gibbs_epoch_sf0.001", lambda: known["gibbs_minibatch_epoch"](spark, small_sf))
        measure("subword_em_round_sf0.001", lambda: known["subword_em_round"](spark, small_sf))
        df, labels = workloads.task(spark, small_sf, "title")
        train, valid, _ = workloads.parts(df)
        t = time.perf_counter()
        joint.fit_joint(train, valid, config.small().with_(train={"epochs": 1, "batch_size": 16}), labels)
        out["joint_epoch_title_sf0.001"] = round(time.perf_counter() - t, 3)
        measure("cut_best_sf0.001", lambda: known["cut_best"](spark, small_sf))
    total = round(sum(out.values()), 3)
    per = lambda name: round(m / out[name])
    rate = {"chunks": n, "different_chunks": m, **{f"{k}_different_chunks_per_sec": per(f"{k}_over_staged_lattices") for k in ("forward", "best_path", "draws", "posteriors")}}
    print(json.dumps({"metric": "headline_queries_total", "value": total, "unit": "sec", "queries": out, "sf": sf, "rates": rate, "cpus": int(cpus)}))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
