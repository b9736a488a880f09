"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

HERE = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, os.environ.get("PYTHONPATH", "")])


def timed(fn, repeats: int = 1) -> tuple[float, object]:
    """Mean seconds of some runs, and the last result."""
    spent, out = [], None
    for _ in range(repeats):
        began = time.time()
        out = fn()
        spent.append(time.time() - began)
    return sum(spent) / len(spent), out


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from graphdigest.operators import matching
    from graphdigest.operators.embeddings import find_embeddings
    from graphdigest.plans import lattice, parallel, search, summarize
    from graphdigest.plans.frequent import mine_frequent_subgraphs
    from graphdigest.queries import graph as g
    from graphdigest.sources.graphs import build_commerce_graph

    took: dict[str, float] = {}
    notes: dict = {}

    began, most = time.time(), float(os.environ.get("BENCH_SECONDS", "200"))
    skipped: list[str] = []

    def run(name, fn):
        """Time a query; once the bench has taken its seconds, the rest are named as skipped."""
        if time.time() - began > most:
            skipped.append(name)
            return None
        seconds, out = timed(fn)
        took[name] = round(seconds, 3)
        return out

    kg = build_commerce_graph(spark, sf_dir).persisted()
    notes["elements"] = run("build_graph", lambda: kg.size)
    setting = dict(theta=0.005, allow_loops=False)
    batch = run("summarize_batch", lambda: summarize.summarize_batch(kg, 64, 1, 6, **setting))
    if batch:
        notes |= {"digests": len(batch.mined.digests), "generated": batch.mined.generated, "verified": batch.mined.verified, "classes": len(batch.mined.local.vids) if batch.mined.local else -1}
        kg.quotients.clear()

        def anytime():
            for s in summarize.summarize_anytime(kg, 64, 1, 6, **setting):
                if s.quality >= 0.99 * batch.quality:
                    return s

        point = run("anytime_to_99", anytime)
        notes["anytime_99_digests"] = point.seen if point else -1
        kg.quotients.clear()
        swap = run("summarize_swap", lambda: list(summarize.summarize_swap(kg, 64, 1, 6, **setting)))
        notes["swap_accuracy"] = round(max(s.quality for s in swap) / batch.quality, 4) if swap else -1
    small = build_commerce_graph(spark, sf_dir, granularity="type").persisted()
    small.size  # noqa: B018
    for d in (1, 2, 3):
        for reduce in (True, False):
            small.quotients.clear()
            mined = run(f"mine_d{d}_{'reduced' if reduce else 'nonreduced'}", lambda d=d, reduce=reduce: lattice.mine_digests(small, d, 6, reduce=reduce, **setting))
            notes[f"verified_d{d}_{'reduced' if reduce else 'nonreduced'}"] = mined.verified if mined else -1
    run("mine_frequent_4", lambda: mine_frequent_subgraphs(small, 5, 4))
    fine = build_commerce_graph(spark, sf_dir, closure=True).persisted()
    run("build_closure", lambda: fine.size)
    ps = matching.PatternSet.of(spark, g.FIXED)
    run("match_three_d1", lambda: matching.hop_match(fine, ps, 1).count())
    run("match_three_d2", lambda: matching.hop_match(fine, ps, 2).count())
    for name in ("q4", "q5", "q6"):
        run(f"query_{name}", lambda q=g.LADDER[name]: find_embeddings(fine, q).count())
    views = run("materialize_views", lambda: search.materialize(fine, summarize.Fixed([*g.VIEW_PATTERNS, g.TRIANGLE]).measure(fine, 1, 6), 1))
    if views:
        notes["answers"] = run("search_views", lambda: search.search_with_views(fine, g.ASKED, views, 1).embeddings.count())
    notes["answers_direct"] = run("search_direct", lambda: search.search_direct(fine, g.ASKED).embeddings.count())
    for balance in (True, False):
        side = run(f"parallel_{'balanced' if balance else 'unbalanced'}", lambda balance=balance: parallel.summarize_parallel(small, 4, 1, 3, n=12, partitioner="hash", balance=balance, **setting))
        if side:
            work = [sum(x) for x in zip(*(s.work for s in side.steps))]
            notes[f"work_ratio_{'balanced' if balance else 'unbalanced'}"] = round(max(work) * 12 / sum(work), 3)
    notes["skipped"] = skipped
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf"), "notes": notes}))
    spark.stop()


if __name__ == "__main__":
    main()
