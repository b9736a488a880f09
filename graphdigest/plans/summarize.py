"""Summarizers: batch, anytime, and the swap heuristic, over the same stream of verified digests."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

from py4j.protocol import Py4JError
from pyspark.errors import PySparkException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphdigest.functions.patterns import Pattern
from graphdigest.operators.scores import digest_distance
from graphdigest.plans.diversify import Ranked, Scores, Swapping, pick_diverse
from graphdigest.plans.lattice import Digest, Mined, mine_digests, mine_levels
from graphdigest.sources.graphs import KG


@dataclass
class Summary:
    chosen: list[Digest]
    quality: float
    mined: Mined
    scores: Scores
    seconds: float

    def frame(self, kg: KG) -> DataFrame:
        rows = [(i, x.pid, x.code, x.pattern.size, x.base_size, x.supp, x.info) for i, x in enumerate(self.chosen)]
        return kg.spark.createDataFrame(rows, "rank int, pid int, code string, size int, base_size long, supp double, info double")


@dataclass
class Snapshot:
    """What an anytime run would return if it were stopped now."""

    seconds: float
    seen: int
    chosen: list[int]
    quality: float


def score(mined: Mined, alpha: float, mode: str = "exact") -> Scores:
    """Informativeness and all distances; the driver gets one number a pair."""
    out = Scores({p: x.info for p, x in mined.digests.items()}, alpha=alpha)
    pids = sorted(out.info)
    if len(pids) > 1 and mode == "exact":
        out.diff = mined.distances(pids, pids)
    elif len(pids) > 1:
        rows = digest_distance(mined.covered().where(F.col("pid").isin(pids)), mode)
        out.diff = {(r["a"], r["b"]): r["diff"] for r in rows.select("a", "b", "diff").toLocalIterator()}
    return out


def summarize_batch(kg: KG, k: int, d: int, b_p: int, alpha: float = 0.5, distance: str = "exact", **options) -> Summary:
    """Mine all digests, then pick greedily: within twice of the optimum."""
    began = time.time()
    mined = mine_digests(kg, d, b_p, **options)
    scores = score(mined, alpha, distance)
    chosen = pick_diverse(scores, k)
    return Summary([mined.digests[p] for p in chosen], scores.quality(chosen), mined, scores, time.time() - began)


#: Patterns of a batch of the anytime stream: the first snapshots come after so many.
STREAM_BATCH = 16


def digest_stream(kg: KG, d: int, b_p: int, order: str = "best_first", batch: int = STREAM_BATCH, **options) -> Iterator[tuple[list[Digest], Mined]]:
    """Digests as they are verified, in small batches. order: best_first (by a bound of what they may tell), level (as
    generated), or within a batch of a level maximal_first (larger patterns first) or support (higher first)."""
    key: dict[str, Callable] = {"best_first": lambda x: (-x.info, x.pid), "level": lambda x: x.pid, "maximal_first": lambda x: (-x.pattern.size, x.pid), "support": lambda x: (-x.supp, x.pid)}
    for mined, new in mine_levels(kg, d, b_p, batch=batch, best_first=order == "best_first", **options):
        yield sorted(new, key=key[order]), mined


class Deadline:
    """Ends the jobs of a run when its time is up: they belong to a group, which is cancelled."""

    def __init__(self, context, seconds: float | None):
        self.context, self.group, self.over = context, f"anytime-{uuid.uuid4().hex}", False
        self.timer = threading.Timer(seconds, self._end) if seconds is not None else None

    def _end(self) -> None:
        self.over = True
        self.context._jsc.sc().cancelJobGroupAndFutureJobs(self.group)  # those too that are only being planned

    def __enter__(self) -> "Deadline":
        if self.timer:
            self.context.setJobGroup(self.group, "anytime summarizer")
            self.timer.daemon = True
            self.timer.start()
        return self

    def __exit__(self, kind, error, trace) -> bool:
        if self.timer:
            self.timer.cancel()
            self.context.setLocalProperty("spark.jobGroup.id", None)
        return self.over and isinstance(error, PySparkException | Py4JError)


def summarize_stream(batches: Iterator[tuple[list[Digest], Mined]], choose: Ranked | Swapping, t_max: float | None = None, max_digests: int | None = None, spark: SparkSession | None = None) -> Iterator[Snapshot]:
    """Feed verified digests to the chooser; one distance job a batch, of the new digests with all so far. Stop by not
    asking for more, by count, or by time: the clock is looked at before each batch, and a job that runs at t_max is
    cancelled."""
    began, seen = time.time(), 0
    batches = iter(batches)
    spark = spark or SparkSession.active()
    while True:
        left = None if t_max is None else t_max - (time.time() - began)
        if left is not None and left <= 0:
            return
        new, found = None, {}
        with Deadline(spark.sparkContext, left) as end:
            new, mined = next(batches, (None, None))
            if new:
                fresh = [x.pid for x in new]
                found = mined.distances(fresh, [*choose.scores.info, *fresh])
        if new is None or end.over:
            return
        if not new:
            continue
        choose.scores.info.update((x.pid, x.info) for x in new)
        choose.scores.diff.update(found)
        for x in new:
            choose.add(x.pid)
            seen += 1
            yield Snapshot(time.time() - began, seen, list(choose.best), choose.quality)
            if max_digests is not None and seen >= max_digests:
                return


def summarize_anytime(kg: KG, k: int, d: int, b_p: int, alpha: float = 0.5, l_p: int | None = None, t_max: float | None = None, max_digests: int | None = None, keep_best: bool = True, **options) -> Iterator[Snapshot]:
    """Snapshots whose quality never falls; with l_p = k - 1 (the default) each is within twice of the optimum of the
    digests seen so far, a smaller l_p holds less and guarantees nothing."""
    choose = Ranked(k, k - 1 if l_p is None else l_p, Scores(alpha=alpha), keep_best)
    return summarize_stream(digest_stream(kg, d, b_p, **options), choose, t_max, max_digests, kg.spark)


def summarize_swap(kg: KG, k: int, d: int, b_p: int, alpha: float = 0.5, t_max: float | None = None, **options) -> Iterator[Snapshot]:
    return summarize_stream(digest_stream(kg, d, b_p, **options), Swapping(k, Scores(alpha=alpha)), t_max, spark=kg.spark)


@dataclass
class Fixed:
    """A given set of patterns, measured: the summarizers without mining."""

    patterns: list[Pattern]
    semantics: str = "independent"
    digests: dict[int, Digest] = field(default_factory=dict)

    def measure(self, kg: KG, d: int, b_p: int) -> Mined:
        from graphdigest.functions.patterns import canonical_code
        from graphdigest.operators import matching
        from graphdigest.plans.lineage import durable

        ps = matching.PatternSet.of(kg.spark, self.patterns)
        matches = durable(matching.hop_match(kg, ps, d, self.semantics))
        out = Mined(verified=len(self.patterns))
        for r in matching.measure(kg, ps, matches, b_p).collect():
            p = self.patterns[r["pid"]]
            out.digests[r["pid"]] = Digest(r["pid"], p, canonical_code(p), r["base_n"], r["base_size"], r["supp"], r["info"])
        out.base.append(durable(matching.base_nodes(matches)))
        out.matches.append(matches)
        return out


def coverage_report(summary: Summary, vertices: int) -> tuple[float, float]:
    """Mean distance of the chosen digests' pairs, and the share of all vertices that they cover."""
    pids = sorted(x.pid for x in summary.chosen)
    pairs = [summary.scores.distance(a, b) for i, a in enumerate(pids) for b in pids[i + 1 :]]
    covered = summary.mined.covered().where(F.col("pid").isin(pids)).select("vid").distinct().count()
    return (sum(pairs) / len(pairs) if pairs else 0.0), covered / max(1, vertices)


def anytime_accuracy(snapshots: list[Snapshot], reference: float) -> list[tuple[float, int, float]]:
    """(seconds, digests seen, quality over the batch quality)."""
    return [(s.seconds, s.seen, s.quality / reference if reference else 1.0) for s in snapshots]


def convergence_point(curve: list[tuple[float, int, float]], level: float = 0.99) -> tuple[float, int] | None:
    """First time and count at which the accuracy is at least the level."""
    return next(((t, n) for t, n, a in curve if a >= level), None)
