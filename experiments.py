"""The experiments on the given tables: python experiments.py [name ...], one JSON line each. $EXPERIMENT_SF_DIR is the tables' folder.

lda_by_cores      seconds of LDA for all periods by cores and number of topics
diversity         share of similar pairs of LDA topics by their number, for two sizes of corpus
closure_by_beta   joins, rows and seconds for each threshold, baseline and incremental
closure_by_grid   seconds for 7, 13 and 31 thresholds, baseline, incremental and single pass
copies            seconds to load and to close a graph in many copies, by cores, with broadcast and shuffled joins; bytes stored
quadrants         isolated topics and quartiles of the measures, for few and many topics at a low and a high threshold
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile
from time import perf_counter

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from evograph.operators import align, closure, metrics, pivots, topics
from evograph.plans import registry
from evograph.plans.fixture import BETAS, TopicGraph
from evograph.sources import shared, store

SF_DIR = os.environ.get("EXPERIMENT_SF_DIR", "/root/testdata/sf0.01")


def session(cores: int) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(max(4, cores))).config("spark.driver.memory", "10g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.checkpoint.dir", f"file://{tempfile.mkdtemp()}").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(f) -> tuple[float, object]:
    began = perf_counter()
    out = f()
    return round(perf_counter() - began, 2), out


def done(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def lda_once(cores: int, numbers: list[int]) -> dict:
    g = TopicGraph.of(session(cores), SF_DIR)
    terms = shared.kept(g.period_terms.select("doc_id", "period", "term", "tf"), "terms")
    topics.lda(terms, g.vocab, k=5, max_iter=1)  # compiles what all share
    return {k: timed(lambda k=k: done(topics.lda(terms, g.vocab, k=k, max_iter=10)))[0] for k in numbers}


def copies_once(cores: int, numbers: list[int]) -> dict:
    spark = session(cores)
    g, out = TopicGraph.of(spark, SF_DIR), {}
    strong = align.cut(g.graph, 0.2)
    done(closure.bottleneck(strong, 0.2, 10))
    for n in numbers:
        folder = f"{shared.shared_folder(spark)}/copies-{n}"
        store.save(pivots.replicated(strong, n).repartition(4 * cores), folder, "graph", None)  # edges lie anywhere
        load, _ = timed(lambda folder=folder: done(store.load(spark, folder, "graph")))
        graph = store.load(spark, folder, "graph")
        close, closed = timed(lambda graph=graph: shared.kept(closure.bottleneck(graph, 0.2, 10), "closed"))
        out[n] = {"edges": graph.count(), "pairs": closed.count(), "bytes": shared.stored_bytes(spark, folder), "load": load, "single_pass": close}
        if n <= 50:
            for join in ("broadcast", "shuffle"):
                out[n][f"baseline_at_0.5_{join}"] = timed(lambda graph=graph, join=join: done(closure.scratch(graph, [0.5], join=join)))[0]
    return out


def by_cores(name: str, numbers: list[int], cores: tuple[int, ...] = (1, 4, 8)) -> dict:
    """Each number of cores is a session of its own, and so a process."""
    out = {}
    for n in cores:
        said = subprocess.run([sys.executable, __file__, "--once", name, str(n), json.dumps(numbers)], capture_output=True, text=True, check=True)
        out[f"cores_{n}"] = json.loads(said.stdout.strip().splitlines()[-1])
    return out


def lda_by_cores() -> dict:
    return by_cores("lda_once", [10, 30, 60])


def copies() -> dict:
    return by_cores("copies_once", [1, 50, 200, 1000])


def diversity() -> dict:
    spark, out = session(8), {}
    for sf in ("sf0.001", "sf0.01"):
        g = TopicGraph.of(spark, f"{SF_DIR.rsplit('/', 1)[0]}/{sf}")
        out[f"{g.n_docs}_documents"] = {r["k"]: r["share"] for r in registry.lda_sweep(g, [10, 30, 60, 100, 150], max_iter=10).collect()}
    return out


def closure_by_beta() -> dict:
    g, log = TopicGraph.of(session(8), SF_DIR), closure.JoinLog()
    g.graph.count()
    closure.scratch(g.graph, BETAS, log)
    closure.incremental(g.graph, BETAS, log)
    out: dict = {}
    for name, beta, _, n, seconds in log.rows:
        at = out.setdefault(name, {}).setdefault(beta, {"joins": 0, "rows": [], "seconds": 0.0})
        at["joins"] += 1
        at["rows"].append(n)
        at["seconds"] = round(at["seconds"] + seconds, 2)
    return out


def closure_by_grid() -> dict:
    g, out = TopicGraph.of(session(8), SF_DIR), {}
    g.graph.count()
    for step in (10, 5, 2):
        betas = align.grid(20, 80, step)
        logs = {"scratch": closure.JoinLog(), "incremental": closure.JoinLog()}
        found = {name: timed(lambda name=name, betas=betas, log=log: done(getattr(closure, name)(g.graph, betas, log)))[0] for name, log in logs.items()}
        found["single_pass"] = timed(lambda betas=betas: done(align.cut_all(closure.bottleneck(g.graph, 0.2, 10), betas, "w")))[0]
        out[f"{len(betas)}_thresholds"] = found | {f"{n}_joins": log.joins() for n, log in logs.items()}
    return out


def quadrants() -> dict:
    g, out = TopicGraph.of(session(8), SF_DIR), {}
    for k in (5, 20):
        w = topics.grouped(g.period_terms, F.substring("source", 4, 9).cast("long") % k, 30)
        graph = shared.kept(align.cut(align.cosine(w), 0.2), "graph")
        closed = shared.kept(closure.bottleneck(graph, 0.2, 10), "closed")
        levels = shared.kept(pivots.future_levels(closed, graph, align.cosine(w, closed)), "levels")
        n = w.select("topic_id").distinct().count()
        for i, beta in enumerate((0.2, 0.5)):
            alone = pivots.isolated(w.select("topic_id").distinct(), graph, [beta]).count()
            m = metrics.from_levels(levels, [0.2, 0.5]).where(F.col("beta_idx") == i)
            quartiles = m.agg(*(F.percentile(c, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75), F.lit(1.0))).alias(c) for c in ("live", "revol", "pevol_edge", "split", "conv"))).first()
            out[f"topics_{k}_beta_{beta}"] = {"isolated_share": round(alone / n, 3)} | {c: [round(x, 3) for x in v or []] for c, v in quartiles.asDict().items()}
    return out


EXPERIMENTS = {f.__name__: f for f in (lda_by_cores, diversity, closure_by_beta, closure_by_grid, copies, quadrants)}


def main(args: list[str]) -> None:
    if args[:1] == ["--once"]:
        print(json.dumps({"lda_once": lda_once, "copies_once": copies_once}[args[1]](int(args[2]), json.loads(args[3]))))
        return
    for name in args or EXPERIMENTS:
        print(json.dumps({"experiment": name, "tables": SF_DIR.rsplit("/", 1)[-1], "found": EXPERIMENTS[name]()}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
