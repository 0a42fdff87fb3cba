"""Headline queries and mode comparisons; prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 8). Queries are timed to a full scan of their result
(noop sink). `rates` holds operations a second, CPU share with and without the operating system's, idle share of each
executor and queue bytes of the three workloads on growing prefixes, drained from files; `modes` those of the execution
modes on one prefix; `short_drains` the rate by inputs a drain; `reads` what the disk meter says of both orders of access,
`grid` what it says of mode, memory and size.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = ["hit_lists", "score_query", "score_fill", "back_links", "forward_links", "visited_check", "lexicon", "hit_lists_incremental", "batch_lookup", "pagerank_exact_10", "hits_exact_5", "propagate_increments_4", "order_rollup_ops", "join_star"]


def sink(df) -> float:
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def main() -> None:
    from copart import session

    spark = session.build("bench", **{
        "spark.master": f"local[{CPUS}]", "spark.sql.shuffle.partitions": str(2 * int(CPUS)), "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false",
    })
    spark.sparkContext.setLogLevel("ERROR")

    from catalog.measures import reads
    from catalog.methods import DOCS, WORD, quality
    from catalog.queries import QUERIES
    from copart import iotrace, meters
    from copart.functions import text
    from copart.operators import hits, scores, stored
    from copart.runner import BulkBuild, PlainShuffle, RegionBatched, SingleRegion, Stored
    from copart.sources import table
    from copart.state import staged

    cores = int(CPUS)
    sink(QUERIES["lexicon"](spark, SF))  # compile once
    queries = {}
    for name in HEADLINE:
        start = time.perf_counter()
        sink(QUERIES[name](spark, SF))
        queries[name] = round(time.perf_counter() - start, 3)

    most = table(spark, SF, "documents", ["doc_id"]).count()
    rates = {}
    for part in (8, 4, 2, 1):
        docs = table(spark, SF, "documents", ["doc_id", "text"], f"doc_id < {most // part}")
        inputs = staged(hits.queue_inputs(text.tokens(docs), WORD))
        n = inputs.count()
        words, asked = hits.store(spark, WORD), scores.store(quality(spark, SF), DOCS)
        runs = []
        words.enqueue("hit_build", inputs)
        with meters.measured("hit_build", n, cores, spark) as run:
            meters.queue_bytes(words, "hit_build", run)
            words.drain(stored.hit_build(WORD))
        runs.append(run)
        asked.enqueue("score_query", scores.queue_inputs(words.table("hits"), DOCS.regions))
        with meters.measured("score_query", n, cores, spark) as run:
            meters.queue_bytes(asked, "score_query", run)
            words.enqueue("score_fill", asked.drain(stored.score_query(DOCS))["score_fill"])
        runs.append(run)
        with meters.measured("score_fill", n, cores, spark) as run:
            meters.queue_bytes(words, "score_fill", run)
            words.drain(stored.score_fill(WORD))
        runs.append(run)
        rates[str(most // part)] = {
            r.name: {"ops": n, "ops_per_s": round(meters.rate(r)), "cpu": round(meters.cpu(r), 2), "cpu_application": round(meters.application_cpu(r), 2), "idle": {k: round(v, 2) for k, v in meters.idle_by_node(r).items()}, "queue_bytes_an_op": round(r.bytes_in / n, 1)}
            for r in runs
        }

    docs = table(spark, SF, "documents", ["doc_id", "text"], f"doc_id < {most // 8}")
    inputs = staged(hits.inputs(text.tokens(docs)))
    n = inputs.count()
    modes = {}
    for name, mode in (("stored", Stored(64)), ("region_batched", RegionBatched(64)), ("bulk_build", BulkBuild(64)), ("plain_shuffle", PlainShuffle(64)), ("single_region", SingleRegion())):
        with meters.measured(name, n, cores) as run:
            sink(mode.run(WORD, inputs).hits)
        modes[name] = {"ops_per_s": round(meters.rate(run)), "cpu": round(meters.cpu(run), 2)}
    few = staged(inputs.orderBy("seq").limit(20_000))
    short = {}
    for batch in (1000, 4000, 20_000):  # below, a drain of a few hundred inputs costs as much as one of thousands
        with meters.measured("short", few.count(), cores) as run:
            sink(Stored(64, max_batch=batch).run(WORD, few).hits)
        short[str(batch)] = round(meters.rate(run))
    with meters.measured("short", 200, cores) as run:
        sink(Stored(64, max_batch=100).run(WORD, staged(few.orderBy("seq").limit(200))).hits)
    short["100"] = round(meters.rate(run))

    rows, n = reads(spark, SF)
    trace = {r["mode"]: {"sequential_pct": r["pct"], "reads": r["n_reads"]} for r in iotrace.seq_share(rows).collect()}
    for r in iotrace.reuse(rows, n).collect():
        trace[r["mode"]]["reuse"] = r["reuse"]
    grid = [[r["mode"], r["memory_blocks"], r["prefix_docs"], r["misses"], r["ops_per_s"]] for r in QUERIES["mode_memory_grid"](spark, SF).orderBy("prefix_docs", "mode", "memory_blocks").collect()]
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": SF, "cpus": cores, "rates": rates, "modes": modes, "short_drains": short, "reads": trace, "grid": grid}))


if __name__ == "__main__":
    main()
