"""

Every query is computed in full (its rows go to a sink that drops them). ``index_*`` times are of batches of 250 patterns over the lexicon of
``documents`` at the given size, with the index built and written before; milliseconds per query are the batch's wall clock by 250. ``cpu_ms_*`` facts
are CPU milliseconds per query of one process, as the published figures are (see ``lexigram/experiments.py``).
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import DataFrame, SparkSession  # noqa: E402

from lexigram import surface  # noqa: E402, F401  (registers its queries)
from lexigram import experiments  # noqa: E402
from lexigram.operators import baselines, measures, pointers, postings, search, sorted_lexicon  # noqa: E402
from lexigram.plans.storage import materialize  # noqa: E402
from lexigram.workloads import QUERIES, lexicon, queries  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    seconds: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name: str, run) -> None:
        start = time.perf_counter()
        out = run()
        if isinstance(out, DataFrame):
            out.write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - start, 3)

    words = {o: materialize(lexicon(spark, SF, o), "bench") for o in ("first_seen", "sorted")}
    n_words, n_bytes = measures.lexicon_totals(words["sorted"])
    facts |= {"words": n_words, "bytes": n_bytes}
    q = {k: materialize(queries(spark, SF, k), "bench") for k in ("part", "full")}
    timed("lexicon_first_seen", lambda: lexicon(spark, SF))
    timed("lexicon_sorted", lambda: lexicon(spark, SF, "sorted"))
    for kind in q:
        timed(f"scan_{kind}", lambda: baselines.scan(words["sorted"], q[kind]))
    shards = int(CPUS)
    made: dict[str, pointers.PointerIndex] = {}
    for kind in pointers.KINDS:
        timed(f"{kind}_pointers_build", lambda: made.__setitem__(kind, pointers.PointerIndex.write(words["sorted"], kind, shards)))
    for kind in q:
        timed(f"rotation_{kind}", lambda: made["rotation"].search(q[kind]))
        facts[f"cpu_ms_rotation_{kind}"] = round(experiments.pointer_cpu(made["rotation"], q[kind]), 4)
        timed(f"suffix_{kind}", lambda: made["suffix"].search(q[kind]))
    timed("word_pointers_full", lambda: made["word"].search(q["full"]))
    for n in (2, 3, 4):
        for order, block, code in (("first_seen", 1, "delta"), ("first_seen", 16, "delta"), ("sorted", 16, "delta")):
            name = f"n{n}_b{block}_{order}"
            index: list[search.GramIndex] = []
            timed(f"index_build_{name}", lambda: index.append(search.GramIndex.write(words[order], order, n, block, code, shards=shards)))
            for kind in q:
                threshold = 1 if block == 1 else 1000 // shards
                timed(f"index_{kind}_{name}", lambda: index[0].search(q[kind], threshold))
                facts[f"cpu_ms_{kind}_{name}"] = round(experiments.cpu_per_query(index[0], q[kind], threshold)[0], 4)
            size = measures.index_size(words[order], n, block, "doubling" if order == "sorted" else "uniform", totals=(n_words, n_bytes)).first()
            facts[f"size_percent_{name}"] = size.share / 1000
            if n == 3 and block == 1:
                facts["decoding_kb_per_second"] = round(experiments.decoding_speed(index[0]))
    facts["matcher_us_per_word"] = round(experiments.matcher_cost(words["sorted"], q["part"]), 4)
    for t in (1, 100, 1000, 10_000):
        sweep = search.GramIndex.write(words["first_seen"], "first_seen", 3, 1, "delta", shards=1) if t == 1 else sweep
        facts[f"cpu_ms_sweep_threshold_{t}_part_n3"] = round(experiments.cpu_per_query(sweep, q["part"], t)[0], 4)
    for row in experiments.block_sweep(words["sorted"], {"part": q["part"]}, "sorted", blocks=(1, 4, 16, 64, 256)):
        facts[f"cpu_ms_sweep_block_{row['block']}_t{row['threshold']}_part_n3"] = row["cpu_ms"]
    for row in experiments.best_points(words["sorted"], q):
        facts[f"cpu_ms_best_point_t{row['threshold']}"] = row["cpu_ms"]
    small = materialize(lexicon(spark, os.path.join(os.path.dirname(SF.rstrip("/")), "sf0.001")), "bench")  # about 20,000 words, as published
    facts |= {f"signatures_{k}": v for k, v in experiments.signature_comparison(small, q["part"]).items() if k.endswith("_ms")}
    pairs3 = postings.pairs(words["sorted"], 3)
    timed("relational_part_n3", lambda: search.match(q["part"], words["sorted"], 3, pairs_=pairs3))
    timed("sorted_full_lookup", lambda: sorted_lexicon.lookup(words["sorted"], q["full"]))
    for key in ("gram_census", "index_size_t8", "trace_t1000", "docs_for_pattern", "side_data"):
        timed(key, lambda: QUERIES[key](spark, SF))
    for name in [k for k in seconds if k.startswith(("scan_", "index_part", "index_full", "rotation_part", "rotation_full", "suffix_part", "suffix_full", "word_pointers_full", "sorted_full"))]:
        facts[f"ms_per_query_{name}"] = round(1000 * seconds[name] / 250, 3)
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "facts": facts, "sf": SF}))


if __name__ == "__main__":
    main()
