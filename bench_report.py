"""Experiments of the method on this machine, as tables: strong scaling, phases, ablations.

``python bench_report.py [sf_dir] [cores,cores,...]``. Every row is a session of its own with so many cores; times are wall
seconds of a second run in that session, so compiled code and loaded files are the same for all.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")


def session(cores: int):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cores}]").appName("report").config("spark.sql.shuffle.partitions", "32").config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.execution.arrow.maxRecordsPerBatch", "2000").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def phases(sf: str, cores: int, only: str) -> dict[str, float]:
    """Seconds of each phase."""
    from sparkseed.operators import align as AL
    from sparkseed.operators import exact as EX
    from sparkseed.operators import index as IX
    from sparkseed.plans.store import scratch, ship
    from sparkseed.sources import tables as T

    spark = session(cores)
    ship(spark)
    path = scratch(spark, "reads")
    T.reads(spark, sf).write.parquet(path)
    q, docs = spark.read.parquet(path), T.documents(spark, sf)
    done = lambda df: df.write.format("noop").mode("overwrite").save()
    took: dict[str, float] = {"reads": q.count()}

    def timed(name, run):
        began = time.time()
        out = run()
        took[name] = round(time.time() - began, 2)
        return out

    for _ in range(2):
        index = timed("construction", lambda: IX.build_index(docs, 51).stored())
        resolved = timed("exact path", lambda: AL._written(EX.exact_match(q, index), "resolved"))
        rest = EX.remaining(q, resolved)
        timed("alignment of the rest", lambda: done(AL.align(rest, index, exact=False, cigar=False)))
        took["mapping"] = round(took["exact path"] + took["alignment of the rest"], 2)
        if only == "scaling":
            continue
        timed("mapping, no exact path", lambda: done(AL.align(q, index, exact=False, cigar=False)))
        timed("mapping, without gaps", lambda: done(AL.align(q, index, exact=False, cigar=False, kernel="ungapped")))
        timed("mapping, lookups deduplicated", lambda: done(AL.align(q, index, exact=False, cigar=False, dedupe=True)))
        timed("mapping, permuted", lambda: done(AL.align(q, index, exact=False, cigar=False, permute=7)))
        timed("construction, one task", lambda: IX.build_index(docs.coalesce(1), 51, num_partitions=1, hot_seeds=False).stored())
        timed("serial dealing of reads", lambda: AL.partition_reads_serial(q, 32, scratch(spark, "dealt")))
        timed("baseline A, whole", lambda: done(AL.baseline_replicated(q, docs, 51, cigar=False)))
        timed("baseline B, whole", lambda: done(AL.baseline_replicated(q, docs, 31, "fast", cigar=False)))
    took["container bytes"] = sum(os.path.getsize(os.path.join(d, f)) for d, _, fs in os.walk(path.removeprefix("file://")) for f in fs)
    return took


def main() -> None:
    if sys.argv[1:2] == ["--child"]:
        print("REPORT " + json.dumps(phases(sys.argv[2], int(sys.argv[3]), sys.argv[4])))
        return
    sf = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    cores = [int(c) for c in (sys.argv[2] if len(sys.argv) > 2 else "1,2,4,8").split(",")]
    found = {}
    for c in cores:
        out = subprocess.run([sys.executable, __file__, "--child", sf, str(c), "all" if c == cores[-1] else "scaling"], capture_output=True, text=True).stdout
        found[c] = json.loads(next(x for x in out.splitlines() if x.startswith("REPORT "))[7:])
    base = cores[0]
    total = {c: found[c]["construction"] + found[c]["mapping"] for c in cores}
    print("| Cores | Construction s | Mapping s | Total s | Speedup | Efficiency | Reads a second |\n|---|---|---|---|---|---|---|")
    for c in cores:
        x = total[base] / total[c]
        print(f"| {c} | {found[c]['construction']} | {found[c]['mapping']} | {total[c]:.1f} | {x:.2f} | {x / (c / base):.2f} | {found[c]['reads'] / total[c]:.0f} |")
    print(f"\n| Phase, {cores[-1]} cores | Value |\n|---|---|")
    for name, value in found[cores[-1]].items():
        print(f"| {name} | {value} |")


if __name__ == "__main__":
    main()
