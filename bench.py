"""Headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Beside seconds for each query it reports, for the workloads with published figures, records/s, KB/s of the columns read, the slowdown against a raw scan of the same
file, the overhead against the same answer written by hand as a DataFrame program (in all, and without the time to build the query), and the CPU share; beside them
predicted against measured state, and ablations.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REPEATS = int(os.environ.get("BENCH_REPEATS", "3"))
FRAMES = [f"frame{k}" for k in range(1, 9)]
CELLS = ["atm1", "atm2", "atm5", "atm6"]
OTHERS = "flagship tumble_large_drop interarrival moving_mean_normal moving_mean_incremental recent_same_circuit recent_pairs_hash recent_pairs_loop previous_window_outlier burst_scales shared_batch index_range assemble_turns".split()


def run(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def timed(make, parts: dict | None = None, name: str = "") -> float:
    """Median seconds; parts[name] receives those of building the query alone, which the total includes."""
    took, built = [], []
    for _ in range(REPEATS):
        began = time.perf_counter()
        df = make()
        built.append(time.perf_counter() - began)
        run(df)
        took.append(time.perf_counter() - began)
    if parts is not None:
        parts[name] = round(statistics.median(built), 3)
    return statistics.median(took)


def cpu_times(pid: int) -> tuple[float, float]:
    """User and system seconds of a process, by the kernel's count."""
    with open(f"/proc/{pid}/stat") as f:
        fields = f.read().rpartition(")")[2].split()
    return int(fields[11]) / os.sysconf("SC_CLK_TCK"), int(fields[12]) / os.sysconf("SC_CLK_TCK")


def cpu_share(spark: SparkSession, make) -> dict:
    """CPU time over wall time and cores while a query runs, and the part of it that the kernel took."""
    pid = spark._jvm.java.lang.ProcessHandle.current().pid()
    u0, s0, began = *cpu_times(pid), time.perf_counter()
    for _ in range(REPEATS):
        run(make())
    u, s, wall = *cpu_times(pid), time.perf_counter() - began
    used = u - u0 + s - s0
    return {"cpu_share": round(used / wall / int(CPUS), 3), "system_share": round((s - s0) / used, 3) if used else 0.0}


def ablations(spark: SparkSession) -> dict:
    """The same answers by other ways: one batch or separate runs, with an index of several ratios or none, enter and leave or every record again, hash or loop, rewrites on or off."""
    from traceflow.flow import Graph
    from traceflow.functions.aggregates import count, mean
    from traceflow.operators.index import SparseIndex
    from traceflow.sources import tables
    from traceflow.workloads import HI, LO, QUERIES

    cells = lambda: tables.cell(spark, DIR)

    def batch() -> Graph:
        f = Graph().source(cells())
        for k, p in enumerate(("vci < 500", "vpi = 'click'", "len > 100", "k > 50")):
            f.keep(p).split("vci").fold(n=count(), m=mean("len")).to(f"r{k}")
        return f.graph

    def separate() -> None:
        for df in batch().run().values():
            run(df)

    def clock(f) -> float:
        took = []
        for _ in range(REPEATS):
            began = time.perf_counter()
            f()
            took.append(time.perf_counter() - began)
        return round(statistics.median(took), 3)

    out = {"batch": {"shared": round(timed(lambda: batch().batch()), 3), "separate": clock(separate)}, "index": {"none": round(timed(lambda: cells().where(f"__t >= {LO} AND __t <= {HI}")), 3)}}
    records = cells().count()
    for ratio in (4096, 65_536, 1 << 20):
        ix = SparseIndex.read(spark, SparseIndex.store(cells(), ratio), ratio)
        beside = ix.overscan(cells(), LO, HI).first()
        size = ix.entries.count()
        out["index"][str(ratio)] = {
            "seconds": round(timed(lambda ix=ix: ix.scan(cells(), LO, HI)), 3), "entries": size, "index_to_data": round(size * 24 / (records * 64), 6), "wanted": beside["wanted"], "overscan": beside["beside"], "skipped": records - beside["wanted"] - beside["beside"]
        }
    for rows in (10, 100):
        for form in ("normal", "moving"):
            out[f"glide_{rows}_{form}"] = round(timed(lambda: Graph().source(cells()).glide(rows=rows, form=form).fold(n=count()).to("out").graph.run()["out"]), 3)
        for impl in ("hash", "loop"):
            emit = {"now_pos": "now.__pos", "then_pos": "then.__pos"}
            out[f"lookback_{rows}_{impl}"] = round(timed(lambda: Graph().source(cells()).lookback("vci", rows, "pairs", emit, impl).to("out").graph.run()["out"]), 3)
    for on in (True, False):
        f = lambda: Graph().source(cells()).pick("vci", "vpi", "len").keep("vci < 50").keep("vci < 40").keep("vpi = 'click'").split("vci").fold(n=count()).to("out").graph.run(on)["out"]  # noqa: B023, E731
        out[f"rewrites_{'on' if on else 'off'}"] = round(timed(f), 3)
    return out


def states(spark: SparkSession) -> list[dict]:
    """State rows that the capacity estimate foresees beside those there are."""
    from traceflow.flow import Graph
    from traceflow.functions.aggregates import count
    from traceflow.plans import capacity
    from traceflow.sources import tables

    f = Graph().source(tables.cell(spark, DIR))
    f.split("vci").fold(n=count()).to("circuits")
    f.split("vci", "vpi").fold(n=count()).to("paths")
    f.glide(span="1 h").fold(n=count()).to("hours")
    out = f.graph.run()
    peak = {"vci": out["circuits"].count(), "vci,vpi": out["paths"].count(), str(3_600_000_000): out["hours"].agg(F.max("n").alias("n")).first()["n"]}
    return [{"operator": r["operator"], "detail": r["detail"], "predicted": r["state_rows"], "measured": peak[r["detail"]]} for r in capacity.estimate(f.graph).collect() if r["detail"] in peak]


def handwritten(spark: SparkSession) -> dict:
    """The same answers without the graph, for the first four frame workloads and two cell ones."""
    x = lambda: spark.read.parquet(f"{DIR}/lineitem.parquet")
    e = lambda: spark.read.parquet(f"{DIR}/events.parquet")
    sums = [F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("bigint")).alias("bytes")]
    kind = F.shiftright((F.col("l_linenumber") * 16 + F.col("l_suppkey") % 16).cast("int"), 4) == 3
    more = kind & (F.col("l_returnflag") == "R") & (F.col("l_linestatus") == "F")
    place = more & (F.col("l_suppkey") % 4 == 1) & (F.col("l_orderkey") % 24 == 7)
    return {
        "frame1": lambda: x().agg(*sums),
        "frame2": lambda: x().where(kind).agg(*sums),
        "frame3": lambda: x().where(more).agg(*sums),
        "frame4": lambda: x().where(place).agg(*sums),
        "atm1": lambda: e().groupBy("user_id").agg(F.count("*").alias("n")),
        "atm5": lambda: e().where("user_id = 42").agg(F.count("*").alias("n")),
    }


def main() -> None:
    from traceflow import workloads

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    raw: dict[str, DataFrame] = {t: spark.read.parquet(f"{DIR}/{t}.parquet") for t in ("lineitem", "events")}
    rows = {t: df.count() for t, df in raw.items()}
    size = {t: os.path.getsize(f"{DIR}/{t}.parquet") for t in raw}
    for f in (*raw.values(), workloads.QUERIES["frame1"](spark, DIR)):
        f.write.format("noop").mode("overwrite").save()  # warm-up
    for make in handwritten(spark).values():
        run(make())
    for n in (*FRAMES, *CELLS):
        run(workloads.QUERIES[n](spark, DIR))
    scan = {t: timed(lambda df=df: df) for t, df in raw.items()}
    build: dict[str, float] = {}
    build_by_hand: dict[str, float] = {}
    seconds = {n: timed(lambda n=n: workloads.QUERIES[n](spark, DIR), build, n) for n in [*FRAMES, *CELLS, *OTHERS]}
    by_hand = {n: timed(make, build_by_hand, n) for n, make in handwritten(spark).items()}
    rates = {}
    for n in [*FRAMES, *CELLS]:
        t = "lineitem" if n in FRAMES else "events"
        rates[n] = {"records_s": round(rows[t] / seconds[n]), "kb_s": round(size[t] / 1024 / seconds[n]), "slowdown_vs_raw": round(1 - scan[t] / seconds[n], 3)}
        rates[n] |= cpu_share(spark, lambda n=n: workloads.QUERIES[n](spark, DIR))
        if n in by_hand:
            rates[n]["overhead_vs_hand"] = round(seconds[n] / by_hand[n] - 1, 3)
            rates[n]["overhead_vs_hand_run_only"] = round((seconds[n] - build[n]) / (by_hand[n] - build_by_hand[n]) - 1, 3)
    out = {"metric": "workload_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in seconds.items()}, "sf": DIR.rpartition("sf")[2], "raw_scan": {k: round(v, 3) for k, v in scan.items()}, "rates": rates, "build": build, "raw_scan_cpu": {t: cpu_share(spark, lambda df=df: df) for t, df in raw.items()}, "state": states(spark), "ablations": ablations(spark)}
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    main()
