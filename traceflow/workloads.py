"""The workloads on the given tables: each a query over one of the record views, with SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from traceflow.flow import Flow, Graph, interleave
from traceflow.functions.aggregates import Agg, burstiness, count, mean, register_table_function, total
from traceflow.operators import bounded, lookback, relational
from traceflow.operators.index import SparseIndex
from traceflow.operators.order import with_position
from traceflow.plans import capacity
from traceflow.sources import records, tables
from traceflow.streaming import live

DAY, HOUR = 86_400_000_000, 3_600_000_000
QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}

FRAME = """(SELECT epoch_us(l_shipdate) AS t, l_linenumber * 16 + l_suppkey % 16 AS hdr, (l_linenumber * 16 + l_suppkey % 16) >> 4 AS mtype, l_returnflag AS control, l_linestatus AS nlpid, l_suppkey % 4 AS board,
 l_partkey % 8 AS line, l_orderkey % 24 AS chan, l_suppkey AS src, l_partkey AS dst, CAST(l_quantity AS BIGINT) AS len, CAST(round(l_discount * 100) AS INT) AS proto FROM lineitem)"""
CELL = "(SELECT epoch_us(ts) AS t, event_id AS pos, user_id AS vci, event_type AS vpi, value AS len FROM events)"
TURN = "(SELECT conv_id AS vci, turn, role, text, coalesce(sum(CASE WHEN role = 'assistant' THEN 1 ELSE 0 END) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS win FROM conversations)"


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return add


def one(flow: Flow) -> DataFrame:
    return flow.to("out").graph.run()["out"]


def cells(spark: SparkSession, d: str) -> Flow:
    return Graph().source(tables.cell(spark, d))


def frames(spark: SparkSession, d: str) -> Flow:
    return Graph().source(tables.frame(spark, d), dense=False)


def r6(c: str) -> F.Column:
    return F.round(F.col(c).cast("double"), 6).alias(c)


SUMS = {"n": count(), "bytes": total("len")}
STEPS = ("mtype = 3", "control = 'R' AND nlpid = 'F'", "board = 1 AND chan = 7")


def _frame(k: int):
    def run(spark, d):
        f = frames(spark, d)
        for p in STEPS[:k]:
            f = f.keep(p)
        return one(f.fold(**SUMS))

    return run


for _k in range(4):
    query(f"frame{_k + 1}", f"SELECT count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes FROM {FRAME} f" + (" WHERE " + " AND ".join(STEPS[:_k]) if _k else ""))(_frame(_k))


def _split_sql(keys: str, where: str, table: str = FRAME, out: str = "count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes") -> str:
    return f"SELECT {keys}, {out} FROM {table} f {where} GROUP BY {keys}"


@query("frame5", _split_sql("src, dst", "WHERE nlpid = 'F'"))
def frame5(spark, d):
    return one(frames(spark, d).keep("nlpid = 'F'").split("src", "dst").fold(**SUMS))


@query("frame6", _split_sql("board, line, chan", "WHERE nlpid = 'F'"))
def frame6(spark, d):
    return one(frames(spark, d).keep("nlpid = 'F'").split("board", "line", "chan").fold(**SUMS)).select(*[F.col(c).cast("bigint").alias(c) for c in ("board", "line", "chan")], "n", "bytes")


def two_formats(spark, d, *more: str) -> Flow:
    f = frames(spark, d)
    routed = f.keep("mtype = 3", "control = 'R'", "nlpid = 'F'").pick("proto", *more, ip_len="len")
    bridged = f.keep("mtype = 4", "control = 'A'", "nlpid = 'F'").pick("proto", *more, ip_len="(len + 14) - 14")
    return interleave(routed, bridged)


BOTH = "WHERE (mtype = 3 AND control = 'R' AND nlpid = 'F') OR (mtype = 4 AND control = 'A' AND nlpid = 'F')"


@query("frame7", f"SELECT count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes FROM {FRAME} f {BOTH}")
def frame7(spark, d):
    return one(two_formats(spark, d).fold(n=count(), bytes=total("ip_len")))


@query("frame8", _split_sql("board, chan", BOTH))
def frame8(spark, d):
    out = one(two_formats(spark, d, "board", "chan").split("board", "chan").fold(n=count(), bytes=total("ip_len")))
    return out.select(F.col("board").cast("bigint").alias("board"), F.col("chan").cast("bigint").alias("chan"), "n", "bytes")


@query("interleave_two_formats", f"SELECT t, proto, len AS ip_len FROM {FRAME} f {BOTH}")
def interleave_two_formats(spark, d):
    return one(two_formats(spark, d).pick("proto", "ip_len", t="__t"))


@query("recognize_protocols", f"SELECT CASE WHEN mtype = 3 THEN 'routed' ELSE 'bridged' END AS kind, count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes FROM {FRAME} f {BOTH} GROUP BY 1")
def recognize_protocols(spark, d):
    kinds = frames(spark, d).recognize({"routed": tables.ROUTED.when, "bridged": tables.BRIDGED.when})
    flows = [kinds[k].as_child(t).pick(kind=f"'{k}'", ip_len="ip_len") for k, t in (("routed", tables.ROUTED), ("bridged", tables.BRIDGED))]
    return one(interleave(*flows).split("kind").fold(n=count(), bytes=total("ip_len")))


@query("atm1", _split_sql("vci", "", CELL, "count(*) AS n"))
def atm1(spark, d):
    return one(cells(spark, d).split("vci").fold(n=count()))


@query("atm2", _split_sql("vci, vpi", "", CELL, "count(*) AS n"))
def atm2(spark, d):
    return one(cells(spark, d).split("vci", "vpi").fold(n=count()))


@query("atm5", f"SELECT count(*) AS n FROM {CELL} c WHERE vci = 42")
def atm5(spark, d):
    return one(cells(spark, d).keep("vci = 42").fold(n=count()))


@query("atm6", f"SELECT count(*) AS n FROM {CELL} c WHERE vci = 42 AND vpi = 'click'")
def atm6(spark, d):
    return one(cells(spark, d).keep("vci = 42").keep("vpi = 'click'").fold(n=count()))


@query("simple_batch_a", "SELECT epoch_us(ts) AS ts, user_id AS vci FROM events WHERE ts <= TIMESTAMP '2024-01-02'")
def simple_batch_a(spark, d):
    return one(cells(spark, d).pick("ts", "vci").keep("ts <= 1704153600000000"))


@query("simple_batch_b", "SELECT count(*) AS n, min(epoch_us(ts)) AS first_ts FROM events WHERE user_id > 5 AND user_id < 50")
def simple_batch_b(spark, d):
    return one(cells(spark, d).pick("ts", "vci").keep("vci > 5", "vci < 50").fold(n=count(), first_ts=Agg("min", "ts")))


@query("split_max_time", _split_sql("vci", "", CELL, "max(t) AS latest"))
def split_max_time(spark, d):
    return one(cells(spark, d).split("vci").fold(latest=Agg("max", "ts")))


def packets(spark, d) -> Flow:
    return Graph().source(tables.turn(spark, d)).split("vci").tumble(until="last").assemble("part", sep=" ", n_system=total("CASE WHEN role = 'system' THEN 1 ELSE 0 END"))


@query(
    "assemble_turns",
    f"SELECT vci, string_agg(text, ' ' ORDER BY turn) AS packet, count(*) AS n_parts, bool_or(role = 'assistant') AS complete, CAST(sum(CASE WHEN role = 'system' THEN 1 ELSE 0 END) AS BIGINT) AS n_system FROM {TURN} t GROUP BY vci, win",
)
def assemble_turns(spark, d):
    return one(packets(spark, d))


@query(
    "split_assemble_filter_count",
    f"SELECT vci, count(*) AS n FROM (SELECT vci, win FROM {TURN} t GROUP BY vci, win HAVING bool_or(role = 'assistant') AND bool_or(role = 'system')) p GROUP BY vci",
)
def split_assemble_filter_count(spark, d):
    return one(packets(spark, d).keep("complete").keep("n_system > 0").fold(n=count()))


@query("assemble_documents", "SELECT doc_id, md5(text) AS digest, CAST(ceil(strlen(text) / 48.0) AS BIGINT) AS n_parts FROM documents WHERE strlen(text) > 0")
def assemble_documents(spark, d):
    out = one(Graph().source(tables.fragment(spark, d)).split("vci").tumble(until="last").assemble("part", doc_id=Agg("max", "doc_id")))
    return out.select("doc_id", F.md5("packet").alias("digest"), "n_parts")


@query("nested_split", ORACLE_SQL["atm2"])
def nested_split(spark, d):
    """Every circuit, split again by path; a projection stands between the splits."""
    return one(cells(spark, d).split("vci").pick("vpi", "len").split("vpi").fold(n=count()))


query("nested_split_all", ORACLE_SQL["atm2"])(nested_split)


@query("partial_unsplit", f"SELECT vpi, round(avg(n), 6) AS mean_n FROM (SELECT vci, vpi, count(*) AS n FROM {CELL} c GROUP BY vci, vpi) x GROUP BY vpi")
def partial_unsplit(spark, d):
    return one(cells(spark, d).split("vci").split("vpi").fold(n=count()).unsplit("vci").fold(mean_n=mean("n"))).select("vpi", r6("mean_n"))


def _mux(op: str):
    def run(spark, d):
        return one(cells(spark, d).split("vci").fold(n=count()).unsplit().keep(f"n {op} 65").fold(circuits=count(), mean_n=mean("n"))).select("circuits", r6("mean_n"))

    return run


for _name, _op in (("mux_mean_lt", "<"), ("mux_mean_gt", ">")):
    query(_name, f"SELECT count(*) AS circuits, round(avg(n), 6) AS mean_n FROM (SELECT vci, count(*) AS n FROM {CELL} c GROUP BY vci) x WHERE n {_op} 65")(_mux(_op))


def _tumble(empty: str):
    def run(spark, d):
        out = one(cells(spark, d).tumble("1 h", empty=empty).keep("len > 100").fold(n=count(), mean_len=mean("len")))
        return out.select(F.col("__win").alias("win"), "n", r6("mean_len"))

    return run


query("tumble_large_drop", f"SELECT t // {HOUR} AS win, count(*) AS n, round(avg(len), 6) AS mean_len FROM {CELL} c WHERE len > 100 GROUP BY 1")(_tumble("drop"))
query("tumble_large_keep", f"SELECT t // {HOUR} AS win, count(*) FILTER (WHERE len > 100) AS n, round(avg(len) FILTER (WHERE len > 100), 6) AS mean_len FROM {CELL} c GROUP BY 1")(_tumble("keep"))


@query("tumble_rows", f"SELECT pos // 100 AS win, count(*) AS n, min(t) AS first_t FROM {CELL} c GROUP BY 1")
def tumble_rows(spark, d):
    return one(cells(spark, d).tumble(rows=100).fold(n=count(), first_t=Agg("min", "ts"))).withColumnRenamed("__win", "win")


@query(
    "tumble_until",
    f"SELECT win, count(*) AS n, max(t) AS last_t FROM (SELECT t, coalesce(sum(CASE WHEN vpi = 'purchase' THEN 1 ELSE 0 END) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS win FROM {CELL} c) x GROUP BY win",
)
def tumble_until(spark, d):
    return one(cells(spark, d).tumble(until="vpi = 'purchase'").fold(n=count(), last_t=Agg("max", "ts"))).withColumnRenamed("__win", "win")


@query("glide_since", f"SELECT pos, count(*) OVER (PARTITION BY seg ORDER BY pos) AS n FROM (SELECT pos, sum(CASE WHEN vpi = 'error' THEN 1 ELSE 0 END) OVER (ORDER BY pos) AS seg FROM {CELL} c) x")
def glide_since(spark, d):
    return one(cells(spark, d).glide(since="vpi = 'error'").fold(n=count(), pos=Agg("max", "__pos")))


@query("interarrival", f"SELECT pos, t - lag(t) OVER (ORDER BY pos) AS gap FROM {CELL} c QUALIFY gap IS NOT NULL")
def interarrival(spark, d):
    return one(cells(spark, d).glide(rows=2).fold(gap=Agg("diff", "ts"), pos=Agg("max", "__pos")))


@query("interarrival_by_split", f"SELECT vci, pos, t - lag(t) OVER (PARTITION BY vci ORDER BY pos) AS gap FROM {CELL} c QUALIFY gap IS NOT NULL")
def interarrival_by_split(spark, d):
    return one(cells(spark, d).split("vci").glide(rows=2).fold(gap=Agg("diff", "ts"), pos=Agg("max", "__pos")))


MOVING = f"SELECT pos, round(avg(len) OVER w, 4) AS mean_len, count(*) OVER w AS n, max(len) OVER w AS most FROM {CELL} c WINDOW w AS (ORDER BY pos ROWS BETWEEN 99 PRECEDING AND CURRENT ROW) QUALIFY n = 100"


def _form(form: str):
    def run(spark, d):
        # exact type for running totals: hundredths as integers
        out = one(cells(spark, d).glide(rows=100, form=form).fold(pos=Agg("max", "__pos"), mean_len=mean("CAST(len AS DECIMAL(20,6))"), n=count(), most=Agg("max", "len")))
        return out.select("pos", F.round(F.col("mean_len").cast("double"), 4).alias("mean_len"), "n", "most")

    return run


query("moving_mean_normal", MOVING)(_form("normal"))
query("moving_mean_incremental", MOVING)(_form("moving"))


@query("glide_span", f"SELECT pos, count(*) OVER (ORDER BY t RANGE BETWEEN {HOUR - 1} PRECEDING AND CURRENT ROW) AS n FROM {CELL} c")
def glide_span(spark, d):
    return one(cells(spark, d).glide(span="1 h").fold(n=count(), pos=Agg("own", "__pos")))


PREV = f"(SELECT *, lag(pos) OVER (PARTITION BY vci ORDER BY pos) AS before FROM {CELL} c)"


@query("recent_same_circuit", f"SELECT pos, vci, t AS ts FROM {PREV} x WHERE pos - before <= 100")
def recent_same_circuit(spark, d):
    return one(cells(spark, d).pick("vci", "ts", pos="__pos").lookback("vci", 100))


@query("recent_same_circuit_anti", f"SELECT pos, vci, t AS ts FROM {PREV} x WHERE before IS NULL OR pos - before > 100")
def recent_same_circuit_anti(spark, d):
    return one(cells(spark, d).pick("vci", "ts", pos="__pos").lookback("vci", 100, how="anti"))


PAIRS = f"SELECT a.vci, a.t AS now_ts, b.t AS then_ts FROM {CELL} a JOIN {CELL} b ON a.vci = b.vci AND b.pos < a.pos AND a.pos - b.pos <= 100"


def _pairs(impl: str):
    def run(spark, d):
        return one(cells(spark, d).lookback("vci", 100, how="pairs", emit={"vci": "now.vci", "now_ts": "now.ts", "then_ts": "then.ts"}, impl=impl))

    return run


query("recent_pairs_hash", PAIRS)(_pairs("hash"))
query("recent_pairs_loop", PAIRS)(_pairs("loop"))


@query("recent_theta", f"SELECT a.pos AS now_pos, b.pos AS then_pos FROM {CELL} a JOIN {CELL} b ON b.pos < a.pos AND a.pos - b.pos <= 10 AND a.len > 20 * b.len")
def recent_theta(spark, d):
    f = cells(spark, d).pick("len", pos="__pos")
    return one(f.lookback(None, 10, how="pairs", emit={"now_pos": "now.pos", "then_pos": "then.pos"}, where="now.len > 20 * then.len"))


@query(
    "previous_window_outlier",
    f"WITH s AS (SELECT t // {DAY} AS w, avg(len) AS m, stddev_samp(len) AS s FROM {CELL} c GROUP BY 1) SELECT c.pos, c.vci FROM {CELL} c JOIN s ON c.t // {DAY} = s.w + 1 WHERE c.len > s.m + 3 * s.s",
)
def previous_window_outlier(spark, d):
    stats = {"m": F.avg("len"), "sd": F.stddev_samp("len")}
    return lookback.previous_window(tables.cell(spark, d), DAY, stats, "len > m + 3 * sd").select(F.col("__pos").alias("pos"), "vci")


@query("file_window_events", f"SELECT pos, vci FROM {CELL} c WHERE vci % 10 = 0")
def file_window_events(spark, d):
    df = tables.cell(spark, d)
    listed = df.select("vci").where("vci % 10 = 0")
    return lookback.from_list(df, listed, "vci").select(F.col("__pos").alias("pos"), "vci")


@query("file_window_suppliers", "SELECT count(*) AS n FROM lineitem WHERE l_suppkey IN (SELECT s_suppkey FROM supplier WHERE s_acctbal < 0)")
def file_window_suppliers(spark, d):
    listed = tables.table(spark, d, "supplier").where("s_acctbal < 0").select(F.col("s_suppkey").alias("src"))
    return lookback.from_list(tables.frame(spark, d), listed, "src").agg(F.count("*").alias("n"))


CLICK = f"(SELECT *, row_number() OVER (ORDER BY pos) - 1 AS r FROM {CELL} c WHERE vpi = 'click')"


@query("filtered_tumble_rows", f"SELECT r // 100 AS win, count(*) AS n, min(t) AS first_t FROM {CLICK} x GROUP BY 1")
def filtered_tumble_rows(spark, d):
    """Windows count the records of the stream at hand: here what the filter left."""
    return one(cells(spark, d).keep("vpi = 'click'").tumble(rows=100).fold(n=count(), first_t=Agg("min", "ts"))).withColumnRenamed("__win", "win")


@query("filtered_glide_rows", f"SELECT pos, round(sum(len) OVER w, 4) AS s, count(*) OVER w AS n FROM {CLICK} x WINDOW w AS (ORDER BY pos ROWS BETWEEN 99 PRECEDING AND CURRENT ROW) QUALIFY n = 100")
def filtered_glide_rows(spark, d):
    return one(cells(spark, d).keep("vpi = 'click'").glide(rows=100).fold(pos=Agg("max", "__pos"), s=total("len"), n=count())).select("pos", F.round("s", 4).alias("s"), "n")


@query("filtered_interarrival", f"SELECT pos, t - lag(t) OVER (ORDER BY pos) AS gap FROM {CLICK} x QUALIFY gap IS NOT NULL")
def filtered_interarrival(spark, d):
    return one(cells(spark, d).keep("vpi = 'click'").glide(rows=2).fold(gap=Agg("diff", "ts"), pos=Agg("max", "__pos")))


RECENT = f"(SELECT *, r - lag(r) OVER (PARTITION BY vci ORDER BY pos) AS back FROM {CLICK} x)"


@query("filtered_lookback_semi", f"SELECT pos, vci FROM {RECENT} y WHERE back <= 100")
def filtered_lookback_semi(spark, d):
    return one(cells(spark, d).keep("vpi = 'click'").pick("vci", pos="__pos").lookback("vci", 100))


@query("filtered_lookback_anti", f"SELECT pos, vci FROM {RECENT} y WHERE back IS NULL OR back > 100")
def filtered_lookback_anti(spark, d):
    return one(cells(spark, d).keep("vpi = 'click'").pick("vci", pos="__pos").lookback("vci", 100, how="anti"))


@query("filtered_lookback_pairs", f"SELECT a.vci, a.pos AS now_pos, b.pos AS then_pos FROM {CLICK} a JOIN {CLICK} b ON a.vci = b.vci AND b.r < a.r AND a.r - b.r <= 100")
def filtered_lookback_pairs(spark, d):
    f = cells(spark, d).keep("vpi = 'click'").pick("vci", pos="__pos")
    return one(f.lookback("vci", 100, how="pairs", emit={"vci": "now.vci", "now_pos": "now.pos", "then_pos": "then.pos"}))


@query("lookback_by_split", f"SELECT pos, vci, vpi FROM (SELECT *, k - lag(k) OVER (PARTITION BY vpi, vci ORDER BY pos) AS back FROM (SELECT *, row_number() OVER (PARTITION BY vpi ORDER BY pos) AS k FROM {CELL} c) x) y WHERE back <= 20")
def lookback_by_split(spark, d):
    """The window holds the last records of the substream."""
    return one(cells(spark, d).pick("vci", "vpi", pos="__pos").split("vpi").lookback("vci", 20)).select("pos", "vci", "vpi")


@query("keyed_tumble_rows", f"SELECT vci, k // 10 AS win, count(*) AS n, min(t) AS first_t FROM (SELECT *, row_number() OVER (PARTITION BY vci ORDER BY pos) - 1 AS k FROM {CELL} c) x GROUP BY 1, 2")
def keyed_tumble_rows(spark, d):
    return one(cells(spark, d).split("vci").tumble(rows=10).fold(n=count(), first_t=Agg("min", "ts"))).withColumnRenamed("__win", "win")


@query("keyed_glide_rows", f"SELECT vpi, pos, max(len) OVER w AS most, count(*) OVER w AS n FROM {CELL} c WINDOW w AS (PARTITION BY vpi ORDER BY pos ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) QUALIFY n = 50")
def keyed_glide_rows(spark, d):
    return one(cells(spark, d).split("vpi").glide(rows=50).fold(pos=Agg("max", "__pos"), most=Agg("max", "len"), n=count()))


@query("keyed_glide_span", f"SELECT vpi, pos, count(*) OVER (PARTITION BY vpi ORDER BY t RANGE BETWEEN {HOUR - 1} PRECEDING AND CURRENT ROW) AS n FROM {CELL} c")
def keyed_glide_span(spark, d):
    return one(cells(spark, d).split("vpi").glide(span="1 h").fold(n=count(), pos=Agg("own", "__pos")))


@query("keyed_tumble_until", f"SELECT vci, win, count(*) AS n, max(t) AS last_t FROM (SELECT vci, t, CAST(coalesce(sum(CASE WHEN vpi = 'purchase' THEN 1 ELSE 0 END) OVER (PARTITION BY vci ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS win FROM {CELL} c) x GROUP BY 1, 2")
def keyed_tumble_until(spark, d):
    return one(cells(spark, d).split("vci").tumble(until="vpi = 'purchase'").fold(n=count(), last_t=Agg("max", "ts"))).withColumnRenamed("__win", "win")


RANKED = f"(SELECT t, len, (row_number() OVER (ORDER BY t, hdr, control, nlpid, board, line, chan, src, dst, proto, len) - 1) // 100 AS win FROM {FRAME} f)"


@query("frame_tumble_rows", f"SELECT win, min(t) AS first_t, max(t) AS last_t, count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes FROM {RANKED} x GROUP BY win")
def frame_tumble_rows(spark, d):
    """A source whose positions only order its records: they are ranked before they are counted."""
    out = one(frames(spark, d).pick("hdr", "control", "nlpid", "board", "line", "chan", "src", "dst", "proto", "len", t="__t").tumble(rows=100).fold(first_t=Agg("min", "t"), last_t=Agg("max", "t"), n=count(), bytes=total("len")))
    return out.withColumnRenamed("__win", "win")


@query("interleaved_interarrival", f"SELECT pos, t - lag(t) OVER (ORDER BY pos, k) AS gap FROM (SELECT pos, t, 0 AS k FROM {CELL} c WHERE vpi = 'click' UNION ALL SELECT pos, t, 1 AS k FROM {CELL} c WHERE len > 500) x QUALIFY gap IS NOT NULL")
def interleaved_interarrival(spark, d):
    """A record that both branches let pass counts twice."""
    f = cells(spark, d)
    return one(interleave(f.keep("vpi = 'click'").pick("ts"), f.keep("len > 500").pick("ts")).glide(rows=2).fold(gap=Agg("diff", "ts"), pos=Agg("max", "__pos")))


SCALES = (("minute", 60_000_000), ("hour", HOUR), ("day", DAY))


@query("burst_scales", " UNION ALL ".join(f"SELECT '{n}' AS scale, t // {w} AS win, count(*) AS n, round(avg(len), 6) AS mean_len FROM {CELL} c GROUP BY t // {w}" for n, w in SCALES))
def burst_scales(spark, d):
    """The finest scale is folded from the records, the coarser ones from the finer."""
    fine = tables.cell(spark, d).groupBy(F.floor(F.col("__t") / SCALES[0][1]).alias("win")).agg(F.count("len").alias("n"), F.sum("len").alias("s"))
    ratio = F.array(*[F.struct(F.lit(n).alias("scale"), F.lit(w // SCALES[0][1]).alias("k")) for n, w in SCALES])
    spread = fine.withColumn("x", F.explode(ratio)).select("x.scale", F.floor(F.col("win") / F.col("x.k")).alias("win"), "n", "s")
    return spread.groupBy("scale", "win").agg(F.sum("n").alias("n"), F.round(F.sum("s") / F.sum("n"), 6).alias("mean_len"))


@query(
    "burst_measures",
    f"SELECT round(max(n) / avg(n), 6) AS peak_to_mean, round(var_samp(n) / avg(n), 6) AS dispersion, round(stddev_samp(n) / avg(n), 6) AS variation FROM (SELECT count(*)::DOUBLE AS n FROM {CELL} c GROUP BY t // {HOUR}) x",
)
def burst_measures(spark, d):
    hours = one(cells(spark, d).tumble("1 h").fold(n=count()))
    return hours.agg(*[F.round(c, 6).alias(n) for n, c in burstiness("n").items()])


@query("utilization_compare", f"SELECT win, round(bytes, 4) AS bytes, coalesce(round(bytes - lag(bytes) OVER (ORDER BY win), 4), 0) AS delta FROM (SELECT t // {HOUR} AS win, sum(len) AS bytes FROM {CELL} c GROUP BY 1) x")
def utilization_compare(spark, d):
    """Neighbouring windows meet by a join on the window number: no window over the whole stream."""
    now = one(cells(spark, d).tumble("1 h").fold(bytes=total("len"))).withColumnRenamed("__win", "win")
    last = relational.last_before(now, "win")
    return last.select("win", F.round("bytes", 4).alias("bytes"), F.coalesce(F.round(F.col("bytes") - F.col("bytes_before"), 4), F.lit(0.0)).alias("delta"))


FLAG = """WITH d AS (SELECT doc_id, source, lang, strlen(text) AS b, CAST(ceil(strlen(text) / 48.0) AS BIGINT) AS n FROM documents WHERE source <> 'src0' AND strlen(text) > 0),
 e AS (SELECT *, CAST(sum(n) OVER (PARTITION BY source ORDER BY doc_id) AS BIGINT) AS closes FROM d)
 SELECT closes // 100 AS win, count(*) FILTER (WHERE lang = 'de') AS n_de, round(avg(b), 6) AS mean_len FROM e GROUP BY 1"""


def _packets(spark, d) -> Flow:
    cellsd = Graph().source(tables.fragment(spark, d)).keep("vci <> 'src0'").split("vci")
    return cellsd.tumble(until="last").assemble("part", proto=Agg("max", "proto")).unsplit()


@query("flagship", FLAG)
def flagship(spark, d):
    """Drop one circuit, split, assemble packets, join back, and per interval count one protocol and average the packet length: both from one aggregate."""
    out = one(_packets(spark, d).tumble(span=100).fold(n_de=Agg("count", "CASE WHEN proto = 'de' THEN 1 END"), mean_len=mean("octet_length(packet)")))
    return out.select(F.col("__win").alias("win"), "n_de", r6("mean_len"))


@query("shared_batch", " UNION ALL ".join([
    f"SELECT 'all' AS result, '{{}}' AS key, CAST(-1 AS BIGINT) AS win, count(*)::DOUBLE AS n, round(avg(len), 6) AS m FROM {CELL} c",
    f"SELECT 'clicks' AS result, '{{\"vci\":\"' || vci || '\"}}' AS key, CAST(-1 AS BIGINT) AS win, count(*)::DOUBLE AS n, NULL AS m FROM {CELL} c WHERE vpi = 'click' GROUP BY vci",
    f"SELECT 'days' AS result, '{{}}' AS key, t // {DAY} AS win, count(*)::DOUBLE AS n, round(avg(len), 6) AS m FROM {CELL} c WHERE len > 100 GROUP BY t // {DAY}",
]))
def shared_batch(spark, d):
    """Three related queries in one pass: one scan, one aggregate."""
    f = cells(spark, d)
    f.fold(n=count(), m=mean("len")).to("all")
    f.keep("vpi = 'click'").split("vci").fold(n=count()).to("clicks")
    f.tumble("1 d").keep("len > 100").fold(n=count(), m=mean("len")).to("days")
    return f.graph.shared().select("result", "key", F.coalesce("win", F.lit(-1)).cast("bigint").alias("win"), F.col("measures")["n"].alias("n"), F.round(F.try_element_at("measures", F.lit("m")), 6).alias("m"))


@query(
    "mixed_batch",
    f"""SELECT 'days' AS result, t // {DAY} AS a, count(*) AS b FROM {CELL} c GROUP BY t // {DAY} UNION ALL SELECT 'none', NULL, 0
 UNION ALL SELECT 'paths', length(vpi), count(*) FROM {CELL} c GROUP BY vpi UNION ALL SELECT 'recent', vci, pos FROM {PREV} x WHERE pos - before <= 100""",
)
def mixed_batch(spark, d):
    """Folds, a look-back and a result without any record in one typed table; the folds share one scan and one aggregate."""
    f = cells(spark, d)
    f.tumble("1 d").fold(n=count()).to("days")
    f.keep("vci < -1").fold(n=count()).to("none")
    f.split("vpi").fold(n=count()).to("paths")
    f.pick("vci", pos="__pos").lookback("vci", 100).to("recent")
    b = f.graph.batch()
    a = F.coalesce("days.__win", F.length("paths.vpi").cast("long"), "recent.vci")
    return b.select("result", a.alias("a"), F.coalesce("days.n", "none.n", "paths.n", "recent.pos").alias("b"))


FIG = FLAG.replace("SELECT closes // 100 AS win, count(*) FILTER (WHERE lang = 'de') AS n_de, round(avg(b), 6) AS mean_len FROM e GROUP BY 1", "")


@query("figure1_batch", FIG + "SELECT 'mean' AS result, closes // 100 AS win, round(avg(b), 6) AS v FROM e GROUP BY ALL UNION ALL SELECT 'de' AS result, closes // 100 AS win, count(*)::DOUBLE AS v FROM e WHERE lang = 'de' GROUP BY ALL")
def figure1_batch(spark, d):
    """The two results of the flagship as two queries with a common prefix: fragments are read and assembled once."""
    f = _packets(spark, d)
    f.tumble(span=100).keep("proto = 'de'").fold(v=count()).to("de")
    f.tumble(span=100).fold(v=mean("octet_length(packet)")).to("mean")
    return f.graph.shared().select("result", "win", F.round(F.col("measures")["v"], 6).alias("v"))


@query("burst_by_circuit", f"SELECT vci, t // {DAY} AS win, count(*) AS n, max(len) AS most FROM {CELL} c GROUP BY 1, 2")
def burst_by_circuit(spark, d):
    return one(cells(spark, d).split("vci").tumble("1 d").fold(n=count(), most=Agg("max", "len"))).withColumnRenamed("__win", "win")


@query("length_distribution", f"SELECT least(floor(len / 50), 20)::BIGINT AS bin, count(*) AS n FROM {CELL} c GROUP BY 1")
def length_distribution(spark, d):
    return one(cells(spark, d).pick(bin="CAST(least(floor(len / 50), 20) AS BIGINT)").split("bin").fold(n=count()))


@query(
    "recent_in_other_stream",
    f"""WITH p AS (SELECT pos, vci, row_number() OVER (ORDER BY pos) - 1 AS r FROM {CELL} c WHERE vpi = 'purchase'), e AS (SELECT pos, vci, (SELECT count(*) FROM p WHERE p.pos < c.pos) AS q FROM {CELL} c WHERE vpi = 'error')
 SELECT pos, vci FROM e WHERE EXISTS (SELECT 1 FROM p WHERE p.vci = e.vci AND p.r >= e.q - 50 AND p.r < e.q)""",
)
def recent_in_other_stream(spark, d):
    df = tables.cell(spark, d)
    hit = lookback.semi_across(df.where("vpi = 'error'"), df.where("vpi = 'purchase'"), "vci", 50)
    return hit.select(F.col("__pos").alias("pos"), "vci")


LO, HI = 1704866400000000, 1704888000000000


RATIO = 64 * 128
_stored: dict[tuple[str, int], str] = {}


def stored_index(spark: SparkSession, d: str, ratio: int) -> SparseIndex:
    """The index of a table's events, built once for each session and read from then on."""
    if (d, ratio) not in _stored or not SparseIndex.is_there(spark, _stored[d, ratio]):
        _stored[d, ratio] = SparseIndex.store(tables.cell(spark, d), ratio)
    return SparseIndex.read(spark, _stored[d, ratio], ratio)


@query("index_range", f"SELECT pos, t FROM {CELL} c WHERE t >= {LO} AND t <= {HI}")
def index_range(spark, d):
    found = stored_index(spark, d, RATIO).scan(tables.cell(spark, d), LO, HI)
    return found.select(F.col("__pos").alias("pos"), F.col("__t").alias("t"))


RATIOS = (64 * 16, 64 * 128, 64 * 1024)


@query("index_overscan", " UNION ALL ".join(f"SELECT {r} AS ratio, (SELECT count(*) FROM {CELL} c WHERE t >= {LO} AND t <= {HI}) AS wanted, true AS within" for r in RATIOS))
def index_overscan(spark, d):
    """For several ratios the records wanted, and whether what is read beside them stays within the bytes of one index entry at either end."""
    out = None
    for ratio in RATIOS:
        a = stored_index(spark, d, ratio).overscan(tables.cell(spark, d), LO, HI)
        row = a.select(F.lit(ratio).alias("ratio"), "wanted", (F.col("beside") * 64 <= 2 * ratio).alias("within"))
        out = row if out is None else out.unionByName(row)
    return out


@query("time_range", f"SELECT pos, len FROM {CELL} c WHERE t >= {LO} AND t < {HI}")
def time_range(spark, d):
    """A range of the clock reaches the Parquet scan as a filter on the raw time."""
    return one(cells(spark, d).pick("len", pos="__pos").keep(f"__t >= {LO}", f"__t < {HI}"))


@query("position_two_pass", "SELECT event_id, row_number() OVER (ORDER BY ts, event_id) - 1 AS position FROM events")
def position_two_pass(spark, d):
    df = tables.cell(spark, d).withColumnRenamed("__pos", "event_id")
    return with_position(df, ["__t", "event_id"], F.floor(F.col("__t") / HOUR), "position").select("event_id", "position")


@query("capacity_report")
def capacity_report(spark, d):
    f = cells(spark, d)
    f.split("vci").fold(n=count()).to("by_circuit")
    f.glide(span="1 h").fold(m=mean("len")).to("hourly")
    f.lookback("vci", 100).to("recent")
    f.split("ts").fold(n=count()).to("misuse")
    f.graph.sort = "ts"
    f.graph.sources = {k: (df, "ts", True) for k, (df, *_) in f.graph.sources.items()}
    return capacity.estimate(f.graph)


@query("overflow_fixed", f"SELECT count(*) FILTER (WHERE r <= 10) AS kept, count(*) FILTER (WHERE r > 10) AS dropped FROM (SELECT row_number() OVER (PARTITION BY t // {HOUR} ORDER BY pos) AS r FROM {CELL} c) x")
def overflow_fixed(spark, d):
    return bounded.tumbling(tables.cell(spark, d), HOUR, 10).agg(F.count_if("kept").alias("kept"), F.count_if(~F.col("kept")).alias("dropped"))


BUFFER = f"""WITH RECURSIVE x AS (SELECT vpi, pos, t, row_number() OVER (PARTITION BY vpi ORDER BY pos) AS r FROM {CELL} c),
 s AS (SELECT DISTINCT vpi, 0::BIGINT AS r, -1::BIGINT AS pos, []::BIGINT[] AS held, FALSE AS kept FROM x
 UNION ALL SELECT x.vpi, x.r, x.pos, CASE WHEN len(h.held) < 5 THEN list_append(h.held, x.t) ELSE h.held END, len(h.held) < 5
 FROM (SELECT s.vpi, s.r, x.t AS now, list_filter(s.held, lambda e: e > x.t - {HOUR}) AS held FROM s JOIN x ON x.vpi = s.vpi AND x.r = s.r + 1) h JOIN x ON x.vpi = h.vpi AND x.r = h.r + 1)"""


@query("overflow_glide", BUFFER + " SELECT vpi, pos, len(held)::BIGINT AS n FROM s WHERE kept")
def overflow_glide(spark, d):
    """A moving window whose buffer holds five records a path: those dropped are in no window."""
    return one(cells(spark, d).pick("vpi", pos="__pos").split("vpi").glide(span="1 h", max_rows=5).fold(pos=Agg("last", "pos"), n=count()))


@query("overflow_moving", BUFFER + " SELECT vpi, count(*) FILTER (WHERE kept) AS kept, count(*) FILTER (WHERE NOT kept) AS dropped FROM s WHERE r > 0 GROUP BY vpi")
def overflow_moving(spark, d):
    return bounded.moving(tables.cell(spark, d), HOUR, 5, ("vpi",)).groupBy("vpi").agg(F.count_if("kept").alias("kept"), F.count_if(~F.col("kept")).alias("dropped"))


PARSED = "SELECT epoch_us(ts) AS t, event_id AS pos, CAST(user_id AS INT) AS vci, CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END AS kind, value AS len FROM events"


def _parse(how: str, read):
    return lambda spark, d: read(records.encoded(tables.cell(spark, d), how)).select("t", "pos", "vci", "kind", "len")


for _how, _read in (("fixed", records.fixed), ("varlen", records.varlen), ("framed", records.framed)):
    query(f"parse_{_how}", PARSED)(_parse(_how, _read))


@query("stream_split", ORACLE_SQL["atm1"])
def stream_split(spark, d):
    return live.collect(live.split_fold(live.replay(tables.cell(spark, d), 5, "cells"), ["vci"], {"n": count()}), "complete")


@query("stream_tumble", f"SELECT t // {DAY} AS win, count(*) AS n FROM {CELL} c WHERE len > 100 GROUP BY 1")
def stream_tumble(spark, d):
    stream = live.replay(tables.cell(spark, d), 5, "cells").where("len > 100")
    return live.collect(live.tumble_fold(stream, "1 d", {"n": count()}), "complete").withColumnRenamed("__win", "win")


@query("stream_recent", f"SELECT pos, vci FROM {PREV} x WHERE pos - before <= 100")
def stream_recent(spark, d):
    return live.collect(live.lookback_semi(live.replay(tables.cell(spark, d), 5, "cells"), "vci", 100), "append").select(F.col("__pos").alias("pos"), "vci")


@query("stream_assemble", "SELECT source AS vci, md5(text) AS digest, CAST(ceil(strlen(text) / 48.0) AS BIGINT) AS n_parts FROM documents WHERE strlen(text) > 0")
def stream_assemble(spark, d):
    out = live.collect(live.assemble(live.replay(tables.fragment(spark, d), 3, "fragments"), "vci", "part", "last"), "append")
    return out.select("vci", F.md5("packet").alias("digest"), "n_parts")


@query("top_circuits", f"SELECT vci, count(*) AS n FROM {CELL} c GROUP BY vci ORDER BY n DESC, vci LIMIT 10")
def top_circuits(spark, d):
    return one(cells(spark, d).split("vci").fold(n=count())).orderBy(F.desc("n"), "vci").limit(10)


@query("grouping_sets", f"SELECT coalesce(vci, -1) AS vci, coalesce(vpi, 'all') AS vpi, count(*) AS n FROM {CELL} c GROUP BY GROUPING SETS ((vci, vpi), (vpi), ())")
def grouping_sets(spark, d):
    return relational.grouping_sets(tables.cell(spark, d), [("vci", "vpi"), ("vpi",), ()], {"n": F.count("*")}).select(F.coalesce("vci", F.lit(-1)).cast("bigint").alias("vci"), F.coalesce("vpi", F.lit("all")).alias("vpi"), "n")


@query("dimension_lookup", "SELECT n_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def dimension_lookup(spark, d):
    s = tables.table(spark, d, "supplier").join(tables.table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return tables.frame(spark, d).join(s, F.col("src") == F.col("s_suppkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("as_of_join", "SELECT a.event_id AS pos, b.event_id AS purchase FROM (SELECT * FROM events WHERE event_type = 'error') a ASOF JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def as_of_join(spark, d):
    df = tables.cell(spark, d)
    right = df.where("vpi = 'purchase'").select("vci", "__t", F.col("__pos").alias("purchase"))
    return relational.as_of(df.where("vpi = 'error'").select("vci", "__t", F.col("__pos").alias("pos")), right, ["vci"], "__t", ["purchase"]).where("purchase IS NOT NULL").select("pos", "purchase")


@query("query_text", ORACLE_SQL["nested_split"])
def query_text(spark, d):
    from traceflow.text import compile_text

    g = compile_text("source cells\nfrom cells | split vci | pick vpi, len | split vpi | fold n=count() -> out", {"cells": tables.cell(spark, d)})
    return g.run()["out"]


@query("scales_of_graph", ORACLE_SQL["burst_scales"])
def scales_of_graph(spark, d):
    out = one(cells(spark, d).scales(dict(SCALES), n=Agg("count", "len"), mean_len=mean("len")))
    return out.select("scale", F.col("__win").alias("win"), "n", r6("mean_len"))


@query("successive_by_split", f"SELECT vpi, win, n, lag(n) OVER (PARTITION BY vpi ORDER BY win) AS n_before FROM (SELECT vpi, t // {HOUR} AS win, count(*) AS n FROM {CELL} c GROUP BY ALL) x")
def successive_by_split(spark, d):
    return one(cells(spark, d).split("vpi").tumble("1 h").fold(n=count()).successive()).withColumnRenamed("__win", "win")


@query("outliers_of_graph", ORACLE_SQL["previous_window_outlier"])
def outliers_of_graph(spark, d):
    return one(cells(spark, d).outliers("1 d", "len > m + 3 * sd", m=mean("len"), sd=Agg("stddev", "len")).pick("vci", pos="__pos"))


@query("recent_of_graph", ORACLE_SQL["recent_in_other_stream"])
def recent_of_graph(spark, d):
    f = cells(spark, d)
    return one(f.keep("vpi = 'error'").recent_in(f.keep("vpi = 'purchase'"), "vci", 50).pick("vci", pos="__pos"))


@query("listed_of_graph", ORACLE_SQL["file_window_events"])
def listed_of_graph(spark, d):
    f = cells(spark, d)
    f.graph.preload("tens", tables.cell(spark, d).select("vci").where("vci % 10 = 0"))
    return one(f.listed("tens", "vci").pick("vci", pos="__pos"))


WORDS = "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS word FROM conversations) x GROUP BY word"


@query("expand_words", WORDS)
def expand_words(spark, d):
    """Each record becomes several: a table-valued operator as an expression."""
    return one(Graph().source(tables.turn(spark, d)).expand("transform(split(part, ' '), w -> struct(w AS word))").split("word").fold(n=count()))


class SplitWords:
    def eval(self, text: str):
        for word in [] if text is None else text.split(" "):
            yield (word,)


@query("expand_words_function", WORDS)
def expand_words_function(spark, d):
    """The same by a table function of the user."""
    register_table_function("words", SplitWords, "word string")
    return one(Graph().source(tables.turn(spark, d)).expand(function="words", args=("part",)).split("word").fold(n=count()))


@query("text_windows", ORACLE_SQL["previous_window_outlier"] + f" UNION ALL SELECT pos, vci FROM {PREV} x WHERE pos - before <= 100")
def text_windows(spark, d):
    from traceflow.text import compile_text

    g = compile_text(
        """source cells
from cells | outliers span=1d predicate="len > m + 3 * sd" ; m=mean(len) sd=stddev(len) | pick vci, pos=__pos -> odd
from cells | lookback key=vci rows=100 | pick vci, pos=__pos -> recent""",
        {"cells": tables.cell(spark, d)},
    )
    out = g.run()
    return out["odd"].select("pos", "vci").unionByName(out["recent"].select("pos", "vci"))


@query("stream_flagship", FLAG)
def stream_flagship(spark, d):
    """The flagship live, in two queries: packets are assembled as their fragments come, and counted from there."""
    parts = live.replay(tables.fragment(spark, d).where("vci <> 'src0'"), 4, "flagship")
    packets = live.relay(live.assemble(parts, "vci", "part", "last", ("proto",)))
    sizes = packets.select("__t", "proto", F.octet_length("packet").alias("size"))
    counted = live.tumble_fold(sizes, "100 us", {"n_de": Agg("count", "CASE WHEN proto = 'de' THEN 1 END"), "mean_len": mean("size")})
    return live.collect(counted, "complete").select(F.col("__win").alias("win"), "n_de", r6("mean_len"))
