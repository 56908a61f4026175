"""The given tables as record streams. Pure projections; times are microseconds since the epoch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from traceflow.functions.types import BitField, RecordType
from traceflow.operators.order import prefix_sum

FRAME = RecordType("frame", (("hdr", "int"), ("control", "string"), ("nlpid", "string")), derived=(BitField("mtype", "hdr", 4, 4),))
ROUTED = RecordType("routed", (), parent=FRAME, when="mtype = 3 AND control = 'R' AND nlpid = 'F'", computed=(("ip_len", "len"),))
BRIDGED = RecordType("bridged", (), parent=FRAME, when="mtype = 4 AND control = 'A' AND nlpid = 'F'", computed=(("raw_len", "len + 14"), ("ip_len", "raw_len - 14")))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cell(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = "unix_micros(CAST(ts AS TIMESTAMP))"
    return table(spark, sf_dir, "events").selectExpr(
        f"{t} AS __t", "event_id AS __pos", f"{t} AS ts", "user_id AS vci", "event_type AS vpi", "value AS len", "CAST(get_json_object(props, '$.k') AS INT) AS k", "ts AS __raw"
    )


def frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The position is the time: it orders the records and does not count them."""
    t = "unix_micros(CAST(l_shipdate AS TIMESTAMP))"
    return FRAME.view(
        table(spark, sf_dir, "lineitem").selectExpr(
            f"{t} AS __t",
            f"{t} AS __pos",
            "CAST(l_linenumber * 16 + l_suppkey % 16 AS INT) AS hdr",
            "l_returnflag AS control",
            "l_linestatus AS nlpid",
            "CAST(l_suppkey % 4 AS INT) AS board",
            "CAST(l_partkey % 8 AS INT) AS line",
            "CAST(l_orderkey % 24 AS INT) AS chan",
            "l_suppkey AS src",
            "l_partkey AS dst",
            "CAST(round(l_discount * 100) AS INT) AS proto",
            "CAST(l_quantity AS BIGINT) AS len",
        )
    )


def fragment(spark: SparkSession, sf_dir: str, width: int = 48) -> DataFrame:
    """Texts cut into fragments of `width` bytes; the documents of a source follow each other on its circuit, and a circuit's clock ticks once a fragment."""
    d = table(spark, sf_dir, "documents").select("doc_id", "source", "lang", F.encode("text", "UTF-8").alias("raw"))
    d = d.withColumn("n", F.ceil(F.octet_length("raw") / width).cast("bigint"))
    summed = prefix_sum(d.select("doc_id", "source", "n"), F.col("n"), "s", pos="doc_id", keys=("source",))
    starts = summed.select("doc_id", "source", (F.col("s") - F.col("n")).alias("base"))  # ids and counts only; texts are not shuffled by source
    cut = d.join(starts, ["doc_id", "source"]).where("n > 0").withColumn("i", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("n"))))
    c = F.col("base") + F.col("i")
    return cut.select(
        c.alias("__t"), c.alias("__pos"), c.alias("c"), F.col("source").alias("vci"), "doc_id", F.expr(f"substring(raw, CAST((i - 1) * {width} + 1 AS INT), {width})").alias("part"), (F.col("i") == F.col("n")).alias("last"), F.col("lang").alias("proto")
    )


def turn(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "conversations")
    return t.select(F.col("turn").alias("__t"), F.col("turn").alias("__pos"), F.col("conv_id").alias("vci"), F.col("turn"), F.col("role"), (F.col("role") == "assistant").alias("last"), F.col("text").alias("part"))
