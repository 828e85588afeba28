"""The experiment workloads: series of the given tables, with the shapes of the reference's datasets.

Each workload gives rows ``series_id, pos, t, v`` (v integral). ``SQL`` says the same for DuckDB, as the oracle
of everything that decodes a workload.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from specres.plans.series import BLOCK, rows_to_blocks, two_pass_rank
from specres.sources.tables import load, stage

LINE_MEASURES = (("l_quantity", 0), ("l_extendedprice", 2), ("l_discount", 2), ("l_tax", 2))
LINE_ORDER = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_linestatus", "l_shipdate")


@dataclass(frozen=True)
class Workload:
    name: str
    stands_for: str
    category: str
    rows: Callable[[SparkSession, str], DataFrame]
    sql: str
    k: int = 2


def _ranked(df: DataFrame, *order: str) -> DataFrame:
    return two_pass_rank(df, "series_id", order)


def _out(df: DataFrame) -> DataFrame:
    t = F.col("t") if "t" in df.columns else F.lit(None)
    return df.select("series_id", "pos", t.cast("long").alias("t"), F.col("v").cast("long").alias("v"))


def _cents(x: str):
    return F.rint(F.col(x) * 100)


def _tone(period: int, harmonic: int = 1):
    return F.sin(F.lit(2.0) * F.pi() * F.lit(harmonic) * F.col("pos") / F.lit(period))


def _w1(spark, d):
    e = load(spark, d, "events", "event_id", "user_id", "value").select((F.col("user_id") % 16).cast("string").alias("series_id"), "event_id", "value")
    return _out(_ranked(e, "event_id").withColumn("v", F.rint(100 * (20 + 12 * _tone(73) + 0.02 * F.col("value")))))


def _w2(spark, d):
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_totalprice").select((F.col("o_custkey") % 29).cast("string").alias("series_id"), "o_orderkey", "o_totalprice")
    v = F.rint(1000 * (_tone(32) + 0.3 * _tone(32, 3) + 0.1 * _tone(32, 5)) + 0.01 * (F.col("o_totalprice") % 1000))
    return _out(_ranked(o, "o_orderkey").withColumn("v", v))


def _w3(spark, d):
    p = load(spark, d, "part", "p_partkey", "p_retailprice").select(F.lit("part").alias("series_id"), "p_partkey", _cents("p_retailprice").alias("v"))
    return _out(_ranked(p, "p_partkey"))


def _w4(spark, d):
    e = load(spark, d, "events", "ts", "event_type")
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    days = e.agg(F.min(F.date_trunc("day", "ts")).alias("day0"), F.max(F.date_trunc("day", "ts")).alias("day1"))  # one row: the calendar's first and last day
    hour = F.floor((micros("ts") - micros("day0")) / F.lit(3600000000)).cast("long")
    counts = e.crossJoin(F.broadcast(days)).select("event_type", hour.alias("pos")).groupBy("event_type", "pos").agg(F.count("*").alias("n"))
    last = F.floor((micros("day1") - micros("day0")) / F.lit(3600000000)).cast("long") + 23
    grid = e.select("event_type").distinct().crossJoin(F.broadcast(days)).select("event_type", F.explode(F.sequence(F.lit(0).cast("long"), last)).alias("pos"))
    filled = grid.join(counts, ["event_type", "pos"], "left")
    v = F.coalesce("n", F.lit(0)) + F.when(F.floor(F.col("pos") / 24) % 7 < 5, 5).otherwise(0)
    return _out(filled.select(F.col("event_type").alias("series_id"), "pos", v.alias("v")))


def _w5(spark, d):
    c = load(spark, d, "conversations", "conv_id", "turn").select(F.lit("turns").alias("series_id"), "conv_id", "turn", F.col("turn").alias("v"))
    return _out(_ranked(c, "conv_id", "turn"))


def _w6(spark, d):
    o = load(spark, d, "orders", "o_orderdate", "o_orderpriority", "o_totalprice").withColumn("day", F.to_date("o_orderdate"))
    daily = o.groupBy(F.col("o_orderpriority").alias("series_id"), "day").agg(F.sum(_cents("o_totalprice").cast("long")).alias("total"))
    v = F.col("total") * (1 + (F.dayofweek("day") - 1) % 5)
    return _out(_ranked(daily.withColumn("v", v), "day"))


def _w7(spark, d):
    e = load(spark, d, "events", "event_id", "event_type", "value", "ts").select(F.col("event_type").alias("series_id"), "event_id", _cents("value").alias("v"), F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    return _out(_ranked(e, "event_id"))


def _walk(df: DataFrame, step) -> DataFrame:
    so_far = Window.partitionBy("series_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return _out(df.withColumn("v", F.sum(step).over(so_far)))


def _w8(spark, d):
    e = load(spark, d, "events", "event_id", "user_id", "value").select((F.col("user_id") % 8).cast("string").alias("series_id"), "event_id", "value")
    return _walk(_ranked(e, "event_id"), _cents("value").cast("long") - 5000)


def _w9(spark, d):
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_totalprice").select((F.col("o_custkey") % 33).cast("string").alias("series_id"), "o_orderkey", "o_totalprice")
    return _walk(_ranked(o, "o_orderkey"), _cents("o_totalprice").cast("long") % 2001 - 1000)


def _w10(spark, d):
    e = load(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", F.posexplode("embedding").alias("d", "x"))
    return _out(_ranked(e.select(F.col("d").cast("string").alias("series_id"), "vec_id", F.rint(F.col("x").cast("double") * 1e6).alias("v")), "vec_id"))


def _w11(spark, d):
    line = load(spark, d, "lineitem")
    measures = F.array(*[F.struct(F.lit(c).alias("name"), F.rint(F.col(c) * 10**k).cast("long").alias("v")) for c, k in LINE_MEASURES])
    flat = line.select("l_returnflag", *LINE_ORDER, F.explode(measures).alias("m"))
    return _out(_ranked(flat.select(F.concat_ws(":", "l_returnflag", "m.name").alias("series_id"), *LINE_ORDER, "m.v"), *LINE_ORDER))


def _w12(spark, d):
    c = load(spark, d, "customer", "c_custkey", "c_nationkey", "c_acctbal").select(F.concat(F.lit("c"), "c_nationkey").alias("series_id"), F.col("c_custkey").alias("no"), _cents("c_acctbal").alias("v"))
    s = load(spark, d, "supplier", "s_suppkey", "s_nationkey", "s_acctbal").select(F.concat(F.lit("s"), "s_nationkey").alias("series_id"), F.col("s_suppkey").alias("no"), _cents("s_acctbal").alias("v"))
    return _out(_ranked(c.unionByName(s), "no"))


def _w13(spark, d):
    t = load(spark, d, "documents", "doc_id", "text")
    hexed = F.hex(F.col("text").cast("binary"))
    pairs = F.transform(F.sequence(F.lit(0), F.octet_length("text") - 1), lambda i: F.conv(F.substring(hexed, 2 * i + 1, F.lit(2)), 16, 10).cast("long"))
    return t.where(F.octet_length("text") > 0).select(F.col("doc_id").cast("string").alias("series_id"), F.posexplode(pairs).alias("pos", "v")).select("series_id", F.col("pos").cast("long").alias("pos"), F.lit(None).cast("long").alias("t"), "v")


def _w14(spark, d):
    e = load(spark, d, "events", "event_id", "ts").select(F.lit("ts").alias("series_id"), "event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("v"))
    return _out(_ranked(e, "event_id"))


_RANK = "row_number() OVER (PARTITION BY {s} ORDER BY {o}) - 1"


def _sql(table: str, series: str, order: str, value: str) -> str:
    return f"SELECT series_id, pos, CAST({value} AS BIGINT) AS v FROM (SELECT *, {series} AS series_id, {_RANK.format(s=series, o=order)} AS pos FROM {table})"


_WALK = "sum({step}) OVER (PARTITION BY series_id ORDER BY pos ROWS UNBOUNDED PRECEDING)"

WORKLOADS: dict[str, Workload] = {
    w.name: w
    for w in (
        Workload("W1", "Temperature", "periodic", _w1, _sql("events", "CAST(user_id % 16 AS VARCHAR)", "event_id", "round_even(100*(20 + 12*sin(2.0*pi()*1*pos/73) + 0.02*value), 0)")),
        Workload("W2", "Volt", "periodic", _w2, _sql("orders", "CAST(o_custkey % 29 AS VARCHAR)", "o_orderkey", "round_even(1000*(sin(2.0*pi()*1*pos/32) + 0.3*sin(2.0*pi()*3*pos/32) + 0.1*sin(2.0*pi()*5*pos/32)) + 0.01*(o_totalprice % 1000), 0)"), 3),
        Workload("W3", "Grid", "periodic", _w3, _sql("part", "'part'", "p_partkey", "round_even(p_retailprice*100, 0)")),
        Workload(
            "W4", "Safe", "periodic", _w4,
            """WITH h AS (SELECT event_type, CAST(floor((epoch_us(ts) - epoch_us((SELECT date_trunc('day', min(ts)) FROM events)))/3600000000) AS BIGINT) AS pos FROM events),
            c AS (SELECT event_type, pos, count(*) AS n FROM h GROUP BY 1, 2)
            SELECT g.event_type AS series_id, g.pos, CAST(coalesce(n, 0) + CASE WHEN (g.pos // 24) % 7 < 5 THEN 5 ELSE 0 END AS BIGINT) AS v
            FROM (SELECT * FROM (SELECT DISTINCT event_type FROM events), (SELECT unnest(range((SELECT max(pos)//24*24 + 24 FROM h))) AS pos)) g LEFT JOIN c ON c.event_type = g.event_type AND c.pos = g.pos""",
            0,
        ),
        Workload("W5", "Mobile", "periodic", _w5, _sql("conversations", "'turns'", "conv_id, turn", "turn"), 0),
        Workload(
            "W6", "Bank", "periodic", _w6,
            """SELECT o_orderpriority AS series_id, row_number() OVER (PARTITION BY o_orderpriority ORDER BY day) - 1 AS pos, CAST(total * (1 + dayofweek(day) % 5) AS BIGINT) AS v
            FROM (SELECT o_orderpriority, CAST(o_orderdate AS DATE) AS day, sum(CAST(round_even(o_totalprice*100, 0) AS BIGINT)) AS total FROM orders GROUP BY 1, 2)""",
        ),
        Workload("W7", "Power", "aperiodic", _w7, _sql("events", "event_type", "event_id", "round_even(value*100, 0)")),
        Workload("W8", "GPS", "aperiodic", _w8, f"SELECT series_id, pos, CAST({_WALK.format(step='CAST(round_even(value*100, 0) AS BIGINT) - 5000')} AS BIGINT) AS v FROM (SELECT CAST(user_id % 8 AS VARCHAR) AS series_id, value, {_RANK.format(s='user_id % 8', o='event_id')} AS pos FROM events)"),
        Workload("W9", "Stock", "aperiodic", _w9, f"SELECT series_id, pos, CAST({_WALK.format(step='CAST(round_even(o_totalprice*100, 0) AS BIGINT) % 2001 - 1000')} AS BIGINT) AS v FROM (SELECT CAST(o_custkey % 33 AS VARCHAR) AS series_id, o_totalprice, {_RANK.format(s='o_custkey % 33', o='o_orderkey')} AS pos FROM orders)"),
        Workload("W10", "Chemistry", "aperiodic", _w10, "SELECT CAST(d AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY d ORDER BY vec_id) - 1 AS pos, CAST(round_even(CAST(embedding[d + 1] AS DOUBLE)*1e6, 0) AS BIGINT) AS v FROM embeddings, range(64) r(d)", 6),
        Workload(
            "W11", "-", "aperiodic", _w11,
            "SELECT series_id, row_number() OVER (PARTITION BY series_id ORDER BY " + ", ".join(LINE_ORDER) + ") - 1 AS pos, v FROM ("
            + " UNION ALL ".join(f"SELECT l_returnflag || ':{c}' AS series_id, {', '.join(LINE_ORDER)}, CAST(round_even({c}*{10**k}, 0) AS BIGINT) AS v FROM lineitem" for c, k in LINE_MEASURES) + ")",
        ),
        Workload("W12", "-", "aperiodic", _w12, " UNION ALL ".join(_sql(t, f"'{a}' || {a}_nationkey", f"{a}_{key}", f"round_even({a}_acctbal*100, 0)") for t, a, key in (("customer", "c", "custkey"), ("supplier", "s", "suppkey")))),
        Workload("W13", "-", "control", _w13, "SELECT CAST(doc_id AS VARCHAR) AS series_id, p AS pos, CAST(('0x' || substr(h, CAST(2*p + 1 AS INTEGER), 2))::INTEGER AS BIGINT) AS v FROM (SELECT doc_id, hex(encode(text)) AS h, unnest(range(strlen(text))) AS p FROM documents)", 0),
        Workload("W14", "-", "control", _w14, _sql("events", "'ts'", "event_id", "epoch_us(ts)"), 0),
    )
}

#: The workloads that stand for the reference's datasets.
TEN = tuple(f"W{i}" for i in range(1, 11))
_KEPT: dict[tuple[str, str, str, int], DataFrame] = {}


def rows_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return WORKLOADS[name].rows(spark, sf_dir)


def byte_blocks(documents: DataFrame, n: int) -> DataFrame:
    """Blocks of each document's UTF-8 bytes, cut in the task that reads the document."""

    def run(batches):
        for batch in batches:
            out: list[list] = [[], [], [], []]
            for doc, raw in zip(batch.column("doc_id").to_pylist(), batch.column("text").cast(pa.binary()).to_pylist(), strict=True):
                for at in range(0, len(raw or b""), n):
                    for col, x in zip(out, (str(doc), at // n, at, np.frombuffer(raw[at : at + n], np.uint8).astype(np.int64)), strict=True):
                        col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.string()), *[pa.array(c, pa.int64()) for c in out[1:3]], pa.array(out[3], pa.list_(pa.int64()))], names=["series_id", "block_no", "pos0", "v"])

    made = documents.select("doc_id", "text").mapInArrow(run, "series_id string, block_no long, pos0 long, v array<long>")
    none = F.lit(None).cast("long")
    return made.select("series_id", "block_no", "pos0", F.size("v").alias("n"), F.lit(0).cast("tinyint").alias("k"), none.alias("t_min"), none.alias("t_max"), "v", F.array().cast("array<int>").alias("nulls"))


def blocks_of(spark: SparkSession, sf_dir: str, name: str, n: int = BLOCK) -> DataFrame:
    """Blocks of a workload, staged once for a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name, n)
    if key not in _KEPT:
        made = byte_blocks(load(spark, sf_dir, "documents", "doc_id", "text"), n) if name == "W13" else None
        _KEPT[key] = stage(made if made is not None else rows_to_blocks(rows_of(spark, sf_dir, name), n, WORKLOADS[name].k), f"blocks-{name}")
    return _KEPT[key]


def all_blocks(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TEN, n: int = BLOCK) -> DataFrame:
    """Blocks of several workloads in one frame: the series carry ``workload|series``."""
    out = None
    for name in names:
        one = blocks_of(spark, sf_dir, name, n).withColumn("series_id", F.concat(F.lit(f"{name}|"), F.col("series_id")))
        out = one if out is None else out.unionByName(one)
    return out


def labelled(df: DataFrame) -> DataFrame:
    """``workload`` and ``category`` from the series of ``all_blocks``."""
    named = df.withColumn("workload", F.substring_index("series_id", "|", 1))
    category = F.create_map(*[F.lit(x) for w in WORKLOADS.values() for x in (w.name, w.category)])
    return named.withColumn("category", category[F.col("workload")])
