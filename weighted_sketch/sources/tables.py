"""Element relations on the given tables: the carriers of the experiment workloads."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.relation import elements, tagged

EVENT_TYPES = ("click", "view", "purchase", "signup", "error")
DAYPARTS = {"D1": (6, 11), "D2": (12, 17), "D3": (18, 23), "D4": (0, 5)}
REGIONS = tuple(f"R{i}" for i in range(5))
EVENT_SETS = ("all", *DAYPARTS, *REGIONS, *EVENT_TYPES)
ORDER_SETS = ("all", *(f"Q{i}" for i in range(1, 5)), *REGIONS, *(f"P{i}" for i in range(1, 6)))

#: The three compound queries of each carrier.
EVENT_EXPRS = {"afternoon_only": "D2 - (D1 | D3 | D4)", "four_types": "(view | purchase | signup | error) - click", "regions_click_only": "(R0 | R1) & (click - (view | purchase))"}
ORDER_EXPRS = {"second_quarter_only": "Q2 - (Q1 | Q3 | Q4)", "four_priorities": "(P2 | P3 | P4 | P5) - P1", "regions_urgent_only": "(R0 | R1) & (P1 - (P2 | P3))"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parts_flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return elements(table(spark, sf_dir, "part"), F.col("p_partkey"), F.col("p_retailprice"))


def _with_regions(spark: SparkSession, sf_dir: str, df: DataFrame, key: str) -> DataFrame:
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal")
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    return df.join(customer, F.col(key) == F.col("c_custkey")).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 rows


def balance(unit: bool = False) -> Column:
    return F.lit(1.0) if unit else F.col("c_acctbal") + 1000


def events_day(spark: SparkSession, sf_dir: str, unit: bool = False) -> DataFrame:
    """Users of one day's events in 15 sets: everything, dayparts, regions, event types."""
    day = table(spark, sf_dir, "events").select("user_id", "ts", "event_type").where("ts >= timestamp_ntz'2024-01-01' and ts < timestamp_ntz'2024-01-02'")
    rows = _with_regions(spark, sf_dir, day, "user_id").withColumn("w", balance(unit)).withColumn("h", F.hour("ts"))
    tags = {"all": F.lit(True)} | {d: F.col("h").between(*b) for d, b in DAYPARTS.items()} | {r: F.col("n_regionkey") == i for i, r in enumerate(REGIONS)} | {t: F.col("event_type") == t for t in EVENT_TYPES}
    return tagged(rows, tags, "user_id", "w")


def orders_year(spark: SparkSession, sf_dir: str, unit: bool = False) -> DataFrame:
    """Customers of one year's orders in 15 sets: everything, quarters, regions, priorities."""
    year = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderpriority").where("o_orderdate >= timestamp_ntz'1996-01-01' and o_orderdate < timestamp_ntz'1997-01-01'")
    rows = _with_regions(spark, sf_dir, year, "o_custkey").withColumn("w", balance(unit))
    tags = {"all": F.lit(True)} | {f"Q{i}": F.quarter("o_orderdate") == i for i in range(1, 5)} | {r: F.col("n_regionkey") == i for i, r in enumerate(REGIONS)}
    tags |= {f"P{i}": F.substring("o_orderpriority", 1, 1) == str(i) for i in range(1, 6)}
    return tagged(rows, tags, "o_custkey", "w")


def halves_abc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three pseudo-random halves of 100 elements with weights 1 to 100."""
    base = table(spark, sf_dir, "part").where("p_partkey < 100").select("p_partkey")
    out = None
    for name, salt in (("A", "1"), ("B", "2"), ("C", "3")):
        rank = F.row_number().over(Window.partitionBy(F.lit(name)).orderBy(F.md5(F.concat_ws("|", F.lit(salt), F.col("p_partkey").cast("string")))))
        one = elements(base.withColumn("r", rank).where("r <= 50"), F.col("p_partkey"), F.col("p_partkey") + 1.0, name)
        out = one if out is None else out.unionByName(one)
    return out


def ordering(spark: SparkSession, sf_dir: str, kind: str, n: int = 500) -> DataFrame:
    """(set_id, elem, i, weight): the first n parts with equal, ascending, doubling or shuffled weights."""
    base = table(spark, sf_dir, "part").where(F.col("p_partkey") < n).select(F.col("p_partkey").alias("elem"))
    weight = {"equal": F.lit(1.0), "ascending": F.col("elem") + 1.0, "doubling": F.pow(F.lit(2.0), F.col("elem") + 1.0), "shuffled": F.col("elem") + 1.0}[kind]
    key = F.md5(F.concat_ws("|", F.lit("o"), F.col("elem").cast("string"))) if kind == "shuffled" else F.col("elem")
    return base.select(F.lit(kind).alias("set_id"), "elem", F.row_number().over(Window.partitionBy(F.lit(kind)).orderBy(key)).alias("i"), weight.cast("double").alias("weight"))


def repeats(spark: SparkSession, sf_dir: str, distinct: int, total: int = 500) -> DataFrame:
    """(set_id, elem, i, weight): `distinct` elements repeated to `total` occurrences, shuffled."""
    base = table(spark, sf_dir, "part").where(F.col("p_partkey") < distinct).select(F.col("p_partkey").alias("elem"))
    rows = base.select("elem", F.explode(F.sequence(F.lit(1), F.lit(total // distinct))).alias("copy"))
    key = F.md5(F.concat_ws("|", F.lit("r"), F.col("elem").cast("string"), F.col("copy").cast("string")))
    return rows.select(F.lit(f"repeats_{distinct}").alias("set_id"), "elem", F.row_number().over(Window.partitionBy(F.lit(distinct)).orderBy(key)).alias("i"), (F.col("elem") + 1.0).alias("weight"))


def tokens_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of all documents as elements of their language's set; a word weighs its length."""
    docs = table(spark, sf_dir, "documents").select("lang", F.explode(F.regexp_extract_all(F.lower(F.col("text")), F.lit("[a-zà-ÿ]+"), F.lit(0))).alias("word"))
    return elements(docs, F.col("word"), F.length("word").cast("double"), F.col("lang"))


def lineitem_parts(spark: SparkSession, sf_dir: str, set_id: Column | str) -> DataFrame:
    """Parts of line items with their prices; occurrences repeat."""
    lines = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_returnflag", "l_linestatus")
    return elements(lines.join(table(spark, sf_dir, "part").select("p_partkey", "p_retailprice"), F.col("l_partkey") == F.col("p_partkey")), F.col("l_partkey"), F.col("p_retailprice"), set_id)


def generated(spark: SparkSession, n: int, weights: str = "uniform", partitions: int | None = None, seed: int = 0) -> DataFrame:
    """n elements with weights from a hash of the id, or ascending ones."""
    ids = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    w = F.col("id") + 1.0 if weights == "ascending" else (F.pmod(F.xxhash64(F.lit(seed), "id"), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    return elements(ids, F.col("id"), w)
