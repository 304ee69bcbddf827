"""Stored tables as DataFrames, and adapters that give any table the columns of reads.

Reads: rid, epc, rtime, biz_loc, reader, biz_step and the integer sequence key sk (microseconds of
rtime in UTC unless the table has an integer order of its own). All are plain column expressions, so
filters on them reach the scan where the column is stored as it is.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..rules.ast import SequenceSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: str | StructType, **options) -> DataFrame:
    """csv, json, orc or parquet files with a stated schema; nothing is inferred."""
    if fmt not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"no source for {fmt}")
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def inline(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def micros(ts: Column) -> Column:
    """Microseconds since 1970 of a timestamp with or without zone, read as UTC."""
    return F.unix_micros(ts.cast("timestamp"))


def as_reads(df: DataFrame, seq: SequenceSpec, mapping: dict[str, Column], keep_nulls: bool = False) -> DataFrame:
    """``df`` with the mapped columns; rows without a sequence key have no position and are dropped unless told."""
    out = df.select(*[c.alias(n) for n, c in mapping.items()])
    return out if keep_nulls else out.where(F.col(seq.skey).isNotNull())


EVENTS = SequenceSpec("epc", "sk", ("rid",))
LINEITEM = SequenceSpec("epc", "sk", ("orderkey", "linenumber"))
ORDERS = SequenceSpec("epc", "sk", ("rid",))
CONVERSATIONS = SequenceSpec("epc", "sk", ("rid",))
SUPPLY = SequenceSpec("epc", "sk", ("is_pallet", "rid"))
DOCUMENTS = SequenceSpec("lang", "doc_id", ("doc_id",))


def reads_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int")
    return as_reads(table(spark, sf_dir, "events"), EVENTS, {
        "rid": F.col("event_id"), "epc": F.col("user_id"), "rtime": F.col("ts"), "biz_loc": F.col("event_type"),
        "reader": F.concat(F.lit("rd"), (k % 10).cast("string")), "biz_step": k, "sk": micros(F.col("ts")),
    })


def reads_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_reads(table(spark, sf_dir, "lineitem"), LINEITEM, {
        "orderkey": F.col("l_orderkey"), "linenumber": F.col("l_linenumber"), "epc": F.col("l_partkey"), "rtime": F.col("l_shipdate"),
        "biz_loc": F.col("l_suppkey"), "reader": F.concat("l_returnflag", "l_linestatus"), "biz_step": F.col("l_quantity").cast("int"), "sk": micros(F.col("l_shipdate")),
    })


def reads_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_reads(table(spark, sf_dir, "orders"), ORDERS, {
        "rid": F.col("o_orderkey"), "epc": F.col("o_custkey"), "rtime": F.col("o_orderdate"), "biz_loc": F.col("o_orderstatus"),
        "reader": F.col("o_orderpriority"), "sk": micros(F.col("o_orderdate")),
    })


def reads_conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_reads(table(spark, sf_dir, "conversations"), CONVERSATIONS, {
        "rid": F.col("turn"), "epc": F.col("conv_id"), "biz_loc": F.col("role"), "sk": F.col("turn").cast("long"), "text": F.col("text"),
    })


def parents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(child_epc, parent_epc): three to six cases a pallet."""
    c = table(spark, sf_dir, "customer").select("c_custkey", F.explode(F.sequence(F.lit(0), (2 + F.col("c_custkey") % 4).cast("int"))).alias("j"))
    return c.select((F.col("c_custkey") * 10 + F.col("j")).alias("child_epc"), F.col("c_custkey").alias("parent_epc"))


def reads_cases(pallets: DataFrame, parent: DataFrame, missed: bool = True) -> DataFrame:
    """Reads of the cases on the pallets: a few minutes after the pallet's, a tenth of them ``missed``."""
    j = F.col("child_epc") % 10
    both = pallets.join(parent, F.col("epc") == F.col("parent_epc"))
    both = both.where((F.col("rid") + 7 * j) % 10 != 0) if missed else both
    late = (1 + (F.col("rid") * 37 + j * 101) % 299).cast("long") * 1_000_000
    return both.select(
        (F.col("rid") * 10 + j).alias("rid"), F.col("child_epc").alias("epc"), F.timestamp_micros(F.col("sk") + late).cast("timestamp_ntz").alias("rtime"),
        "biz_loc", "reader", "biz_step", (F.col("sk") + late).alias("sk"),
    )


def expected_reads(cases: DataFrame, pallets: DataFrame, parent: DataFrame, distinct: bool = False) -> DataFrame:
    """Actual reads of cases, and for every pallet read the read expected of each case on it.

    ``distinct`` drops rows that agree in all columns of reads but the row id, before any rule.
    """
    j = F.col("child_epc") % 10
    copies = pallets.join(parent, F.col("epc") == F.col("parent_epc")).select(
        (F.col("rid") * 10 + j).alias("rid"), F.col("child_epc").alias("epc"), "rtime", "biz_loc", "reader", "biz_step", "sk", F.lit(1).alias("is_pallet"),
    )
    out = cases.select("rid", "epc", "rtime", "biz_loc", "reader", "biz_step", "sk", F.lit(0).alias("is_pallet")).unionByName(copies)
    return out.dropDuplicates([c for c in out.columns if c != "rid"]) if distinct else out


def locations(spark: SparkSession) -> DataFrame:
    rows = [(x, s, x.upper()) for x, s in (("view", "web"), ("click", "web"), ("purchase", "shop"), ("signup", "shop"), ("error", "ops"))]
    return inline(spark, rows, "gln string, site string, loc_desc string")


def steps(spark: SparkSession) -> DataFrame:
    return spark.range(100).select(F.col("id").cast("int").alias("step"), F.floor(F.col("id") / 10).cast("int").alias("type"))


def products(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tag info with its product and manufacturer: customer, nation, region."""
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    c = table(spark, sf_dir, "customer")
    return (
        c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
        .select(F.col("c_custkey").alias("tag"), F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("product"), F.col("r_name").alias("manufacturer"))
    )


def case_products(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tag info of the cases: each has its pallet's product."""
    parent = parents(spark, sf_dir).withColumnRenamed("parent_epc", "tag")
    return parent.join(products(spark, sf_dir), "tag").select(F.col("child_epc").alias("tag"), "segment", "product", "manufacturer")


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    s = table(spark, sf_dir, "supplier")
    return (
        s.join(n, F.col("s_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
        .select(F.col("s_suppkey").alias("gln"), F.col("s_name").alias("loc_desc"), F.col("n_name").alias("site"), F.col("r_name").alias("level"))
    )


def write_clustered(df: DataFrame, path: str, seq: SequenceSpec, by_day: bool = True) -> None:
    """Store reads in load order: partitioned by day of the sequence key, sorted within files for min-max pruning."""
    out = df.withColumn("read_date", F.to_date(F.timestamp_micros(F.col(seq.skey)))) if by_day else df
    out = out.repartitionByRange(seq.skey).sortWithinPartitions(seq.skey)
    (out.write.partitionBy("read_date") if by_day else out.write).mode("overwrite").parquet(path)
