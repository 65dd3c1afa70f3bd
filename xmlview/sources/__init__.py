"""Relations: the given tables, the ones derived from them, and other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lineage import stored

TABLES = "region nation customer supplier part orders lineitem events documents labels embeddings pages benchmark conversations".split()


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def supply_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every pair of part and supplier, with the quantity of its line items."""
    return relation(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("partkey"), F.col("l_suppkey").alias("suppkey")).agg(F.sum("l_quantity").cast("bigint").alias("availqty"))


def supply(spark: SparkSession, sf_dir: str, best: int = 4) -> DataFrame:
    """The best pairs of each part by quantity, ties by supplier."""
    from pyspark.sql import Window

    w = Window.partitionBy("partkey").orderBy(F.desc("availqty"), "suppkey")
    return supply_all(spark, sf_dir).withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= best).drop("rn")


def made_of(spark: SparkSession, sf_dir: str, full: bool = False, cyclic: bool = False) -> DataFrame:
    """(parent, child): parts of parts, by formula; sparse unless full; cyclic adds edges back to the top."""
    part = relation(spark, sf_dir, "part").select(F.col("p_partkey").alias("p"))
    # A count from the footers: one number.
    n = part.count()
    k = part.where("p % 10 < 9").select("p", F.explode(F.array(*(F.lit(i) for i in range(4)))).alias("k"))
    if not full:
        k = k.where("(31 * p + 17 * k) % 10 < 4")
    edges = k.select(F.col("p").alias("parent"), F.expr(f"((p div 10) * 7 + 13 * k + 5) % ({n} div 10) * 10 + p % 10 + 1").alias("child")).distinct()
    if cyclic:
        edges = edges.unionAll(part.where("p % 70 = 9").select(F.col("p").alias("parent"), (F.col("p") - 9).alias("child")))
    return edges


def supplier_addr(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relation(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("suppkey"), F.expr("concat('No.', s_suppkey * 37 % 900 + 100, ' Depot Road')").alias("addr"))


_kept: dict[tuple, DataFrame] = {}


def _base(spark: SparkSession, key: tuple, make) -> DataFrame:
    """A derived relation as a table of its own, made once for a session: every rule reads it, and none should compute it anew."""
    key = (id(spark), spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = stored(make())
    return _kept[key]


def register(spark: SparkSession, sf_dir: str, full: bool = False, cyclic: bool = False, dense: bool = False) -> None:
    """Make all relations views of the session, by their names."""
    for t in TABLES:
        relation(spark, sf_dir, t).createOrReplaceTempView(t)
    _base(spark, ("supply", sf_dir, dense), lambda: supply_all(spark, sf_dir) if dense else supply(spark, sf_dir)).createOrReplaceTempView("supply")
    _base(spark, ("made_of", sf_dir, full, cyclic), lambda: made_of(spark, sf_dir, full, cyclic)).createOrReplaceTempView("made_of")
    supplier_addr(spark, sf_dir).createOrReplaceTempView("supplier_addr")


def read_xml(spark: SparkSession, path: str, row_tag: str) -> DataFrame:
    """Rows of an XML document, for publishing it anew under another DTD."""
    return spark.read.format("xml").option("rowTag", row_tag).load(path)


def read_jdbc(spark: SparkSession, url: str, name: str, key: str, low: int, high: int, partitions: int) -> DataFrame:
    """A relation of another database, read in ranges of its key."""
    return spark.read.format("jdbc").options(url=url, dbtable=name, partitionColumn=key, lowerBound=low, upperBound=high, numPartitions=partitions).load()
