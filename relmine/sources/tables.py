"""The given tables as baskets (tid, item), taxonomies (parent, child) and data-sequences (sid, time, item)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.operators import sequences, taxonomy


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _named(prefix: str, column) -> F.Column:
    return F.concat(F.lit(prefix), column.cast("string"))


def part_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), _named("P:", F.col("l_partkey")).alias("item")).distinct()


def supplier_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), _named("S:", F.col("l_suppkey")).alias("item")).distinct()


def trie_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), _named("L0:", F.col("l_partkey")).alias("item")).distinct()


def word_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+")))
    return read(spark, sf_dir, "documents").select(F.col("doc_id").alias("tid"), words.alias("w")).where("w <> ''").select("tid", _named("W:", F.col("w")).alias("item")).distinct()


def part_taxonomy(spark: SparkSession, sf_dir: str, families: bool = True) -> DataFrame:
    """Names, brands and types over parts; adjectives and nouns over names; word-length families over
    adjectives and nouns, which gives paths that part and meet again."""
    p = read(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type", F.split("p_name", " ")[0].alias("adjective"), F.split("p_name", " ")[1].alias("noun"))
    edge = lambda a, x, b, y: F.struct(_named(a, x).alias("parent"), _named(b, y).alias("child"))
    c = F.col
    edges = [edge("N:", c("p_name"), "P:", c("p_partkey")), edge("B:", c("p_brand"), "P:", c("p_partkey")), edge("T:", c("p_type"), "P:", c("p_partkey")), edge("A:", c("adjective"), "N:", c("p_name")), edge("O:", c("noun"), "N:", c("p_name"))]
    if families:
        edges += [edge("G:", F.length("adjective") % 3, "A:", c("adjective")), edge("G:", F.length("noun") % 3, "O:", c("noun"))]
    return p.select(F.explode(F.array(*edges)).alias("e")).select("e.*").distinct()


def trie_taxonomy(spark: SparkSession, sf_dir: str, levels: int = 7, fan: int = 3) -> DataFrame:
    """Keys divided by growing powers of the fan-out: a deep tree with one root."""
    key = F.col("p_partkey")
    edges = [F.struct(_named(f"L{i + 1}:", F.floor(key / fan ** (i + 1))).alias("parent"), _named(f"L{i}:", F.floor(key / fan**i)).alias("child")) for i in range(levels)]
    return read(spark, sf_dir, "part").select(F.explode(F.array(*edges)).alias("e")).select("e.*").distinct()


def geo_taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = read(spark, sf_dir, "nation")
    suppliers = read(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select(_named("N:", F.col("n_name")).alias("parent"), _named("S:", F.col("s_suppkey")).alias("child"))
    regions = nation.join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(_named("R:", F.col("r_name")).alias("parent"), _named("N:", F.col("n_name")).alias("child"))
    return suppliers.union(regions).distinct()


def word_taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First letters over words."""
    return word_baskets(spark, sf_dir).select(F.concat(F.lit("I:"), F.substring("item", 3, 1)).alias("parent"), F.col("item").alias("child")).distinct()


def order_sequences(spark: SparkSession, sf_dir: str, item: str = "p_type") -> DataFrame:
    """Customers' orders over days; items are a column of part, or ``noun``."""
    value = F.split("p_name", " ")[1] if item == "noun" else F.col(item)
    part = read(spark, sf_dir, "part").select("p_partkey", value.alias("item"))
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey"))
    days = F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long")
    orders = read(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("sid"), days.alias("time"))
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select("sid", "time", "item").distinct()


def seconds(column: str) -> F.Column:
    """Whole seconds since 1970 of a time without zone, read as UTC."""
    return F.expr(f"timestampdiff(SECOND, timestamp_ntz'1970-01-01 00:00:00', {column})").cast("long")


def event_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").select(F.col("user_id").alias("sid"), seconds("ts").alias("time"), F.col("event_type").alias("item")).distinct()


def dialogue_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "conversations").select(F.col("conv_id").alias("sid"), F.col("turn").alias("time"), F.col("role").alias("item")).distinct()


def kind_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations, extended by a taxonomy of kinds (even and odd word lengths) over roles."""
    own = dialogue_sequences(spark, sf_dir)
    tax = own.select(_named("K:", F.length("item") % 2).alias("parent"), F.col("item").alias("child")).distinct()
    return sequences.extend(own, taxonomy.close(tax))
