"""Sources and sinks: the given tables with their schemas, lists of sets in text files, and the layouts of an index."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsel.functions import tokens
from setsel.operators.estimate import sized
from setsel.sources.scratch import settled

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table under its fixed schema; columns that a query doesn't use aren't read."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


# --- collections of sets -----------------------------------------------------------------------------------------


def order_part_names(spark: SparkSession, d: str) -> DataFrame:
    """C1: an order is the set of its parts' names."""
    items = read(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    parts = read(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_name")
    return tokens.from_rows(items.join(parts, "l_partkey"), "l_orderkey", "p_name")


def sentences(spark: SparkSession, d: str) -> DataFrame:
    """(sid, piece): a document's pieces between full stops and line ends, of three characters at least."""
    docs = read(spark, d, "documents").select("doc_id", F.posexplode(F.split("text", r"[.\n]+")).alias("k", "piece"))
    return docs.select(_within(F.col("doc_id"), F.col("k") + 1, PIECES).alias("sid"), "piece").where(F.length(F.trim("piece")) >= 3)


def sentence_words(spark: SparkSession, d: str) -> DataFrame:
    """C2."""
    return tokens.words(sentences(spark, d), "sid", "piece")


def sentence_grams(spark: SparkSession, d: str) -> DataFrame:
    """C3."""
    return tokens.qgrams(sentences(spark, d), "sid", "piece")


def customer_grams(spark: SparkSession, d: str) -> DataFrame:
    """C4."""
    return tokens.qgrams(read(spark, d, "customer"), "c_custkey", "c_name")


def part_grams(spark: SparkSession, d: str, wide: bool = False) -> DataFrame:
    """C5: 3-grams of part names; wide: of name, brand and type."""
    part = read(spark, d, "part").withColumn("s", F.concat_ws(" ", "p_name", "p_brand", "p_type") if wide else F.col("p_name"))
    return tokens.qgrams(part, "p_partkey", "s", dedup=wide)


def document_words(spark: SparkSession, d: str) -> DataFrame:
    """C6."""
    return tokens.words(read(spark, d, "documents"), "doc_id", "text")


#: Pieces of one document, turns of one conversation that ids have room for; more are refused.
PIECES, TURNS = 100_000, 1000


def _within(id_: F.Column, k: F.Column, room: int) -> F.Column:
    """id * room + k, or an error where k doesn't fit and ids would meet."""
    return F.when(k < room, id_ * room + k).otherwise(F.raise_error(F.lit(f"a part's number doesn't fit below {room}")).cast("long"))


def turns(spark: SparkSession, d: str) -> DataFrame:
    """The conversations with `sid`: conversation and turn."""
    return read(spark, d, "conversations").withColumn("sid", _within(F.col("conv_id"), F.col("turn"), TURNS))


def turn_words(spark: SparkSession, d: str) -> DataFrame:
    """C6b."""
    return tokens.words(turns(spark, d), "sid", "text")


def turn_grams(spark: SparkSession, d: str) -> DataFrame:
    """3-grams of the turns."""
    return tokens.qgrams(turns(spark, d), "sid", "text")


def order_brands(spark: SparkSession, d: str) -> DataFrame:
    """C7."""
    items = read(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    return tokens.from_rows(items.join(read(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand"), "l_partkey"), "l_orderkey", "p_brand")


def order_parts(spark: SparkSession, d: str) -> DataFrame:
    """C8."""
    return tokens.from_rows(read(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def page_url_grams(spark: SparkSession, d: str) -> DataFrame:
    """C9."""
    return tokens.qgrams(read(spark, d, "pages"), "page_id", "url")


def user_events(spark: SparkSession, d: str) -> DataFrame:
    """C10."""
    events = read(spark, d, "events").withColumn("t", F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")))
    return tokens.from_rows(events, "user_id", "t")


COLLECTIONS = {
    "order_part_names": order_part_names, "sentence_words": sentence_words, "sentence_grams": sentence_grams, "customer_grams": customer_grams,
    "part_grams": part_grams, "document_words": document_words, "turn_words": turn_words, "turn_grams": turn_grams, "order_brands": order_brands, "order_parts": order_parts,
    "page_url_grams": page_url_grams, "user_events": user_events,
}


# --- the same, one row a set -------------------------------------------------------------------------------------


def _sentence_bags(spark: SparkSession, d: str, has: F.Column, listed: F.Column) -> DataFrame:
    """(sid, toks): `listed` of each piece that `has` tokens. A document gives whole sets, except where its id is null or
    occurs again: only these documents' sets are put together by a shuffle."""
    docs = read(spark, d, "documents")
    again = settled(docs.groupBy("doc_id").count().where("count > 1 or doc_id is null").select("doc_id"), "shared-ids")

    def bags(own: DataFrame) -> DataFrame:
        pieces = own.select("doc_id", F.posexplode(F.split("text", r"[.\n]+")).alias("k", "piece")).where((F.length(F.trim("piece")) >= 3) & has)
        return pieces.select(_within(F.col("doc_id"), F.col("k") + 1, PIECES).alias("sid"), listed.alias("toks"))

    if again.isEmpty():
        return bags(docs)
    named = sized(again.withColumnRenamed("doc_id", "_again"))
    is_again = F.col("doc_id").eqNullSafe(F.col("_again"))
    together = bags(docs.join(named, is_again, "left_semi")).groupBy("sid").agg(F.flatten(F.collect_list("toks")).alias("toks"))
    return bags(docs.join(named, is_again, "left_anti")).unionByName(together)


def sentence_word_bags(spark: SparkSession, d: str) -> DataFrame:
    """C2."""
    return _sentence_bags(spark, d, F.lower("piece").rlike(r"[\p{L}\p{N}]"), tokens.word_list(F.col("piece")))


def sentence_piece_bags(spark: SparkSession, d: str) -> DataFrame:
    """C3, not yet cut into grams: toks are the set's pieces."""
    return _sentence_bags(spark, d, F.lit(True), F.array("piece"))


def order_part_name_bags(spark: SparkSession, d: str) -> DataFrame:
    """C1: an order's names are put together once, and stored."""
    items = read(spark, d, "lineitem").select("l_orderkey", "l_partkey").where("l_orderkey is not null")
    parts = read(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_name").where("p_name is not null")
    rows = items.join(parts, "l_partkey").select(F.col("l_orderkey").alias("sid"), F.col("p_name").alias("token"))
    return settled(rows.repartition("sid").groupBy("sid").agg(F.collect_list("token").alias("toks")), "bags")


BAGS = {"order_part_names": order_part_name_bags, "sentence_words": sentence_word_bags, "sentence_grams": sentence_piece_bags}

# --- other sources, sinks ----------------------------------------------------------------------------------------


def json_sets(spark: SparkSession, path: str) -> DataFrame:
    """Lines {"sid": 1, "tokens": ["a", "b"]}."""
    return tokens.from_arrays(spark.read.schema("sid bigint, tokens array<string>").json(path), "sid", "tokens")


def csv_sets(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """Lines 'sid,tokens', the tokens between separators."""
    rows = spark.read.schema("sid bigint, list string").csv(path)
    return tokens.from_arrays(rows.select("sid", F.filter(F.split("list", f"[{separator}]"), lambda t: t != "").alias("tokens")), "sid", "tokens")


def in_memory(spark: SparkSession, sets: dict[int, list[str]]) -> DataFrame:
    """Sets given by hand."""
    return tokens.from_arrays(spark.createDataFrame(list(sets.items()), "sid bigint, tokens array<string>"), "sid", "tokens")


def save_by_band(postings: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Parquet partitioned by hash band, tokens clustered in each file: a rate reads whole partitions, a token a few pages."""
    postings.repartition("hband").sortWithinPartitions("hband", "token", "h").write.partitionBy("hband").mode(mode).parquet(path)


def save_bucketed(postings: DataFrame, name: str, buckets: int = 64) -> None:
    """A table bucketed by token: joins with query tokens of the same bucketing don't shuffle the postings."""
    postings.write.bucketBy(buckets, "token").sortBy("token", "h").mode("overwrite").saveAsTable(name)


def load(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)
