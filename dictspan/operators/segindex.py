"""The segment index as relations, and its persistence."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dictspan.functions.text import upto
from dictspan.operators.partition import apply_split, split_even


def build_segment_index(entities: DataFrame, tau: int, plan: DataFrame | None = None) -> DataFrame:
    """One row per (entity, piece) with both remainders (I1); even split unless a plan is given."""
    return split_even(entities, tau) if plan is None else apply_split(entities, plan)


def posting_lists(index: DataFrame) -> DataFrame:
    """Segment, sorted entity ids (a repeated piece counts each time), and their number."""
    return index.groupBy("seg").agg(F.array_sort(F.collect_list("entity_id")).alias("entity_ids"), F.count("*").alias("n_postings"))


def trie_nodes(index: DataFrame) -> DataFrame:
    """One row per distinct prefix of a segment (I3): prefix, depth, parent, is_terminal, n_postings."""
    post = index.groupBy("seg").agg(F.count("*").alias("n"))
    at = post.select("seg", "n", F.explode(upto(1, F.length("seg"))).alias("d"))
    rows = at.select(F.substring(F.col("seg"), F.lit(1), F.col("d")).alias("prefix"), F.col("d").alias("depth"), (F.col("d") == F.length("seg")).alias("end"), "n")
    nodes = rows.groupBy("prefix", "depth").agg(F.bool_or("end").alias("is_terminal"), F.sum(F.when(F.col("end"), F.col("n")).otherwise(0)).alias("n_postings"))
    parent = F.when(F.col("depth") > 1, F.substring(F.col("prefix"), F.lit(1), F.col("depth") - 1)).otherwise(F.lit(""))
    return nodes.select("prefix", "depth", parent.alias("parent"), "is_terminal", "n_postings")


def _sides(index: DataFrame) -> DataFrame:
    sides = F.inline(F.array(F.struct(F.lit("left").alias("side"), F.col("left_rev").alias("rest")), F.struct(F.lit("right").alias("side"), F.col("right_part").alias("rest"))))
    return index.select("seg", "entity_id", "seg_no", sides)


def two_level_nodes(index: DataFrame) -> DataFrame:
    """Nodes of the subtries of right and reversed left remainders of each segment."""
    at = _sides(index).select("seg", "side", "rest", F.explode(upto(0, F.length("rest"))).alias("depth"))
    prefix = F.when(F.col("depth") > 0, F.substring(F.col("rest"), F.lit(1), F.col("depth"))).otherwise(F.lit(""))
    return at.groupBy("seg", "side", "depth", prefix.alias("prefix")).agg(F.count("*").alias("n_below"), F.count_if(F.col("depth") == F.length("rest")).alias("n_ending"))


def sorted_remainders(index: DataFrame) -> DataFrame:
    """Both orderings of each segment's postings, with the prefix shared with the one before."""
    w = Window.partitionBy("seg", "side").orderBy("rest", "entity_id", "seg_no")
    before = F.coalesce(F.lag("rest").over(w), F.lit(""))
    ranked = _sides(index).select("*", F.row_number().over(w).alias("place"), before.alias("before"))
    common = F.size(F.filter(upto(1, F.least(F.length("rest"), F.length("before"))), lambda i: F.substring(F.col("rest"), F.lit(1), i) == F.substring(F.col("before"), F.lit(1), i)))
    return ranked.select("seg", "side", "place", "entity_id", "seg_no", "rest", common.alias("common"))


def save_index(index: DataFrame, path: str, tau: int, policy: str) -> None:
    """Parquet ordered by segment, and a manifest row: an index holds for one tau."""
    index.repartition("seg").sortWithinPartitions("seg").write.mode("overwrite").parquet(f"{path}/segments")
    sizes = index.agg(F.min("ent_len").alias("shortest"), F.max("ent_len").alias("longest"), F.count("*").alias("n_rows"))
    sizes.select(F.lit(tau).alias("tau"), F.lit(policy).alias("policy"), "*").write.mode("overwrite").parquet(f"{path}/manifest")


def load_index(spark: SparkSession, path: str, tau: int) -> DataFrame:
    found = spark.read.parquet(f"{path}/manifest").first()
    if found["tau"] != tau:
        raise ValueError(f"the index at {path} was built for tau={found['tau']}")
    return spark.read.parquet(f"{path}/segments")
