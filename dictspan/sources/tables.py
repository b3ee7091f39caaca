"""Adapters that bring tables into the shapes of the extractor, and sinks for its results."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.functions.text import upto

#: Longest text that the chunker cuts in one step; longer ones are cut twice, so that no
#: substring call walks through a whole large text.
COARSE = 65_536
#: Bytes of input that make a task of their own.
SPLIT = 128 << 20
#: Bytes of input for each core from which grouped documents are taken as they are.
GROUPED = 4 << 20
#: Rows and characters of a dictionary relation that a join may broadcast.
TRAVEL_ROWS, TRAVEL_CHARACTERS = 200_000, 1 << 24


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    frame = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return frame.select(*columns) if columns else frame


def as_documents(frame: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return frame.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def as_entities(frame: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return frame.select(F.col(id_col).cast("long").alias("entity_id"), F.col(text_col).cast("string").alias("entity"))


def validate_dictionary(entities: DataFrame, tau: int, short: str = "reject") -> tuple[DataFrame, DataFrame]:
    """(entities longer than tau, those of at most tau characters).

    Null entities are never admitted.  Short ones have no tau+1 pieces:
    ``reject`` raises an error that counts them, ``scan`` hands them on to the
    scanning path, ``drop`` leaves them out.
    """
    if short not in ("reject", "scan", "drop"):
        raise ValueError(f"unknown policy for short entities: {short}")
    known = entities.where("entity is not null")
    brief = known.where(F.length("entity") <= tau)
    if short == "reject":
        bad = entities.agg(F.count_if(F.col("entity").isNull() | (F.length("entity") <= tau)).alias("n")).first()["n"]
        if bad:
            raise ValueError(f"{bad} entities are null or have no more than {tau} characters")
    return known.where(F.length("entity") > tau), brief if short == "scan" else brief.limit(0)


def html_to_text(frame: DataFrame, html_col: str = "html") -> DataFrame:
    """Adds ``text``: scripts, styles, comments and tags removed, common entities decoded, space squeezed."""
    c = F.regexp_replace(F.col(html_col), "(?is)<(script|style)[^>]*>.*?</\\1>|<!--.*?-->", " ")
    c = F.regexp_replace(c, "(?s)<[^>]*>", " ")
    for code, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        c = F.replace(c, F.lit(code), F.lit(char))
    return frame.withColumn("text", F.trim(F.regexp_replace(c, "\\s+", " ")))


def page_titles(pages: DataFrame) -> DataFrame:
    """(page_id, title) of all pages."""
    return pages.select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))


def product_notes(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """One document per order: its product names in order of lines."""
    named = lineitem.join(part, lineitem["l_partkey"] == part["p_partkey"])
    rows = F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey", "p_name")))
    return named.groupBy("l_orderkey").agg(F.array_join(F.transform(rows, lambda r: r["p_name"]), ", ").alias("text")).select(F.col("l_orderkey").alias("doc_id"), "text")


def order_notes(orders: DataFrame, customer: DataFrame) -> DataFrame:
    """One document per order: number, customer and priority."""
    named = orders.join(customer, orders["o_custkey"] == customer["c_custkey"])
    return named.select(F.col("o_orderkey").alias("doc_id"), F.concat(F.lit("order "), F.col("o_orderkey").cast("string"), F.lit(" by "), "c_name", F.lit(" "), "o_orderpriority").alias("text"))


def read_dictionary(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """(entity_id, entity) from CSV or JSON lines with these fields, or from text (ids by content hash)."""
    schema = "entity_id long, entity string"
    if fmt == "text":
        return spark.read.text(path).select(F.xxhash64("value").alias("entity_id"), F.col("value").alias("entity"))
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def spread(docs: DataFrame) -> DataFrame:
    """Small inputs dealt over all cores; large ones as they are.

    A small table is often one file and so one task.  Only where all tables
    below ``docs`` together give fewer splits than there are cores is their text
    shuffled, which bounds what the shuffle can cost.
    """
    if docs.isStreaming:
        return docs
    cores = docs.sparkSession.sparkContext.defaultParallelism
    plan = docs._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    total = sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    # rows that were grouped are dealt by their key already, unless they are so few that they may be in one task
    least = GROUPED if any(re.match(r"\W*Aggregate \[[^\]]", line) for line in plan.toString().splitlines()) else SPLIT
    return docs.repartition(cores) if total < cores * least else docs


def travels(dictionary: DataFrame) -> bool:
    """Whether a relation made from a dictionary may be broadcast: counted, because Spark cannot estimate it."""
    chars = [F.coalesce(F.sum(F.length(c)), F.lit(0)) for c, kind in dictionary.dtypes if kind == "string"]
    n, *sizes = dictionary.agg(F.count("*"), *chars).first()
    return n <= TRAVEL_ROWS and sum(sizes) <= TRAVEL_CHARACTERS


def meet(rows: DataFrame, dictionary: DataFrame, on: str | list[str]) -> DataFrame:
    """Join of rows made from documents with a relation made from a dictionary.

    Spark takes exploded rows to be as small as the file they come from, and
    would collect them on the driver to broadcast them.  So the join is told:
    a small dictionary travels, otherwise both sides are sorted.
    """
    return rows.join(dictionary.hint("broadcast" if travels(dictionary) else "merge"), on)


def meet_rows(rows: DataFrame, others: DataFrame, on: str | list[str]) -> DataFrame:
    """Join of two relations that both grow with the documents; neither is broadcast."""
    return rows.join(others.hint("merge"), on)


def chunk_documents(docs: DataFrame, core_len: int, halo: int) -> DataFrame:
    """(doc_id, core_start, core_len, lead, chunk): cores of ``core_len`` characters with ``halo`` on both sides.

    ``core_start`` is the 1-based place of the core's first character in the
    document, ``lead`` the number of halo characters before it.
    """

    def cut(frame: DataFrame, size: int) -> DataFrame:
        n = F.length("text")
        starts = F.transform(upto(0, F.floor((n - F.col("tail") - F.col("head") - 1) / size)), lambda i: i * size)
        rows = frame.where(n - F.col("tail") - F.col("head") > 0).select("doc_id", "offset", "head", "tail", "text", F.explode(starts).alias("s"))
        first = F.greatest(F.lit(0), F.col("head") + F.col("s") - halo)
        core = F.least(F.lit(size), F.length("text") - F.col("tail") - F.col("head") - F.col("s"))
        last = F.least(F.length("text"), F.col("head") + F.col("s") + core + halo)
        return rows.select(
            "doc_id",
            (F.col("offset") + F.col("s")).alias("offset"),
            (F.col("head") + F.col("s") - first).cast("int").alias("head"),
            (last - F.col("head") - F.col("s") - core).cast("int").alias("tail"),
            F.substring("text", (first + 1).cast("int"), (last - first).cast("int")).alias("text"),
        )

    whole = docs.where("text is not null").select("doc_id", F.lit(0).cast("long").alias("offset"), F.lit(0).alias("head"), F.lit(0).alias("tail"), "text")
    pieces = cut(cut(whole, COARSE), core_len) if core_len < COARSE else cut(whole, core_len)
    return pieces.select("doc_id", (F.col("offset") + 1).cast("int").alias("core_start"), (F.length("text") - F.col("head") - F.col("tail")).cast("int").alias("core_len"), F.col("head").alias("lead"), F.col("text").alias("chunk"))


def write_matches(matches: DataFrame, path: str, buckets: int = 64, mode: str = "overwrite") -> None:
    """Parquet, partitioned by a hash bucket of the entity; AQE balances the files."""
    matches.withColumn("bucket", F.pmod(F.xxhash64("entity_id"), F.lit(buckets)).cast("int")).hint("rebalance", "bucket").write.mode(mode).partitionBy("bucket").parquet(path)


def drain(frame: DataFrame) -> None:
    """Run the whole plan and keep nothing."""
    frame.write.format("noop").mode("overwrite").save()
