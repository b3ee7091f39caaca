"""Dictionaries and documents built from the given tables, each with the same definition as SQL.

Text that is compared with an oracle is folded to printable ASCII, because the
oracle engine counts bytes.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.functions.text import folded
from dictspan.sources.tables import load_table, order_notes, product_notes

FOLD = "regexp_replace(lower({}), '[^\\x20-\\x7e]', '?', 'g')"


@dataclass(frozen=True)
class Fixture:
    entities: Callable[[SparkSession, str], DataFrame]
    documents: Callable[[SparkSession, str], DataFrame]
    entities_sql: str
    documents_sql: str


def _turns(s, d):
    t = load_table(s, d, "conversations", ["conv_id", "turn", "text"])
    return t.select((F.col("conv_id") * 1000 + F.col("turn")).cast("long").alias("doc_id"), folded("text").alias("text"))


def _names(s, d):
    t = load_table(s, d, "conversations", ["conv_id", "turn", "text"]).where("turn = 0 and length(text) >= 40")
    f = folded("text")
    return t.select(F.col("conv_id").cast("long").alias("entity_id"), F.concat(F.substring(f, 11, 4), F.substring(f, F.lit(16), (10 + F.col("conv_id") % 7).cast("int"))).alias("entity"))


#: Short names: cuts of 14 to 20 characters of the first turns, with one character dropped; all turns.
SHORT = Fixture(
    _names,
    _turns,
    f"SELECT conv_id::BIGINT entity_id, substring({FOLD.format('text')}, 11, 4) || substring({FOLD.format('text')}, 16, (10 + conv_id % 7)::INT) entity FROM conversations WHERE turn = 0 AND length(text) >= 40",
    f"SELECT (conv_id * 1000 + turn)::BIGINT doc_id, {FOLD.format('text')} AS text FROM conversations",
)


def _titles(s, d):
    return load_table(s, d, "benchmark", ["item_id", "text"]).select(F.col("item_id").cast("long").alias("entity_id"), folded("text").alias("entity"))


_TITLES_SQL = f"SELECT item_id::BIGINT entity_id, {FOLD.format('text')} entity FROM benchmark"
_DOCUMENTS_SQL = f"SELECT doc_id, {FOLD.format('text')} AS text FROM documents"


def _documents(s, d):
    return load_table(s, d, "documents", ["doc_id", "text"]).select("doc_id", folded("text").alias("text"))


#: Long titles: whole benchmark items in whole documents.
LONG = Fixture(_titles, _documents, _TITLES_SQL, _DOCUMENTS_SQL)

#: The same with two errors each: the 10th character dropped, the 20th replaced.
DAMAGED = Fixture(
    lambda s, d: _titles(s, d).select("entity_id", F.concat(F.substring("entity", 1, 9), F.substring("entity", 11, 9), F.lit("#"), F.substring("entity", 21, 10_000)).alias("entity")),
    _documents,
    f"SELECT entity_id, substring(entity, 1, 9) || substring(entity, 11, 9) || '#' || substring(entity, 21, 10000) entity FROM ({_TITLES_SQL})",
    _DOCUMENTS_SQL,
)

#: Link lists: every URL, in lists of the URLs of ten pages.
LINKS = Fixture(
    lambda s, d: load_table(s, d, "pages", ["page_id", "url"]).select(F.col("page_id").cast("long").alias("entity_id"), folded("url").alias("entity")),
    lambda s, d: load_table(s, d, "pages", ["page_id", "url"]).groupBy(F.floor(F.col("page_id") / 10).cast("long").alias("doc_id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("page_id", folded("url").alias("u")))), lambda r: r["u"]), " ").alias("text")),
    f"SELECT page_id::BIGINT entity_id, {FOLD.format('url')} entity FROM pages",
    f"SELECT (page_id // 10)::BIGINT doc_id, string_agg({FOLD.format('url')}, ' ' ORDER BY page_id) AS text FROM pages GROUP BY 1",
)

#: Product names in the notes of all orders.
PRODUCTS = Fixture(
    lambda s, d: load_table(s, d, "part", ["p_name"]).distinct().select(F.conv(F.substring(F.md5(F.col("p_name").cast("binary")), 1, 8), 16, 10).cast("long").alias("entity_id"), F.col("p_name").alias("entity")),
    lambda s, d: product_notes(load_table(s, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"]), load_table(s, d, "part", ["p_partkey", "p_name"])),
    "SELECT ('0x' || substring(md5(p_name), 1, 8))::BIGINT entity_id, p_name entity FROM (SELECT DISTINCT p_name FROM part)",
    "SELECT l_orderkey doc_id, string_agg(p_name, ', ' ORDER BY l_linenumber, l_partkey) AS text FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
)

#: Names that share a prefix: all customers, in a note on each order.
CUSTOMERS = Fixture(
    lambda s, d: load_table(s, d, "customer", ["c_custkey", "c_name"]).select(F.col("c_custkey").cast("long").alias("entity_id"), F.col("c_name").alias("entity")),
    lambda s, d: order_notes(load_table(s, d, "orders", ["o_orderkey", "o_custkey", "o_orderpriority"]), load_table(s, d, "customer", ["c_custkey", "c_name"])),
    "SELECT c_custkey::BIGINT entity_id, c_name entity FROM customer",
    "SELECT o_orderkey doc_id, 'order ' || o_orderkey || ' by ' || c_name || ' ' || o_orderpriority AS text FROM orders JOIN customer ON o_custkey = c_custkey",
)

#: Event types with a typing error.
TYPOS = ("purchse", "signp", "errr", "veiw", "clck")

EVENTS = Fixture(
    lambda s, d: s.createDataFrame(list(enumerate(TYPOS)), "entity_id long, entity string"),
    lambda s, d: load_table(s, d, "events", ["event_id", "event_type", "props"]).select(F.col("event_id").cast("long").alias("doc_id"), F.concat("event_type", F.lit(" "), "props").alias("text")),
    "SELECT * FROM (VALUES " + ", ".join(f"({i}::BIGINT, '{w}')" for i, w in enumerate(TYPOS)) + ") t(entity_id, entity)",
    "SELECT event_id::BIGINT doc_id, event_type || ' ' || props AS text FROM events",
)


def sliced(fixture: Fixture, documents: str, entities: str = "true") -> Fixture:
    """A fixture on some of its documents and entities, for tests; the conditions are valid in both dialects."""
    return Fixture(
        lambda s, d: fixture.entities(s, d).where(entities),
        lambda s, d: fixture.documents(s, d).where(documents),
        f"SELECT * FROM ({fixture.entities_sql}) WHERE {entities}",
        f"SELECT * FROM ({fixture.documents_sql}) WHERE {documents}",
    )


def vocabulary(spark: SparkSession, sf_dir: str, shortest: int = 8, longest: int = 20) -> DataFrame:
    """Distinct lower-case ASCII words of English documents; the id is a hash of the word."""
    docs = load_table(spark, sf_dir, "documents", ["text", "lang"]).where("lang = 'en'")
    words = docs.select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit(f"(?<!\\w)[a-z]{{{shortest},{longest}}}(?!\\w)"), F.lit(0))).alias("entity")).distinct()
    return words.select(F.conv(F.substring(F.md5(F.col("entity").cast("binary")), 1, 15), 16, 10).cast("long").alias("entity_id"), "entity")


VOCABULARY_SQL = "SELECT DISTINCT w AS entity FROM (SELECT unnest(regexp_extract_all(lower(text), '\\b[a-z]{8,20}\\b')) AS w FROM documents WHERE lang = 'en')"

FIXTURES = {"s": SHORT, "l": LONG, "lp": DAMAGED, "u": LINKS, "p": PRODUCTS, "c": CUSTOMERS, "e": EVENTS}


def brute_force_sql(fixture: Fixture, tau: int) -> str:
    """Every span of an admissible length against every entity; no filter of the engine is used.

    Equal spans are compared once.
    """
    return f"""
WITH docs AS MATERIALIZED ({fixture.documents_sql}),
ents AS MATERIALIZED (SELECT entity_id, entity, length(entity) AS n FROM ({fixture.entities_sql})),
lens AS (SELECT unnest(generate_series(greatest(1, min(n) - {tau}), max(n) + {tau}))::INT AS len FROM ents),
starts AS (SELECT doc_id, text, unnest(generate_series(1, length(text)))::INT AS start FROM docs),
spans AS MATERIALIZED (SELECT doc_id, start, len, substring(text, start, len) AS span FROM starts, lens WHERE start + len - 1 <= length(text)),
pairs AS (SELECT span, entity_id, levenshtein(span, entity) AS d
  FROM (SELECT DISTINCT span, len FROM spans) JOIN ents ON len BETWEEN n - {tau} AND n + {tau}),
matches AS (SELECT doc_id::BIGINT AS doc_id, entity_id::BIGINT AS entity_id, start::INT AS start, len::INT AS length, span, d::INT AS dist
  FROM spans JOIN (SELECT * FROM pairs WHERE d <= {tau}) USING (span))
"""
