"""Collections of sorted lists built from the given tables: (key, id) with ids from 1, each with the same list in SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.reorder import apply, by_key, canonical_url, ranked
from .tables import shared_dir, stored, table

NOT_WORD = r"[^\p{L}\p{N}]+"
LINE_COLUMNS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


@dataclass(frozen=True)
class Collection:
    name: str
    build: Callable[[SparkSession, str], DataFrame]
    sql: str

    def postings(self, spark: SparkSession, d: str) -> DataFrame:
        """The lists as a table in the shared folder, made once for each application and folder of tables: text is tokenised once, whatever reads it."""
        place = (spark.sparkContext.applicationId, shared_dir(spark), d, self.name)
        if place not in _MADE:
            _MADE[place] = stored(self.build(spark, d), f"postings-{self.name}")
        return _MADE[place]


_MADE: dict[tuple, DataFrame] = {}


def terms(df: DataFrame, id_column: str, text: str, unique: bool = False) -> DataFrame:
    """(key, id): distinct terms of each document. unique: no two rows of df share an id, so terms have to be told apart within a row only."""
    parts = F.array_distinct(F.split(F.lower(F.col(text)), NOT_WORD))
    found = df.select(F.explode(parts).alias("key"), F.col(id_column).alias("id")).where("key <> ''")
    return found if unique else found.distinct()


def _sql_terms(name: str, id_column: str, text: str) -> str:
    return f"SELECT DISTINCT key, id FROM (SELECT {id_column} AS id, unnest(regexp_split_to_array(lower({text}), '{NOT_WORD}')) AS key FROM {name}) WHERE key <> ''"


def docs_by(*order: str) -> Collection:
    def build(spark: SparkSession, d: str) -> DataFrame:
        docs = table(spark, d, "documents")
        return apply(terms(docs, "doc_id", "text", unique=True), by_key(docs, "doc_id", *order))

    ranks = f"SELECT doc_id AS old, row_number() OVER (ORDER BY {', '.join(order)}) AS id FROM documents"
    return Collection("docs_" + "_".join(order), build, f"SELECT t.key, r.id FROM ({_sql_terms('documents', 'doc_id', 'text')}) AS t JOIN ({ranks}) AS r ON t.id = r.old")


URL_KEY = r"regexp_extract(regexp_replace(url, '^[a-z]+://(m\.|www\.|blog\.)?', ''), '/([a-z]{2})/', 1) || ' ' || regexp_replace(url, '^[a-z]+://(m\.|www\.|blog\.)?', '')"


def pages_by(order: str) -> Collection:
    """order: page_id, uri (as it is) or canonical."""
    keys = {"page_id": "page_id", "uri": "url, page_id", "canonical": f"{URL_KEY}, page_id"}

    def build(spark: SparkSession, d: str) -> DataFrame:
        pages = table(spark, d, "pages").withColumn("text", F.regexp_replace("html", "<[^>]*>", " ")).withColumn("canon", canonical_url())
        return apply(terms(pages, "page_id", "text", unique=True), by_key(pages, "page_id", *{"page_id": ["page_id"], "uri": ["url", "page_id"], "canonical": ["canon", "page_id"]}[order]))

    ranks = f"SELECT page_id AS old, row_number() OVER (ORDER BY {keys[order]}) AS id FROM pages"
    return Collection(f"pages_{order}", build, f"SELECT t.key, r.id FROM ({_sql_terms('pages', 'page_id', "regexp_replace(html, '<[^>]*>', ' ', 'g')")}) AS t JOIN ({ranks}) AS r ON t.id = r.old")


def pairs(name: str, source: str, key: str, id_column: str, key_cast: str | None = None) -> Collection:
    def build(spark: SparkSession, d: str) -> DataFrame:
        k = F.col(key).cast(key_cast) if key_cast else F.col(key)
        return table(spark, d, source).select(k.alias("key"), (F.col(id_column) + 1).cast("long").alias("id")).distinct()

    return Collection(name, build, f"SELECT DISTINCT {f'CAST({key} AS {key_cast})' if key_cast else key} AS key, CAST({id_column} + 1 AS BIGINT) AS id FROM {source}")


def rows_by(name: str, key: Callable[[], F.Column], key_sql: str, first: tuple[str, ...]) -> Collection:
    """Row ranks of lineitem in an order that begins with some columns and goes on with all others."""
    order = [*first, *(c for c in LINE_COLUMNS if c not in first)]

    def build(spark: SparkSession, d: str) -> DataFrame:
        return ranked(table(spark, d, "lineitem").select(*LINE_COLUMNS), *order, name="id").select(key().alias("key"), "id")

    return Collection(name, build, f"SELECT {key_sql} AS key, row_number() OVER (ORDER BY {', '.join(order)}) AS id FROM lineitem")


def _cust_part(spark: SparkSession, d: str) -> DataFrame:
    orders, lines = table(spark, d, "orders"), table(spark, d, "lineitem")
    joined = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"])
    return joined.select(F.col("o_custkey").alias("key"), (F.col("l_partkey") + 1).alias("id")).distinct()


def _ranked_pairs(spark: SparkSession, d: str) -> DataFrame:
    labels = table(spark, d, "labels")
    return labels.select(F.concat_ws("/", "quality", "toxic").alias("key"), (F.col("doc_id") + 1).alias("id")).distinct()


_FLAG = (lambda: F.col("l_returnflag"), "l_returnflag")
_ALL = [
    docs_by("doc_id"), docs_by("lang", "source", "doc_id"), docs_by("text", "doc_id"), docs_by("lang", "text", "doc_id"), pages_by("page_id"), pages_by("uri"), pages_by("canonical"),
    Collection("conv", lambda s, d: terms(table(s, d, "conversations").withColumn("one", F.col("conv_id") + 1), "one", "text"), _sql_terms("conversations", "conv_id + 1", "text")),
    Collection("bench_doc", lambda s, d: terms(table(s, d, "benchmark").withColumn("one", F.col("item_id") + 1), "one", "text"), _sql_terms("benchmark", "item_id + 1", "text")),
    pairs("part_order", "lineitem", "l_partkey", "l_orderkey"), pairs("supp_order", "lineitem", "l_suppkey", "l_orderkey"), pairs("supp_part", "lineitem", "l_suppkey", "l_partkey"),
    Collection("cust_part", _cust_part, "SELECT DISTINCT o_custkey AS key, l_partkey + 1 AS id FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    pairs("type_event", "events", "event_type", "event_id"), pairs("user_event", "events", "user_id", "event_id"), pairs("label_vec", "embeddings", "label", "vec_id"),
    pairs("nation_customer", "customer", "c_nationkey", "c_custkey"), pairs("nation_supplier", "supplier", "s_nationkey", "s_suppkey"), pairs("region_nation", "nation", "n_regionkey", "n_nationkey"), pairs("brand_part", "part", "p_brand", "p_partkey"),
    Collection("label_doc", _ranked_pairs, "SELECT DISTINCT quality || '/' || toxic AS key, doc_id + 1 AS id FROM labels"),
    rows_by("flag_row", *_FLAG, ("l_orderkey", "l_linenumber")), rows_by("flag_run", *_FLAG, ("l_shipdate", "l_returnflag")),
    rows_by("date_run", lambda: F.date_format(F.date_trunc("month", "l_shipdate"), "yyyy-MM"), "strftime(date_trunc('month', l_shipdate), '%Y-%m')", ("l_returnflag", "l_shipdate")),
    rows_by("date_row", lambda: F.date_format("l_shipdate", "yyyy-MM-dd"), "strftime(l_shipdate, '%Y-%m-%d')", ("l_orderkey", "l_linenumber")),
]
COLLECTIONS = {c.name: c for c in _ALL}
