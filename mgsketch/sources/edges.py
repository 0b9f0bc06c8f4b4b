"""Edge views over the given tables: src, dst, seq (a position in the stream) and, where there is one, ts, site and op. Events have their own order; a line of lineitem has none, so its
position is a hash of its order columns: a fixed order at random, in which rows that are equal in all of them share a position.

A view reads two or three columns of each table. Rows with a null end are dropped. ``sql`` gives the same rows in DuckDB.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StringType, StructField, StructType, TimestampNTZType

from ..functions.hashing import h60, h60_sql

#: Schema of the events files, for streams.
EVENTS = StructType([
    StructField("event_id", LongType()), StructField("ts", TimestampNTZType()), StructField("user_id", LongType()),
    StructField("event_type", StringType()), StructField("value", DoubleType()), StructField("props", StringType()),
])
_LINE_ORDER = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_day", "l_cents")


@dataclass(frozen=True)
class View:
    tables: tuple[str, ...]
    src: str
    dst: str
    #: Expressions that read differently in Spark and DuckDB.
    spark_src: str | None = None
    spark_dst: str | None = None


LINE, ORDER, CUSTOMER, PART = ("lineitem",), ("lineitem", "orders"), ("lineitem", "orders", "customer"), ("lineitem", "part")
VIEWS: dict[str, View] = {
    "part_supp": View(LINE, "l_partkey", "l_suppkey"),
    "supp_part": View(LINE, "l_suppkey", "l_partkey"),
    "order_part": View(LINE, "l_orderkey", "l_partkey"),
    "shipday_supp": View(LINE, "l_day", "l_suppkey"),
    "cust_supp": View(ORDER, "o_custkey", "l_suppkey"),
    "cust_part": View(ORDER, "o_custkey", "l_partkey"),
    "supp_nation": View(CUSTOMER, "l_suppkey", "c_nationkey"),
    "nation_part": View(CUSTOMER, "c_nationkey", "l_partkey"),
    "brand_supp": View(PART, "p_brand", "l_suppkey"),
    "user_type": View(("events",), "user_id", "event_type"),
    "user_prop": View(("events",), "user_id", "json_extract(props, '$.k')::BIGINT", spark_dst="cast(get_json_object(props, '$.k') as bigint)"),
    "user_value": View(("events",), "user_id", "floor(value)::BIGINT", spark_dst="cast(floor(value) as bigint)"),
}


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1970-01-01").cast("date")).cast("long")
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    return _read(spark, sf_dir, "lineitem").withColumns({"l_day": day, "l_cents": cents}).withColumns({
        "seq": h60("seq", *_LINE_ORDER), "site": F.concat("l_returnflag", "l_linestatus"), "op": F.when(F.col("l_returnflag") == "R", -1).otherwise(1),
    })


def edge_view(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """The edges of a view. ``site`` splits them by flag and status of the line, or by type of event."""
    if key in ("word_doc", "source_word", "conv_word", "host_link", "page_link"):
        return _texts(spark, sf_dir, key)
    v = VIEWS[key]
    if v.tables[0] == "events":
        rows = _read(spark, sf_dir, "events").withColumns({"seq": F.col("event_id"), "site": F.col("event_type"), "op": F.lit(1)})
        extra = [F.col("ts").cast("timestamp").alias("ts")]
    else:
        rows, extra = _lines(spark, sf_dir), []
        if "orders" in v.tables:
            rows = rows.join(_read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        if "customer" in v.tables:
            rows = rows.join(_read(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("c_nationkey")), F.col("o_custkey") == F.col("c_custkey"))
        if "part" in v.tables:
            rows = rows.join(_read(spark, sf_dir, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.select(F.expr(v.spark_src or v.src).alias("src"), F.expr(v.spark_dst or v.dst).alias("dst"), "seq", "site", "op", *extra).where(
        "src is not null and dst is not null"
    )


def _texts(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    if key in ("host_link", "page_link"):
        pages = _read(spark, sf_dir, "pages")
        host = F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)
        src = host if key == "host_link" else F.col("page_id")
        link = F.explode(F.expr(r"regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)"))
        return pages.select(src.alias("src"), link.alias("dst")).where("src is not null and dst is not null")
    if key == "conv_word":
        rows = _read(spark, sf_dir, "conversations").select(F.col("conv_id").alias("src"), F.explode(F.split("text", " ")).alias("dst"))
    else:
        rows = _read(spark, sf_dir, "documents").select("doc_id", "source", F.explode(F.split("text", " ")).alias("word"))
        ends = ("word", "doc_id") if key == "word_doc" else ("source", "word")
        rows = rows.select(F.col(ends[0]).alias("src"), F.col(ends[1]).alias("dst"))
    return rows.where("src is not null and dst is not null")


def sql(key: str) -> str:
    """The same rows for DuckDB, in brackets: src, dst, seq, site, op."""
    texts = {
        "word_doc": "SELECT unnest(string_split(text, ' ')) AS src, doc_id AS dst FROM documents",
        "source_word": "SELECT source AS src, unnest(string_split(text, ' ')) AS dst FROM documents",
        "conv_word": "SELECT conv_id AS src, unnest(string_split(text, ' ')) AS dst FROM conversations",
        "host_link": r"""SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS src, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS dst FROM pages""",
        "page_link": r"""SELECT page_id AS src, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS dst FROM pages""",
    }
    if key in texts:
        return f"(SELECT * FROM ({texts[key]}) WHERE src IS NOT NULL AND dst IS NOT NULL)"
    v = VIEWS[key]
    if v.tables[0] == "events":
        return f"(SELECT {v.src} AS src, {v.dst} AS dst, event_id AS seq, event_type AS site, 1 AS op, ts FROM events WHERE {v.src} IS NOT NULL AND {v.dst} IS NOT NULL)"
    day = "date_diff('day', DATE '1970-01-01', l_shipdate::DATE)"
    lines = f"(SELECT *, {day} AS l_day, round(l_extendedprice * 100)::BIGINT AS l_cents FROM lineitem)"
    joins = "".join((
        " JOIN orders ON l_orderkey = o_orderkey" if "orders" in v.tables else "",
        " JOIN (SELECT c_custkey, c_nationkey::BIGINT AS c_nationkey FROM customer) ON o_custkey = c_custkey" if "customer" in v.tables else "",
        " JOIN part ON l_partkey = p_partkey" if "part" in v.tables else "",
    ))
    return (
        f"(SELECT {v.src} AS src, {v.dst} AS dst, {h60_sql('seq', *_LINE_ORDER)} AS seq, l_returnflag || l_linestatus AS site, "
        f"CASE WHEN l_returnflag = 'R' THEN -1 ELSE 1 END AS op FROM {lines}{joins} WHERE {v.src} IS NOT NULL AND {v.dst} IS NOT NULL)"
    )


def directed(edges: DataFrame, direction: str = "out") -> DataFrame:
    """``out`` as it is, ``in`` reversed, ``both`` with each edge in both directions (a self-loop once)."""
    turned = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *[c for c in edges.columns if c not in ("src", "dst")])
    if direction == "out":
        return edges
    return turned if direction == "in" else edges.unionByName(turned.where("src != dst"))


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", schema: str = "src BIGINT, dst BIGINT") -> DataFrame:
    """Edge files of a user, CSV, JSON or Parquet; rows with a null end are dropped."""
    return spark.read.schema(schema).format(fmt).load(path).where("src is not null and dst is not null")
