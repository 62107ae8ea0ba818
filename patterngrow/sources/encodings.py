"""The given tables as transaction databases: name to (Spark, SQL) of TXN_LONG.

The SQL selects distinct (tid, item) and is the base of every SQL twin.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patterngrow.operators.encode import Bitsets, few_labels, from_array, label_bit, to_transactions

from .tables import load, shared_path, stored

WORD_GAP = r"[^\p{L}\p{N}]+"

# The five worked transactions and their minimum count.
TOY = [(1, "f a c d g i m p"), (2, "a b c f l m o"), (3, "b f h j o"), (4, "b c k s p"), (5, "a f c e l p m n")]
TOY_COUNT = 3


def toy(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.createDataFrame(TOY, "tid long, line string")
    return from_array(df, "tid", F.split("line", " "))


def _lines(spark, sf_dir, columns=("l_orderkey", "l_partkey")):
    return load(spark, sf_dir, "lineitem", list(columns))


def order_brand(spark, sf_dir):
    parts = load(spark, sf_dir, "part", ["p_partkey", "p_brand"])
    return to_transactions(_lines(spark, sf_dir).join(parts, F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", "p_brand")


def order_type(spark, sf_dir):
    parts = load(spark, sf_dir, "part", ["p_partkey", "p_type"])
    return to_transactions(_lines(spark, sf_dir).join(parts, F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", "p_type")


def order_supp(spark, sf_dir):
    return to_transactions(_lines(spark, sf_dir, ("l_orderkey", "l_suppkey")), "l_orderkey", "l_suppkey")


def order_part(spark, sf_dir):
    return to_transactions(_lines(spark, sf_dir), "l_orderkey", "l_partkey")


def _customer_lines(spark, sf_dir):
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    return _lines(spark, sf_dir).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def cust_brand(spark, sf_dir):
    parts = load(spark, sf_dir, "part", ["p_partkey", "p_brand"])
    return to_transactions(_customer_lines(spark, sf_dir).join(parts, F.col("l_partkey") == F.col("p_partkey")), "o_custkey", "p_brand")


def cust_brand_bits(spark, sf_dir) -> Bitsets | DataFrame:
    """``cust_brand`` as stored numbers with a bit per brand, or stored as it is if there are too many brands.

    Lines are merged by order before they meet their customer.
    """
    parts = load(spark, sf_dir, "part", ["p_partkey", "p_brand"])
    brands = few_labels(parts, F.col("p_brand"))
    if brands is None:
        return stored(cust_brand(spark, sf_dir), shared_path(spark, "transactions"))
    coded = parts.select("p_partkey", label_bit(F.col("p_brand"), brands).alias("bit")).where("bit is not null")
    lines = _lines(spark, sf_dir).join(coded, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(F.bit_or("bit").alias("bits"))
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]).where("o_custkey is not null")
    customers = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.bit_or("bits").alias("bits"))
    return Bitsets(stored(customers.groupBy("bits").agg(F.count("*").alias("w")), shared_path(spark, "transactions")), brands)


def cust_part(spark, sf_dir):
    return to_transactions(_customer_lines(spark, sf_dir), "o_custkey", "l_partkey")


def user_day(spark, sf_dir):
    ev = load(spark, sf_dir, "events", ["user_id", "ts", "event_type"])
    return to_transactions(ev, F.col("user_id") * 100_000 + F.datediff("ts", F.lit("1970-01-01")), "event_type")


def order_size(spark, sf_dir):
    """Orders as sets of tens of their lines' quantities: few items, so few different paths at any size."""
    return to_transactions(_lines(spark, sf_dir, ("l_orderkey", "l_quantity")), "l_orderkey", F.floor(F.col("l_quantity") / 10))


def user_hour(spark, sf_dir):
    ev = load(spark, sf_dir, "events", ["user_id", "ts", "event_type"])
    return to_transactions(ev, "user_id", F.concat("event_type", F.lit("@"), F.hour("ts")))


def page_link(spark, sf_dir):
    pages = load(spark, sf_dir, "pages", ["page_id", "html"])
    return from_array(pages, "page_id", F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1)))


def doc_word(spark, sf_dir):
    docs = load(spark, sf_dir, "documents", ["doc_id", "text"])
    return from_array(docs, "doc_id", F.split(F.lower("text"), WORD_GAP))


def doc_mail(spark, sf_dir):
    docs = load(spark, sf_dir, "documents", ["doc_id", "text"])
    return from_array(docs, "doc_id", F.regexp_extract_all("text", F.lit(r"@[A-Za-z0-9.]+"), F.lit(0)))


def conv_word(spark, sf_dir):
    said = load(spark, sf_dir, "conversations", ["conv_id", "text"])
    return to_transactions(said.select("conv_id", F.explode(F.split(F.lower("text"), WORD_GAP)).alias("word")), "conv_id", "word")


def emb_dim(spark, sf_dir, top: int = 8):
    emb = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    ranked = F.array_sort(F.transform("embedding", lambda x, i: F.struct((-x).alias("x"), i.alias("i"))))
    return from_array(emb, "vec_id", F.transform(F.slice(ranked, 1, top), lambda s: s["i"]))


def order_brand_dated(spark, sf_dir, first: str = "1996-01-01", past: str = "1997-01-01"):
    """``order_brand`` of the orders of a range of dates; the range reaches the scan."""
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate"]).where(F.col("o_orderdate").between(first, past) & (F.col("o_orderdate") < past))
    return order_brand(spark, sf_dir).join(orders, F.col("tid") == F.col("o_orderkey"), "left_semi")


def cust_brand_segment(spark, sf_dir, segment: str = "BUILDING"):
    """``cust_brand`` of the customers of one market segment."""
    customers = load(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]).where(F.col("c_mktsegment") == segment)
    return cust_brand(spark, sf_dir).join(customers, F.col("tid") == F.col("c_custkey"), "left_semi")


def doc_word_quality(spark, sf_dir):
    """``doc_word`` of the documents labelled as good."""
    good = load(spark, sf_dir, "labels", ["doc_id", "quality"]).where("quality = 1")
    return doc_word(spark, sf_dir).join(good, F.col("tid") == F.col("doc_id"), "left_semi")


def order_bucket(spark, sf_dir):
    """Orders as sets of buckets of quantity and discount of their lines."""
    lines = _lines(spark, sf_dir, ("l_orderkey", "l_quantity", "l_discount", "l_returnflag"))
    size = F.when(F.col("l_quantity") < 10, "few").when(F.col("l_quantity") < 30, "some").otherwise("many")
    off = F.concat(F.lit("off"), F.floor(F.col("l_discount") * 100 / 4).cast("string"))
    return to_transactions(lines.select("l_orderkey", F.explode(F.array(size, off, F.concat(F.lit("flag"), "l_returnflag"))).alias("item")), "l_orderkey", "item")


Encoding = Callable[[SparkSession, str], DataFrame]
ENCODINGS: dict[str, Encoding] = {f.__name__: f for f in (toy, order_brand, order_type, order_supp, order_part, cust_brand, cust_part, order_size, user_day, user_hour, page_link, doc_word, doc_mail, conv_word, emb_dim, order_brand_dated, cust_brand_segment, doc_word_quality, order_bucket)}
#: Those whose transactions can come as numbers with a bit per label.
BITSETS = {"cust_brand": cust_brand_bits}

_WORDS = r"SELECT DISTINCT {tid} AS tid, item FROM (SELECT {tid}, unnest(regexp_split_to_array(lower(text), '[^\p{{L}}\p{{N}}]+')) AS item FROM {table}) WHERE item <> ''"
_LINE_PART = "lineitem JOIN part ON l_partkey = p_partkey"
_CUSTOMER = "lineitem JOIN orders ON l_orderkey = o_orderkey"
ENCODING_SQL: dict[str, str] = {
    "toy": "SELECT tid, unnest(string_split(line, ' ')) AS item FROM (VALUES " + ", ".join(f"({t}, '{line}')" for t, line in TOY) + ") AS v(tid, line)",
    "order_brand": f"SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM {_LINE_PART}",
    "order_type": f"SELECT DISTINCT l_orderkey AS tid, p_type AS item FROM {_LINE_PART}",
    "order_supp": "SELECT DISTINCT l_orderkey AS tid, CAST(l_suppkey AS VARCHAR) AS item FROM lineitem",
    "order_part": "SELECT DISTINCT l_orderkey AS tid, CAST(l_partkey AS VARCHAR) AS item FROM lineitem",
    "cust_brand": f"SELECT DISTINCT o_custkey AS tid, p_brand AS item FROM {_CUSTOMER} JOIN part ON l_partkey = p_partkey",
    "cust_part": f"SELECT DISTINCT o_custkey AS tid, CAST(l_partkey AS VARCHAR) AS item FROM {_CUSTOMER}",
    "user_day": "SELECT DISTINCT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS tid, event_type AS item FROM events",
    "order_size": "SELECT DISTINCT l_orderkey AS tid, CAST(CAST(floor(l_quantity / 10) AS BIGINT) AS VARCHAR) AS item FROM lineitem WHERE l_quantity IS NOT NULL",
    "user_hour": "SELECT DISTINCT user_id AS tid, event_type || '@' || hour(ts) AS item FROM events",
    "page_link": "SELECT DISTINCT page_id AS tid, trim(item) AS item FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS item FROM pages) WHERE trim(item) <> ''",
    "doc_word": _WORDS.format(tid="doc_id", table="documents"),
    "doc_mail": "SELECT DISTINCT doc_id AS tid, item FROM (SELECT doc_id, unnest(regexp_extract_all(text, '@[A-Za-z0-9.]+')) AS item FROM documents) WHERE item <> ''",
    "conv_word": _WORDS.format(tid="conv_id", table="conversations"),
    "emb_dim": "SELECT vec_id AS tid, CAST(i AS VARCHAR) AS item FROM (SELECT vec_id, i, row_number() OVER (PARTITION BY vec_id ORDER BY x DESC, i) AS k FROM (SELECT vec_id, unnest(embedding) AS x, unnest(range(len(embedding))) AS i FROM embeddings)) WHERE k <= 8",
}
ENCODING_SQL |= {
    "order_brand_dated": f"SELECT * FROM ({ENCODING_SQL['order_brand']}) WHERE tid IN (SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01')",
    "cust_brand_segment": f"SELECT * FROM ({ENCODING_SQL['cust_brand']}) WHERE tid IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')",
    "doc_word_quality": f"SELECT * FROM ({ENCODING_SQL['doc_word']}) WHERE tid IN (SELECT doc_id FROM labels WHERE quality = 1)",
    "order_bucket": """SELECT DISTINCT l_orderkey AS tid, unnest([CASE WHEN l_quantity < 10 THEN 'few' WHEN l_quantity < 30 THEN 'some' ELSE 'many' END,
      'off' || CAST(floor(l_discount * 100 / 4) AS BIGINT), 'flag' || l_returnflag]) AS item FROM lineitem""",
}
