"""Login, email and signup logs over the given tables (user, ip, day, asn)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def events_log(spark: SparkSession, folder: str) -> DataFrame:
    """Dense log: the key in props is the address, and its residue the network."""
    e = read(spark, folder, "events").withColumn("ip", F.get_json_object("props", "$.k").cast("long"))
    return e.selectExpr("user_id AS user", "ip", "to_date(ts) AS day", "ip % 25 AS asn").distinct()


def lineitem_log(spark: SparkSession, folder: str) -> DataFrame:
    """Sparse log dominated by edges of weight one: customers meet at suppliers in a week."""
    li = read(spark, folder, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate")
    o = read(spark, folder, "orders").select("o_orderkey", "o_custkey")
    s = read(spark, folder, "supplier").select("s_suppkey", "s_nationkey")
    return li.join(o, li.l_orderkey == o.o_orderkey).join(s, li.l_suppkey == s.s_suppkey).selectExpr("o_custkey AS user", "l_suppkey AS ip", "CAST(date_trunc('week', l_shipdate) AS DATE) AS day", "CAST(s_nationkey AS BIGINT) AS asn").distinct()


def parts_log(spark: SparkSession, folder: str) -> DataFrame:
    """Stress log without days: customers meet at the parts they bought; hot keys, millions of pairs of weight one."""
    li = read(spark, folder, "lineitem").select("l_orderkey", "l_partkey")
    o = read(spark, folder, "orders").select("o_orderkey", "o_custkey")
    p = read(spark, folder, "part").selectExpr("p_partkey", "CAST(regexp_extract(p_brand, '[0-9]+', 0) AS BIGINT) AS brand")
    return li.join(o, li.l_orderkey == o.o_orderkey).join(p, li.l_partkey == p.p_partkey).selectExpr("o_custkey AS user", "l_partkey AS ip", "0L AS day", "brand AS asn").distinct()


def documents_log(spark: SparkSession, folder: str) -> DataFrame:
    """Content as the feature: documents meet at their trimmed lines of 20 characters and more."""
    d = read(spark, folder, "documents").selectExpr("doc_id", "explode(split(text, '\\n')) AS line").selectExpr("doc_id", "trim(line) AS line").where("length(line) >= 20")
    return d.selectExpr("doc_id AS user", "md5(line) AS ip", "0L AS day", "md5(line) AS asn").distinct()


def signup_log(spark: SparkSession, folder: str, burst: bool = False) -> DataFrame:
    """(user, ip, day); burst adds 80 signups on two days to five addresses, and 80 on the log's last day to two more."""
    own = read(spark, folder, "events").where("event_type = 'signup'").selectExpr("event_id AS user", "CAST(get_json_object(props, '$.k') AS BIGINT) AS ip", "to_date(ts) AS day")
    if not burst:
        return own
    extra = spark.range(800).selectExpr("1000000000 + id AS user", "(id div 80) % 5 AS ip", "date_add(DATE'2024-01-12', CAST(id div 400 AS INT)) AS day").where("day = DATE'2024-01-12' OR ip >= 2")
    late = spark.range(160).selectExpr("1000000800 + id AS user", "10 + id div 80 AS ip", "DATE'2024-01-30' AS day")
    return own.unionByName(extra).unionByName(late)


def ramp_log(spark: SparkSession, folder: str, start: int = 5, growth: float = 1.2, days: int = 30) -> DataFrame:
    """The signups of the log and one address more whose signups grow by a fifth a day: a history built up slowly."""
    slow = spark.range(days).selectExpr("id", f"CAST(round({start} * power({growth}D, id)) AS INT) AS n").selectExpr("explode(sequence(1, n)) AS i", "id")
    return signup_log(spark, folder).unionByName(slow.selectExpr("2000000000 + id * 100000 + i AS user", "1000L AS ip", "date_add(DATE'2024-01-01', CAST(id AS INT)) AS day"))


def first_orders(spark: SparkSession, folder: str) -> DataFrame:
    """Signups as the first order of a customer: (user, ip, day), the nation as the address."""
    first = read(spark, folder, "orders").groupBy("o_custkey").agg(F.to_date(F.min("o_orderdate")).alias("day"))
    c = read(spark, folder, "customer").select("c_custkey", "c_nationkey")
    return first.join(c, first.o_custkey == c.c_custkey).selectExpr("o_custkey AS user", "CAST(c_nationkey AS BIGINT) AS ip", "day")


def event_mails(spark: SparkSession, folder: str) -> DataFrame:
    """(user, day, n, size): every event as a mail of the size of its value."""
    return read(spark, folder, "events").selectExpr("user_id AS user", "to_date(ts) AS day", "1L AS n", "value AS size")


LOGIN = "user long, ip long, ts timestamp"


def login_files(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Logins (user, ip, ts) from Parquet, CSV or JSON files by the declared schema; nothing is inferred."""
    return spark.read.schema(LOGIN).format(form).load(path)


def login_stream(spark: SparkSession, path: str, form: str = "parquet", files: int = 100) -> DataFrame:
    """The same as a stream of files."""
    return spark.readStream.schema(LOGIN).format(form).option("maxFilesPerTrigger", files).load(path)


def with_networks(logins: DataFrame, networks: DataFrame) -> DataFrame:
    """Logins (user, ip, ts) with the network of their address from (ip, asn), as the graph wants them: (user, ip, day, asn)."""
    return logins.join(networks, "ip").selectExpr("user", "ip", "to_date(ts) AS day", "asn")
