"""Graphs derived from the given tables, and generated ones. Every source gives pairs (a, b); ``orient.simplify`` makes edges."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..io import table
from .mixing import color_sql, mixed_color


def _together(df: DataFrame, group: list[str], member: str) -> DataFrame:
    """Pairs of members that share a group; each group's members once."""
    one = df.select(*group, F.col(member).alias("a")).where(F.col("a").isNotNull()).distinct()
    return one.join(one.withColumnRenamed("a", "b"), group).where("a < b").select("a", "b").distinct()


def co_supply(spark, d):
    return _together(table(spark, d, "lineitem", "l_orderkey", "l_suppkey"), ["l_orderkey"], "l_suppkey")


def co_part(spark, d):
    return _together(table(spark, d, "lineitem", "l_orderkey", "l_partkey"), ["l_orderkey"], "l_partkey")


def supply_bip(spark, d):
    li = table(spark, d, "lineitem", "l_suppkey", "l_partkey")
    return li.select(F.col("l_suppkey").alias("a"), (F.col("l_partkey") + 1_000_000_000).alias("b")).distinct()


def co_customer(spark, d):
    li = table(spark, d, "lineitem", "l_orderkey", "l_suppkey", "l_returnflag", "l_quantity").where("l_returnflag = 'R' AND l_quantity >= 45")
    o = table(spark, d, "orders", "o_orderkey", "o_custkey")
    return _together(li.join(o, li["l_orderkey"] == o["o_orderkey"]), ["l_suppkey"], "o_custkey")


def _hrefs(spark, d):
    return table(spark, d, "pages", "page_id", "url", "html").select("page_id", "url", F.explode(F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1))).alias("word"))


def href_web(spark, d):
    return _together(_hrefs(spark, d), ["page_id"], "word")


def href_host(spark, d):
    host = F.regexp_extract("url", "^[a-z]+://([^/]*)", 1)
    return _hrefs(spark, d).select(F.concat(F.lit("h:"), host).alias("a"), F.concat(F.lit("w:"), "word").alias("b")).distinct()


def label_cliques(spark, d):
    return _together(*MEMBERS["label_cliques"](spark, d))


SALTS = 16


def near_dup_docs(spark, d):
    """Documents and the lines (trimmed, 20 characters or more) that at least two of them hold: each document is joined to its line and to the
    line's first document. That is exact for groups of every size, and linear in them. A common line's documents are salted."""
    lines = table(spark, d, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    own = lines.select("doc_id", F.trim("line").alias("line")).where(F.char_length("line") >= 20).distinct()
    own = own.select("doc_id", F.md5(F.col("line").cast("binary")).alias("h"))
    shared = own.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first")).where("n > 1")
    salted = own.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)))
    every = shared.select("h", "first", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))).alias("salt"))
    held = salted.join(every, ["h", "salt"])
    doc, line = F.concat(F.lit("d:"), F.col("doc_id").cast("string")), F.concat(F.lit("l:"), "h")
    first = F.concat(F.lit("d:"), F.col("first").cast("string"))
    return held.select(doc.alias("a"), F.explode(F.array(line, first)).alias("b")).where("a <> b")


def _quarter(spark, d):
    ts = F.expr("timestampdiff(MINUTE, timestamp_ntz'1970-01-01 00:00:00', ts) DIV 15")
    return table(spark, d, "events", "ts", "user_id", "event_type").select("user_id", "event_type", ts.alias("slot"))


def co_active_users(spark, d):
    return _together(*MEMBERS["co_active_users"](spark, d))


def co_active_typed(spark, d):
    return _together(*MEMBERS["co_active_typed"](spark, d))


#: Graphs of large groups: rows, the group's columns, the member.
MEMBERS = {
    "label_cliques": lambda spark, d: (table(spark, d, "embeddings", "vec_id", "label"), ["label"], "vec_id"),
    "co_active_users": lambda spark, d: (_quarter(spark, d), ["slot"], "user_id"),
    "co_active_typed": lambda spark, d: (_quarter(spark, d), ["slot", "event_type"], "user_id"),
}


def hub_star(spark, d):
    customers = table(spark, d, "customer", "c_custkey").where("c_custkey IS NOT NULL")
    n = customers.count()
    # Ranks 1..n of the customers stand for the leaves; only their number matters.
    leaves = spark.range(1, n + 1).select(F.lit(0).cast("long").alias("a"), F.col("id").alias("b"))
    ring = spark.range(1, min(64, n) + 1).select(F.col("id").alias("a"), (1 + (F.col("id") * 7919) % n).alias("b")).where("a <> b")
    return leaves.unionByName(ring.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))).distinct()


def _sql_together(rows: str, group: str, member: str) -> str:
    one = f"SELECT DISTINCT {group}, {member} AS m FROM ({rows}) WHERE {member} IS NOT NULL"
    using = group.replace(" ", "")
    return f"SELECT DISTINCT x.m AS a, y.m AS b FROM ({one}) x JOIN ({one}) y USING ({using}) WHERE x.m < y.m"


_SQL_HREFS = """SELECT page_id, url, unnest(regexp_extract_all(html, 'href="/([^"]*)"', 1)) AS word FROM pages"""
_SQL_SLOTS = "SELECT user_id, event_type, date_diff('minute', TIMESTAMP '1970-01-01', ts) // 15 AS slot FROM events"
_SQL_LINES = "SELECT DISTINCT doc_id, trim(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 20"

_SQL_SHARED = f"""SELECT DISTINCT least(a, b) AS a, greatest(a, b) AS b FROM (
SELECT 'd:' || doc_id AS a, unnest(['l:' || md5(line), 'd:' || first]) AS b FROM (
SELECT doc_id, line, min(doc_id) OVER (PARTITION BY line) AS first, count(*) OVER (PARTITION BY line) AS n FROM ({_SQL_LINES})) WHERE n > 1) WHERE a <> b"""

#: name -> (source, the same in DuckDB's SQL)
GRAPHS = {
    "co_supply": (co_supply, _sql_together("SELECT * FROM lineitem", "l_orderkey", "l_suppkey")),
    "supply_bip": (supply_bip, "SELECT DISTINCT l_suppkey AS a, l_partkey + 1000000000 AS b FROM lineitem"),
    "co_customer": (co_customer, _sql_together("SELECT l_suppkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND l_quantity >= 45", "l_suppkey", "o_custkey")),
    "co_part": (co_part, _sql_together("SELECT * FROM lineitem", "l_orderkey", "l_partkey")),
    "href_web": (href_web, _sql_together(_SQL_HREFS, "page_id", "word")),
    "href_host": (href_host, f"SELECT DISTINCT 'h:' || regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS a, 'w:' || word AS b FROM ({_SQL_HREFS})"),
    "label_cliques": (label_cliques, _sql_together("SELECT * FROM embeddings", "label", "vec_id")),
    "near_dup_docs": (near_dup_docs, _SQL_SHARED),
    "co_active_users": (co_active_users, _sql_together(_SQL_SLOTS, "slot", "user_id")),
    "co_active_typed": (co_active_typed, _sql_together(_SQL_SLOTS, "slot, event_type", "user_id")),
    "hub_star": (hub_star, """SELECT 0::BIGINT AS a, r AS b FROM (SELECT unnest(range(1, 1 + (SELECT count(c_custkey) FROM customer))) AS r)
        UNION SELECT least(r, s), greatest(r, s) FROM (SELECT r, 1 + (r * 7919) % (SELECT count(c_custkey) FROM customer) AS s
        FROM (SELECT unnest(range(1, 1 + least(64, (SELECT count(c_custkey) FROM customer)))) AS r)) WHERE r <> s"""),
}


# -- generated ---------------------------------------------------------------------------------------------------


def literal(spark: SparkSession, pairs: list[tuple[int, int]]) -> DataFrame:
    return spark.createDataFrame(pairs, "a long, b long")


def complete(spark: SparkSession, n: int) -> DataFrame:
    """Every pair of 1..n: node b explodes its smaller partners."""
    return spark.range(2, n + 1).select(F.col("id").alias("b"), F.explode(F.sequence(F.lit(1).cast("long"), F.col("id") - 1)).alias("a")).select("a", "b")


def bipartite(spark: SparkSession, left: int, right: int) -> DataFrame:
    return spark.range(1, left + 1).select(F.col("id").alias("a"), F.explode(F.sequence(F.lit(left + 1).cast("long"), F.lit(left + right).cast("long"))).alias("b"))


def _step(n: int) -> int:
    return next(s for s in range(int(n * 0.618), 2 * n) if math.gcd(s, n) == 1)


def regular(spark: SparkSession, n: int, d: int) -> DataFrame:
    """A ring with offsets 1..d/2 under an affine relabelling: every degree is d when n > d."""
    step = _step(n)
    label = lambda c: (c * step) % n + 1
    ring = spark.range(n).select("id", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(d // 2).cast("long"))).alias("o"))
    return ring.select(label(F.col("id")).alias("a"), label((F.col("id") + F.col("o")) % n).alias("b"))


def pareto(spark: SparkSession, n: int, alpha: float = 1.5, mean: float = 30.0, seed: int = 1) -> DataFrame:
    """Edges drawn end by end with Pareto weights (inverse distribution function), at most sqrt(n) times the mean."""
    cut = 1 - n ** (-0.5 * (alpha - 1))
    draws = int(n * mean / 2)
    # A node chosen by weight: the size-biased rank of a Pareto law is u^(alpha/(alpha-1)), kept off its extreme end.
    unit = lambda salt: (mixed_color(F.col("id") * 4 + (8 * n * seed + salt), 1 << 30) + 0.5) / (1 << 30)
    pick = lambda salt: F.least(F.floor(F.pow(1 - cut * unit(salt), F.lit(alpha / (alpha - 1))) * n).cast("long") + 1, F.lit(n))
    return spark.range(draws).select(pick(1).alias("a"), pick(2).alias("b"))


def pareto_sql(n: int, alpha: float = 1.5, mean: float = 30.0, seed: int = 1) -> str:
    cut, draws = 1 - n ** (-0.5 * (alpha - 1)), int(n * mean / 2)
    unit = lambda salt: f"(({color_sql(f'(id * 4 + {8 * n * seed + salt})', 1 << 30)} + 0.5) / {1 << 30})"
    pick = lambda salt: f"least(CAST(floor(pow(1 - CAST({cut!r} AS DOUBLE) * {unit(salt)}, CAST({alpha / (alpha - 1)!r} AS DOUBLE)) * {n}) AS BIGINT) + 1, {n})"
    return _simple_sql(f"SELECT {pick(1)} AS a, {pick(2)} AS b FROM range({draws}) t(id)")


def dense_core(spark: SparkSession, n: int, z1: float = 0.75, z2: float = 0.75) -> DataFrame:
    """The first n^z1 nodes link to labels 1..n^z2; all others link to 1 and 2."""
    core, labels = int(round(n**z1)), int(round(n**z2))
    to = F.when(F.col("id") <= core, F.sequence(F.lit(1).cast("long"), F.lit(labels).cast("long"))).otherwise(F.array(F.lit(1).cast("long"), F.lit(2).cast("long")))
    return spark.range(1, n + 1).select(F.col("id").alias("a"), F.explode(to).alias("b"))


def star_plus(spark: SparkSession, n: int, extra: int) -> DataFrame:
    """A hub, n leaves, and ``extra`` pseudo-random leaf edges."""
    leaves = spark.range(1, n + 1).select(F.lit(0).cast("long").alias("a"), F.col("id").alias("b"))
    pick = lambda salt: mixed_color(F.col("id") * 4 + salt, n) + 1
    return leaves.unionByName(spark.range(extra).select(pick(1).alias("a"), pick(2).alias("b")))


def _simple_sql(pairs: str) -> str:
    return f"SELECT DISTINCT least(a, b) AS a, greatest(a, b) AS b FROM ({pairs}) WHERE a <> b"


def regular_sql(n: int, d: int) -> str:
    step = _step(n)
    label = lambda c: f"({c} * {step}) % {n} + 1"
    return _simple_sql(f"SELECT {label('i')} AS a, {label(f'((i + o) % {n})')} AS b FROM range({n}) x(i), range(1, {d // 2 + 1}) y(o)")


def dense_core_sql(n: int, z1: float = 0.75, z2: float = 0.75) -> str:
    core, labels = int(round(n**z1)), int(round(n**z2))
    return _simple_sql(f"SELECT i AS a, o AS b FROM range(1, {n + 1}) x(i), range(1, {labels + 1}) y(o) WHERE i <= {core} OR o <= 2")


def star_plus_sql(n: int, extra: int) -> str:
    pick = lambda salt: f"({color_sql(f'(id * 4 + {salt})', n)} + 1)"
    return _simple_sql(f"SELECT 0 AS a, i AS b FROM range(1, {n + 1}) x(i) UNION ALL SELECT {pick(1)}, {pick(2)} FROM range({extra}) t(id)")


def complete_sql(n: int) -> str:
    return f"SELECT i AS a, j AS b FROM range(1, {n + 1}) x(i), range(1, {n + 1}) y(j) WHERE i < j"
