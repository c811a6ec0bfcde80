"""The relational operators around the methods: sources, sinks, expressions, joins, aggregates, windows, sets, SQL.

Each entry pairs a DataFrame plan with the DuckDB text of the same answer.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from blockvar.functions import bounds as B
from blockvar.functions.hashing import FourWiseHash, keyed_duck
from blockvar.operators.sampling import START
from blockvar.plans import oracle as O
from blockvar.sources import blocks
from blockvar.sources.catalog import EPOCH, LINEITEM, read, scaled_sql, scaled_view, star
from blockvar.sources.layout import view_layout
from blockvar.sources.shared import fresh_path

Tables = Callable[[str], DataFrame]
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
R6 = lambda c: F.round(c, 6)


def op(name: str, sql: str | None) -> Callable:
    """Register ``f(t, spark, sf_dir)``; ``t(name)`` reads a table."""

    def add(f: Callable) -> Callable:
        QUERIES[f"op_{name}"] = lambda spark, sf_dir: f(lambda n: read(spark, sf_dir, n), spark, sf_dir)
        if sql is not None:
            ORACLES[f"op_{name}"] = sql
        return f

    return add


# Sources and sinks

_ORDERS_AGG = "SELECT count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders"


def _orders_agg(df: DataFrame) -> DataFrame:
    return df.agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@op("src_parquet", "SELECT count(*) AS n, round(sum(l_quantity), 2) AS quantity, round(sum(l_tax), 2) AS tax FROM lineitem")
def _(t, spark, sf_dir):
    schema = read(spark, sf_dir, "lineitem").schema
    return spark.read.schema(schema).parquet(f"{sf_dir}/lineitem.parquet").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.round(F.sum("l_tax"), 2).alias("tax"))


def _round_trip(kind: str) -> None:
    @op(f"src_{kind}", _ORDERS_AGG)
    def _(t, spark, sf_dir):
        path, df = fresh_path(spark, f"orders-{kind}"), t("orders")
        getattr(df.write, kind)(path)
        return _orders_agg(getattr(spark.read.schema(df.schema), kind)(path))


for _kind in ("csv", "json", "orc"):
    _round_trip(_kind)


@op("src_partitioned", "SELECT count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem WHERE l_returnflag = 'R'")
def _(t, spark, sf_dir):
    path = fresh_path(spark, "lineitem-by-flag")
    t("lineitem").select("l_returnflag", "l_quantity").write.partitionBy("l_returnflag").parquet(path)
    return spark.read.parquet(path).where("l_returnflag = 'R'").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@op("src_layout", f"WITH {O.laid('orders', None, ['o_totalprice'])} SELECT pos, rec_key FROM laid WHERE pos >= 100 AND pos < 400")
def _(t, spark, sf_dir):
    return view_layout(spark, sf_dir, "orders").read(["pos", "rec_key"], [(100, 400)])


_START = f"({keyed_duck(START, '0', '0', 'k')} % n)"


@op("src_blocks", f"WITH {O.laid('orders', None, ['o_totalprice'])} SELECT CAST(k AS INT) AS block, j AS i, rec_key FROM n, range(8) t(k), range(100) u(j), laid WHERE pos = ({_START} + j) % n")
def _(t, spark, sf_dir):
    blocks.register(spark)
    layout = view_layout(spark, sf_dir, "orders")
    return spark.read.format("hashed_blocks").options(path=layout.path, n=layout.n_rows, b=100, r=8, seed=0).load()


@op("src_row_index", "SELECT count(*) AS n, CAST(count(*) - 1 AS BIGINT) AS last FROM orders")
def _(t, spark, sf_dir):
    return t("orders").select(F.col("_metadata.row_index").alias("i")).agg(F.countDistinct("i").alias("n"), F.max("i").alias("last"))


@op("src_footer_stats", "SELECT count(*) AS n, min(o_orderkey) AS lo, max(o_orderkey) AS hi FROM orders")
def _(t, spark, sf_dir):
    return t("orders").agg(F.count("*").alias("n"), F.min("o_orderkey").alias("lo"), F.max("o_orderkey").alias("hi"))


@op("sink_bucketed", None)
def _(t, spark, sf_dir):
    name = "orders_" + fresh_path(spark, "b").rpartition("-")[2]
    t("orders").write.bucketBy(8, "o_orderkey").sortBy("o_orderkey").saveAsTable(name)
    return spark.table(name).groupBy("o_orderkey").agg(F.count("*").alias("n"))


@op("sink_noop", None)
def _(t, spark, sf_dir):
    t("orders").write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([("noop",)], "sink string")


# Projection, predicates, scalar functions


@op("project", "SELECT o_orderkey, o_totalprice FROM orders")
def _(t, spark, sf_dir):
    return t("orders").select("o_orderkey", "o_totalprice")


@op("rename_cast", "SELECT o_orderkey AS k, CAST(o_totalprice AS DECIMAL(12,2))::VARCHAR AS price FROM orders")
def _(t, spark, sf_dir):
    return t("orders").select(F.col("o_orderkey").alias("k"), F.col("o_totalprice").cast("decimal(12,2)").cast("string").alias("price"))


@op("computed", "SELECT l_orderkey, round(l_extendedprice * (1 - l_discount) * (1 + l_tax), 4) AS charge FROM lineitem")
def _(t, spark, sf_dir):
    return t("lineitem").select("l_orderkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax")), 4).alias("charge"))


@op("struct", "SELECT o_orderkey, s.a AS a, s.b AS b FROM (SELECT o_orderkey, struct_pack(a := o_custkey, b := o_orderstatus) AS s FROM orders)")
def _(t, spark, sf_dir):
    return t("orders").select("o_orderkey", F.struct(F.col("o_custkey").alias("a"), F.col("o_orderstatus").alias("b")).alias("s")).select("o_orderkey", "s.a", "s.b")


def _filter(name: str, table: str, where: str, key: str, sql_where: str | None = None) -> None:
    @op(f"filter_{name}", f"SELECT {key}, count(*) AS n FROM {table} WHERE {sql_where or where} GROUP BY {key}")
    def _(t, spark, sf_dir):
        return t(table).where(where).groupBy(key).agg(F.count("*").alias("n"))


_filter("cmp", "lineitem", "l_quantity < 10", "l_linenumber")
_filter("between", "lineitem", "l_discount BETWEEN 0.02 AND 0.04", "l_linenumber")
_filter("in", "orders", "o_orderpriority IN ('1-URGENT', '2-HIGH')", "o_orderstatus")
_filter("like", "documents", "text LIKE '%the%'", "lang")
_filter("bool", "lineitem", "(l_linestatus = 'O' AND l_discount BETWEEN 0.02 AND 0.04) OR NOT l_tax > 0.01", "l_returnflag")
_filter("null", "documents", "lang IS NOT NULL", "lang")
_filter("date", "lineitem", "l_shipdate <= TIMESTAMP_NTZ '1996-09-11 00:00:00'", "l_returnflag", "l_shipdate <= TIMESTAMP '1996-09-11 00:00:00'")
_filter("nullsafe", "documents", "lang <=> 'en'", "source", "lang IS NOT DISTINCT FROM 'en'")


@op("case", "SELECT CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 5000 THEN 'medium' ELSE 'long' END AS size, count(*) AS n FROM documents GROUP BY 1")
def _(t, spark, sf_dir):
    return t("documents").select(F.when(F.col("n_chars") < 500, "short").when(F.col("n_chars") < 5000, "medium").otherwise("long").alias("size")).groupBy("size").agg(F.count("*").alias("n"))


@op("coalesce", "SELECT documents.doc_id, coalesce(quality, -1) AS quality, nullif(toxic, 0) AS toxic FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
def _(t, spark, sf_dir):
    return t("documents").join(t("labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.nullif("toxic", F.lit(0)).alias("toxic"))


@op("math", "SELECT l_linenumber, round(sum(sqrt(l_quantity)), 4) AS a, round(sum(ln(l_extendedprice)), 4) AS b, round(sum(exp(l_tax)), 4) AS c, round(sum(pow(l_discount, 2)), 4) AS d, CAST(sum(floor(l_extendedprice)) AS BIGINT) AS e, CAST(sum(ceil(l_extendedprice)) AS BIGINT) AS f, round(sum(greatest(l_tax, l_discount)), 4) AS g, round(sum(least(l_tax, l_discount)), 4) AS h, CAST(sum(l_orderkey % 7) AS BIGINT) AS i, round(sum(coalesce(l_quantity / nullif(l_tax, 0), 0)), 2) AS j FROM lineitem GROUP BY l_linenumber")
def _(t, spark, sf_dir):
    c = F.col
    return t("lineitem").groupBy("l_linenumber").agg(
        F.round(F.sum(F.sqrt("l_quantity")), 4).alias("a"), F.round(F.sum(F.ln("l_extendedprice")), 4).alias("b"), F.round(F.sum(F.exp("l_tax")), 4).alias("c"), F.round(F.sum(F.pow("l_discount", 2)), 4).alias("d"),
        F.sum(F.floor("l_extendedprice")).alias("e"), F.sum(F.ceil("l_extendedprice")).alias("f"), F.round(F.sum(F.greatest("l_tax", "l_discount")), 4).alias("g"), F.round(F.sum(F.least("l_tax", "l_discount")), 4).alias("h"),
        F.sum(F.pmod(c("l_orderkey"), F.lit(7))).alias("i"), F.round(F.sum(F.coalesce(F.try_divide(c("l_quantity"), c("l_tax")), F.lit(0.0))), 2).alias("j"),
    )


@op("string", "SELECT p_partkey, length(p_name) AS a, upper(p_brand) AS b, substring(p_type, 1, 4) AS c, string_split(p_name, ' ')[1] AS d, regexp_replace(p_type, '[aeiou]', '*', 'g') AS e, regexp_extract(p_brand, '[0-9]+') AS f, trim('  ' || p_brand || ' ') AS g, concat_ws('-', p_brand, p_type) AS h, translate(p_type, 'AE', 'ae') AS i, lpad(CAST(p_size AS VARCHAR), 5, '0') AS j FROM part")
def _(t, spark, sf_dir):
    return t("part").select(
        "p_partkey", F.length("p_name").cast("long").alias("a"), F.upper("p_brand").alias("b"), F.substring("p_type", 1, 4).alias("c"), F.split("p_name", " ")[0].alias("d"), F.regexp_replace("p_type", "[aeiou]", "*").alias("e"),
        F.regexp_extract("p_brand", "[0-9]+", 0).alias("f"), F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))).alias("g"), F.concat_ws("-", "p_brand", "p_type").alias("h"), F.translate("p_type", "AE", "ae").alias("i"), F.lpad(F.col("p_size").cast("string"), 5, "0").alias("j"),
    )


@op("date", "SELECT o_orderkey, year(o_orderdate) AS a, quarter(o_orderdate) AS b, month(o_orderdate) AS c, dayofweek(o_orderdate) + 1 AS d, epoch_us(date_trunc('month', o_orderdate)) AS e, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS f, epoch_us(o_orderdate + INTERVAL 36 HOUR) AS g FROM orders")
def _(t, spark, sf_dir):
    o = "o_orderdate"
    month, later = f"CAST(date_trunc('month', {o}) AS TIMESTAMP_NTZ)", f"({o} + INTERVAL '36' HOUR)"
    return t("orders").select(
        "o_orderkey", F.year(o).cast("long").alias("a"), F.quarter(o).cast("long").alias("b"), F.month(o).cast("long").alias("c"), F.dayofweek(o).cast("long").alias("d"), F.expr(EPOCH.format(month)).alias("e"), F.datediff(F.col(o), F.lit("1992-01-01").cast("date")).cast("long").alias("f"), F.expr(EPOCH.format(later)).alias("g")
    )


@op("array", "SELECT vec_id, round(CAST(embedding[3] AS DOUBLE), 6) AS third, len(embedding) AS size, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 5) AS norm2, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding[1:8], lambda x: CAST(x AS DOUBLE))), 6) AS head FROM embeddings")
def _(t, spark, sf_dir):
    e = F.col("embedding").cast("array<double>")
    total = lambda a, f: F.aggregate(a, F.lit(0.0), lambda s, x: s + f(x))
    return t("embeddings").select("vec_id", R6(F.element_at(e, 3)).alias("third"), F.size(e).cast("long").alias("size"), F.round(total(e, lambda x: x * x), 5).alias("norm2"), R6(F.array_max(e)).alias("top"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"), R6(total(F.slice(e, 1, 8), lambda x: x)).alias("head"))


@op("array_dot", "SELECT a.vec_id, round(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda x: CAST(x[1] AS DOUBLE) * CAST(x[2] AS DOUBLE))), 5) AS dot FROM embeddings a, embeddings b WHERE b.vec_id = 0")
def _(t, spark, sf_dir):
    first = t("embeddings").where("vec_id = 0").select(F.col("embedding").alias("other"))
    product = F.zip_with("embedding", "other", lambda x, y: x.cast("double") * y.cast("double"))
    return t("embeddings").crossJoin(F.broadcast(first)).select("vec_id", F.round(F.aggregate(product, F.lit(0.0), lambda s, x: s + x), 5).alias("dot"))  # one row


@op("array_explode", "SELECT i, round(avg(CAST(embedding[i] AS DOUBLE)), 6) AS mean FROM embeddings, range(1, 65) t(i) GROUP BY i")
def _(t, spark, sf_dir):
    return t("embeddings").select(F.posexplode("embedding").alias("p", "x")).groupBy((F.col("p") + 1).cast("long").alias("i")).agg(R6(F.avg(F.col("x").cast("double"))).alias("mean"))


@op("map", "SELECT event_id, CAST(event_id % 10 AS VARCHAR) AS a, value AS b FROM events")
def _(t, spark, sf_dir):
    m = F.map_from_entries(F.array(F.struct(F.lit("id").alias("key"), (F.col("event_id") % 10).cast("double").alias("value")), F.struct(F.lit("value").alias("key"), F.col("value").alias("value"))))
    return t("events").select("event_id", m.alias("m")).select("event_id", F.element_at("m", "id").cast("long").cast("string").alias("a"), F.map_values("m")[1].alias("b"))


@op("json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k, json_extract_string(props, '$.k') AS s FROM events")
def _(t, spark, sf_dir):
    return t("events").select("event_id", F.from_json("props", "k INT")["k"].alias("k"), F.get_json_object("props", "$.k").alias("s"))


_SCALAR = FourWiseHash.seeded(7, 1000)


@op("hash_scalar", f"SELECT o_orderkey, {_SCALAR.sql('o_orderkey')} AS h FROM orders")
def _(t, spark, sf_dir):
    return t("orders").select("o_orderkey", _SCALAR.expr(F.col("o_orderkey")).alias("h"))


@op("hash_fast", None)
def _(t, spark, sf_dir):
    return t("orders").select("o_orderkey", F.pmod(F.xxhash64("o_orderkey"), F.lit(1000)).alias("h"))


@op("ordinal_code", "SELECT o_orderkey, k AS code FROM orders JOIN (SELECT o_orderpriority AS v, row_number() OVER (ORDER BY o_orderpriority) - 1 AS k FROM (SELECT DISTINCT o_orderpriority FROM orders)) ON v = o_orderpriority")
def _(t, spark, sf_dir):
    from blockvar.sources.catalog import ordinal_code

    return ordinal_code(t("orders"), "o_orderpriority").select("o_orderkey", F.col("o_orderpriority_code").alias("code"))


@op("zscore", "SELECT o_orderkey, round((o_totalprice - m) / s, 6) AS z FROM orders, (SELECT avg(o_totalprice) AS m, stddev_pop(o_totalprice) AS s FROM orders)")
def _(t, spark, sf_dir):
    stats = t("orders").agg(F.avg("o_totalprice").alias("m"), F.stddev_pop("o_totalprice").alias("s"))
    return t("orders").crossJoin(F.broadcast(stats)).select("o_orderkey", R6((F.col("o_totalprice") - F.col("m")) / F.col("s")).alias("z"))  # one row


@op("robust_scale", "SELECT o_orderkey, round((o_totalprice - m) / (q3 - q1), 6) AS z FROM orders, (SELECT quantile_cont(o_totalprice, 0.5) AS m, quantile_cont(o_totalprice, 0.25) AS q1, quantile_cont(o_totalprice, 0.75) AS q3 FROM orders)")
def _(t, spark, sf_dir):
    stats = t("orders").agg(*[F.percentile("o_totalprice", p).alias(n) for n, p in (("m", 0.5), ("q1", 0.25), ("q3", 0.75))])
    return t("orders").crossJoin(F.broadcast(stats)).select("o_orderkey", R6((F.col("o_totalprice") - F.col("m")) / (F.col("q3") - F.col("q1"))).alias("z"))  # one row


@op("minmax", f"SELECT rec_key, round(o_totalprice, 6) AS x FROM ({scaled_sql('orders')})")
def _(t, spark, sf_dir):
    return scaled_view(spark, sf_dir, "orders").select("rec_key", R6("o_totalprice").alias("x"))


# Joins

_STAR_SQL = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"


@op("join_inner_wide", f"SELECT c_mktsegment, p_brand, count(*) AS n, round(sum(s_acctbal), 2) AS balance {_STAR_SQL} GROUP BY 1, 2")
def _(t, spark, sf_dir):
    return star(spark, sf_dir).groupBy("c_mktsegment", "p_brand").agg(F.count("*").alias("n"), F.round(F.sum("s_acctbal"), 2).alias("balance"))


_BY_SEGMENT = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"
for _name, _hint in (("broadcast", "broadcast"), ("merge", "merge"), ("shuffle_hash", "shuffle_hash")):

    @op(f"join_{_name}", _BY_SEGMENT)
    def _(t, spark, sf_dir, hint=_hint):
        joined = t("orders").join(t("customer").hint(hint), F.col("o_custkey") == F.col("c_custkey"))
        return joined.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


#: Rows of a block in a product of blocks, at most.
BLOCK_ROWS = 4096


def key_blocks(df: DataFrame, key: str, name: str, buckets: int) -> DataFrame:
    """Rows with a key, packed into arrays ``name`` of at most ``BLOCK_ROWS`` rows whose keys have the same hash ``{name}_at``."""
    at = f"{name}_at"
    placed = df.where(F.col(key).isNotNull()).withColumn(at, F.pmod(F.xxhash64(key), F.lit(buckets)))
    nth = F.row_number().over(Window.partitionBy(at).orderBy(key))
    cut = placed.withColumn("piece", F.floor((nth - 1) / BLOCK_ROWS))  # a frequent key fills many blocks, not one large row
    return cut.groupBy(at, "piece").agg(F.collect_list(F.struct(*df.columns)).alias(name)).drop("piece")


@op("join_nl", _BY_SEGMENT)
def _(t, spark, sf_dir):
    """Nested loops in two levels: a product of blocks, kept where hashes are equal, and one of the rows of each such pair.

    N x M rows in B buckets take B^2 comparisons of blocks and N * M / B of rows; one of blocks is counted as eight of rows.
    """
    orders, customers = t("orders").select("o_custkey", "o_totalprice"), t("customer").select("c_custkey", "c_mktsegment")
    n, m = orders.count(), customers.count()
    buckets = max(1, round((n * m / 16) ** (1 / 3)))
    inner = key_blocks(customers, "c_custkey", "c", buckets).repartition(1 + m // 2**20)  # packed once, then read by every task
    pairs = key_blocks(orders, "o_custkey", "o", buckets).join(inner.hint("shuffle_replicate_nl"), F.col("o_at") == F.col("c_at"))
    rows = pairs.select(F.explode("o").alias("o"), "c").select("o", F.explode("c").alias("c")).where("o.o_custkey = c.c_custkey")
    return rows.groupBy("c.c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o.o_totalprice"), 2).alias("total"))


@op("join_left", "SELECT documents.doc_id, coalesce(quality, -1) AS quality FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
def _(t, spark, sf_dir):
    return t("documents").join(t("labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"))


@op("join_right", "SELECT labels.doc_id, n_chars FROM documents RIGHT JOIN labels ON documents.doc_id = labels.doc_id")
def _(t, spark, sf_dir):
    return t("documents").join(t("labels"), "doc_id", "right").select("doc_id", "n_chars")


@op("join_full", "SELECT coalesce(d.doc_id, labels.doc_id) AS doc_id, coalesce(n_chars, -1) AS n_chars, coalesce(quality, -1) AS quality FROM documents d FULL JOIN labels ON d.doc_id = labels.doc_id")
def _(t, spark, sf_dir):
    return t("documents").join(t("labels"), "doc_id", "full").select("doc_id", F.coalesce("n_chars", F.lit(-1)).alias("n_chars"), F.coalesce("quality", F.lit(-1)).alias("quality"))


for _name, _kind, _sql in (("semi", "left_semi", "EXISTS"), ("anti", "left_anti", "NOT EXISTS")):

    @op(f"join_{_name}", f"SELECT c_custkey FROM customer WHERE {_sql} (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
    def _(t, spark, sf_dir, kind=_kind):
        return t("customer").join(t("orders").where("o_totalprice > 200000"), F.col("c_custkey") == F.col("o_custkey"), kind).select("c_custkey")


@op("join_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a, region b")
def _(t, spark, sf_dir):
    r = t("region")
    return r.select(F.col("r_name").alias("a")).crossJoin(r.select(F.col("r_name").alias("b")))  # five rows each


@op("join_theta", "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey < r_regionkey")
def _(t, spark, sf_dir):
    return t("nation").join(t("region"), F.col("n_regionkey") < F.col("r_regionkey")).select("n_nationkey", "r_regionkey")


@op("join_range", f"WITH {O.laid('orders', None, ['o_totalprice'])}, r AS (SELECT k, k * 1777 AS lo, k * 1777 + 300 AS hi FROM range(8) t(k)) SELECT k, count(*) AS n, CAST(sum(rec_key) AS BIGINT) AS s FROM laid JOIN r ON pos >= lo AND pos < hi GROUP BY k")
def _(t, spark, sf_dir):
    """Positions in ranges as a hash join on buckets of positions."""
    width = 256
    ranges = spark.range(8).select(F.col("id").alias("k"), (F.col("id") * 1777).alias("lo"), (F.col("id") * 1777 + 300).alias("hi"))
    spots = ranges.withColumn("bucket", F.explode(F.sequence(F.expr(f"lo DIV {width}"), F.expr(f"(hi - 1) DIV {width}"))))
    rows = view_layout(spark, sf_dir, "orders").read(["pos", "rec_key"]).withColumn("at", F.expr(f"pos DIV {width}"))
    joined = rows.join(spots, (F.col("at") == F.col("bucket")) & (F.col("pos") >= F.col("lo")) & (F.col("pos") < F.col("hi")))
    return joined.groupBy("k").agg(F.count("*").alias("n"), F.sum("rec_key").alias("s"))


@op("join_interval", "SELECT e.event_id AS error_id, count(*) AS n FROM events e JOIN events f ON e.user_id = f.user_id AND f.ts > e.ts AND f.ts <= e.ts + INTERVAL 24 HOUR WHERE e.event_type = 'error' GROUP BY e.event_id")
def _(t, spark, sf_dir):
    e = t("events").where("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u"), F.col("ts").alias("at"))
    f = t("events").select("user_id", "ts")
    return e.join(f, (F.col("u") == F.col("user_id")) & (F.col("ts") > F.col("at")) & (F.col("ts") <= F.col("at") + F.expr("INTERVAL '24' HOUR"))).groupBy("error_id").agg(F.count("*").alias("n"))


@op("join_asof", "SELECT a.event_id, coalesce(b.event_id, -1) AS last_click FROM (SELECT * FROM events WHERE event_type <> 'click') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def _(t, spark, sf_dir):
    """The user's latest click before each other event: one window over the union, no join."""
    w = Window.partitionBy("user_id").orderBy("ts", (F.col("event_type") != "click").cast("int")).rowsBetween(Window.unboundedPreceding, 0)
    marked = t("events").withColumn("last_click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w))
    return marked.where("event_type <> 'click'").select("event_id", F.coalesce("last_click", F.lit(-1)).alias("last_click"))


@op("join_self", f"WITH {O.laid('orders', None, ['o_totalprice'])} SELECT a.rec_key AS a, b.rec_key AS b FROM laid a JOIN laid b ON a.slot = b.slot AND a.rec_key < b.rec_key")
def _(t, spark, sf_dir):
    rows = view_layout(spark, sf_dir, "orders").read(["slot", "rec_key"])
    other = rows.select(F.col("slot").alias("s"), F.col("rec_key").alias("b"))
    return rows.join(other, (F.col("slot") == F.col("s")) & (F.col("rec_key") < F.col("b"))).select(F.col("rec_key").alias("a"), "b")


@op("join_lateral", "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON o_custkey = c_custkey) WHERE r <= 2")
def _(t, spark, sf_dir):
    """The two largest orders of each customer."""
    orders = t("orders").where(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(2)
    return t("customer").lateralJoin(orders).select("c_custkey", "o_orderkey")


# Aggregates


@op("agg_basic", "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS p, min(l_tax) AS lo, max(l_tax) AS hi FROM lineitem GROUP BY l_returnflag")
def _(t, spark, sf_dir):
    return t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_extendedprice"), 4).alias("p"), (F.min("l_tax") + 0.0).alias("lo"), F.max("l_tax").alias("hi"))


ORACLES["op_agg_basic"] = ORACLES["op_agg_basic"].replace("min(l_tax)", "min(l_tax) + 0.0")


@op("agg_moments", "SELECT l_returnflag, round(var_pop(l_quantity), 6) AS a, round(var_samp(l_quantity), 6) AS b, round(stddev_pop(l_quantity), 6) AS c, round(stddev_samp(l_quantity), 6) AS d, round((sum(pow(l_quantity - m, 3)) / count(*)) / pow(var_pop(l_quantity), 1.5), 5) AS e, round((sum(pow(l_quantity - m, 4)) / count(*)) / pow(var_pop(l_quantity), 2) - 3, 5) AS f FROM lineitem JOIN (SELECT l_returnflag AS g, avg(l_quantity) AS m FROM lineitem GROUP BY 1) ON g = l_returnflag GROUP BY l_returnflag")
def _(t, spark, sf_dir):
    q = "l_quantity"
    return t("lineitem").groupBy("l_returnflag").agg(R6(F.var_pop(q)).alias("a"), R6(F.var_samp(q)).alias("b"), R6(F.stddev_pop(q)).alias("c"), R6(F.stddev_samp(q)).alias("d"), F.round(F.skewness(q), 5).alias("e"), F.round(F.kurtosis(q), 5).alias("f"))


@op("agg_cov", "SELECT round(covar_pop(l_quantity, l_extendedprice), 4) AS a, round(covar_samp(l_quantity, l_extendedprice), 4) AS b, round(corr(l_quantity, l_extendedprice), 6) AS c, round(regr_slope(l_quantity, l_extendedprice), 8) AS d FROM lineitem")
def _(t, spark, sf_dir):
    a, b = "l_quantity", "l_extendedprice"
    return t("lineitem").agg(F.round(F.covar_pop(a, b), 4).alias("a"), F.round(F.covar_samp(a, b), 4).alias("b"), R6(F.corr(a, b)).alias("c"), F.round(F.regr_slope(a, b), 8).alias("d"))


@op("agg_merge", "SELECT round(var_pop(l_quantity), 6) AS merged FROM lineitem")
def _(t, spark, sf_dir):
    """The variance of all rows from the moments of groups."""
    g = t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.avg("l_quantity").alias("m"), (F.var_pop("l_quantity") * F.count("*")).alias("m2"))
    total = g.agg(F.sum("n").alias("n"), (F.sum(F.col("n") * F.col("m")) / F.sum("n")).alias("mean"), F.sum(F.col("m2") + F.col("n") * F.col("m") * F.col("m")).alias("s"))
    return total.select(R6(F.col("s") / F.col("n") - F.col("mean") * F.col("mean")).alias("merged"))


@op("agg_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS n FROM orders GROUP BY o_orderstatus")
def _(t, spark, sf_dir):
    return t("orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("n"))


@op("agg_filter", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 100000) AS n FROM orders GROUP BY o_orderstatus")
def _(t, spark, sf_dir):
    return t("orders").groupBy("o_orderstatus").agg(F.expr("count(*) FILTER (WHERE o_totalprice > 100000)").alias("n"))


@op("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12")
def _(t, spark, sf_dir):
    return t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 12")


@op("agg_percentile", "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.25), 4) AS q1, round(median(l_extendedprice), 4) AS q2, round(quantile_cont(l_extendedprice, 0.9), 4) AS q9 FROM lineitem GROUP BY l_returnflag")
def _(t, spark, sf_dir):
    return t("lineitem").groupBy("l_returnflag").agg(*[F.round(F.percentile("l_extendedprice", p), 4).alias(n) for n, p in (("q1", 0.25), ("q2", 0.5), ("q9", 0.9))])


@op("agg_approx", None)
def _(t, spark, sf_dir):
    return t("lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("suppliers"))


for _name, _group in (("rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("cube", "CUBE (l_returnflag, l_linestatus)"), ("grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus))")):

    @op(f"agg_{_name}", f"SELECT l_returnflag, l_linestatus, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS level, round(var_pop(l_quantity), 6) AS variance FROM lineitem GROUP BY {_group}")
    def _(t, spark, sf_dir, name=_name):
        df = t("lineitem")
        keys = [F.col("l_returnflag"), F.col("l_linestatus")]
        g = df.rollup(*keys) if name == "rollup" else df.cube(*keys) if name == "cube" else df.groupingSets([[keys[0]], [keys[1]]], *keys)
        return g.agg(F.grouping_id().alias("level"), R6(F.var_pop("l_quantity")).alias("variance"))


@op("agg_pivot", "SELECT l_linenumber, round(var_pop(l_quantity) FILTER (l_returnflag = 'A'), 6) AS A, round(var_pop(l_quantity) FILTER (l_returnflag = 'N'), 6) AS N, round(var_pop(l_quantity) FILTER (l_returnflag = 'R'), 6) AS R FROM lineitem GROUP BY l_linenumber")
def _(t, spark, sf_dir):
    return t("lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(R6(F.var_pop("l_quantity")))


@op("agg_unpivot", "SELECT attr, round(var_pop(value), 6) AS variance FROM (UNPIVOT (SELECT l_quantity, l_tax, l_discount FROM lineitem) ON l_quantity, l_tax, l_discount INTO NAME attr VALUE value) GROUP BY attr")
def _(t, spark, sf_dir):
    long = t("lineitem").select("l_quantity", "l_tax", "l_discount").unpivot([], ["l_quantity", "l_tax", "l_discount"], "attr", "value")
    return long.groupBy("attr").agg(R6(F.var_pop("value")).alias("variance"))


@op("agg_sort", "SELECT o_orderstatus, arg_max(o_orderpriority || '/' || o_orderkey, o_orderkey) AS last FROM orders GROUP BY o_orderstatus")
def _(t, spark, sf_dir):
    return t("orders").groupBy("o_orderstatus").agg(F.max_by(F.concat_ws("/", "o_orderpriority", "o_orderkey"), "o_orderkey").alias("last"))


# Windows and order


@op("win_rank", "SELECT o_orderkey, row_number() OVER w AS a, rank() OVER w AS b, dense_rank() OVER w AS c, ntile(4) OVER w AS d, round(percent_rank() OVER w, 6) AS e, round(cume_dist() OVER w, 6) AS f FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)")
def _(t, spark, sf_dir):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    n = lambda c: c.over(w).cast("long")
    return t("orders").select("o_orderkey", n(F.row_number()).alias("a"), n(F.rank()).alias("b"), n(F.dense_rank()).alias("c"), n(F.ntile(4)).alias("d"), R6(F.percent_rank().over(w)).alias("e"), R6(F.cume_dist().over(w)).alias("f"))


@op("win_offset", "SELECT event_id, lag(value) OVER w AS a, lead(value) OVER w AS b, first_value(value) OVER w AS c, coalesce(nth_value(event_id, 2) OVER w, -1) AS d FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(t, spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t("events").select("event_id", F.lag("value").over(w).alias("a"), F.lead("value").over(w).alias("b"), F.first("value").over(w).alias("c"), F.coalesce(F.nth_value("event_id", 2).over(w), F.lit(-1)).alias("d"))


@op("win_rows", "SELECT event_id, round(stddev_pop(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS v FROM events")
def _(t, spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return t("events").select("event_id", R6(F.stddev_pop("value").over(w)).alias("v"))


@op("win_range", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(t, spark, sf_dir):
    w = Window.partitionBy("event_type").orderBy(F.expr(EPOCH.format("ts"))).rangeBetween(-3_600_000_000, 0)
    return t("events").select("event_id", F.count("*").over(w).alias("n"))


@op("win_sum_until", f"SELECT l_suppkey, rec_key FROM (SELECT l_suppkey, rec_key, l_tax, sum(CASE WHEN l_tax > 0.04 THEN 1 ELSE 0 END) OVER (PARTITION BY l_suppkey ORDER BY rec_key) AS c FROM (SELECT *, row_number() OVER (ORDER BY {', '.join(LINEITEM)}) - 1 AS rec_key FROM lineitem)) WHERE l_tax > 0.04 AND c <= 5")
def _(t, spark, sf_dir):
    from blockvar.sources.catalog import numbered_lineitem

    w = Window.partitionBy("l_suppkey").orderBy("rec_key").rowsBetween(Window.unboundedPreceding, 0)
    rows = numbered_lineitem(spark, sf_dir).withColumn("c", F.sum((F.col("l_tax") > 0.04).cast("int")).over(w))
    return rows.where("l_tax > 0.04 AND c <= 5").select("l_suppkey", "rec_key")


@op("sort", "SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice DESC, o_orderkey) - 1 AS place FROM orders")
def _(t, spark, sf_dir):
    """A total order with places, without a single-partition window."""
    from blockvar.sources.shared import number_rows

    rows = t("orders").select("o_orderkey", (-F.col("o_totalprice")).alias("down"))
    return number_rows(rows, ["down", "o_orderkey"], "place").select("o_orderkey", "place")


@op("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def _(t, spark, sf_dir):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@op("topk_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def _(t, spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t("orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_custkey", "o_orderkey")


@op("offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 5 OFFSET 20")
def _(t, spark, sf_dir):
    return t("orders").select("o_orderkey").orderBy("o_orderkey").offset(20).limit(5)


@op("tablesample", None)
def _(t, spark, sf_dir):
    return t("lineitem").sample(fraction=0.01, seed=5)


# Sets and SQL

_A, _B = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
for _name, _sql in (("union", "UNION ALL"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):

    @op(_name, f"SELECT k, count(*) AS n FROM ({_A} {_sql} {_B}) GROUP BY k")
    def _(t, spark, sf_dir, name=_name):
        a, b = t("customer").select(F.col("c_nationkey").alias("k")), t("supplier").select(F.col("s_nationkey").alias("k"))
        both = {"union": a.unionAll, "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[name](b)
        return both.groupBy("k").agg(F.count("*").alias("n"))


@op("union_name", "SELECT c_acctbal AS b, c_name AS n, -1 AS s FROM customer UNION ALL SELECT s_acctbal, s_name, s_suppkey FROM supplier")
def _(t, spark, sf_dir):
    a = t("customer").select(F.col("c_name").alias("n"), F.col("c_acctbal").alias("b"))
    return a.unionByName(t("supplier").select(F.col("s_acctbal").alias("b"), F.col("s_name").alias("n"), F.col("s_suppkey").alias("s")), allowMissingColumns=True).withColumn("s", F.coalesce("s", F.lit(-1)))


@op("distinct", "SELECT DISTINCT c_nationkey, c_mktsegment FROM customer")
def _(t, spark, sf_dir):
    return t("customer").select("c_nationkey", "c_mktsegment").distinct()


def _sql_op(name: str, text: str, tables: list[str], oracle: str | None = None) -> None:
    @op(name, oracle or text)
    def _(t, spark, sf_dir):
        return spark.sql(text.replace("FROM customer", "FROM {customer} customer").replace("FROM orders", "FROM {orders} orders"), **{n: t(n) for n in tables})


_sql_op("subquery_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.9 FROM orders)", ["orders"])
_sql_op("subquery_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')", ["customer", "orders"])
_sql_op("subquery_correlated", "SELECT c_custkey, (SELECT max(o_totalprice) FROM orders WHERE o_custkey = c_custkey) AS top FROM customer", ["customer", "orders"])
_sql_op("cte", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS s FROM orders GROUP BY o_custkey), m AS (SELECT max(s) AS top FROM big) SELECT o_custkey FROM big, m WHERE s > top * 0.8", ["orders"])


@op("sql_function", f"SELECT rec_key, round(o_totalprice, 6) AS x FROM ({scaled_sql('orders')})")
def _(t, spark, sf_dir):
    """Scaling as a SQL function that the analyser inlines."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION unit_scale(x DOUBLE, lo DOUBLE, hi DOUBLE) RETURNS DOUBLE RETURN CASE WHEN hi = lo THEN 0.0 ELSE (x - lo) / (hi - lo) END")
    return spark.sql("SELECT o_orderkey AS rec_key, round(unit_scale(o_totalprice, lo, hi), 6) AS x FROM {o} CROSS JOIN (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM {o})", o=t("orders"))


_SCRIPT_SHARE = B.tail_share(24, 4.5)
_PRICE_VARIANCE = "SELECT round(var_pop((CAST(o_totalprice AS DOUBLE) - lo) / (hi - lo)), 6) AS v FROM {0}, (SELECT CAST(min(o_totalprice) AS DOUBLE) AS lo, CAST(max(o_totalprice) AS DOUBLE) AS hi FROM {0})"


@op("sql_script", f"SELECT CAST(64 * pow(2, greatest(0, ceil(log2((v + sqrt(v * v + 0.05 * 0.05)) / (2 * {_SCRIPT_SHARE!r} * 0.05 * 0.05) / 64)))) AS INT) AS b, round(v + sqrt(v * v + 0.05 * 0.05), 6) AS need FROM ({_PRICE_VARIANCE.format('orders')})")
def _(t, spark, sf_dir):
    """The doubling of block rows until the closed form says enough for the orders' prices, as a SQL script."""
    t("orders").createOrReplaceTempView("script_orders")
    text = f"""BEGIN DECLARE b INT DEFAULT 64; DECLARE v DOUBLE; DECLARE enough DOUBLE;
SET v = ({_PRICE_VARIANCE.format('script_orders')}); SET enough = (v + sqrt(v * v + 0.0025D)) / (2 * {_SCRIPT_SHARE!r}D * 0.0025D);
WHILE b < enough DO SET b = b * 2; END WHILE; SELECT b, round(v + sqrt(v * v + 0.0025D), 6) AS need; END"""
    return spark.sql(text)


@op("udf_arrow", "SELECT o_orderkey, round(sqrt(o_totalprice), 6) AS x FROM orders")
def _(t, spark, sf_dir):
    @F.pandas_udf("double")
    def root(x: pd.Series) -> pd.Series:
        return x**0.5

    return t("orders").select("o_orderkey", R6(root("o_totalprice")).alias("x"))


@op("udaf_pandas", "SELECT o_orderpriority, round(var_samp(o_totalprice) / 1e6, 4) AS v FROM orders GROUP BY o_orderpriority")
def _(t, spark, sf_dir):
    @F.pandas_udf("double")
    def spread(x: pd.Series) -> float:
        return float(x.var())

    return t("orders").groupBy("o_orderpriority").agg(F.round(spread("o_totalprice") / 1e6, 4).alias("v"))


@op("udtf_positions", f"WITH {O.laid('orders', None, ['o_totalprice'])} SELECT CAST(k AS INT) AS block_id, j AS i, pos, rec_key FROM n, range(4) t(k), range(50) u(j), laid WHERE pos = ({_START} + j) % n")
def _(t, spark, sf_dir):
    """The orders at the positions that the table function gives for their layout."""
    blocks.register(spark)
    layout = view_layout(spark, sf_dir, "orders")
    spots = spark.sql(f"SELECT * FROM block_positions({layout.n_rows}, 50, 4, 0)")
    return spots.join(layout.read(["pos", "rec_key"]), "pos").select("block_id", "i", "pos", "rec_key")


_HOUR = 3_600_000_000


@op("win_tumbling", f"SELECT epoch_us(ts) // {_HOUR} * {_HOUR} AS start, event_type, count(*) AS n, round(stddev_pop(value), 6) AS v FROM events GROUP BY 1, 2")
def _(t, spark, sf_dir):
    g = t("events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"), R6(F.stddev_pop("value")).alias("v"))
    return g.select(F.expr(EPOCH.format("w.start")).alias("start"), "event_type", "n", "v")


@op("win_sliding", f"SELECT (epoch_us(ts) // ({_HOUR} // 4) - k) * ({_HOUR} // 4) AS start, count(*) AS n FROM events, range(4) t(k) GROUP BY 1")
def _(t, spark, sf_dir):
    g = t("events").groupBy(F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n"))
    return g.select(F.expr(EPOCH.format("w.start")).alias("start"), "n")


@op("win_session", "SELECT user_id, min(u) AS start, count(*) AS n FROM (SELECT user_id, u, sum(fresh) OVER (PARTITION BY user_id ORDER BY u, event_id) AS s FROM (SELECT user_id, event_id, epoch_us(ts) AS u, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def _(t, spark, sf_dir):
    g = t("events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.expr(EPOCH.format("w.start")).alias("start"), "n")
