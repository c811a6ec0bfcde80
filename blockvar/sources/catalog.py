"""Numeric views over the given tables: a unique ``rec_key``, attributes, and the columns that predicates use.

A view is declared once, as the attributes' Spark expression and the DuckDB text of the same value; the second serves
the oracle queries alone. Views are written once per session and folder, scaled to [0, 1] over the whole table.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockvar.functions.scale import scaled
from blockvar.sources.shared import fresh_path, number_rows, state_of

EPOCH = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', {0})"
#: Composite keys are packed: the second part has this many values.
PACK = 65536


@dataclass(frozen=True)
class View:
    name: str
    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    attrs: list[str]
    extra: list[str] = field(default_factory=list)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


LINEITEM = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
LINEITEM_ATTRS = LINEITEM[:8] + ["ship_ts"]


def numbered_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with a surrogate key: its place in the order of all columns (equal rows are interchangeable)."""
    return number_rows(read(spark, sf_dir, "lineitem"), LINEITEM)


def _lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return numbered_lineitem(spark, sf_dir).withColumn("ship_ts", F.expr(EPOCH.format("l_shipdate")))


_LINEITEM_SQL = f"SELECT *, epoch_us(l_shipdate) AS ship_ts, row_number() OVER (ORDER BY {', '.join(LINEITEM)}) - 1 AS rec_key FROM lineitem"

CODES = ["l_returnflag", "l_linestatus", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_brand", "p_type"]
WIDE_ATTRS = [*LINEITEM_ATTRS, "o_totalprice", "order_ts", "o_custkey", "c_acctbal", "c_nationkey", "p_size", "p_retailprice", "s_acctbal", "s_nationkey", *[f"{c}_code" for c in CODES], *[f"{w}_{p}" for w in ("ship", "order") for p in ("year", "month", "dow")]]


def ordinal_code(df: DataFrame, column: str) -> DataFrame:
    """Add a code 0, 1, ... in the order of the distinct strings; there are few of them, and their number is checked before they are sent around."""
    values = [r[0] for r in df.select(column).where(F.col(column).isNotNull()).distinct().limit(10_001).collect()]
    if len(values) > 10_000:
        raise ValueError(f"{column} has too many values for an ordinal code")
    codes = df.sparkSession.createDataFrame([(v, i) for i, v in enumerate(sorted(values, key=lambda v: v.encode()))] or [("", 0)], "v string, c bigint")
    return df.join(F.broadcast(codes), F.col(column) == F.col("v"), "left").drop("v").withColumnRenamed("c", f"{column}_code")


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order, customer, part and supplier; the planner picks broadcasts by size."""
    t = {n: read(spark, sf_dir, n) for n in ("orders", "customer", "part", "supplier")}
    df = _lineitem(spark, sf_dir).join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
    df = df.join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(t["part"], F.col("l_partkey") == F.col("p_partkey"))
    return df.join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey"))


def _wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = star(spark, sf_dir).withColumn("order_ts", F.expr(EPOCH.format("o_orderdate")))
    for w, c in (("ship", "l_shipdate"), ("order", "o_orderdate")):
        df = df.withColumns({f"{w}_year": F.year(c), f"{w}_month": F.month(c), f"{w}_dow": F.dayofweek(c) - 1})
    for c in CODES:
        df = ordinal_code(df, c)
    return df


_PARTS = ", ".join(f"{f}({c}) AS {w}_{n}" for w, c in (("ship", "l_shipdate"), ("order", "o_orderdate")) for f, n in (("year", "year"), ("month", "month"), ("dayofweek", "dow")))
_RANKED = " ".join(f"JOIN (SELECT {c} AS v, row_number() OVER (ORDER BY {c}) - 1 AS k FROM (SELECT DISTINCT {c} FROM s)) {c}_q ON {c}_q.v = s.{c}" for c in CODES)
_WIDE_SQL = f"""WITH s AS (SELECT l.*, o.*, c.*, p.*, x.*, epoch_us(o_orderdate) AS order_ts, {_PARTS}
  FROM ({_LINEITEM_SQL}) l JOIN orders o ON l_orderkey = o_orderkey JOIN customer c ON o_custkey = c_custkey
  JOIN part p ON l_partkey = p_partkey JOIN supplier x ON l_suppkey = s_suppkey)
SELECT s.*, {", ".join(f"{c}_q.k AS {c}_code" for c in CODES)} FROM s {_RANKED}"""

VEC_ATTRS = [f"e{i:02d}" for i in range(1, 65)]

VIEWS = {
    "lineitem": View("lineitem", _lineitem, _LINEITEM_SQL, LINEITEM_ATTRS, ["l_returnflag", "l_linestatus", "l_shipdate"]),
    "orders": View("orders", lambda s, d: read(s, d, "orders").withColumns({"rec_key": F.col("o_orderkey"), "order_ts": F.expr(EPOCH.format("o_orderdate"))}), "SELECT *, o_orderkey AS rec_key, epoch_us(o_orderdate) AS order_ts FROM orders", ["o_custkey", "o_totalprice", "order_ts"], ["o_orderpriority", "o_orderstatus"]),
    "events": View("events", lambda s, d: read(s, d, "events").withColumns({"rec_key": F.col("event_id"), "event_ts": F.expr(EPOCH.format("ts")), "k": F.from_json("props", "k INT")["k"]}), "SELECT *, event_id AS rec_key, epoch_us(ts) AS event_ts, CAST(json_extract(props, '$.k') AS INT) AS k FROM events", ["user_id", "value", "event_ts", "k"], ["event_type"]),
    "gaps": View("gaps", lambda s, d: read(s, d, "events").withColumns({"rec_key": F.col("event_id"), "event_ts": F.expr(EPOCH.format("ts")), "value": F.when(F.col("event_id") % 7 == 0, F.lit(float("nan"))).when(F.col("event_id") % 11 != 0, F.col("value"))}), "SELECT event_id AS rec_key, user_id, epoch_us(ts) AS event_ts, CASE WHEN event_id % 7 <> 0 AND event_id % 11 <> 0 THEN value END AS value FROM events", ["user_id", "value", "event_ts"], []),
    "wide": View("wide", _wide, _WIDE_SQL, WIDE_ATTRS, []),
    "vec": View("vec", lambda s, d: read(s, d, "embeddings").select(F.col("vec_id").alias("rec_key"), "label", *[F.element_at("embedding", i).cast("double").alias(f"e{i:02d}") for i in range(1, 65)]), "SELECT vec_id AS rec_key, label, " + ", ".join(f"CAST(embedding[{i}] AS DOUBLE) AS e{i:02d}" for i in range(1, 65)) + " FROM embeddings", VEC_ATTRS, ["label"]),
    "docs": View(
        "docs",
        lambda s, d: read(s, d, "documents").join(read(s, d, "labels"), "doc_id", "left").select(F.col("doc_id").alias("rec_key"), "n_chars", F.size(F.filter(F.split("text", " "), lambda w: w != "")).alias("n_words"), (F.length("text") - F.length(F.translate("text", "\n", "")) + 1).alias("n_lines"), ((F.length("text") - F.length(F.translate("text", "0123456789", ""))) / F.length("text")).alias("digit_ratio"), "quality", "toxic"),
        "SELECT documents.doc_id AS rec_key, n_chars, len(list_filter(string_split(text, ' '), lambda w: w <> '')) AS n_words, length(text) - length(replace(text, chr(10), '')) + 1 AS n_lines, (length(text) - length(translate(text, '0123456789', ''))) / length(text) AS digit_ratio, quality, toxic FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id",
        ["n_chars", "n_words", "n_lines", "digit_ratio", "quality", "toxic"],
    ),
    "conv": View("conv", lambda s, d: read(s, d, "conversations").select((F.col("conv_id") * PACK + F.col("turn")).alias("rec_key"), "turn", F.length("text").alias("n_chars")), f"SELECT conv_id * {PACK} + turn AS rec_key, turn, length(text) AS n_chars FROM conversations", ["turn", "n_chars"]),
    "pages": View("pages", lambda s, d: read(s, d, "pages").select(F.col("page_id").alias("rec_key"), F.length("html").alias("html_chars"), F.length("url").alias("url_chars"), (F.length("html") - F.length(F.translate("html", "<", ""))).alias("n_tags")), "SELECT page_id AS rec_key, length(html) AS html_chars, length(url) AS url_chars, length(html) - length(replace(html, '<', '')) AS n_tags FROM pages", ["html_chars", "url_chars", "n_tags"]),
    "bench": View("bench", lambda s, d: read(s, d, "benchmark").select(F.col("item_id").alias("rec_key"), F.length("text").alias("n_chars"), F.size(F.split("text", " ")).alias("n_words")), "SELECT item_id AS rec_key, length(text) AS n_chars, len(string_split(text, ' ')) AS n_words FROM benchmark", ["n_chars", "n_words"]),
    "tiny": View("tiny", lambda s, d: read(s, d, "supplier").select(F.col("s_suppkey").alias("rec_key"), "s_nationkey", "s_acctbal"), "SELECT s_suppkey AS rec_key, s_nationkey, s_acctbal FROM supplier", ["s_nationkey", "s_acctbal"]),
}

#: Predicates by selectivity, on two columns.
THETA = {"0.10": "l_quantity <= 5", "0.25": "l_quantity <= 12", "0.50": "l_quantity <= 25", "1.00": "TRUE"}
#: Scaled views keep raw copies of these for predicates.
RAW = {"lineitem": ["l_quantity"], "wide": ["l_quantity"]}


def unscaled(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return VIEWS[name].build(spark, sf_dir)


_written: dict[tuple, str] = {}


def scaled_view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """rec_key, scaled attributes, predicate columns (raw copies as ``raw_...``), each scaled over the whole table."""
    key = (spark.sparkContext.applicationId, sf_dir, name, state_of(spark, sf_dir))
    if key not in _written:
        view, raw = VIEWS[name], RAW.get(name, [])
        df = view.build(spark, sf_dir)
        df = df.withColumns({f"raw_{c}": F.col(c) for c in raw}) if raw else df
        path = fresh_path(spark, f"view-{name}")
        scaled(df, view.attrs, ["rec_key", *view.extra, *[f"raw_{c}" for c in raw]]).write.parquet(path)
        _written[key] = path
    return spark.read.parquet(_written[key])


def scaled_sql(name: str) -> str:
    """The same in DuckDB."""
    view = VIEWS[name]
    attrs = ", ".join(f"CASE WHEN v.{a} IS NULL THEN NULL WHEN x.hi_{i} = x.lo_{i} THEN 0.0 ELSE CAST(v.{a} - x.lo_{i} AS DOUBLE) / CAST(x.hi_{i} - x.lo_{i} AS DOUBLE) END AS {a}" for i, a in enumerate(view.attrs))
    ends = ", ".join(f"min({a}) AS lo_{i}, max({a}) AS hi_{i}" for i, a in enumerate(view.attrs))
    keep = "".join(f", v.{c}" for c in view.extra) + "".join(f", v.{c} AS raw_{c}" for c in RAW.get(name, []))
    return f"SELECT CAST(v.rec_key AS BIGINT) AS rec_key{keep}, {attrs} FROM ({view.sql}) v, (SELECT {ends} FROM ({view.sql})) x"


def synthetic(spark: SparkSession, rows: int, partitions: int | None = None) -> DataFrame:
    """Values with known variances, from a 4-wise hash of the id: 0, 1/4, 1/12, 1/24 and a clipped exponential."""
    from blockvar.functions.hashing import FourWiseHash

    u, w = (FourWiseHash.seeded(s, 2**30).expr(F.col("id")) / F.lit(float(2**30)) for s in (5, 6))
    df = spark.range(0, rows, 1, partitions) if partitions else spark.range(rows)
    return df.select(F.col("id").alias("rec_key"), F.lit(0.5).alias("constant"), F.floor(u * 2).cast("double").alias("bernoulli"), u.alias("uniform"), ((u + w) / 2).alias("triangular"), F.least(-F.log(1 - u) / 8, F.lit(1.0)).alias("exponential"))
