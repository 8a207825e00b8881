"""Replicated matrices, interaction graphs and categories built from the given tables, each with its DuckDB text."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankweave.operators.matrix import cells_from
from rankweave.sources.tables import read_table

LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
_LINE_SQL = ", ".join(LINE_ORDER)


def _line(spark, d, row, col, value):
    return read_table(spark, d, "lineitem"), row, col, value, LINE_ORDER


def _m1(spark, d):
    return _line(spark, d, F.col("l_suppkey"), F.year("l_shipdate"), F.col("l_extendedprice"))


def _m2(spark, d):
    return _line(spark, d, F.col("l_partkey"), F.year("l_shipdate"), F.col("l_extendedprice"))


def _m3(spark, d):
    return read_table(spark, d, "events"), F.col("user_id"), F.col("event_type"), F.col("value"), ["event_id"]


def _m4(spark, d):
    joined = read_table(spark, d, "orders").join(read_table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return joined, F.col("c_nationkey"), F.month("o_orderdate"), F.col("o_totalprice"), ["o_orderkey"]


def _m5(spark, d):
    long = read_table(spark, d, "embeddings").select("vec_id", "label", F.posexplode("embedding").alias("at", "v"))
    return long, F.col("at") + 1, F.col("label"), F.col("v"), ["vec_id"]


def _m6(spark, d):
    long = read_table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("at", "v"))
    return long, F.col("vec_id"), F.lpad(F.floor(F.col("at") / 4).cast("string"), 2, "0"), F.col("v"), ["at"]


def _m7(spark, d):
    return read_table(spark, d, "events"), F.col("user_id"), F.floor(F.hour("ts") / 4), F.col("value"), ["event_id"]


def _m8(spark, d):
    return _line(spark, d, F.col("l_suppkey"), F.concat_ws("-", F.year("l_shipdate").cast("string"), "l_returnflag"), F.col("l_extendedprice"))


def _m9(spark, d):
    joined = read_table(spark, d, "lineitem").join(read_table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return joined, F.col("l_suppkey"), F.floor((F.col("l_quantity") - 1) / 5), F.col("l_quantity") * F.col("p_retailprice") * (1 - F.col("l_discount")), LINE_ORDER


def _m11(spark, d):
    return read_table(spark, d, "documents"), F.col("source"), F.col("lang"), F.col("n_chars"), ["doc_id"]


def _m12(spark, d):
    return read_table(spark, d, "conversations").filter("turn <= 4"), F.col("conv_id") % 20, F.col("turn"), F.length("text"), ["conv_id", "turn"]


def _graded(width: float):
    def build(spark, d):
        joined = read_table(spark, d, "lineitem").join(read_table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
        band = F.lpad(F.floor((F.col("l_quantity") - 1) / width).cast("string"), 2, "0")
        return joined, F.col("l_suppkey"), band, (F.col("l_quantity") + 300) * F.col("p_retailprice") * (1 - F.col("l_discount")), LINE_ORDER

    return build


def _graded_sql(width: float) -> str:
    return _sql("l_suppkey", f"lpad(floor((l_quantity - 1) / {width})::INT::VARCHAR, 2, '0')", "(l_quantity + 300) * p_retailprice * (1 - l_discount)", "lineitem JOIN part ON l_partkey = p_partkey", _LINE_SQL)


@dataclass(frozen=True)
class Source:
    build: object
    replicates: int
    sql: str  # row_id, col_id, value and the order columns o1, ...


def _sql(row: str, col: str, value: str, source: str, order: str) -> str:
    return f"SELECT ({row})::VARCHAR AS row_id, ({col})::VARCHAR AS col_id, ({value})::DOUBLE AS value, row_number() OVER (PARTITION BY {row}, {col} ORDER BY {order}) AS rep FROM {source} WHERE ({value}) IS NOT NULL AND ({row}) IS NOT NULL AND ({col}) IS NOT NULL"


_PRICE = "l_quantity * p_retailprice * (1 - l_discount)"
SOURCES = {
    "m1": Source(_m1, 4, _sql("l_suppkey", "year(l_shipdate)", "l_extendedprice", "lineitem", _LINE_SQL)),
    "m2": Source(_m2, 3, _sql("l_partkey", "year(l_shipdate)", "l_extendedprice", "lineitem", _LINE_SQL)),
    "m3": Source(_m3, 4, _sql("user_id", "event_type", "value", "events", "event_id")),
    "m4": Source(_m4, 4, _sql("c_nationkey", "month(o_orderdate)", "o_totalprice", "orders JOIN customer ON o_custkey = c_custkey", "o_orderkey")),
    "m5": Source(_m5, 4, _sql("place", "label", "v", "(SELECT vec_id, label, unnest(embedding) AS v, generate_subscripts(embedding, 1) AS place FROM embeddings)", "vec_id")),
    "m6": Source(_m6, 4, _sql("vec_id", "lpad(((place - 1) // 4)::VARCHAR, 2, '0')", "v", "(SELECT vec_id, unnest(embedding) AS v, generate_subscripts(embedding, 1) AS place FROM embeddings)", "place")),
    "m7": Source(_m7, 4, _sql("user_id", "floor(hour(ts) / 4)::INT", "value", "events", "event_id")),
    "m8": Source(_m8, 4, _sql("l_suppkey", "year(l_shipdate)::VARCHAR || '-' || l_returnflag", "l_extendedprice", "lineitem", _LINE_SQL)),
    "m9": Source(_m9, 4, _sql("l_suppkey", "floor((l_quantity - 1) / 5)::INT", _PRICE, "lineitem JOIN part ON l_partkey = p_partkey", _LINE_SQL)),
    "m11": Source(_m11, 3, _sql("source", "lang", "n_chars", "documents", "doc_id")),
    "m12": Source(_m12, 3, _sql("conv_id % 20", "turn", "length(text)", "(SELECT * FROM conversations WHERE turn <= 4)", "conv_id, turn")),
    # 20 and 10 bands of quantity with a slight trend beneath the spread of prices: supports of patterns are graded
    "m13": Source(_graded(2.5), 4, _graded_sql(2.5)),
    "m14": Source(_graded(5.0), 4, _graded_sql(5.0)),
}


def matrix(spark: SparkSession, sf_dir: str, name: str, replicates: int | None = None) -> DataFrame:
    """Cells of a named matrix with its usual number of replicates, or another."""
    source = SOURCES[name]
    return cells_from(*source.build(spark, sf_dir), cap=replicates or source.replicates)


def cells_sql(name: str, replicates: int | None = None, complete: bool = True) -> str:
    """The same cells, reduced to complete rows unless told otherwise, as a DuckDB query."""
    source = SOURCES[name]
    r = replicates or source.replicates
    capped = f"SELECT row_id, col_id, rep::INT AS rep, value FROM ({source.sql}) WHERE rep <= {r}"
    if not complete:
        return capped
    return f"""SELECT * FROM ({capped}) WHERE row_id IN (SELECT row_id FROM ({capped}) GROUP BY row_id
HAVING count(*) = {r} * (SELECT count(DISTINCT col_id) FROM ({capped})))"""


# ---- interaction graphs: u < v, weight ------------------------------------------------------------------------------


def shared_orders(spark: SparkSession, sf_dir: str, key: str, least: int) -> DataFrame:
    """Pairs of parts or suppliers that share at least ``least`` orders. An order has few lines, so pairs stay few."""
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", F.col(key).alias("k")).distinct()
    pairs = lines.select("l_orderkey", F.col("k").alias("u")).join(lines.select("l_orderkey", F.col("k").alias("v")), "l_orderkey").filter("u < v")
    counted = pairs.groupBy("u", "v").agg(F.count("*").alias("weight")).filter(F.col("weight") >= least)
    return counted.select(F.col("u").cast("string").alias("u"), F.col("v").cast("string").alias("v"), "weight")


def strongest(edges_: DataFrame, share: float) -> DataFrame:
    """The edges from the least weight on that at most ``share`` of them reach, or those of the greatest weight where that holds more."""
    by_weight = edges_.groupBy("weight").agg(F.count("*").alias("n"))
    # one row for each weight that occurs
    down = Window.orderBy(F.col("weight").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    reached = by_weight.withColumn("reached", F.sum("n").over(down)).withColumn("all", F.sum("n").over(Window.partitionBy()))
    cut = reached.agg(F.coalesce(F.min(F.when(F.col("reached") <= share * F.col("all"), F.col("weight"))), F.max("weight")).alias("cut"))
    return edges_.join(F.broadcast(cut), F.col("weight") >= F.col("cut")).drop("cut")  # cut is one row


def moments(spark: SparkSession, sf_dir: str, minutes: int = 5) -> DataFrame:
    """Users (id) and the intervals of their events (group)."""
    return read_table(spark, sf_dir, "events").select(F.col("user_id").alias("id"), F.expr(f"unix_seconds(cast(ts as timestamp)) div {60 * minutes}").alias("group"))


def same_moment(spark: SparkSession, sf_dir: str, least: int, minutes: int = 5) -> DataFrame:
    """Users with events in the same interval, at least ``least`` times; an equi-join on the interval."""
    e = moments(spark, sf_dir, minutes).select(F.col("id").alias("user_id"), F.col("group").alias("slot")).distinct()
    pairs = e.select("slot", F.col("user_id").alias("u")).join(e.select("slot", F.col("user_id").alias("v")), "slot").filter("u < v")
    counted = pairs.groupBy("u", "v").agg(F.count("*").alias("weight")).filter(F.col("weight") >= least)
    return counted.select(F.col("u").cast("string").alias("u"), F.col("v").cast("string").alias("v"), "weight")


def residues(spark: SparkSession, sf_dir: str, modulus: int = 8) -> DataFrame:
    """id and group of the dimensions that vectors have: the remainder of the place."""
    places = read_table(spark, sf_dir, "embeddings").select(F.posexplode("embedding").alias("at", "v")).select((F.col("at") + 1).cast("long").alias("id")).distinct()
    return places.select("id", (F.col("id") % modulus).alias("group"))


def same_group(rows: DataFrame) -> DataFrame:
    """Pairs of ids in one group. ``rows``: id and group."""
    pairs = rows.select("group", F.col("id").alias("u")).join(rows.select("group", F.col("id").alias("v")), "group").filter("u < v")
    return pairs.select(F.col("u").cast("string").alias("u"), F.col("v").cast("string").alias("v"), F.lit(1).cast("long").alias("weight"))


def same_group_sql(table: str, key: str, group: str) -> str:
    return f"SELECT a.{key}::VARCHAR AS u, b.{key}::VARCHAR AS v, 1::BIGINT AS weight FROM {table} a JOIN {table} b ON a.{group} = b.{group} AND a.{key} < b.{key}"


def shared_orders_sql(key: str, least: int) -> str:
    return f"""SELECT u::VARCHAR AS u, v::VARCHAR AS v, weight FROM (SELECT a.k AS u, b.k AS v, count(*) AS weight FROM
(SELECT DISTINCT l_orderkey, {key} AS k FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, {key} AS k FROM lineitem) b
ON a.l_orderkey = b.l_orderkey AND a.k < b.k GROUP BY 1, 2) WHERE weight >= {least}"""


def strongest_sql(edge: str, share: str) -> str:
    return f"""SELECT u, v, weight FROM ({edge}) WHERE weight >= (SELECT coalesce(min(weight) FILTER (WHERE reached <= {share} * total), max(weight)) FROM
(SELECT weight, sum(n) OVER (ORDER BY weight DESC ROWS UNBOUNDED PRECEDING) AS reached, sum(n) OVER () AS total FROM (SELECT weight, count(*) AS n FROM ({edge}) GROUP BY 1)))"""


SAME_NATION_SQL = same_group_sql("supplier", "s_suppkey", "s_nationkey")


def same_moment_sql(least: int, minutes: int = 5) -> str:
    slots = f"(SELECT DISTINCT user_id, floor(epoch(ts))::BIGINT // {60 * minutes} AS slot FROM events)"
    return f"""SELECT u::VARCHAR AS u, v::VARCHAR AS v, weight FROM (SELECT a.user_id AS u, b.user_id AS v, count(*) AS weight
FROM {slots} a JOIN {slots} b ON a.slot = b.slot AND a.user_id < b.user_id GROUP BY 1, 2) WHERE weight >= {least}"""


#: Suppliers that share most orders: the share of their pairs with any, so that a graph keeps its density at every size.
SUPPLIER_SHARE = {"e1s": "0.1", "e2s": "0.01"}


def edges_sql(name: str) -> str:
    """e1s and e2s as a DuckDB query."""
    return strongest_sql(shared_orders_sql("l_suppkey", 1), SUPPLIER_SHARE[name])


#: Graphs whose edges are all pairs within groups.
GROUPED = ("e3s", "e5", "e6", "e7")


def groups(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """id and group of a graph whose edges are all pairs within groups."""
    if name == "e3s":
        return read_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_nationkey").alias("group"))
    if name == "e5":
        return residues(spark, sf_dir)
    if name == "e6":
        return read_table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("id"), F.col("n_regionkey").alias("group"))
    few = F.slice("embedding", 1, 8)
    return read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.struct("label", F.array_position(few, F.array_max(few))).alias("group"))


def edges(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Named graphs: parts e1-e3, suppliers e1s-e3s, users e4, dimensions e5, nations of one region e6, vectors of one label whose greatest of eight elements stands at one place e7."""
    if name in GROUPED:
        return same_group(groups(spark, sf_dir, name))
    if name in ("e1", "e2", "e3"):
        return shared_orders(spark, sf_dir, "l_partkey", int(name[1]))
    if name in SUPPLIER_SHARE:
        return strongest(shared_orders(spark, sf_dir, "l_suppkey", 1), float(SUPPLIER_SHARE[name]))
    return same_moment(spark, sf_dir, 1)


# ---- categories: row_id, category -------------------------------------------------------------------------------------


def categories(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Named categories: part brand k1 and type k2, supplier region k3, vector label k4, customer segment k5."""
    if name in ("k1", "k2"):
        return read_table(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("row_id"), F.col({"k1": "p_brand", "k2": "p_type"}[name]).alias("category"))
    if name == "k3":
        nation, region = read_table(spark, sf_dir, "nation"), read_table(spark, sf_dir, "region")
        s = read_table(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
        return s.select(F.col("s_suppkey").cast("string").alias("row_id"), F.col("r_name").alias("category"))
    if name == "k4":
        return read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("string").alias("row_id"), F.col("label").cast("string").alias("category"))
    return read_table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("string").alias("row_id"), F.col("c_mktsegment").alias("category"))


REGION_SQL = "SELECT s_suppkey::VARCHAR AS row_id, r_name AS category FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
