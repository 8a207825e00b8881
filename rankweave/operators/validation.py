"""How relevant the rows of a pattern are: interactions, categories, and their significance.

``members``: pattern, row_id (one row per pattern and row). ``edges``: u < v.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankweave.functions.statistics import fisher_upper


def background_probability(edges: DataFrame, rows: DataFrame) -> DataFrame:
    """n_edges, n_rows and the share of row pairs that interact (null below two rows). ``rows``: row_id."""
    counted = edges.agg(F.count("*").alias("n_edges")).crossJoin(rows.agg(F.countDistinct("row_id").alias("n_rows")))  # one row each
    return counted.withColumn("background", F.when(F.col("n_rows") > 1, F.col("n_edges") / (F.col("n_rows") * (F.col("n_rows") - 1) / 2)))


def within_probability(members: DataFrame, edges: DataFrame) -> DataFrame:
    """pattern, size, inner edges and their share of the pattern's row pairs (null below two rows).

    An edge meets the members of its first end on the row, then the pattern's members on (pattern, row): nothing is
    paired that is not an edge.
    """
    one = members.select("pattern", F.col("row_id").alias("u"))
    other = members.select("pattern", F.col("row_id").alias("v"))
    inner = edges.select("u", "v").join(one, "u").join(other, ["pattern", "v"]).groupBy("pattern").agg(F.count("*").alias("inner_edges"))
    sizes = members.groupBy("pattern").agg(F.count("*").alias("size"))
    joined = sizes.join(inner, "pattern", "left").withColumn("inner_edges", F.coalesce("inner_edges", F.lit(0)))
    return joined.withColumn("within", F.when(F.col("size") > 1, F.col("inner_edges") / (F.col("size") * (F.col("size") - 1) / 2)))


def odds_ratios(members: DataFrame, edges: DataFrame, rows: DataFrame) -> DataFrame:
    """pattern, size and the ratio of its probability of interaction to that of all rows (null where no rows interact)."""
    base = background_probability(edges, rows).select("background")
    return within_probability(members, edges).crossJoin(F.broadcast(base)).select("pattern", "size", F.when(F.col("background") > 0, F.col("within") / F.col("background")).alias("odds"))  # base is one row


def interacting_rows(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("u").alias("row_id")).unionByName(edges.select(F.col("v").alias("row_id"))).distinct()


def sampled(members: DataFrame, size: int, seed: int = 1) -> DataFrame:
    """``size`` members of every pattern that has as many, by a hash of seed and row; smaller sets are left out."""
    order = Window.partitionBy("pattern").orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), "row_id").cast("binary")), "row_id")
    whole = members.groupBy("pattern").agg(F.count("*").alias("size")).filter(F.col("size") >= size).select("pattern")
    return members.join(whole, "pattern", "left_semi").withColumn("place", F.row_number().over(order)).filter(F.col("place") <= size).select("pattern", "row_id")


def interaction_significance(members: DataFrame, edges: DataFrame, rows: DataFrame) -> DataFrame:
    """pattern, size, marked rows and the upper-tail p that as many of its rows interact with anything."""
    marked = interacting_rows(edges).join(rows.select("row_id").distinct(), "row_id", "left_semi")
    totals = rows.agg(F.countDistinct("row_id").alias("n_rows")).crossJoin(marked.agg(F.count("*").alias("n_marked")))  # one row each
    hit = members.join(marked.withColumn("hit", F.lit(1)), "row_id", "left").groupBy("pattern").agg(F.count("*").alias("size"), F.count("hit").alias("marked"))
    joined = hit.crossJoin(F.broadcast(totals))  # totals is one row
    return joined.select("pattern", "size", "marked", fisher_upper(F.col("n_rows"), F.col("n_marked"), F.col("size"), F.col("marked")).alias("p"))


def pair_significance(members: DataFrame, edges: DataFrame, rows: DataFrame) -> DataFrame:
    """The variant whose table counts pairs: interacting pairs among the pattern's pairs, against all pairs of rows."""
    totals = background_probability(edges, rows).select("n_edges", (F.col("n_rows") * (F.col("n_rows") - 1) / 2).cast("long").alias("n_pairs"))
    found = within_probability(members, edges).filter("size > 1").withColumn("pairs", (F.col("size") * (F.col("size") - 1) / 2).cast("long"))
    joined = found.crossJoin(F.broadcast(totals))  # totals is one row
    return joined.select("pattern", "size", "inner_edges", fisher_upper(F.col("n_pairs"), F.col("n_edges"), F.col("pairs"), F.col("inner_edges")).alias("p"))


def fraction_significant(judged: DataFrame, cut: float = 0.01) -> DataFrame:
    return judged.agg(F.count("*").alias("patterns"), F.avg(F.when(F.col("p") < cut, 1.0).otherwise(0.0)).alias("fraction"))


def category_enrichment(members: DataFrame, categories: DataFrame, rows: DataFrame) -> DataFrame:
    """pattern, category, hits, p, and q: p corrected over the categories found in the pattern."""
    known = categories.join(rows.select("row_id").distinct(), "row_id", "left_semi").distinct()
    n = rows.agg(F.countDistinct("row_id").alias("n_rows"))
    sizes = members.groupBy("pattern").agg(F.count("*").alias("size"))
    marked = known.groupBy("category").agg(F.count("*").alias("marked"))
    hits = members.join(known, "row_id").groupBy("pattern", "category").agg(F.count("*").alias("hits"))
    joined = hits.join(sizes, "pattern").join(F.broadcast(marked), "category").crossJoin(F.broadcast(n))  # n is one row
    tested = joined.withColumn("p", fisher_upper(F.col("n_rows"), F.col("marked"), F.col("size"), F.col("hits")))
    up = Window.partitionBy("pattern").orderBy(F.col("p").desc(), F.col("category").desc())
    m = F.count("*").over(Window.partitionBy("pattern"))
    rank = F.row_number().over(Window.partitionBy("pattern").orderBy("p", "category"))
    corrected = tested.withColumn("share", F.col("p") * m / rank).withColumn("q", F.least(F.min("share").over(up.rowsBetween(Window.unboundedPreceding, Window.currentRow)), F.lit(1.0)))
    return corrected.select("pattern", "category", "hits", "p", "q")


def fraction_enriched(enriched: DataFrame, cut: float = 0.01) -> DataFrame:
    """Share of patterns with at least one category below the cut."""
    best = enriched.groupBy("pattern").agg(F.min("q").alias("q"))
    return best.agg(F.count("*").alias("patterns"), F.avg(F.when(F.col("q") < cut, 1.0).otherwise(0.0)).alias("fraction"))


def pattern_sample(members: DataFrame, n: int = 10, seed: int = 1) -> DataFrame:
    """Members of ``n`` patterns picked by a hash."""
    names = members.select("pattern").distinct().orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), "pattern").cast("binary"))).limit(n)
    return members.join(F.broadcast(names), "pattern", "left_semi")


def member_profile(members: DataFrame, cells: DataFrame) -> DataFrame:
    """Mean value of each column over the rows of each pattern."""
    means = cells.groupBy("row_id", "col_id").agg(F.avg("value").alias("value"))
    return members.join(means, "row_id").groupBy("pattern", "col_id").agg(F.avg("value").alias("value"))


def last_common_length(patterns: DataFrame) -> DataFrame:
    """Greatest length at which every model has patterns. ``patterns``: model, len."""
    return patterns.groupBy("model").agg(F.max("len").alias("longest")).agg(F.min("longest").alias("len"))
