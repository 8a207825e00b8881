"""Every method, variant, baseline, measure and workload as a query, with its DuckDB statement where SQL can state it."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankweave.functions import order as fo
from rankweave.functions.statistics import fisher_sql, hash_pick_sql, normal_sql, student_sql
from rankweave.operators import scaling, support, ttest, validation
from rankweave.operators.generate import generate, maximal, ordered_pairs, top_patterns
from rankweave.operators.matrix import column_dictionary, packed_rows, regularise, summarised
from rankweave.operators.miner import mine
from rankweave.operators.packed import Graph, Meetings, PackedMembers
from rankweave.operators.sequences import compress_runs, expand_runs, positions_long, to_positions, to_sequences
from rankweave.operators.support import Threshold
from rankweave.plans import mining_sql as sql
from rankweave.plans import workloads
from rankweave.sources.matrices import GROUPED, REGION_SQL, SAME_NATION_SQL, SOURCES, categories, cells_sql, edges, edges_sql, groups, matrix, moments, same_group_sql, same_moment_sql, shared_orders_sql
from rankweave.sources.work import written
from rankweave.sources.tables import read_table
from rankweave.streaming import live

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return keep


def shown(patterns: DataFrame) -> DataFrame:
    return patterns.select("len", F.concat_ws("<", "pattern").alias("pattern"), F.col("hits").cast("long").alias("hits"), F.round("support", 9).alias("support"))


# ---- representation -------------------------------------------------------------------------------------------------

for _name in SOURCES:
    query(f"matrix_{_name}", cells_sql(_name, complete=False))(lambda spark, d, _name=_name: matrix(spark, d, _name))

query("matrix_complete_m2", cells_sql("m2"))(lambda spark, d: regularise(matrix(spark, d, "m2"), "complete", 3))
query("column_dict_m1", f"SELECT col_id, (row_number() OVER (ORDER BY col_id) - 1)::INT AS col_idx, max(rep)::INT AS replicates FROM ({cells_sql('m1', complete=False)}) GROUP BY col_id")(
    lambda spark, d: column_dictionary(matrix(spark, d, "m1"))
)
query("sequence_m1", f"SELECT row_id, string_agg(col_id, ' ' ORDER BY value, col_id, rep) AS labels FROM ({cells_sql('m1', complete=False)}) GROUP BY row_id")(
    lambda spark, d: to_sequences(matrix(spark, d, "m1")).select("row_id", F.concat_ws(" ", "labels").alias("labels"))
)


def _positions(cells: str, ties: str) -> str:
    rank = "dense_rank() OVER (PARTITION BY row_id ORDER BY value)" if ties == "strict" else "row_number() OVER (PARTITION BY row_id ORDER BY value, col_id, rep)"
    return f"SELECT row_id, col_id, string_agg(pos::VARCHAR, ',' ORDER BY pos) AS pos, count(*)::INT AS r FROM (SELECT *, {rank} AS pos FROM ({cells})) GROUP BY row_id, col_id"


for _ties in ("strict", "break"):
    query(f"positions_m3_{_ties}", _positions(cells_sql("m3", complete=False), _ties))(
        lambda spark, d, _ties=_ties: to_positions(matrix(spark, d, "m3"), _ties).select("row_id", "col_id", F.concat_ws(",", F.transform("pos", lambda x: x.cast("string"))).alias("pos"), "r")
    )

_RUNS = """SELECT row_id, run::BIGINT AS run, col_id, count(*)::INT AS w, min(pos)::INT AS pos FROM (SELECT *, sum(fresh) OVER (PARTITION BY row_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS run
FROM (SELECT *, CASE WHEN lag(col_id) OVER (PARTITION BY row_id ORDER BY pos) = col_id THEN 0 ELSE 1 END AS fresh FROM (SELECT row_id, col_id, rep, row_number() OVER (PARTITION BY row_id ORDER BY value, col_id, rep) AS pos FROM ({cells})))) GROUP BY 1, 2, 3"""
query("runs_m1", _RUNS.format(cells=cells_sql("m1", complete=False)))(lambda spark, d: compress_runs(matrix(spark, d, "m1"), "break").select("row_id", F.col("run").cast("long").alias("run"), "col_id", "w", "pos"))
query("runs_expanded_m1", ORACLES["sequence_m1"])(lambda spark, d: expand_runs(compress_runs(matrix(spark, d, "m1"), "break")).select("row_id", F.concat_ws(" ", "labels").alias("labels")))
query("packed_m1", f"SELECT row_id, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM ({cells_sql('m1')}) GROUP BY row_id")(
    lambda spark, d: packed_rows(regularise(matrix(spark, d, "m1")), [r.col_id for r in column_dictionary(matrix(spark, d, "m1")).orderBy("col_idx").collect()], 4).select(
        "row_id", F.size("values").cast("long").alias("n"), F.round(F.aggregate("values", F.lit(0.0), lambda s, x: s + x), 4).alias("total")
    )
)

# ---- supports ---------------------------------------------------------------------------------------------------------


def all_level_state(spark, d, name: str, length: int) -> DataFrame:
    """pattern, hits, rows_touched of all patterns of a length by joined counting-array state."""
    cells = regularise(matrix(spark, d, name))
    places = to_positions(cells)
    candidates = ordered_pairs(cells.select("col_id").distinct())
    state = support.extend_state(places, support.seed_state(places), candidates)
    for _ in range(length - 2):
        candidates = generate(candidates.select("pattern")).select("pattern")
        state = support.extend_state(places, state, candidates)
    found = support.total_support(state)
    return found.select(F.concat_ws("<", "pattern").alias("pattern"), F.col("hits").cast("long").alias("hits"))


def _supports_sql(name: str, length: int) -> str:
    return f"WITH {sql.levels(cells_sql(name), SOURCES[name].replicates, None, length, '0')} SELECT array_to_string(cols, '<') AS pattern, hits::BIGINT AS hits FROM s{length}"


query("support_pairs_m1", _supports_sql("m1", 2))(lambda spark, d: all_level_state(spark, d, "m1", 2))
query("support_len3_m4", _supports_sql("m4", 3))(lambda spark, d: all_level_state(spark, d, "m4", 3))
query("support_naive_m11", _supports_sql("m11", 3))(
    lambda spark, d: reduce(DataFrame.unionByName, [_naive(regularise(matrix(spark, d, "m11")), [a, b, c]) for a, b, c in _orders(["de", "en", "es", "fr"])]).filter("hits > 0")
)


def _orders(names: list[str]) -> list[tuple]:
    from itertools import permutations

    return list(permutations(names, 3))


def _naive(cells: DataFrame, pattern: list[str]) -> DataFrame:
    return support.support_naive(cells, pattern).agg(F.sum("hits").cast("long").alias("hits")).select(F.lit("<".join(pattern)).alias("pattern"), "hits")


def support_by_row(spark, d, name: str, pattern: list[str]) -> DataFrame:
    return support.count_pattern(regularise(matrix(spark, d, name)), pattern).select("row_id", F.col("hits").cast("long").alias("hits"), F.col("combos").cast("long").alias("combos"))


query(
    "support_counting_array_m1",
    f"WITH c AS ({cells_sql('m1')}) SELECT r.row_id, coalesce(h.hits, 0)::BIGINT AS hits, 64::BIGINT AS combos FROM (SELECT DISTINCT row_id FROM c) r LEFT JOIN (SELECT x.row_id, count(*) AS hits FROM c x JOIN c y ON x.row_id = y.row_id AND x.value < y.value JOIN c z ON z.row_id = y.row_id AND y.value < z.value WHERE x.col_id = '1996' AND y.col_id = '1995' AND z.col_id = '1998' GROUP BY 1) h USING (row_id)",
)(lambda spark, d: support_by_row(spark, d, "m1", ["1996", "1995", "1998"]))


def _head_tail(spark, d, cumulative: bool) -> DataFrame:
    arrays = support.head_tail_arrays(regularise(matrix(spark, d, "m1")), ["1996", "1995", "1998"])
    value = (fo.ht_sum_cumulative if cumulative else fo.ht_sum)(F.col("h"), F.col("t"))
    return arrays.select("row_id", value.cast("long").alias("hits"), F.lit(64).cast("long").alias("combos"))


query("support_ht_sum_m1", ORACLES["support_counting_array_m1"])(lambda spark, d: _head_tail(spark, d, False))
query("support_ht_sum_cumulative_m1", ORACLES["support_counting_array_m1"])(lambda spark, d: _head_tail(spark, d, True))


@query(
    "head_tail_lengths_m1",
    f"WITH c AS ({cells_sql('m1')}), r AS (SELECT DISTINCT row_id FROM c), h AS (SELECT x.row_id, count(*) AS n FROM c x JOIN c y ON x.row_id = y.row_id AND x.value < y.value WHERE x.col_id = '1996' AND y.col_id = '1995' GROUP BY 1), t AS (SELECT y.row_id, count(*) AS n FROM c y JOIN c z ON z.row_id = y.row_id AND y.value < z.value WHERE y.col_id = '1995' AND z.col_id = '1998' GROUP BY 1) SELECT r.row_id, coalesce(h.n, 0)::BIGINT AS head_hits, coalesce(t.n, 0)::BIGINT AS tail_hits, 4::BIGINT AS tail_length FROM r LEFT JOIN h USING (row_id) LEFT JOIN t USING (row_id)",
)
def head_tail_lengths(spark: SparkSession, d: str) -> DataFrame:
    arrays = support.head_tail_arrays(regularise(matrix(spark, d, "m1")), ["1996", "1995", "1998"])
    total = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x)
    return arrays.select("row_id", total(F.col("h")).alias("head_hits"), total(F.col("t")).alias("tail_hits"), F.size("t").cast("long").alias("tail_length"))


query("support_ragged_m2", sql.by_row(cells_sql("m2", complete=False), "0.02", 3))(
    lambda spark, d: mine(matrix(spark, d, "m2"), Threshold.share("0.02"), ragged="row", max_len=3).patterns.select("len", F.concat_ws("<", "pattern").alias("pattern"), F.round("support", 6).alias("support"))
)
for _ties in ("strict", "break"):
    query(f"support_ties_m3_{_ties}", sql.patterns(cells_sql("m3"), 4, "0.05", 3, ties=_ties))(lambda spark, d, _ties=_ties: shown(mine(matrix(spark, d, "m3"), Threshold.share("0.05"), ties=_ties, max_len=3).patterns))
query("crisp_rows_m1", f"WITH c AS (SELECT * FROM ({cells_sql('m1')}) WHERE rep = 1) SELECT x.row_id FROM c x JOIN c y USING (row_id) JOIN c z USING (row_id) WHERE x.col_id = '1996' AND y.col_id = '1995' AND z.col_id = '1998' AND x.value < y.value AND y.value < z.value")(
    lambda spark, d: support.crisp_rows(summarised(regularise(matrix(spark, d, "m1")), ("rep", 1)), ["1996", "1995", "1998"])
)

# ---- mining -----------------------------------------------------------------------------------------------------------


def mining(name: str, matrix_name: str, share: str | None, max_len: int, least: str | None = None, ties: str = "strict", **options) -> None:
    r = SOURCES[matrix_name].replicates
    threshold = Threshold.share(share) if share else Threshold.absolute(least)
    query(name, sql.patterns(cells_sql(matrix_name), r, share, max_len, least, ties))(
        lambda spark, d: shown(mine(matrix(spark, d, matrix_name), threshold, max_len=max_len, ties=ties, **options).patterns)
    )


for _bound, _label in (("none", "basic"), ("min", "min"), ("ht_int", "ht_int"), ("ht", "ht")):
    mining(f"mine_m1_{_label}", "m1", "0.05", 5, bound=_bound, verify="array")
for _verify in ("product", "tree", "runs", "naive"):
    mining(f"mine_m1_verify_{_verify}", "m1", "0.05", 4, verify=_verify)
mining("mine_fullcheck_m1", "m1", "0.05", 5, full_check=True)
mining("mine_m2_ht", "m2", "0.05", 5)
mining("mine_m3_ht", "m3", "0.05", 5)
mining("mine_m4_ht", "m4", "0.2", 4)
mining("mine_m5_ht", "m5", "0.05", 4)
mining("mine_m6_ht", "m6", "0.2", 3)
mining("mine_m7_ht", "m7", "0.05", 5)
mining("mine_m8_ht", "m8", "0.2", 4)
mining("mine_m9_deep", "m9", "0.9", 9)
mining("mine_m11_abs_rho", "m11", None, 4, least="1.7")
mining("mine_m12_ht", "m12", "0.1", 5)


BOUNDS = ("none", "min", "ht_int", "ht")
_LEDGER = sql.ledger(cells_sql("m1"), 4, "0.05", 7)


@query("ledger_m1", _LEDGER)
def ledger_m1(spark: SparkSession, d: str) -> DataFrame:
    """Candidates before and after the bound, and frequent patterns, per level and bound."""
    cells = written(regularise(matrix(spark, d, "m1")))
    parts = [mine(cells, Threshold.share("0.05"), bound=b).ledger.select("bound", "level", "generated", "kept", "frequent") for b in BOUNDS]
    return reduce(DataFrame.unionByName, parts)


@query("candidate_ratio_m5", f"SELECT bound, round(sum(kept) / greatest(sum(frequent), 1), 9) AS ratio, round(sum(kept) FILTER (WHERE level > 2) / greatest(sum(frequent) FILTER (WHERE level > 2), 1), 9) AS ratio_from_3 FROM ({sql.ledger(cells_sql('m5'), 4, '0.05', 6)}) GROUP BY 1")
def candidate_ratio(spark: SparkSession, d: str) -> DataFrame:
    """Verified candidates over frequent patterns, with and without level 2."""
    cells = written(regularise(matrix(spark, d, "m5")))
    found = [(b, mine(cells, Threshold.share("0.05"), bound=b)) for b in BOUNDS]
    return spark.createDataFrame([(b, round(r.ratio(), 9), round(r.ratio(3), 9)) for b, r in found], "bound string, ratio double, ratio_from_3 double")


_GEN = sql.levels(cells_sql("m4"), 4, "0.2", 2)
query("generate_m4", f"WITH {_GEN} SELECT array_to_string(list_append(a.cols, b.cols[2]), '<') AS pattern FROM s2 a JOIN s2 b ON a.cols[2] = b.cols[1] AND a.cols[1] <> b.cols[2]")(
    lambda spark, d: generate(mine(matrix(spark, d, "m4"), Threshold.share("0.2"), max_len=2).patterns.select("pattern")).select(F.concat_ws("<", "pattern").alias("pattern"))
)


def _m9(spark, d) -> DataFrame:
    return mine(matrix(spark, d, "m9"), Threshold.share("0.9")).patterns


_M9 = sql.patterns(cells_sql("m9"), 4, "0.9", 9)
query(
    "maximal_m9",
    f"WITH p AS ({_M9}), s AS (SELECT DISTINCT array_to_string(list_concat(x[1:i - 1], x[i + 1:]), '<') AS pattern FROM (SELECT string_split(pattern, '<') AS x FROM p), (SELECT unnest(range(1, 10)) AS i) WHERE i <= len(x)) SELECT len, pattern FROM p WHERE pattern NOT IN (SELECT pattern FROM s)",
)(lambda spark, d: maximal(_m9(spark, d)).select("len", F.concat_ws("<", "pattern").alias("pattern")))
query("topk_m9", f"SELECT len, pattern, support FROM ({_M9}) ORDER BY len DESC, support DESC, string_split(pattern, '<') LIMIT 20")(
    lambda spark, d: top_patterns(_m9(spark, d), 20).select("len", F.concat_ws("<", "pattern").alias("pattern"), F.round("support", 9).alias("support"))
)

# ---- bounds ------------------------------------------------------------------------------------------------------------


def pair_hits(cells: DataFrame) -> DataFrame:
    """row_id, a, b, hits of all ordered pairs with a match."""
    x, y = cells.select("row_id", F.col("col_id").alias("a"), F.col("value").alias("x")), cells.select("row_id", F.col("col_id").alias("b"), F.col("value").alias("y"))
    return x.join(y, "row_id").filter("a <> b AND x < y").groupBy("row_id", "a", "b").agg(F.count("*").alias("hits"))


def triple_bounds(spark, d, name: str) -> DataFrame:
    """pattern and, summed over rows, each bound on its matches and the matches themselves."""
    cells = written(regularise(matrix(spark, d, name)))
    r = F.lit(SOURCES[name].replicates)
    pairs = pair_hits(cells)
    joined = pairs.select("row_id", "a", "b", F.col("hits").alias("h")).join(pairs.select("row_id", F.col("a").alias("b"), F.col("b").alias("c"), F.col("hits").alias("t")), ["row_id", "b"]).filter("a <> c")
    h, t = F.col("h"), F.col("t")
    sums = joined.groupBy("a", "b", "c").agg(
        F.sum(fo.min_bound(h, t, r, r)).cast("long").alias("min_bound"), F.sum(fo.ht_bound_integer(h, t, r)).cast("long").alias("ht_int_bound"), F.round(F.sum(fo.ht_bound(h, t, r)), 4).alias("ht_bound")
    )
    return sums.select(F.concat_ws("<", "a", "b", "c").alias("pattern"), "min_bound", "ht_int_bound", "ht_bound")


def _bounds_sql(name: str) -> str:
    r = SOURCES[name].replicates
    return f"""WITH c AS MATERIALIZED ({cells_sql(name)}), p AS (SELECT x.row_id, x.col_id AS a, y.col_id AS b, count(*) AS hits FROM c x JOIN c y ON x.row_id = y.row_id AND x.col_id <> y.col_id AND x.value < y.value GROUP BY 1, 2, 3),
j AS (SELECT h.a, h.b, t.b AS c, h.hits AS h, t.hits AS t, h.hits // {r} AS h1, h.hits % {r} AS h2, t.hits // {r} AS t1, t.hits % {r} AS t2 FROM p h JOIN p t ON h.row_id = t.row_id AND h.b = t.a AND h.a <> t.b)
SELECT a || '<' || b || '<' || c AS pattern, sum(least(h, t) * {r})::BIGINT AS min_bound, sum(h1 * t + CASE WHEN h2 <= t2 THEN h2 * (t1 + 1) ELSE t2 * (t1 + 1) + (h2 - t2) * t1 END)::BIGINT AS ht_int_bound, round(sum(h * t / {r}), 4) AS ht_bound FROM j GROUP BY 1"""


for _col in ("min_bound", "ht_int_bound", "ht_bound"):
    query(f"bound_{_col.removesuffix('_bound')}_m4", f"SELECT pattern, {_col} FROM ({_bounds_sql('m4')})")(lambda spark, d, _col=_col: triple_bounds(spark, d, "m4").select("pattern", _col))
query("bound_ratio_m4", f"SELECT pattern, round(min_bound::DOUBLE / hits, 6) AS min_ratio, round(ht_int_bound::DOUBLE / hits, 6) AS ht_int_ratio, round(ht_bound / hits, 6) AS ht_ratio FROM ({_bounds_sql('m4')}) JOIN ({_supports_sql('m4', 3)}) USING (pattern)")(
    lambda spark, d: triple_bounds(spark, d, "m4").join(all_level_state(spark, d, "m4", 3), "pattern").select(
        "pattern", F.round(F.col("min_bound") / F.col("hits"), 6).alias("min_ratio"), F.round(F.col("ht_int_bound") / F.col("hits"), 6).alias("ht_int_ratio"), F.round(F.col("ht_bound") / F.col("hits"), 6).alias("ht_ratio")
    )
)
query("bound_mode_equality_m4", "SELECT NULL::INT AS len, NULL::VARCHAR AS pattern WHERE false")(
    lambda spark, d: mine(matrix(spark, d, "m4"), Threshold.share("0.2"), bound="none").patterns.select("len", F.concat_ws("<", "pattern").alias("pattern")).exceptAll(mine(matrix(spark, d, "m4"), Threshold.share("0.2"), bound="ht").patterns.select("len", F.concat_ws("<", "pattern").alias("pattern")))
)

# ---- baselines ---------------------------------------------------------------------------------------------------------

for _label, _summary in (("rep1", ("rep", 1)), ("rep2", ("rep", 2)), ("rep3", ("rep", 3)), ("avg", "avg"), ("med", "med")):
    query(f"crisp_{_label}_m1", sql.patterns(sql.summarised(cells_sql("m1"), _summary), 1, "0.1", 4))(
        lambda spark, d, _summary=_summary: shown(workloads.mine_crisp(matrix(spark, d, "m1"), Threshold.share("0.1"), _summary, 4).patterns)
    )


def _ttest_sql(name: str) -> str:
    r = SOURCES[name].replicates
    pooled = "(a.v + b.v) / 2"
    return f"""WITH s AS (SELECT row_id, col_id, avg(value) AS m, var_samp(value) AS v FROM ({cells_sql(name)}) GROUP BY 1, 2),
q AS (SELECT a.row_id, a.col_id AS a, b.col_id AS b, (b.m - a.m) / sqrt({pooled} * {2 / r!r}) AS t FROM s a JOIN s b ON a.row_id = b.row_id AND a.m < b.m)
SELECT row_id, a, b, t, {student_sql('t', 2 * r - 2)} AS p FROM q"""


query("ttest_pairs_m1", f"SELECT row_id, a, b, round(t, 6) AS t, round(p, 6) AS p FROM ({_ttest_sql('m1')})")(
    lambda spark, d: ttest.significant_pairs(regularise(matrix(spark, d, "m1"))).select("row_id", "a", "b", F.round("t", 6).alias("t"), F.round("p", 6).alias("p"))
)
for _alpha in ("0.01", "0.05", "0.1"):
    query(
        f"ttest_mine_m1_{_alpha[2:]}",
        f"WITH p AS MATERIALIZED (SELECT * FROM ({_ttest_sql('m1')}) WHERE p < {_alpha}), s2 AS (SELECT a, b, count(*) AS rows FROM p GROUP BY 1, 2 HAVING count(*) >= 3), k AS (SELECT p.* FROM p JOIN s2 USING (a, b)), s3 AS (SELECT x.a, x.b, y.b AS c, count(*) AS rows FROM k x JOIN k y ON x.row_id = y.row_id AND x.b = y.a AND x.a <> y.b GROUP BY 1, 2, 3 HAVING count(*) >= 3) SELECT 2::INT AS len, a || '<' || b AS pattern, rows FROM s2 UNION ALL SELECT 3::INT, a || '<' || b || '<' || c, rows FROM s3",
    )(lambda spark, d, _alpha=_alpha: ttest.mine_ttest(regularise(matrix(spark, d, "m1")), 3, float(_alpha), 3))
query("anova_f_m1", f"SELECT row_id, least(a, b) AS a, greatest(a, b) AS b, round(t * t, 6) AS f FROM ({_ttest_sql('m1')})")(
    lambda spark, d: ttest.anova_f(regularise(matrix(spark, d, "m1"))).select("row_id", "a", "b", F.round("f", 6).alias("f"))
)

# ---- measures -----------------------------------------------------------------------------------------------------------

_MEMBERS = {t: sql.members(cells_sql("m1"), 4, "0.05", 4, t) for t in (0.5, 0.7, 0.8)}
_ROWS = f"SELECT DISTINCT row_id FROM ({cells_sql('m1')})"
_E1S = edges_sql("e1s")


def members_m1(spark, d, t: float, name: str = "m1", share: str = "0.05", max_len: int = 4) -> DataFrame:
    return mine(matrix(spark, d, name), Threshold.share(share), max_len=max_len).members(t)


for _t in (0.7, 0.8):
    query(f"members_m1_t0{int(_t * 10)}", f"SELECT len, pattern, row_id, round(fs, 9) AS fs FROM ({_MEMBERS[_t]})")(lambda spark, d, _t=_t: members_m1(spark, d, _t).withColumn("fs", F.round("fs", 9)))

for _name, _oracle in (("e1", shared_orders_sql("l_partkey", 1)), ("e2", shared_orders_sql("l_partkey", 2)), ("e3", shared_orders_sql("l_partkey", 3)), ("e1s", _E1S), ("e2s", edges_sql("e2s")), ("e3s", SAME_NATION_SQL), ("e4", same_moment_sql(1)), ("e6", same_group_sql("nation", "n_nationkey", "n_regionkey")), ("e7", same_group_sql("(SELECT vec_id, label || '|' || list_position(embedding[1:8], list_max(embedding[1:8])) AS g FROM embeddings)", "vec_id", "g"))):
    query(f"edges_{_name}", _oracle)(lambda spark, d, _name=_name: edges(spark, d, _name))
_DIMENSIONS = "(SELECT place, place % 8 AS g FROM (SELECT DISTINCT generate_subscripts(embedding, 1) AS place FROM embeddings))"
query("edges_e5", same_group_sql(_DIMENSIONS, "place", "g"))(lambda spark, d: edges(spark, d, "e5"))

_BACK = f"SELECT e.n AS n_edges, r.n AS n_rows, e.n / nullif(r.n * (r.n - 1) / 2, 0) AS background FROM (SELECT count(*) AS n FROM ({_E1S})) e, (SELECT count(*) AS n FROM ({_ROWS})) r"
query("background_prob", f"SELECT n_edges, n_rows, round(background, 9) AS background FROM ({_BACK})")(
    lambda spark, d: validation.background_probability(edges(spark, d, "e1s"), workloads.rows_of(matrix(spark, d, "m1"))).withColumn("background", F.round("background", 9))
)


def _odds_sql(members: str, edge: str, rows: str) -> str:
    return f"""WITH m AS MATERIALIZED ({members}), e AS MATERIALIZED ({edge}), z AS (SELECT pattern, count(*) AS size FROM m GROUP BY 1),
i AS (SELECT x.pattern, count(*) AS n FROM e JOIN m x ON e.u = x.row_id JOIN m y ON e.v = y.row_id AND x.pattern = y.pattern GROUP BY 1),
b AS (SELECT (SELECT count(*) FROM e) / nullif(n * (n - 1) / 2, 0) AS background FROM (SELECT count(*) AS n FROM ({rows})))
SELECT z.pattern, z.size, CASE WHEN z.size > 1 THEN coalesce(i.n, 0) / (z.size * (z.size - 1) / 2) / nullif(b.background, 0) END AS odds FROM z LEFT JOIN i USING (pattern), b"""


query("odds_ratio_m1", f"SELECT pattern, size, round(odds, 6) AS odds FROM ({_odds_sql(f'SELECT pattern, row_id FROM ({_MEMBERS[0.5]})', _E1S, _ROWS)})")(
    lambda spark, d: validation.odds_ratios(members_m1(spark, d, 0.5).select("pattern", "row_id"), edges(spark, d, "e1s"), workloads.rows_of(matrix(spark, d, "m1"))).withColumn("odds", F.round("odds", 6))
)


def _model_members_sql(name: str, share: str, max_len: int, inclusion: tuple[float, ...]) -> str:
    r = SOURCES[name].replicates
    parts = [(label, sql.members(sql.summarised(cells_sql(name), s), 1, share, max_len, 1.0)) for label, s in workloads.CRISP]
    parts += [(f"fractional-{t}", sql.members(cells_sql(name), r, share, max_len, t)) for t in inclusion]
    return " UNION ALL ".join(f"SELECT '{label}' || '|' || len || '|' || pattern AS pattern, row_id FROM ({text})" for label, text in parts)


def table4(spark, d, name: str, graph: str, share: str, max_len: int | None = None) -> DataFrame:
    cells = matrix(spark, d, name)
    return workloads.packed_odds_table(workloads.packed_models(cells, Threshold.share(share), max_len), graph_of(spark, d, graph)).withColumn("odds", F.round("odds", 6))


def _table4_sql(name: str, edge: str, share: str, max_len: int) -> str:
    judged = _odds_sql(_model_members_sql(name, share, max_len, (0.7, 0.8)), edge, f"SELECT DISTINCT row_id FROM ({cells_sql(name)})")
    return f"SELECT split_part(pattern, '|', 1) AS model, split_part(pattern, '|', 2)::INT AS len, count(*) AS patterns, round(avg(odds), 6) AS odds FROM ({judged}) GROUP BY 1, 2"


query("table4_m1", _table4_sql("m1", _E1S, "0.1", 7))(lambda spark, d: table4(spark, d, "m1", "e1s", "0.1"))
_E5_SQL = "SELECT a::VARCHAR AS u, b::VARCHAR AS v, 1::BIGINT AS weight FROM (SELECT unnest(range(1, 65)) AS a) x, (SELECT unnest(range(1, 65)) AS b) y WHERE a < b AND a % 8 = b % 8"
query("table4_m5", _table4_sql("m5", _E5_SQL, "0.1", 10))(lambda spark, d: table4(spark, d, "m5", "e5", "0.1"))
for _g, _edge in (("e1s", _E1S), ("e2s", edges_sql("e2s")), ("e3s", SAME_NATION_SQL)):
    query(f"vary_interactions_{_g}", _table4_sql("m9", _edge, "0.1", 10))(lambda spark, d, _g=_g: table4(spark, d, "m9", _g, "0.1"))
for _share in ("0.02", "0.05", "0.2"):
    query(f"vary_rho_m1_{_share[2:]}", _table4_sql("m1", _E1S, _share, 7))(lambda spark, d, _share=_share: table4(spark, d, "m1", "e1s", _share))
for _name, _graph, _edge, _columns in (("m2", "e1", shared_orders_sql("l_partkey", 1), 7), ("m3", "e4", same_moment_sql(1), 5), ("m7", "e4", same_moment_sql(1), 6), ("m4", "e6", ORACLES["edges_e6"], 7), ("m6", "e7", ORACLES["edges_e7"], 3)):
    # the members of m6 are too many for one SQL statement
    query(f"vary_dataset_{_name}", _table4_sql(_name, _edge, "0.1", _columns) if _name != "m6" else None)(lambda spark, d, _name=_name, _graph=_graph: table4(spark, d, _name, _graph, "0.1"))

_FEW = f"SELECT pattern, row_id FROM ({_MEMBERS[0.5]})"


def _sample_sql(members: str, size: int) -> str:
    return f"SELECT pattern, row_id FROM (SELECT pattern, row_id, row_number() OVER (PARTITION BY pattern ORDER BY md5('1|' || row_id), row_id) AS place, count(*) OVER (PARTITION BY pattern) AS size FROM ({members})) WHERE size >= {size} AND place <= {size}"


def _fisher_members_sql(members: str, edge: str, rows: str) -> str:
    return f"""WITH m AS MATERIALIZED ({members}), k AS MATERIALIZED (SELECT row_id FROM (SELECT u AS row_id FROM ({edge}) UNION SELECT v FROM ({edge})) WHERE row_id IN ({rows})),
t AS (SELECT (SELECT count(*) FROM ({rows})) AS n, (SELECT count(*) FROM k) AS k),
h AS (SELECT pattern, count(*) AS size, count(*) FILTER (WHERE row_id IN (SELECT row_id FROM k)) AS marked FROM m GROUP BY 1)
SELECT pattern, size, marked, {fisher_sql('t.n', 't.k', 'size', 'marked')} AS p FROM h, t"""


_E2S = edges_sql("e2s")
_SAMPLES = (50, 100)


def fisher(spark, d, size: int) -> DataFrame:
    """pattern, size, marked and p of equal-size samples of the members, against all of e2s."""
    members = validation.sampled(members_m1(spark, d, 0.5).select("pattern", "row_id"), size)
    return validation.interaction_significance(members, edges(spark, d, "e2s"), workloads.rows_of(matrix(spark, d, "m1")))


query("sample10_m1", _sample_sql(_FEW, 10))(lambda spark, d: validation.sampled(members_m1(spark, d, 0.5).select("pattern", "row_id"), 10))
query("fisher_m1", " UNION ALL ".join(f"SELECT pattern, size, marked, round(p, 6) AS p FROM ({_fisher_members_sql(_sample_sql(_FEW, n), _E2S, _ROWS)})" for n in _SAMPLES))(
    lambda spark, d: reduce(DataFrame.unionByName, [fisher(spark, d, n) for n in _SAMPLES]).withColumn("p", F.round("p", 6))
)
_PAIR_FISHER = f"""WITH m AS MATERIALIZED ({_FEW}), e AS MATERIALIZED ({_E1S}), t AS (SELECT (SELECT count(*) FROM e) AS k, n * (n - 1) // 2 AS n FROM (SELECT count(*) AS n FROM ({_ROWS}))),
z AS (SELECT pattern, count(*) AS size FROM m GROUP BY 1), i AS (SELECT x.pattern, count(*) AS n FROM e JOIN m x ON e.u = x.row_id JOIN m y ON e.v = y.row_id AND x.pattern = y.pattern GROUP BY 1),
h AS (SELECT z.pattern, z.size, z.size * (z.size - 1) // 2 AS pairs, coalesce(i.n, 0) AS inner_edges FROM z LEFT JOIN i USING (pattern) WHERE z.size > 1)
SELECT pattern, size, inner_edges, round({fisher_sql('t.n', 't.k', 'pairs', 'inner_edges')}, 6) AS p FROM h, t"""


@query("fisher_pairs_m1", _PAIR_FISHER)
def fisher_pairs(spark: SparkSession, d: str) -> DataFrame:
    packed = PackedMembers([(mine(matrix(spark, d, "m1"), Threshold.share("0.05"), max_len=4), 0.5, "fractional")])
    found = packed.pair_significance(graph_of(spark, d, "e1s").stored()).join(packed.patterns(), "node")
    return found.select("pattern", "size", "inner_edges", F.round("p", 6).alias("p"))


query("sig_fraction_m1", " UNION ALL ".join(f"SELECT {n} AS sample, count(*) AS patterns, round(avg(CASE WHEN p < 0.01 THEN 1.0 ELSE 0.0 END), 9)::DOUBLE AS fraction FROM ({_fisher_members_sql(_sample_sql(_FEW, n), _E2S, _ROWS)})" for n in _SAMPLES))(
    lambda spark, d: reduce(DataFrame.unionByName, [validation.fraction_significant(fisher(spark, d, n)).select(F.lit(n).alias("sample"), "patterns", F.round("fraction", 9).alias("fraction")) for n in _SAMPLES])
)
_BH = f"""WITH m AS MATERIALIZED ({_FEW}), k AS MATERIALIZED (SELECT DISTINCT row_id, category FROM ({REGION_SQL}) WHERE row_id IN ({_ROWS})),
n AS (SELECT count(*) AS n FROM ({_ROWS})), z AS (SELECT pattern, count(*) AS size FROM m GROUP BY 1), c AS (SELECT category, count(*) AS marked FROM k GROUP BY 1),
h AS (SELECT pattern, category, count(*) AS hits FROM m JOIN k USING (row_id) GROUP BY 1, 2),
p AS (SELECT h.pattern, h.category, hits, {fisher_sql('n.n', 'marked', 'size', 'hits')} AS p FROM h JOIN z USING (pattern) JOIN c USING (category), n),
q AS (SELECT *, p * count(*) OVER (PARTITION BY pattern) / row_number() OVER (PARTITION BY pattern ORDER BY round(p, 12), category) AS share FROM p)
SELECT pattern, category, hits, p, least(min(share) OVER (PARTITION BY pattern ORDER BY round(p, 12) DESC, category DESC ROWS UNBOUNDED PRECEDING), 1.0) AS q FROM q"""
query("bh_categories_m1", f"SELECT pattern, category, hits, round(p, 6) AS p, round(q, 6) AS q FROM ({_BH})")(
    lambda spark, d: validation.category_enrichment(members_m1(spark, d, 0.5).select("pattern", "row_id"), categories(spark, d, "k3"), workloads.rows_of(matrix(spark, d, "m1"))).withColumn("p", F.round("p", 6)).withColumn("q", F.round("q", 6))
)
for _k, _oracle in (("k1", "SELECT p_partkey::VARCHAR AS row_id, p_brand AS category FROM part"), ("k2", "SELECT p_partkey::VARCHAR AS row_id, p_type AS category FROM part"), ("k3", REGION_SQL), ("k4", "SELECT vec_id::VARCHAR AS row_id, label::VARCHAR AS category FROM embeddings"), ("k5", "SELECT c_custkey::VARCHAR AS row_id, c_mktsegment AS category FROM customer")):
    query(f"categories_{_k}", _oracle)(lambda spark, d, _k=_k: categories(spark, d, _k))


_CATEGORIES = {"k1": ORACLES["categories_k1"], "k2": ORACLES["categories_k2"], "k3": ORACLES["categories_k3"], "k4": ORACLES["categories_k4"]}


def _enrichment_sql(name: str, kind: str, max_len: int) -> str:
    """Ten patterns of each model by a hash, corrected over the categories found in each."""
    rows = f"SELECT DISTINCT row_id FROM ({cells_sql(name)})"
    return f"""WITH a AS MATERIALIZED ({_model_members_sql(name, "0.1", max_len, (0.7,))}),
w AS (SELECT pattern FROM (SELECT pattern, row_number() OVER (PARTITION BY split_part(pattern, '|', 1) ORDER BY md5('1|' || pattern)) AS place FROM (SELECT DISTINCT pattern FROM a)) WHERE place <= 10),
m AS MATERIALIZED (SELECT * FROM a WHERE pattern IN (SELECT pattern FROM w)), k AS MATERIALIZED (SELECT DISTINCT row_id, category FROM ({_CATEGORIES[kind]}) WHERE row_id IN ({rows})),
n AS (SELECT count(*) AS n FROM ({rows})), z AS (SELECT pattern, count(*) AS size FROM m GROUP BY 1), c AS (SELECT category, count(*) AS marked FROM k GROUP BY 1),
h AS (SELECT pattern, category, count(*) AS hits FROM m JOIN k USING (row_id) GROUP BY 1, 2),
p AS (SELECT h.pattern, h.category, {fisher_sql('n.n', 'marked', 'size', 'hits')} AS p FROM h JOIN z USING (pattern) JOIN c USING (category), n),
q AS (SELECT *, p * count(*) OVER (PARTITION BY pattern) / row_number() OVER (PARTITION BY pattern ORDER BY p, category) AS share FROM p),
best AS (SELECT pattern, least(min(share), 1.0) AS q FROM q GROUP BY 1)
SELECT split_part(pattern, '|', 1) AS model, count(*) AS patterns, round(avg(CASE WHEN q < 0.01 THEN 1.0 ELSE 0.0 END), 9)::DOUBLE AS fraction FROM best GROUP BY 1"""


# the categories whose rows are those of a matrix, and its columns (of m6, where no pattern of four is frequent, the last level)
ENRICHED = {"enrichment_models_m1": ("m1", "k3", 7), "enrichment_models_m2_k1": ("m2", "k1", 7), "enrichment_models_m2_k2": ("m2", "k2", 7), "enrichment_models_m6_k4": ("m6", "k4", 3)}


def enrichment_models(spark: SparkSession, d: str, name: str, kind: str) -> DataFrame:
    cells = matrix(spark, d, name)
    found = workloads.enrichment_table(workloads.model_members(cells, Threshold.share("0.1"), inclusion=(0.7,)), categories(spark, d, kind), workloads.rows_of(cells))
    return found.select("model", "patterns", F.round("fraction", 9).alias("fraction"))


for _name, (_matrix, _kind, _columns) in ENRICHED.items():
    query(_name, _enrichment_sql(_matrix, _kind, _columns))(lambda spark, d, _matrix=_matrix, _kind=_kind: enrichment_models(spark, d, _matrix, _kind))


def _ttest_members_sql(name: str, share: str, alpha: float, columns: int) -> str:
    """Rows of every pattern whose neighbours are all significant, in at least that share of the rows; names as model|len|pattern."""
    need = f"(SELECT ceil({share} * count(DISTINCT row_id) - 1e-9) FROM ({cells_sql(name)}))"
    parts = [f"p AS MATERIALIZED (SELECT row_id, a, b FROM ({_ttest_sql(name)}) WHERE p < {alpha})", "t2 AS (SELECT row_id, [a, b] AS cols FROM p)"]
    for k in range(2, columns + 1):
        parts.append(f"u{k} AS MATERIALIZED (SELECT * FROM t{k} WHERE cols IN (SELECT cols FROM t{k} GROUP BY cols HAVING count(*) >= {need}))")
        if k < columns:
            parts.append(f"t{k + 1} AS (SELECT u.row_id, list_append(u.cols, p.b) AS cols FROM u{k} u JOIN p ON u.row_id = p.row_id AND u.cols[{k}] = p.a AND NOT list_contains(u.cols, p.b))")
    body = " UNION ALL ".join(f"SELECT 't-test-{alpha}|{k}|' || array_to_string(cols, '<') AS pattern, row_id FROM u{k}" for k in range(2, columns + 1))
    return f"WITH {', '.join(parts)} {body}"


_TTEST_MODELS = " UNION ALL ".join(f"SELECT * FROM ({x})" for x in [f"SELECT 'fractional-0.7|' || len || '|' || pattern AS pattern, row_id FROM ({sql.members(cells_sql('m1'), 4, '0.05', 7, 0.7)})", *(_ttest_members_sql("m1", "0.05", alpha, 7) for alpha in (0.01, 0.05, 0.1))])


@query("ttest_models_m1", f"SELECT split_part(pattern, '|', 1) AS model, split_part(pattern, '|', 2)::INT AS len, count(*) AS patterns, round(avg(odds), 6) AS odds FROM ({_odds_sql(_TTEST_MODELS, _E1S, _ROWS)}) GROUP BY 1, 2")
def ttest_models(spark: SparkSession, d: str) -> DataFrame:
    return workloads.test_model_comparison(matrix(spark, d, "m1"), edges(spark, d, "e1s"), 0.05, [0.01, 0.05, 0.1]).withColumn("odds", F.round("odds", 6))


# the interaction graphs over the rows of each matrix
GRAPHS = {"m1": ("e1s", "e2s", "e3s"), "m2": ("e1", "e2", "e3"), "m3": ("e4", "e4_2", "e4_3"), "m4": ("e6",), "m5": ("e5",), "m6": ("e7",), "m7": ("e4", "e4_2", "e4_3"), "m8": ("e1s", "e2s", "e3s"), "m9": ("e1s", "e2s", "e3s")}


def graph_of(spark: SparkSession, d: str, name: str, met: Meetings | None = None) -> Graph:
    """A named graph, by its groups where it has some; e4_2 and e4_3 are e4 from that many shared intervals on, of ``met`` where that is given."""
    base, _, least = name.partition("_")
    if base in GROUPED:
        return Graph(groups=groups(spark, d, base))
    return Graph(meetings=met or Meetings(moments(spark, d)), least=int(least or 1)) if base == "e4" else Graph(edges(spark, d, base))


def grid_of(spark: SparkSession, d: str, name: str) -> DataFrame:
    met = Meetings(moments(spark, d))
    return workloads.grid({name: matrix(spark, d, name)}, [0.05, 0.1, 0.2], {g: graph_of(spark, d, g, met) for g in GRAPHS[name]}, list(_SAMPLES))


_EDGE_SQL = {"e6": ORACLES["edges_e6"], "e7": ORACLES["edges_e7"], "e1s": _E1S, "e2s": _E2S, "e3s": SAME_NATION_SQL, "e5": _E5_SQL} | {f"e{i}": shared_orders_sql("l_partkey", i) for i in (1, 2, 3)} | {"e4": same_moment_sql(1), "e4_2": same_moment_sql(2), "e4_3": same_moment_sql(3)}


def _grid_sql(name: str, columns: int) -> str:
    named = [f"rows_ AS MATERIALIZED (SELECT DISTINCT row_id FROM ({cells_sql(name)}))", *(f"edge_{g} AS MATERIALIZED ({_EDGE_SQL[g]})" for g in GRAPHS[name])]
    parts = []
    for s in ("0.05", "0.1", "0.2"):
        held = f"members_{s[2:]}"
        named.append(f"{held} AS MATERIALIZED ({_model_members_sql(name, s, columns, (0.7, 0.8))})")
        for g in GRAPHS[name]:
            tables = [("odds", f"avg(odds) AS value FROM ({_odds_sql(f'SELECT * FROM {held}', f'SELECT * FROM edge_{g}', 'SELECT * FROM rows_')})")]
            tables += [(f"significant@{n}", f"avg(CASE WHEN p < 0.01 THEN 1.0 ELSE 0.0 END)::DOUBLE AS value FROM ({_fisher_members_sql(_sample_sql(f'SELECT * FROM {held}', n), f'SELECT * FROM edge_{g}', 'SELECT * FROM rows_')})") for n in _SAMPLES]
            parts += [f"SELECT '{name}' AS matrix, {s}::DOUBLE AS rho, '{g}' AS graph, '{measure}' AS measure, split_part(pattern, '|', 1) AS model, split_part(pattern, '|', 2)::INT AS len, {text} GROUP BY 5, 6" for measure, text in tables]
    return f"WITH {', '.join(named)} SELECT matrix, rho, graph, measure, model, len, round(value, 6) AS value FROM ({' UNION ALL '.join(parts)})"


# SQL over all levels is quick enough where a matrix has few columns
_GRID_COLUMNS = {"m1": 7, "m3": 5, "m7": 6}
for _name in GRAPHS:
    query(f"grid_{_name}", _grid_sql(_name, _GRID_COLUMNS[_name]) if _name in _GRID_COLUMNS else None)(lambda spark, d, _name=_name: grid_of(spark, d, _name))


@query("last_common_m1", f"SELECT min(longest)::INT AS len FROM (SELECT split_part(pattern, '|', 1) AS model, max(split_part(pattern, '|', 2)::INT) AS longest FROM ({_model_members_sql('m1', '0.1', 4, (0.7, 0.8))}) GROUP BY 1)")
def last_common(spark: SparkSession, d: str) -> DataFrame:
    return validation.last_common_length(workloads.model_members(matrix(spark, d, "m1"), Threshold.share("0.1"), 4))


@query("profile_m1", f"SELECT pattern, col_id, round(avg(v), 4) AS value FROM (SELECT pattern, row_id FROM ({_MEMBERS[0.7]})) JOIN (SELECT row_id, col_id, avg(value) AS v FROM ({cells_sql('m1')}) GROUP BY 1, 2) USING (row_id) GROUP BY 1, 2")
def profile_m1(spark: SparkSession, d: str) -> DataFrame:
    return validation.member_profile(members_m1(spark, d, 0.7).select("pattern", "row_id"), regularise(matrix(spark, d, "m1"))).withColumn("value", F.round("value", 4))


_STATE_SIZE = f"""WITH {sql.levels(cells_sql('m4'), 4, '0.2', 2)}, h2 AS (SELECT row_id, cols, sum(cnt) AS h FROM l2 GROUP BY 1, 2),
q AS (SELECT list_append(a.cols, b.cols[2]) AS cols FROM s2 a JOIN s2 b ON a.cols[2] = b.cols[1] AND a.cols[1] <> b.cols[2])
SELECT 2::INT AS level, (SELECT count(*) FROM h2) AS states, (SELECT 4 * count(*) FROM h2) AS counting_entries, NULL::BIGINT AS array_entries
UNION ALL SELECT 3::INT, count(*), 4 * count(*), NULL FROM (SELECT DISTINCT x.row_id, q.cols FROM q JOIN c x ON x.col_id = q.cols[1] JOIN c y ON y.row_id = x.row_id AND y.col_id = q.cols[2] AND x.value < y.value JOIN c z ON z.row_id = x.row_id AND z.col_id = q.cols[3] AND y.value < z.value)
UNION ALL SELECT 4::INT, NULL, NULL, sum(4 + h)::BIGINT FROM (SELECT h FROM h2 WHERE array_to_string(cols, '<') = '2<3' UNION ALL SELECT 0 FROM (SELECT DISTINCT row_id FROM c) WHERE row_id NOT IN (SELECT row_id FROM h2 WHERE array_to_string(cols, '<') = '2<3'))"""


@query("state_size_m4", _STATE_SIZE)
def state_size(spark: SparkSession, d: str) -> DataFrame:
    """States and counting-array entries held for all pairs and for the triples generated, and the entries of the head and tail arrays of one pattern of four."""
    cells = regularise(matrix(spark, d, "m4"))
    places = to_positions(cells)
    pairs = support.extend_state(places, support.seed_state(places), ordered_pairs(cells.select("col_id").distinct()))
    triples = support.extend_state(places, pairs, generate(mine(cells, Threshold.share("0.2"), max_len=2).patterns.select("pattern")))
    held = [state.agg(F.lit(k).alias("level"), F.count("*").alias("states"), F.sum(F.size("counts")).alias("counting_entries"), F.lit(None).cast("long").alias("array_entries")) for k, state in ((2, pairs), (3, triples))]
    arrays = support.head_tail_arrays(cells, ["1", "2", "3", "4"]).agg(F.lit(4).alias("level"), F.lit(None).cast("long").alias("states"), F.lit(None).cast("long").alias("counting_entries"), F.sum(F.size("h") + F.size("t")).alias("array_entries"))
    return reduce(DataFrame.unionByName, [*held, arrays])


# ---- synthetic scaling ---------------------------------------------------------------------------------------------------

_STATS = f"SELECT row_id, col_id, avg(value) AS mean, sqrt(var_samp(value)) AS sd, max(rep) AS r FROM ({cells_sql('m1')}) GROUP BY 1, 2"
_DRAW = "mean + sd * " + normal_sql("'7|' || row_id || '|' || col_id || '|' || rep::VARCHAR")
query("scale_reps", f"SELECT row_id, col_id, rep::INT AS rep, round(value, 4) AS value FROM (SELECT row_id, col_id, rep, value FROM ({cells_sql('m1')}) UNION ALL SELECT row_id, col_id, rep, {_DRAW} FROM (SELECT *, unnest([5, 6]) AS rep FROM ({_STATS})))")(
    lambda spark, d: scaling.scale_replicates(regularise(matrix(spark, d, "m1")), 6, 7).withColumn("value", F.round("value", 4))
)
query(
    "scale_cols",
    f"""WITH s AS ({_STATS}), k AS (SELECT col_id AS template, (row_number() OVER (ORDER BY col_id) - 1) AS place FROM (SELECT DISTINCT col_id FROM s)),
x AS (SELECT 'x' || lpad(i::VARCHAR, 4, '0') AS name, (SELECT count(*) FROM k) AS m FROM (SELECT unnest(range(7, 10)) AS i)), p AS (SELECT name, template FROM x JOIN k ON {hash_pick_sql("'7|column|' || name", 'm')} = place)
SELECT row_id, col_id, rep::INT AS rep, round(value, 4) AS value FROM (SELECT row_id, col_id, rep, value FROM ({cells_sql('m1')}) UNION ALL SELECT row_id, col_id, rep, {_DRAW} FROM (SELECT row_id, name AS col_id, unnest([1, 2, 3, 4]) AS rep, mean, sd FROM s JOIN p ON s.col_id = p.template))""",
)(lambda spark, d: scaling.scale_columns(regularise(matrix(spark, d, "m1")), 10, 7).withColumn("value", F.round("value", 4)))
query(
    "scale_rows",
    f"""WITH s AS ({_STATS}), k AS (SELECT row_id AS template, (row_number() OVER (ORDER BY row_id) - 1) AS place FROM (SELECT DISTINCT row_id FROM s)), n AS (SELECT count(*) AS n FROM k),
x AS (SELECT 'y' || lpad(i::VARCHAR, 9, '0') AS name, n FROM n, range(n.n, greatest(n.n, 150)) t(i)), p AS (SELECT name, template FROM x JOIN k ON {hash_pick_sql("'7|row|' || name", 'n')} = place)
SELECT row_id, col_id, rep::INT AS rep, round(value, 4) AS value FROM (SELECT row_id, col_id, rep, value FROM ({cells_sql('m1')}) UNION ALL SELECT row_id, col_id, rep, {_DRAW} FROM (SELECT p.name AS row_id, col_id, unnest([1, 2, 3, 4]) AS rep, mean, sd FROM s JOIN p ON s.row_id = p.template))""",
)(lambda spark, d: scaling.scale_rows(regularise(matrix(spark, d, "m1")), 150, 7).withColumn("value", F.round("value", 4)))


def _scaled_sql(cells: str, rows: int, columns: int, replicates: int, seed: int) -> str:
    """Replicates, then columns, then rows, as ``scaling.scale_matrix`` does; CTEs that end in ``g3``."""
    stats = lambda t: f"SELECT row_id, col_id, avg(value) AS mean, coalesce(sqrt(var_samp(value)), 0) AS sd, max(rep) AS r FROM {t} GROUP BY 1, 2"
    draw = "mean + sd * " + normal_sql(f"'{seed}|' || row_id || '|' || col_id || '|' || rep::VARCHAR")
    return f"""g0 AS MATERIALIZED ({cells}),
g1 AS MATERIALIZED (SELECT row_id, col_id, rep::INT AS rep, value FROM g0 WHERE rep <= {replicates} UNION ALL SELECT row_id, col_id, rep, {draw} FROM (SELECT *, unnest(range(r + 1, {replicates} + 1))::INT AS rep FROM ({stats('g0')}))),
k1 AS (SELECT col_id AS template, (row_number() OVER (ORDER BY col_id) - 1) AS place FROM (SELECT DISTINCT col_id FROM g1)), m1 AS (SELECT count(*) AS m FROM k1),
x1 AS (SELECT 'x' || lpad(i::VARCHAR, 4, '0') AS name, m FROM m1, range(m1.m, greatest(m1.m, {columns})) t(i)), p1 AS (SELECT name, template FROM x1 JOIN k1 ON {hash_pick_sql(f"'{seed}|column|' || name", 'm')} = place),
g2 AS MATERIALIZED (SELECT row_id, col_id, rep, value FROM g1 UNION ALL SELECT row_id, col_id, rep, {draw} FROM (SELECT row_id, name AS col_id, unnest(range(1, r + 1))::INT AS rep, mean, sd FROM ({stats('g1')}) s JOIN p1 ON s.col_id = p1.template)),
k2 AS (SELECT row_id AS template, (row_number() OVER (ORDER BY row_id) - 1) AS place FROM (SELECT DISTINCT row_id FROM g2)), m2 AS (SELECT count(*) AS n FROM k2),
x2 AS (SELECT 'y' || lpad(i::VARCHAR, 9, '0') AS name, n FROM m2, range(m2.n, greatest(m2.n, {rows})) t(i)), p2 AS (SELECT name, template FROM x2 JOIN k2 ON {hash_pick_sql(f"'{seed}|row|' || name", 'n')} = place),
g3 AS MATERIALIZED (SELECT row_id, col_id, rep, value FROM g2 UNION ALL SELECT row_id, col_id, rep, {draw} FROM (SELECT p2.name AS row_id, s.col_id, unnest(range(1, s.r + 1))::INT AS rep, s.mean, s.sd FROM ({stats('g2')}) s JOIN p2 ON s.row_id = p2.template))"""


def _grown_sql(name: str, rows: int, columns: int, replicates: int, seed: int) -> str:
    return f"WITH {_scaled_sql(cells_sql(name), rows, columns, replicates, seed)} SELECT row_id, col_id, rep, value FROM g3"


query("matrix_m10", f"SELECT row_id, col_id, rep, round(value, 2) AS value FROM ({_grown_sql('m8', 200, 24, 5, 7)})")(
    lambda spark, d: scaling.scale_matrix(regularise(matrix(spark, d, "m8")), 200, 24, 5, 7).withColumn("value", F.round("value", 2))
)


# a quarter more rows than the base of sf0.01; all rows of larger bases stay
query("scale_mine", sql.patterns(_grown_sql("m14", 125, 11, 5, 3), 5, "0.2", 11))(lambda spark, d: shown(mine(scaling.scale_matrix(regularise(matrix(spark, d, "m14")), 125, 11, 5, 3), Threshold.share("0.2")).patterns))


@query("scale_mine_25k")
def scale_mine(spark: SparkSession, d: str) -> DataFrame:
    """At the size of the published run; bench.py times it under every bound."""
    return shown(mine(scaling.scale_matrix(regularise(matrix(spark, d, "m13")), 25_000, 20, 4, 3), Threshold.share("0.2")).patterns)


# sizes are lower bounds: all rows and all ten columns of the base are in every run; bench.py has the sizes of the published runs
_SWEEPS = {
    "rows": [(n, 10, 4, "0.2") for n in (1, 150, 200)],
    "columns": [(1, m, 4, "0.2") for m in (10, 12, 14)],
    "replicates": [(1, 10, r, "0.2") for r in (2, 4, 6)],
    "rho": [(1, 10, 4, s) for s in ("0.1", "0.15", "0.2", "0.25", "0.3")],
}
_COUNTED = ("none", "min", "ht")


def _sweep_sql(sizes: list[tuple]) -> str:
    parts = [
        f"SELECT (SELECT greatest({n}, count(DISTINCT row_id)) FROM ({cells_sql('m14')})) AS rows, {m}::INT AS columns, {r}::INT AS replicates, {share}::DOUBLE AS rho, bound, verified, frequent FROM (SELECT bound, sum(kept)::BIGINT AS verified, sum(frequent)::BIGINT AS frequent FROM ({sql.ledger(_grown_sql('m14', n, m, r, 1), r, share, m, ' '.join(_COUNTED))}) WHERE level > 2 GROUP BY 1)"
        for n, m, r, share in sizes
    ]
    return " UNION ALL ".join(parts)


for _axis, _sizes in _SWEEPS.items():
    query(f"cost_by_{_axis}", _sweep_sql(_sizes))(lambda spark, d, _sizes=_sizes: workloads.cost_sweep(regularise(matrix(spark, d, "m14")), [(n, m, r, float(s)) for n, m, r, s in _sizes], _COUNTED).select("rows", "columns", "replicates", "rho", "bound", "verified", "frequent"))
query("cost_seconds")(lambda spark, d: workloads.cost_sweep(regularise(matrix(spark, d, "m13")), [(1, 20, 4, 0.2)], _COUNTED))


@query("ablation_m1", f"SELECT verify, bound, sum(kept)::BIGINT AS verified, sum(frequent)::BIGINT AS frequent FROM ({sql.ledger(cells_sql('m1'), 4, '0.05', 4)}), (SELECT unnest(['product', 'array', 'tree', 'runs', 'naive']) AS verify) WHERE level > 2 GROUP BY 1, 2")
def ablation(spark: SparkSession, d: str) -> DataFrame:
    """Every verifier under every bound on one matrix: candidates verified and frequent patterns (``workloads.cost`` has the seconds)."""
    cells = written(regularise(matrix(spark, d, "m1")))
    rows = [workloads.cost(cells, 0.05, b, v, 4) for v in ("product", "array", "tree", "runs", "naive") for b in BOUNDS]
    return spark.createDataFrame(rows, workloads.COST_COLUMNS).select("verify", "bound", "verified", "frequent")


# ---- relational operators, functions, streams -------------------------------------------------------------------------------

query("op_semi", "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')")(
    lambda spark, d: read_table(spark, d, "orders").join(read_table(spark, d, "lineitem").filter("l_returnflag = 'R'"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")
)
query("op_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")(
    lambda spark, d: read_table(spark, d, "customer").join(read_table(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")
)


@query("op_asof_events", "SELECT a.event_id, b.event_id AS before FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY 1, 2) b ON a.user_id = b.user_id AND a.ts >= b.ts")
def asof_events(spark: SparkSession, d: str) -> DataFrame:
    """For each purchase, the user's latest click at or before it: one window over the union, no range join."""
    e = read_table(spark, d, "events").filter(F.col("event_type").isin("purchase", "click"))
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = e.withColumn("before", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(w))
    return seen.filter("event_type = 'purchase'").select("event_id", "before")


query("op_range_join", "SELECT a.event_id AS x, b.event_id AS y FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 MINUTE")(
    lambda spark, d: _range_join(spark, d)
)


def _range_join(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of a user's events at most five minutes apart: an equi-join on five-minute slots, each event in its own and the one before."""
    e = read_table(spark, d, "events").select("event_id", "user_id", "ts", F.expr("unix_seconds(cast(ts as timestamp)) div 300").alias("slot"))
    later = e.select(F.col("event_id").alias("y"), "user_id", F.col("ts").alias("later"), F.explode(F.array("slot", F.col("slot") - 1)).alias("slot"))
    return e.select(F.col("event_id").alias("x"), "user_id", "ts", "slot").join(later, ["user_id", "slot"]).filter("later > ts AND later <= ts + INTERVAL 5 MINUTES").select("x", "y")


_CUBE = [("op_cube_report", "CUBE (l_returnflag, l_linestatus)"), ("op_rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("op_grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus), ())")]
for _n, _by in _CUBE:
    query(_n, f"SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity FROM lineitem GROUP BY {_by}")(
        lambda spark, d, _by=_by: spark.sql(f"SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity FROM {{t}} GROUP BY {_by}", t=read_table(spark, d, "lineitem"))
    )
query(
    "op_window_frames",
    "SELECT o_orderkey, row_number() OVER w AS place, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS recent, lag(o_orderkey) OVER w AS previous, ntile(4) OVER w AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
)(
    lambda spark, d: (lambda o, w: o.select("o_orderkey", F.row_number().over(w).cast("long").alias("place"), F.round(F.avg("o_totalprice").over(w.rowsBetween(-2, 0)), 4).alias("recent"), F.lag("o_orderkey").over(w).alias("previous"), F.ntile(4).over(w).cast("long").alias("quarter")))(
        read_table(spark, d, "orders"), Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    )
)
query("op_set_ops", "(SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A') EXCEPT SELECT p_partkey FROM part WHERE p_size > 25")(
    lambda spark, d: (lambda li, p: li.filter("l_returnflag = 'R'").select(F.col("l_partkey").alias("k")).intersect(li.filter("l_returnflag = 'A'").select("l_partkey")).subtract(p.filter("p_size > 25").select("p_partkey")))(read_table(spark, d, "lineitem"), read_table(spark, d, "part"))
)
query("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")(lambda spark, d: read_table(spark, d, "orders").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"))
query("op_unpivot_pivot", "SELECT l_returnflag, sum(l_quantity) FILTER (WHERE l_linestatus = 'F') AS \"F\", sum(l_quantity) FILTER (WHERE l_linestatus = 'O') AS \"O\" FROM lineitem GROUP BY 1")(
    lambda spark, d: read_table(spark, d, "lineitem").select("l_returnflag", "l_linestatus", "l_quantity").unpivot(["l_returnflag", "l_linestatus"], ["l_quantity"], "name", "value").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.sum("value"))
)
query("op_json_props", "SELECT event_type, sum((props->>'$.k')::BIGINT)::BIGINT AS k FROM events GROUP BY 1")(lambda spark, d: read_table(spark, d, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k")))
query("op_arrays", "SELECT vec_id, round(list_sum(list_transform(embedding[1:8], lambda x: x::DOUBLE * x::DOUBLE)), 6) AS energy, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM embeddings")(
    lambda spark, d: read_table(spark, d, "embeddings").select("vec_id", F.round(F.aggregate(F.slice("embedding", 1, 8), F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 6).alias("energy"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"))
)
query("op_maps", f"SELECT row_id, count(DISTINCT col_id)::INT AS columns, max(value) FILTER (WHERE col_id = '1996' AND rep = 1) AS first_1996 FROM ({cells_sql('m1', complete=False)}) GROUP BY 1")(
    lambda spark, d: matrix(spark, d, "m1").groupBy("row_id", "col_id").agg(F.array_sort(F.collect_list(F.struct("rep", "value"))).alias("v")).groupBy("row_id").agg(F.map_from_entries(F.collect_list(F.struct("col_id", "v"))).alias("m")).select("row_id", F.size(F.map_keys("m")).alias("columns"), F.element_at("m", F.lit("1996"))[0]["value"].alias("first_1996"))
)
query("op_dates", "SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n, strftime(date_trunc('month', min(o_orderdate)), '%Y-%m-%d') AS start FROM orders GROUP BY 1, 2")(
    lambda spark, d: read_table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"), F.date_trunc("month", F.min("o_orderdate").cast("timestamp")).cast("date").cast("string").alias("start"))
)
query("op_strings", "SELECT page_id, length(html) AS n, regexp_extract(url, '^https?://([^/]+)', 1) AS host, md5(url) AS name FROM pages")(
    lambda spark, d: read_table(spark, d, "pages").select("page_id", F.length("html").cast("long").alias("n"), F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.md5(F.col("url").cast("binary")).alias("name"))
)
query("op_labels", "SELECT quality, toxic, count(*) AS n, count(d.doc_id) AS found FROM labels l LEFT JOIN documents d USING (doc_id) GROUP BY 1, 2")(
    lambda spark, d: read_table(spark, d, "labels").join(read_table(spark, d, "documents").select("doc_id", F.lit(1).alias("there")), "doc_id", "left").groupBy("quality", "toxic").agg(F.count("*").alias("n"), F.count("there").alias("found"))
)
query("op_aggregates", "SELECT l_returnflag, median(l_quantity) AS middle, round(var_samp(l_extendedprice), 2) AS spread, round(corr(l_quantity, l_extendedprice), 6) AS linked, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")(
    lambda spark, d: read_table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.median("l_quantity").alias("middle"), F.round(F.var_samp("l_extendedprice"), 2).alias("spread"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("linked"), F.countDistinct("l_suppkey").alias("suppliers"))
)


def _times(df: DataFrame) -> DataFrame:
    return df.select(*[F.unix_seconds(c).alias(c) if t == "timestamp" else F.round(c, 4).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


query("op_tumbling", "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT + 3600 AS \"end\", event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2, 3")(
    lambda spark, d: _times(live.windowed_counts(read_table(spark, d, "events"), "1 hour"))
)
query("op_sliding", "SELECT s AS start, s + 3600 AS \"end\", event_type, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT *, (floor(epoch(ts))::BIGINT // 1800) * 1800 - 1800 * unnest([0, 1]) AS s FROM events) GROUP BY 1, 2, 3")(
    lambda spark, d: _times(live.windowed_counts(read_table(spark, d, "events"), "1 hour", "30 minutes"))
)
query(
    "op_session",
    "SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, floor(epoch(max(ts)))::BIGINT + 1800 AS \"end\", count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
)(lambda spark, d: _times(live.sessions(read_table(spark, d, "events"))))


@query("stream_tumbling", ORACLES["op_tumbling"])
def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    """The hourly windows, by a stream that runs until its input is used up."""
    path = f"{d}/events.parquet"
    source = spark.readStream.schema(spark.read.parquet(path).schema).parquet(path.replace("events.parquet", "event*.parquet"))
    name = "rankweave_hours"
    live.windowed_counts(source, "1 hour").writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
    return _times(spark.table(name))


@query("stream_row_state", "WITH e AS (SELECT user_id, event_type, value, row_number() OVER (PARTITION BY user_id, event_type ORDER BY event_id) AS rep FROM events WHERE value IS NOT NULL) SELECT p.user_id::VARCHAR AS row_id, p.event_type AS a, q.event_type AS b, sum(CASE WHEN p.value < q.value THEN 1 ELSE 0 END)::BIGINT AS hits, count(*) AS combos FROM e p JOIN e q ON p.user_id = q.user_id AND p.event_type <> q.event_type WHERE p.rep <= 4 AND q.rep <= 4 GROUP BY 1, 2, 3")
def stream_row_state(spark: SparkSession, d: str) -> DataFrame:
    """Pair matches of each user's first four measurements of a type, by a stream with state for each user."""
    path = f"{d}/events.parquet"
    source = spark.readStream.schema(spark.read.parquet(path).schema).parquet(path.replace("events.parquet", "event*.parquet"))
    name = "rankweave_row_pairs"
    live.row_pairs(source, 4).writeStream.outputMode("append").format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
    return live.latest_row_pairs(spark.table(name))


_PAIR = f"SELECT x.a, x.b, x.hits::BIGINT AS hits, x.combos::BIGINT AS combos FROM (SELECT p.col_id AS a, q.col_id AS b, sum(CASE WHEN p.value < q.value THEN 1 ELSE 0 END) AS hits, count(*) AS combos FROM (SELECT user_id, event_type AS col_id, value, ts::DATE AS e FROM events WHERE value IS NOT NULL) p JOIN (SELECT user_id, event_type AS col_id, value, ts::DATE AS e FROM events WHERE value IS NOT NULL) q ON p.user_id = q.user_id AND p.e = q.e AND p.col_id <> q.col_id GROUP BY 1, 2) x"
query("stream_pair_support", _PAIR)(
    lambda spark, d: live.pair_support_of_epoch(live.stream_cells(read_table(spark, d, "events"))).groupBy("a", "b").agg(F.sum("hits").cast("long").alias("hits"), F.sum("combos").cast("long").alias("combos"))
)


@query("sql_udf_bounds", f"SELECT pattern, min_bound, ht_bound FROM ({_bounds_sql('m4')})")
def sql_udf_bounds(spark: SparkSession, d: str) -> DataFrame:
    """The bounds through the SQL functions."""
    fo.register(spark)
    pairs = pair_hits(regularise(matrix(spark, d, "m4")))
    return spark.sql(
        "SELECT concat_ws('<', h.a, h.b, t.b) AS pattern, cast(sum(min_bound(h.hits, t.hits, 4, 4)) AS bigint) AS min_bound, round(sum(ht_bound(h.hits, t.hits, 4)), 4) AS ht_bound FROM {p} h JOIN {p} t ON h.row_id = t.row_id AND h.b = t.a AND h.a <> t.b GROUP BY 1",
        p=pairs,
    )


@query("udtf_hits", ORACLES["support_counting_array_m1"])
def udtf_hits(spark: SparkSession, d: str) -> DataFrame:
    """Matches through the table function."""
    fo.register(spark)
    names = ["1996", "1995", "1998"]
    held = to_positions(regularise(matrix(spark, d, "m1"))).groupBy("row_id").agg(F.map_from_entries(F.collect_list(F.struct("col_id", "pos"))).alias("m"))
    return spark.sql("SELECT r.row_id, h.hits, h.combos FROM {t} r, LATERAL pattern_hits(r.p) h", t=held.select("row_id", F.array(*[F.element_at("m", F.lit(c)) for c in names]).alias("p")))
