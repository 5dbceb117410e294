"""Operators that users need around rollups: slices, shares, ranks, deltas, joins, as-of and band joins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierfold.functions import aggregates as A
from tierfold.hierarchy import Hierarchy
from tierfold.operators import levels, rollup
from tierfold.sources import workloads as W


def level_slice(df: DataFrame, h: Hierarchy, aggs: list[A.AggSpec], wanted: list[int]) -> DataFrame:
    """Only the levels asked for: copies of other levels are never made."""
    lifted = df.select(*h.columns, *(c for a in aggs for c in a.lifted()))
    spread = levels.fan_levels(lifted, h, wanted)
    grouped = spread.groupBy(*h.columns, "lvl", "gid").agg(*(c for a in aggs for c in a.initials()))
    return grouped.select(*h.columns, F.col("lvl").cast("int").alias("lvl"), "gid", *(a.result() for a in aggs))


def share_of_parent(result: DataFrame, h: Hierarchy, value: str) -> DataFrame:
    """Each group's fraction of the group it belongs to one level up; null for the coarsest level."""
    parent = result.select(F.col("lvl").alias("_lvl"), *(F.col(c).alias(f"_p_{c}") for c in h.columns), F.col(value).alias("_whole"))
    up = result
    for i, c in enumerate(h.columns):
        inside = F.lit(False)
        for lvl in range(2, h.n + 1):
            if i < len(h.cols(lvl - 1)):
                inside = inside | (F.col("lvl") == lvl)
        up = up.withColumn(f"_k_{c}", F.when(inside, F.col(c)))
    same = F.col("lvl") - 1 == F.col("_lvl")
    for c in h.columns:
        same = same & F.col(f"_k_{c}").eqNullSafe(F.col(f"_p_{c}"))
    joined = up.join(parent, same, "left")
    return joined.select(*result.columns, (F.col(value).cast("double") / F.nullif(F.col("_whole"), F.lit(0)).cast("double")).alias("share"))


def as_of(left: DataFrame, right: DataFrame, by: list[str], left_time: str, right_time: str, value: str, name: str) -> DataFrame:
    """The latest right value at or before each left row's time: one sort of both sides, no range join."""
    a = left.select("*", F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"))
    b = right.select(*by, F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True)
    order = Window.partitionBy(*by).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(name, F.last("_v", ignorenulls=True).over(order)).where("_side = 1").drop("_t", "_side", "_v")


def band_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """left.at between right.low and right.high, as an equi-join on buckets of ``width`` and a residual.

    Bands much longer than ``width`` are repeated per bucket; choose it near their length.
    """
    bucket = lambda c: F.floor(c / width).cast("long")
    a = left.withColumn("_b", bucket(F.col(at)))
    b = right.withColumn("_b", F.explode(F.sequence(bucket(F.col(low)), bucket(F.col(high)))))
    return a.join(b, "_b").where((F.col(at) >= F.col(low)) & (F.col(at) <= F.col(high))).drop("_b")


# --- queries ---------------------------------------------------------------------


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _days(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, Hierarchy]:
    return W.LINEITEM.frame(spark, sf_dir), W.LINEITEM.hierarchy()


def _rolled(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, h = _days(spark, sf_dir)
    return rollup.pivot_chain(df, h, [A.sum_("total", "qty")], 3)


_SUM = {"total": "CAST(sum(qty) AS BIGINT)"}
_DAYS_SQL = W.rollup_sql(W.LINEITEM, _SUM)
_RANGE = W.Workload("range", ("lineitem",), (), W.LINEITEM.keys, W.QUANTITY, W.DAYS)


def _filter_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A time range and a value predicate, pushed to the scan."""
    df = _table(spark, sf_dir, "lineitem").where((F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1998-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") > 10))
    kept = df.select(*(F.expr(e).alias(k) for k, e in (W.LINEITEM.keys | W.QUANTITY).items()))
    return rollup.pivot_chain(kept, W.LINEITEM.hierarchy(), [A.sum_("total", "qty")], 3)


def _rank_in_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Months ranked within their year, and all ranking functions at once."""
    w = Window.partitionBy("year").orderBy(F.desc("total"), "month")
    months = _rolled(spark, sf_dir).where("lvl = 3")
    return months.select(
        "year", "month", "total", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.row_number().over(w).cast("long").alias("row"),
        F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("percent"),
    )


_MONTHS_SQL = f"SELECT year, month, total FROM ({_DAYS_SQL}) WHERE lvl = 3"


def _period_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("year").orderBy("month")
    months = _rolled(spark, sf_dir).where("lvl = 3")
    return months.select("year", "month", "total", (F.col("total") - F.lag("total").over(w)).alias("delta"), F.lead("total").over(w).alias("next"))


def _running_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running totals within a year by rows, and sums over the last three months by range."""
    w = Window.partitionBy("year").orderBy("month")
    months = _rolled(spark, sf_dir).where("lvl = 3")
    return months.select("year", "month", F.sum("total").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.sum("total").over(w.rangeBetween(-2, 0)).alias("recent"))


def _hier_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, h = _days(spark, sf_dir)
    return levels.hierarchical_order(_rolled(spark, sf_dir), h)


def _marked(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, h = _days(spark, sf_dir)
    return levels.mark_all(_rolled(spark, sf_dir), h, "star")


def _topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("lvl").orderBy(F.desc("total"), "year", "month", "day")
    return _rolled(spark, sf_dir).withColumn("place", F.row_number().over(w)).where("place <= 3")


def _union_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, h = _days(spark, sf_dir)
    aggs = [A.sum_("total", "qty")]
    return level_slice(df, h, aggs, [1, 2]).unionByName(level_slice(df, h, aggs, [3, 4]))


def _setops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands in both of two size ranges, and those in only the first."""
    part = _table(spark, sf_dir, "part")
    small, large = part.where("p_size <= 25").select("p_type"), part.where("p_size > 25").select("p_type")
    return small.intersect(large).withColumn("kind", F.lit("both")).unionByName(small.exceptAll(large).distinct().withColumn("kind", F.lit("more small")))


def _quarter(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _table(spark, sf_dir, "orders").select(F.year("o_orderdate").alias("year"), F.quarter("o_orderdate").alias("quarter"), F.dayofweek("o_orderdate").alias("weekday"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    return rollup.pivot_dual(df, Hierarchy.of("year", "quarter", "weekday"), [A.sum_("total", "cents"), A.count("n")], 2)


def _json(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _table(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return rollup.fanout(df, Hierarchy.of("event_type"), [A.sum_("total", "k"), A.count("n", "k")])


def _orders_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two large sides: shuffle joins by the optimizer's choice, then a rollup over both sides' keys."""
    o = _table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority", "o_orderstatus")
    li = _table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_quantity").cast("long").alias("qty"))
    joined = li.hint("shuffle_hash").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return rollup.pivot_chain(joined, Hierarchy.of("o_orderpriority", "o_orderstatus"), [A.sum_("total", "qty")], 2)


def _semi(kind: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = _table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
        o = _table(spark, sf_dir, "orders").where("o_totalprice > 100000").select("o_custkey")
        return rollup.fanout(c.join(o, F.col("c_custkey") == F.col("o_custkey"), kind), Hierarchy.of("c_mktsegment", "c_nationkey"), [A.count("n")])

    return query


def _semi_sql(word: str) -> str:
    return (
        "SELECT c_mktsegment, c_nationkey, CAST(CASE CAST(grouping(c_mktsegment, c_nationkey) AS BIGINT) WHEN 3 THEN 1 WHEN 1 THEN 2 ELSE 3 END AS INT) AS lvl, CAST(grouping(c_mktsegment, c_nationkey) AS BIGINT) AS gid, CAST(count(*) AS BIGINT) AS n "
        f"FROM customer WHERE {word} (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000) GROUP BY ROLLUP (c_mktsegment, c_nationkey)"
    )


def _full_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A result against the reference by a full outer join: rows that differ, so none."""
    df, h = _days(spark, sf_dir)
    a = _rolled(spark, sf_dir).withColumnRenamed("total", "a")
    b = rollup.rollup_reference(df, h, [A.sum_("b", "qty")]).select(*(F.col(c).alias(f"r_{c}") for c in h.columns), F.col("gid").alias("r_gid"), "b")
    same = F.col("gid") == F.col("r_gid")
    for c in h.columns:
        same = same & F.col(c).eqNullSafe(F.col(f"r_{c}"))
    return a.join(b, same, "full").where(~F.col("a").eqNullSafe(F.col("b"))).select("a", "b")


def _band(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders whose price lies within a part's price band, counted by the part's brand."""
    orders = _table(spark, sf_dir, "orders").select("o_orderkey", F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    bands = _table(spark, sf_dir, "part").select("p_brand", F.round(F.col("p_retailprice") * 5000).cast("long").alias("low")).withColumn("high", F.col("low") + 20000)
    hits = band_join(orders, bands, "cents", "low", "high", 20000)
    return hits.groupBy("p_brand").agg(F.count("*").alias("n"))


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every purchase the user's latest earlier event of another kind at that time or before."""
    e = _table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "ts", F.round(F.col("value") * 100).cast("long").alias("cents"))
    first = e.select("event_type").agg(F.min("event_type")).withColumnRenamed("min(event_type)", "kind")
    a = e.join(F.broadcast(first), F.col("event_type") == F.col("kind")).select("event_id", "user_id", "ts")
    b = e.join(F.broadcast(first), F.col("event_type") != F.col("kind")).groupBy("user_id", "ts").agg(F.max("cents").alias("cents")).withColumnRenamed("ts", "at")
    return as_of(a, b, ["user_id"], "ts", "at", "cents", "last_cents").select("event_id", "last_cents")


_ASOF_SQL = """
WITH e AS (SELECT event_id, user_id, event_type, ts, CAST(round(value * 100) AS BIGINT) AS cents, (SELECT min(event_type) FROM events) AS kind FROM events),
a AS (SELECT event_id, user_id, ts FROM e WHERE event_type = kind),
b AS (SELECT user_id, ts, max(cents) AS cents FROM e WHERE event_type <> kind GROUP BY user_id, ts)
SELECT a.event_id, b.cents AS last_cents FROM a ASOF LEFT JOIN b ON a.user_id = b.user_id AND a.ts >= b.ts
"""


def _having(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rolled(spark, sf_dir).where("total > 2000")


def _filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, h = _days(spark, sf_dir)
    return rollup.pivot_chain(df.withColumn("big", F.expr("CASE WHEN qty > 25 THEN qty END")), h, [A.sum_("big", "big"), A.count("n_big", "big")], 3)


def _pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Months as columns of a year's row, from the month level alone."""
    months = level_slice(*_days(spark, sf_dir), [A.sum_("total", "qty")], [3])
    wide = months.groupBy("year").pivot("month", list(range(1, 13))).agg(F.first("total"))
    return wide.select("year", *(F.col(str(m)).alias(f"m{m}") for m in range(1, 13)))


def _share(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, h = _days(spark, sf_dir)
    return share_of_parent(_rolled(spark, sf_dir), h, "total").select("year", "month", "day", "lvl", F.round("share", 6).alias("share"))


def catalogue() -> dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]]:
    d = _DAYS_SQL
    quarter = "SELECT CAST(year(o_orderdate) AS INT) AS year, CAST(quarter(o_orderdate) AS INT) AS quarter, CAST(dayofweek(o_orderdate) + 1 AS INT) AS weekday, CAST(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders"
    gid = lambda cols: f"CAST(grouping({cols}) AS BIGINT)"
    return {
        "q_filter_range": (_filter_range, W.rollup_sql(_RANGE, _SUM).replace("FROM lineitem", "FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1998-01-01' AND l_quantity > 10")),
        "q_level_slice": (lambda s, p: level_slice(*_days(s, p), [A.sum_("total", "qty")], [2, 4]), W.rollup_sql(W.LINEITEM, _SUM, levels=[2, 4])),
        "q_having": (_having, f"SELECT * FROM ({d}) WHERE total > 2000"),
        "q_filtered_agg": (_filtered, W.rollup_sql(W.LINEITEM, {"big": "CAST(sum(qty) FILTER (qty > 25) AS BIGINT)", "n_big": "CAST(count(*) FILTER (qty > 25) AS BIGINT)"})),
        "q_pivot_months": (_pivot, "SELECT year, " + ", ".join(f"max(total) FILTER (month = {m}) AS m{m}" for m in range(1, 13)) + f" FROM ({_MONTHS_SQL}) GROUP BY year"),
        "q_orders_lineitem": (
            _orders_lineitem,
            f"SELECT o_orderpriority, o_orderstatus, CAST(CASE {gid('o_orderpriority, o_orderstatus')} WHEN 3 THEN 1 WHEN 1 THEN 2 ELSE 3 END AS INT) AS lvl, {gid('o_orderpriority, o_orderstatus')} AS gid, CAST(sum(l_quantity) AS BIGINT) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ROLLUP (o_orderpriority, o_orderstatus)",
        ),
        "q_semi": (_semi("left_semi"), _semi_sql("EXISTS")),
        "q_anti": (_semi("left_anti"), _semi_sql("NOT EXISTS")),
        "q_full_diff": (_full_diff, "SELECT CAST(1 AS BIGINT) AS a, CAST(1 AS BIGINT) AS b WHERE 1 = 0"),
        "q_band_join": (
            _band,
            "SELECT p_brand, CAST(count(*) AS BIGINT) AS n FROM orders JOIN (SELECT p_brand, CAST(round(p_retailprice * 5000) AS BIGINT) AS low FROM part) ON CAST(round(o_totalprice * 100) AS BIGINT) BETWEEN low AND low + 20000 GROUP BY p_brand",
        ),
        "q_asof": (_asof, _ASOF_SQL),
        "q_share_of_parent": (
            _share,
            f"WITH r AS ({d}) SELECT c.year, c.month, c.day, c.lvl, round(CAST(c.total AS DOUBLE) / p.total, 6) AS share FROM r c LEFT JOIN r p ON p.lvl = c.lvl - 1 AND (c.lvl < 3 OR p.year = c.year) AND (c.lvl < 4 OR p.month = c.month)",
        ),
        "q_rank_in_level": (
            _rank_in_level,
            f"SELECT year, month, total, rank() OVER w AS rank, dense_rank() OVER w AS dense, row_number() OVER w AS row, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS percent FROM ({_MONTHS_SQL}) WINDOW w AS (PARTITION BY year ORDER BY total DESC, month)",
        ),
        "q_period_delta": (_period_delta, f"SELECT year, month, total, total - lag(total) OVER w AS delta, lead(total) OVER w AS next FROM ({_MONTHS_SQL}) WINDOW w AS (PARTITION BY year ORDER BY month)"),
        "q_running_total": (_running_total, f"SELECT year, month, CAST(sum(total) OVER (PARTITION BY year ORDER BY month ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, CAST(sum(total) OVER (PARTITION BY year ORDER BY month RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS recent FROM ({_MONTHS_SQL})"),
        "q_hier_order": (_hier_order, d),
        "q_star_marks": (_marked, "SELECT CASE WHEN gid >= 4 THEN '*' ELSE CAST(year AS VARCHAR) END AS year, CASE WHEN gid % 4 >= 2 THEN '*' ELSE CAST(month AS VARCHAR) END AS month, CASE WHEN gid % 2 = 1 THEN '*' ELSE CAST(day AS VARCHAR) END AS day, lvl, gid, total FROM (" + d + ")"),
        "q_topk_level": (_topk, f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY lvl ORDER BY total DESC, year, month, day) AS INT) AS place FROM ({d})) WHERE place <= 3"),
        "q_union_levels": (_union_levels, d),
        "q_setops": (_setops, "SELECT p_type, 'both' AS kind FROM (SELECT p_type FROM part WHERE p_size <= 25 INTERSECT SELECT p_type FROM part WHERE p_size > 25) UNION ALL SELECT DISTINCT p_type, 'more small' AS kind FROM (SELECT p_type FROM part WHERE p_size <= 25 EXCEPT ALL SELECT p_type FROM part WHERE p_size > 25)"),
        "q_quarter": (
            _quarter,
            f"SELECT year, quarter, weekday, CAST(CASE {gid('year, quarter, weekday')} WHEN 7 THEN 1 WHEN 3 THEN 2 WHEN 1 THEN 3 ELSE 4 END AS INT) AS lvl, {gid('year, quarter, weekday')} AS gid, CAST(sum(cents) AS BIGINT) AS total, CAST(count(*) AS BIGINT) AS n FROM ({quarter}) GROUP BY ROLLUP (year, quarter, weekday)",
        ),
        "q_json_measure": (
            _json,
            f"SELECT event_type, CAST(CASE {gid('event_type')} WHEN 1 THEN 1 ELSE 2 END AS INT) AS lvl, {gid('event_type')} AS gid, CAST(sum(k) AS BIGINT) AS total, CAST(count(k) AS BIGINT) AS n FROM (SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) GROUP BY ROLLUP (event_type)",
        ),
    }
