"""All queries by name, each with the SQL that gives the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierfold.functions import aggregates as A
from tierfold.functions import udf
from tierfold.functions.udtf import register_levels
from tierfold.hierarchy import Hierarchy
from tierfold.operators import cascade, lattice, levels, relational, rollup, route
from tierfold.plans import metrics
from tierfold.plans.advisor import advise, choose_pivot
from tierfold.plans.costmodel import level_counts, max_reducers, observed, replication_model, updates_model
from tierfold.sources import workloads as W
from tierfold.sql import rollup_sql
from tierfold.streaming import rollups as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

SUM_QTY = {"total": "CAST(sum(qty) AS BIGINT)"}
SUM_CENTS = {"total": "CAST(sum(cents) AS BIGINT)"}


def _add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def _rolled(w: W.Workload, aggs: Callable[[], list[A.AggSpec]], method: Callable, h: Hierarchy | None = None, **options) -> Query:
    return lambda spark, sf_dir: method(w.frame(spark, sf_dir), h or w.hierarchy(), aggs(), **options)


def qty() -> list[A.AggSpec]:
    return [A.sum_("total", "qty")]


def cents() -> list[A.AggSpec]:
    return [A.sum_("total", "cents")]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The advised method on line items by year, month and day."""
    df, h = W.LINEITEM.frame(spark, sf_dir), W.LINEITEM.hierarchy()
    return advise(observed(df, h), h, qty(), route.default_parts(spark)).run(df, h, qty())


# --- methods, variants, engines and pivots ------------------------------------------

_METHODS: dict[str, Callable] = {
    "fanout": rollup.fanout,
    "prefix_pass": rollup.prefix_pass,
    "pivot_fanout": partial(rollup.pivot_fanout, p=3),
    "pivot_dual": partial(rollup.pivot_dual, p=3),
    "pivot_chain": partial(rollup.pivot_chain, p=3),
}
_days_sql = W.rollup_sql(W.LINEITEM, SUM_QTY)

_add("q_rollup_native", _rolled(W.LINEITEM, qty, rollup.rollup_native), _days_sql)
_add("q_reference", _rolled(W.LINEITEM, qty, rollup.rollup_reference), _days_sql)
_add("q_fanout_on", _rolled(W.LINEITEM, qty, rollup.fanout, combine="catalyst"), _days_sql)
_add("q_fanout_off", _rolled(W.LINEITEM, qty, rollup.fanout, combine="off"), _days_sql)
for _engine in ("explode", "branches", "window"):
    _add(f"q_prefix_pass_{_engine}", _rolled(W.LINEITEM, qty, rollup.prefix_pass, engine=_engine), _days_sql)
_add("q_prefix_pass_stream", lambda s, d: rollup.prefix_stream(W.LINEITEM.frame(s, d), W.LINEITEM.hierarchy(), [cascade.stream_sum("total", "qty")]), _days_sql)
for _c in ("off", "coarse", "catalyst", "arrow"):
    _add(f"q_combine_{_c}", _rolled(W.LINEITEM, qty, rollup.pivot_dual, p=3, combine=_c), _days_sql)
    if _c != "coarse":
        _add(f"q_prefix_pass_combine_{_c}", _rolled(W.LINEITEM, qty, rollup.prefix_pass, combine=_c), _days_sql)
_add("q_multichain", _rolled(W.clock(40), qty, rollup.pivot_multichain, pivots=[4, 3, 2]), W.rollup_sql(W.clock(40), SUM_QTY))
_add("q_chain_parquet", _rolled(W.LINEITEM, qty, rollup.pivot_chain, p=3, materialize="parquet"), _days_sql)
_add("q_chain_persist", _rolled(W.LINEITEM, qty, rollup.pivot_chain, p=3, materialize="persist"), _days_sql)
_add("q_advised", flagship, _days_sql)

_no_total = W.LINEITEM.hierarchy(grand_total=False)
for _name, _m in _METHODS.items():
    _m = partial(_m.func, p=2) if isinstance(_m, partial) else _m
    _add(f"q_no_total_{_name}", _rolled(W.LINEITEM, qty, _m, _no_total), W.rollup_sql(W.LINEITEM, SUM_QTY, _no_total))
for _name, _m in _METHODS.items():
    _add(f"q_clock40_{_name}", _rolled(W.clock(40), qty, _m), W.rollup_sql(W.clock(40), SUM_QTY))
    _add(f"q_events_{_name}", _rolled(W.EVENTS, cents, _m), W.rollup_sql(W.EVENTS, SUM_CENTS))
    _add(f"q_orders_{_name}", _rolled(W.ORDERS, cents, _m), W.rollup_sql(W.ORDERS, SUM_CENTS))
    _add(f"q_skew_{_name}", _rolled(W.SKEWED, qty, _m), W.rollup_sql(W.SKEWED, SUM_QTY))
for _years in (1, 10):
    _add(f"q_clock{_years}", _rolled(W.clock(_years), qty, rollup.pivot_chain, p=4), W.rollup_sql(W.clock(_years), SUM_QTY))
# the pivot sweeps: every pivot of the first hybrid, the inner ones of the others, on three spans of years
for _years in (40, 10, 1):
    _span = "q" if _years == 40 else f"q_clock{_years}"
    for _p in range(1, 8):
        _add(f"{_span}_pivot_fanout_p{_p}", _rolled(W.clock(_years), qty, rollup.pivot_fanout, p=_p), W.rollup_sql(W.clock(_years), SUM_QTY))
    for _p in range(2, 7):
        _add(f"{_span}_dual_p{_p}", _rolled(W.clock(_years), qty, rollup.pivot_dual, p=_p), W.rollup_sql(W.clock(_years), SUM_QTY))
        _add(f"{_span}_chain_p{_p}", _rolled(W.clock(_years), qty, rollup.pivot_chain, p=_p), W.rollup_sql(W.clock(_years), SUM_QTY))


def _subtree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Years with more than 1.5 times the mean of the years travel by month."""
    df, h = W.SKEWED.frame(spark, sf_dir), W.SKEWED.hierarchy()
    sizes = df.groupBy(*h.cols(2)).count()
    fair = sizes.agg(F.avg("count").alias("mean"))
    heavy = sizes.join(F.broadcast(fair), F.col("count") > 1.5 * F.col("mean")).select(*h.cols(2))
    return rollup.pivot_by_subtree(df, h, qty(), 2, heavy)


_add("q_pivot_by_subtree", _subtree, W.rollup_sql(W.SKEWED, SUM_QTY))

# --- hierarchies ------------------------------------------------------------------

_add("q_geo_supplier", _rolled(W.GEO_SUPPLIER, qty, rollup.pivot_chain, p=4), W.rollup_sql(W.GEO_SUPPLIER, SUM_QTY))
_add("q_geo_customer", _rolled(W.GEO_CUSTOMER, lambda: [A.count("orders"), *cents()], rollup.pivot_chain, p=3), W.rollup_sql(W.GEO_CUSTOMER, {"orders": "CAST(count(*) AS BIGINT)", **SUM_CENTS}))
_add("q_part", _rolled(W.PART, lambda: [A.count("n"), A.min_("least", "cents"), A.max_("most", "cents")], rollup.pivot_dual, p=3), W.rollup_sql(W.PART, {"n": "CAST(count(*) AS BIGINT)", "least": "min(cents)", "most": "max(cents)"}))
_add("q_docs", _rolled(W.DOCS, lambda: [A.sum_("chars", "n_chars"), A.count("n")], rollup.pivot_chain, p=3), W.rollup_sql(W.DOCS, {"chars": "CAST(sum(n_chars) AS BIGINT)", "n": "CAST(count(*) AS BIGINT)"}))
_add("q_users", _rolled(W.USERS, lambda: [*cents(), A.count("n")], rollup.pivot_chain, p=2), W.rollup_sql(W.USERS, {**SUM_CENTS, "n": "CAST(count(*) AS BIGINT)"}))
_add("q_pages", _rolled(W.PAGES, lambda: [A.sum_("chars", "n_html"), A.count("n")], rollup.pivot_chain, p=2), W.rollup_sql(W.PAGES, {"chars": "CAST(sum(n_html) AS BIGINT)", "n": "CAST(count(*) AS BIGINT)"}))
_add("q_conversations", _rolled(W.TURNS, lambda: [A.sum_("chars", "n_text"), A.count("n")], rollup.pivot_dual, p=2), W.rollup_sql(W.TURNS, {"chars": "CAST(sum(n_text) AS BIGINT)", "n": "CAST(count(*) AS BIGINT)"}))
_add("q_labels", _rolled(W.LABELS, lambda: [A.count("n")], rollup.fanout), W.rollup_sql(W.LABELS, {"n": "CAST(count(*) AS BIGINT)"}))
_add("q_null_keys", _rolled(W.NULLS, qty, rollup.pivot_chain, p=3), W.rollup_sql(W.NULLS, SUM_QTY))
_add("q_multicol_level", _rolled(W.MULTI, cents, rollup.pivot_dual, p=3), W.rollup_sql(W.MULTI, SUM_CENTS))


def _vector_sum(elements: tuple[int, ...]) -> tuple[Query, str]:
    """Sums of these elements of the embeddings, a column each, and their SQL."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = rollup.pivot_chain(W.VECTORS.frame(spark, sf_dir), W.VECTORS.hierarchy(), [A.vector_sum("v", "embedding", 64)], 2)
        return out.select("label", "vec_id", "lvl", "gid", *(F.round(F.col("v")[i], 6).alias(f"v{i}") for i in elements))

    return query, W.rollup_sql(W.VECTORS, {f"v{i}": f"round(sum(CAST(embedding[{i + 1}] AS DOUBLE)), 6)" for i in elements})


_add("q_vector_sum", *_vector_sum(tuple(range(64))))

# --- aggregates -------------------------------------------------------------------

_add(
    "q_algebraic",
    _rolled(W.LINEITEM, lambda: [A.count("n"), A.count("n_qty", "qty"), A.min_("least", "qty"), A.max_("most", "qty"), A.avg("mean", "qty"), *qty(), A.bool_and("all_big", F.col("qty") > 1), A.bool_or("any_big", F.col("qty") > 49)], rollup.pivot_chain, p=3),
    W.rollup_sql(W.LINEITEM, {"n": "CAST(count(*) AS BIGINT)", "n_qty": "CAST(count(qty) AS BIGINT)", "least": "min(qty)", "most": "max(qty)", "mean": "CAST(sum(qty) AS DOUBLE) / count(qty)", **SUM_QTY, "all_big": "bool_and(qty > 1)", "any_big": "bool_or(qty > 49)"}),
)
_round = lambda df, *cols: df.withColumns({c: F.round(c, 6) for c in cols})
_add("q_corr", lambda s, d: _round(rollup.pivot_chain(W.LINEITEM.frame(s, d), W.LINEITEM.hierarchy(), [A.corr("r", "qty", "cents", scale=0)], 3), "r"), W.rollup_sql(W.LINEITEM, {"r": "round(CASE WHEN isnan(corr(qty, cents)) THEN NULL ELSE corr(qty, cents) END, 6)"}))
_add(
    "q_moments",
    lambda s, d: _round(rollup.pivot_dual(W.LINEITEM.frame(s, d), W.LINEITEM.hierarchy(), [A.moments("vp", "qty", scale=0), A.moments("vs", "qty", "var_samp", scale=0), A.moments("sp", "qty", "stddev_pop"), A.moments("ss", "qty", "stddev_samp"), A.covar_pop("cv", "qty", "qty", scale=0)], 3), "vp", "vs", "sp", "ss", "cv"),
    W.rollup_sql(W.LINEITEM, {"vp": "round(var_pop(qty), 6)", "vs": "round(var_samp(qty), 6)", "sp": "round(stddev_pop(qty), 6)", "ss": "round(stddev_samp(qty), 6)", "cv": "round(covar_pop(qty, qty), 6)"}),
)
_add("q_min_max_by", _rolled(W.PART, lambda: [A.min_by("at_least", "p_size", F.struct("cents", "p_size")), A.max_by("at_most", "p_size", F.struct("cents", "p_size"))], rollup.pivot_chain, p=2), W.rollup_sql(W.PART, {"at_least": "arg_min(p_size, cents * 1000 + p_size)", "at_most": "arg_max(p_size, cents * 1000 + p_size)"}))
_add("q_wide_sum", _rolled(W.LINEITEM, lambda: [A.sum_("total", "cents", wide=True)], rollup.pivot_chain, p=3), W.rollup_sql(W.LINEITEM, {"total": "CAST(sum(cents) AS DECIMAL(38,0))"}))
_add("q_median", _rolled(W.LINEITEM, lambda: [A.median("mid", "qty")], rollup.prefix_pass), W.rollup_sql(W.LINEITEM, {"mid": "CAST(median(qty) AS DOUBLE)"}))
_add("q_prefix_pass_holistic", _rolled(W.PART, lambda: [A.median("mid", "cents"), A.count_distinct("kinds", "cents"), *cents()], rollup.prefix_pass), W.rollup_sql(W.PART, {"mid": "CAST(median(cents) AS DOUBLE)", "kinds": "CAST(count(DISTINCT cents) AS BIGINT)", **SUM_CENTS}))
_add("q_percentile", _rolled(W.LINEITEM, lambda: [A.percentile("p90", "qty", 0.9)], rollup.fanout), W.rollup_sql(W.LINEITEM, {"p90": "CAST(quantile_cont(qty, 0.9) AS DOUBLE)"}))
_add("q_mode", _rolled(W.LINEITEM, lambda: [A.mode("most_often", "qty")], rollup.prefix_pass, W.LINEITEM.hierarchy()), None)
_mode_sql = lambda w, h: " UNION ALL ".join(
    f"SELECT {', '.join(c if c in h.cols(i) else f'CAST(NULL AS INT) AS {c}' for c in h.columns)}, {i} AS lvl, CAST({h.gid(i)} AS BIGINT) AS gid, qty AS most_often FROM ("
    f"SELECT *, row_number() OVER (PARTITION BY {', '.join(h.cols(i)) or '1'} ORDER BY n DESC, qty) AS k FROM (SELECT {', '.join([*h.cols(i), 'qty'])}, count(*) AS n FROM ({w.sql()}) GROUP BY {', '.join([*h.cols(i), 'qty'])})) WHERE k = 1"
    for i in range(1, h.n + 1)
)
ORACLES["q_mode"] = _mode_sql(W.LINEITEM, W.LINEITEM.hierarchy())
_histogram = {"mid": lambda v, n: F.percentile(v, F.lit(0.5), n), "kinds": lambda v, n: F.count("*"), "total": lambda v, n: F.sum(v * n)}
_add("q_median_histogram", lambda s, d: rollup.rollup_histogram(W.LINEITEM.frame(s, d), W.LINEITEM.hierarchy(), "qty", _histogram), W.rollup_sql(W.LINEITEM, {"mid": "CAST(median(qty) AS DOUBLE)", "kinds": "CAST(count(DISTINCT qty) AS BIGINT)", **SUM_QTY}))
_add("q_distinct", _rolled(W.LINEITEM, lambda: [A.count_distinct("kinds", "qty")], rollup.fanout), W.rollup_sql(W.LINEITEM, {"kinds": "CAST(count(DISTINCT qty) AS BIGINT)"}))
_add("q_rank_of_value", _rolled(W.LINEITEM, lambda: [A.rank_of("rank", "qty", 25)], rollup.pivot_chain, p=3), W.rollup_sql(W.LINEITEM, {"rank": "CAST(count(*) FILTER (qty < 25) + 1 AS BIGINT)"}))
_add(
    "q_rank_levels",
    lambda s, d: rollup.rank_by_level(W.PART.frame(s, d).withColumn("p", F.col("cents")), Hierarchy.of("p_brand", "p_type"), "cents", ["p_brand", "p_type", "p_size", "cents"]),
    f"SELECT p_brand, p_type, p_size, cents, CAST(rank() OVER (ORDER BY cents) AS BIGINT) AS rank_1, CAST(rank() OVER (PARTITION BY p_brand ORDER BY cents) AS BIGINT) AS rank_2, CAST(rank() OVER (PARTITION BY p_brand, p_type ORDER BY cents) AS BIGINT) AS rank_3 FROM ({W.PART.sql()})",
)


def _fractions(method: Callable) -> Query:
    """Moments and correlation of prices and discounts with cents and hundredths: exact at their scale, and in doubles."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        aggs = [
            A.moments("vp", "kilo", scale=5), A.moments("sd", "kilo", "stddev_samp", about=38.0), A.covar_pop("cv", "kilo", "discount", scale=5),
            A.corr("r", "discount", "tax", scale=2), A.corr("rd", "discount", "tax"),
        ]
        out = method(W.FRACTIONS.frame(spark, sf_dir), W.FRACTIONS.hierarchy(), aggs)
        # the factor leaves no value half way between two roundings, as decimals of few places often are
        return out.withColumns({c: F.round(F.col(c) * 1.1234567, 5) for c in ("vp", "sd", "cv", "r", "rd")})

    return query


_rounded = lambda e: f"round(({e}) * 1.1234567, 5)"
_corr_sql = _rounded("CASE WHEN isnan(corr(discount, tax)) THEN NULL ELSE corr(discount, tax) END")
_fractions_sql = W.rollup_sql(W.FRACTIONS, {"vp": _rounded("var_pop(kilo)"), "sd": _rounded("stddev_samp(kilo)"), "cv": _rounded("covar_pop(kilo, discount)"), "r": _corr_sql, "rd": _corr_sql})
for _name, _m in _METHODS.items():
    _add(f"q_fractions_{_name}", _fractions(_m), _fractions_sql)

# sketches are compared with the exact answer: their rows say whether the error is within its bound


def _same_group(a: DataFrame, b: DataFrame, h: Hierarchy):
    same = a["gid"] == b["gid"]
    for c in h.columns:
        same = same & a[c].eqNullSafe(b[c])
    return same


def _sketch_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The exact number of users, and whether the sketch is within 5 % of it."""
    df, h = W.USERS.frame(spark, sf_dir), Hierarchy.of("event_type")
    guess = rollup.pivot_chain(df, h, [A.approx_distinct("guess", "user_id")], 2)
    exact = rollup.fanout(df, h, [A.count_distinct("users", "user_id")])
    close = F.abs(guess["guess"] - exact["users"]) <= 0.05 * exact["users"]
    return exact.join(guess, _same_group(exact, guess, h)).select(exact["event_type"], exact["lvl"], exact["gid"], "users", close.alias("within"))


def _sketch_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of each group, and whether the sketch's median has about half of them on either side."""
    df, h = W.LINEITEM.frame(spark, sf_dir), W.LINEITEM.hierarchy()
    guess = rollup.pivot_chain(df, h, [A.approx_median("mid", "qty")], 3)
    spread = levels.fan_levels(df.select(*h.columns, "qty"), h, [1, 2, 3, 4])
    both = spread.join(guess.select(*h.columns, "gid", "mid"), _same_group(spread, guess, h))
    found = both.groupBy(*(spread[c] for c in h.columns), spread["lvl"], spread["gid"]).agg(F.count("*").alias("n"), F.avg((F.col("qty") < F.col("mid")).cast("int")).alias("under"), F.avg((F.col("qty") <= F.col("mid")).cast("int")).alias("upto"))
    return found.select(*h.columns, "lvl", "gid", "n", ((F.col("under") <= 0.53) & (F.col("upto") >= 0.47)).alias("within"))


_add("q_sketch_distinct", _sketch_distinct, W.rollup_sql(W.Workload("types", ("events",), (), {"event_type": "event_type"}, {"user_id": "user_id"}, ("event_type",)), {"users": "CAST(count(DISTINCT user_id) AS BIGINT)", "within": "true"}))
_add("q_sketch_median", _sketch_median, W.rollup_sql(W.LINEITEM, {"n": "CAST(count(*) AS BIGINT)", "within": "true"}))


def _custom(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's aggregate: the product of parities, as a sum of odd counts and its finish."""
    odd = A.custom("odd_share", A.ALGEBRAIC, [F.col("qty")], lambda v: [F.count_if(v[0] % 2 == 1), F.count(v[0])], lambda s: [F.sum(x) for x in s], lambda s: F.round(s[0] / F.nullif(s[1], F.lit(0)), 6), 2)
    return rollup.pivot_dual(W.LINEITEM.frame(spark, sf_dir), W.LINEITEM.hierarchy(), [odd], 3)


_add("q_custom_agg", _custom, W.rollup_sql(W.LINEITEM, {"odd_share": "round(CAST(count(*) FILTER (qty % 2 = 1) AS DOUBLE) / count(qty), 6)"}))

# --- cube and grouping sets ---------------------------------------------------------

_dims = ["p_brand", "p_type", "p_size"]
_cube_sql = f"SELECT p_brand, p_type, p_size, CAST(grouping(p_brand, p_type, p_size) AS BIGINT) AS gid, CAST(sum(cents) AS BIGINT) AS total FROM ({W.PART.sql()}) GROUP BY "
_sets = [{"p_brand", "p_type"}, {"p_brand"}, {"p_size"}, set(), {"p_size", "p_type"}]
_sets_sql = _cube_sql + "GROUPING SETS ((p_brand, p_type), (p_brand), (p_size), (), (p_size, p_type))"


def _native_sets(kind: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = W.PART.frame(spark, sf_dir)
        grouped = df.cube(*_dims) if kind == "cube" else df.groupingSets([[F.col(c) for c in sorted(s)] for s in _sets], *(F.col(c) for c in _dims))
        return grouped.agg(F.grouping_id(*_dims).cast("long").alias("gid"), F.sum("cents").alias("total"))

    return query


_add("q_cube", _native_sets("cube"), _cube_sql + "CUBE (p_brand, p_type, p_size)")
_add("q_cube_by_rollups", lambda s, d: lattice.cube_by_rollups(W.PART.frame(s, d), _dims, cents()), _cube_sql + "CUBE (p_brand, p_type, p_size)")
_add("q_gsets", _native_sets("sets"), _sets_sql)
_add("q_gsets_by_rollups", lambda s, d: lattice.grouping_sets_by_rollups(W.PART.frame(s, d), _sets, cents(), columns=_dims), _sets_sql)

# --- cost model, loads and advice ---------------------------------------------------

_clock_h = W.clock(40).hierarchy()
_count_sql = " UNION ALL ".join(f"SELECT {i} AS lvl, CAST(count(*) AS BIGINT) AS n_keys FROM (SELECT DISTINCT {', '.join(_clock_h.cols(i)) or '1'} FROM ({W.clock(40).sql()}))" for i in range(1, 8))
_add("q_level_counts", lambda s, d: level_counts(W.clock(40).frame(s, d), _clock_h), _count_sql)


def _cost_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Modelled copies, reducers and updates of every method and pivot on the observed counts."""
    stats = observed(W.clock(40).frame(spark, sf_dir), _clock_h, exact=True)
    rows = []
    for method in rollup.METHODS:
        for p in range(1, 8) if method.startswith("pivot") else (0,):
            n_p = stats.keys[p - 1] if p else None
            rows.append((method, p, float(replication_model(method, 7, p or None, stats.rows, n_p)), max_reducers(method, stats.keys, p or None), updates_model(method, stats.rows, stats.keys, p or None)))
    return spark.createDataFrame(rows, "method string, pivot int, replication double, max_reducers long, updates long")


#: The same from the counted keys, a row per method and pivot.
_cost_sql = f"""
WITH k AS (SELECT list(n_keys ORDER BY lvl) AS n FROM ({_count_sql})), l AS (SELECT count(*) AS rows FROM lineitem),
m AS (SELECT * FROM (VALUES ('fanout', 0), ('prefix_pass', 0)) UNION ALL SELECT method, p FROM (SELECT unnest(['pivot_fanout', 'pivot_dual', 'pivot_chain']) AS method), (SELECT unnest(range(1, 8)) AS p)),
s AS (SELECT col0 AS method, CAST(col1 AS INT) AS p, rows, n, n[col1] AS n_p, coalesce(list_sum(n[1:col1 - 1]), 0) AS coarse, coalesce(list_sum(n[col1 + 1:7]), 0) AS fine, coalesce(list_sum(n[2:col1]), 0) AS upper, coalesce(list_sum(n[2:col1 - 1]), 0) AS middle FROM m, k, l)
SELECT method, p AS "pivot",
  CAST(CASE method WHEN 'fanout' THEN 7 WHEN 'prefix_pass' THEN 1 WHEN 'pivot_fanout' THEN p WHEN 'pivot_dual' THEN least(p, 2) ELSE CASE p WHEN 1 THEN 1 ELSE 1 + n_p / rows END END AS DOUBLE) AS replication,
  CAST(CASE method WHEN 'fanout' THEN list_sum(n) WHEN 'prefix_pass' THEN n[1] WHEN 'pivot_fanout' THEN n_p + coarse WHEN 'pivot_dual' THEN n_p + CASE p WHEN 1 THEN 0 ELSE n[1] END ELSE n_p END AS BIGINT) AS max_reducers,
  CAST(CASE method WHEN 'fanout' THEN 7 * rows WHEN 'prefix_pass' THEN rows + list_sum(n[2:7]) WHEN 'pivot_fanout' THEN p * rows + fine
    WHEN 'pivot_dual' THEN rows + fine + CASE p WHEN 1 THEN 0 ELSE rows + middle END ELSE rows + fine + upper END AS BIGINT) AS updates
FROM s
"""
_add("q_cost_model", _cost_model, _cost_sql)


def _advice(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = W.clock(40).frame(spark, sf_dir)
    stats = observed(df, _clock_h)
    rows = []
    for objective in ("runtime", "work"):
        for busy in (False, True):
            for name, aggs in (("sum", qty()), ("median", [A.median("m", "qty")])):
                plan = advise(stats, _clock_h, aggs, 20, objective, busy)
                rows.append((objective, busy, name, plan.method, plan.pivot, plan.combine, "; ".join(plan.reasons)))
    return spark.createDataFrame(rows, "objective string, busy boolean, aggregate string, method string, pivot int, combine string, reasons string")


_add("q_advice", _advice)


def _reducer_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the largest and the mean routing key brings its reducer, for a pass routed by each level."""
    df, out = W.SKEWED.frame(spark, sf_dir), None
    for i in range(1, 8):
        one = df.groupBy(*_clock_h.cols(i)).count().agg(F.lit(i).alias("lvl"), F.count("*").alias("n_keys"), F.max("count").alias("largest"), F.round(F.avg("count"), 6).alias("mean"))
        out = one if out is None else out.unionByName(one)
    return out


_load_of = lambda i: f"SELECT {i} AS lvl, CAST(count(*) AS BIGINT) AS n_keys, CAST(max(n) AS BIGINT) AS largest, round(avg(n), 6) AS mean FROM (SELECT count(*) AS n FROM ({W.SKEWED.sql()}) GROUP BY {', '.join(_clock_h.cols(i)) or '()'})"
_load_sql = " UNION ALL ".join(_load_of(i) for i in range(1, 8))
_add("q_reducer_load", _reducer_load, _load_sql)


def _parts_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows and partitions in use when the skewed table is routed by level 2 and by level 3 into 20 partitions."""
    df, out = W.SKEWED.frame(spark, sf_dir), None
    for i in (2, 3):
        loads = metrics.reducer_loads(route.route(df, list(_clock_h.cols(i)), 20))
        one = loads.agg(F.lit(i).alias("lvl"), F.sum("records").alias("records"), (F.count("*") <= 20).alias("fits"), (F.max("records") * 20 >= F.sum("records")).alias("bounded"))
        out = one if out is None else out.unionByName(one)
    return out


_add("q_parts_load", _parts_load, "SELECT lvl, CAST(count(*) AS BIGINT) AS records, true AS fits, true AS bounded FROM lineitem, (SELECT unnest([2, 3]) AS lvl) GROUP BY lvl")


def _skew_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pivot for 20 reducers on skewed years, by the counts of groups alone and by their largest too."""
    stats = observed(W.SKEWED.frame(spark, sf_dir), _clock_h, exact=True, skew=True)
    rows = []
    for skew in (False, True):
        p = choose_pivot(stats, _clock_h, 20, skew=skew)
        rows.append((skew, p, stats.keys[p - 1], stats.largest[p - 1]))
    return spark.createDataFrame(rows, "skew boolean, pivot int, n_keys long, largest long")


_add(
    "q_skew_pivot",
    _skew_pivot,
    f"WITH l AS ({_load_sql}), r AS (SELECT largest AS rows FROM l WHERE lvl = 1), c AS (SELECT skew, lvl, n_keys, largest, row_number() OVER (PARTITION BY skew ORDER BY lvl) AS k FROM l, r, (SELECT unnest([false, true]) AS skew) "
    "WHERE n_keys > 20 AND (NOT skew OR largest * 20 <= 2 * rows)) SELECT skew, CAST(lvl AS INT) AS pivot, n_keys, largest FROM c WHERE k = 1",
)

# --- operators around the rollups -----------------------------------------------------

for _name, (_query, _sql) in relational.catalogue().items():
    _add(_name, _query, _sql)


def _sql_entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    W.LINEITEM.frame(spark, sf_dir).createOrReplaceTempView("line_days")
    return rollup_sql(spark, "line_days", ["year", "month", "day"], {"total": ("sum", "qty")}, view="line_totals")


_add("q_sql_rollup", _sql_entry, _days_sql)


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_levels(spark)
    W.ORDERS.frame(spark, sf_dir).createOrReplaceTempView("order_days")
    return spark.sql("SELECT l.year, l.month, l.day, l.lvl, sum(cents) AS total FROM order_days o, LATERAL date_levels(o.year, o.month, o.day) l GROUP BY ALL")




def _udf_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's function of whole Arrow arrays as a key: quantities by tens."""

    def tens(v: pa.Array) -> pa.Array:
        return pc.multiply(pc.cast(pc.floor(pc.divide(pc.cast(v, pa.float64()), 10.0)), pa.int64()), 10)

    df = W.LINEITEM.frame(spark, sf_dir).withColumn("tens", udf.scalar(tens, "long")("qty"))
    return rollup.fanout(df, Hierarchy.of("tens"), [A.count("n")])


def _udf_grouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's function of a year's whole table: the least quantity that 90 % of the rows do not exceed."""

    def ninety(t: pa.Table) -> pa.Table:
        values = t.column("qty").combine_chunks().sort()
        return pa.table({"year": t.column("year").slice(0, 1), "p90": values.slice(-(-9 * len(values) // 10) - 1, 1)})

    return udf.per_group(W.LINEITEM.frame(spark, sf_dir).select("year", "qty"), ["year"], ninety, "year int, p90 long")


def _udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's aggregate in iterator form: rows, and the largest sum of a quantity and a price in cents."""
    start = lambda b: (b.num_rows, pc.max(pc.add(b.column("qty"), b.column("cents"))).as_py())
    merge = lambda a, b: (a[0] + b[0], max(a[1], b[1]))
    return udf.reduced(W.LINEITEM.frame(spark, sf_dir), ["year", "month"], ["qty", "cents"], start, merge, lambda s: s, "n long, most long")


_add("q_udf_scalar", _udf_scalar, W.rollup_sql(W.Workload("tens", ("lineitem",), (), {"tens": "CAST(floor(l_quantity / 10) AS BIGINT) * 10"}, {}, ("tens",)), {"n": "CAST(count(*) AS BIGINT)"}))
_add("q_udf_grouped", _udf_grouped, f"SELECT year, qty AS p90 FROM (SELECT year, qty, row_number() OVER (PARTITION BY year ORDER BY qty) AS k, count(*) OVER (PARTITION BY year) AS n FROM ({W.LINEITEM.sql()})) WHERE k = (9 * n + 9) // 10")
_add("q_udaf_iterator", _udaf, f"SELECT year, month, CAST(count(*) AS BIGINT) AS n, CAST(max(qty + cents) AS BIGINT) AS most FROM ({W.LINEITEM.sql()}) GROUP BY year, month")
_add("q_udtf_levels", _udtf, f"SELECT year, month, day, lvl, total FROM ({W.rollup_sql(W.ORDERS, SUM_CENTS)})")
_add("q_fan_levels", lambda s, d: levels.fan_levels(W.PART.frame(s, d), W.PART.hierarchy(), [1, 3]).groupBy("lvl", "gid").agg(F.count("*").alias("copies")), "SELECT l.lvl, CAST(CASE l.lvl WHEN 1 THEN 7 ELSE 1 END AS BIGINT) AS gid, CAST(count(*) AS BIGINT) AS copies FROM part, (SELECT unnest([1, 3]) AS lvl) l GROUP BY 1, 2")

# --- streams: the events table as a bounded stream of files --------------------------

_events_schema = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def _event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int | None = 1) -> DataFrame:
    """The events as a stream: a folder's or a single file's rows, each file a trigger, or all files one."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    reader = spark.readStream.schema(schema)
    reader = reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader
    return reader.parquet(f"{sf_dir}/events*.parquet").withColumn("cents", F.round(F.col("value") * 100).cast("long"))


def _whole_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events in one trigger, so that none is late in whatever order the files are, and the stream's end."""
    return S.ended(_event_stream(spark, sf_dir, None), "ts")


def _stream_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = Hierarchy.of("event_type")
    return S.drained(S.rollup_update(_event_stream(spark, sf_dir), h, [A.sum_("total", "cents"), A.count("n")]), "s_rollup", "complete")


def _stream_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily totals chained from hourly ones, of every day."""
    return S.drained(S.chain_hour_day(_whole_stream(spark, sf_dir), "ts", "cents")[1], "s_days", "append")


_add("s_rollup_update", _stream_rollup, W.rollup_sql(W.Workload("t", ("events",), (), {"event_type": "event_type"}, W.EVENTS.measures, ("event_type",)), {**SUM_CENTS, "n": "CAST(count(*) AS BIGINT)"}))
_cents_sql = "SELECT ts, user_id, CAST(round(value * 100) AS BIGINT) AS cents FROM events"
_add("s_chain_hour_day", _stream_days, f"SELECT date_trunc('day', ts) AS day, CAST(sum(cents) AS BIGINT) AS total, CAST(count(*) AS BIGINT) AS n FROM ({_cents_sql}) WHERE ts IS NOT NULL GROUP BY 1")
_add(
    "s_session",
    lambda s, d: S.drained(S.sessions(_whole_stream(s, d), "ts", "user_id"), "s_sessions", "append"),
    "SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS end, CAST(count(*) AS BIGINT) AS n FROM (SELECT user_id, ts, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM ("
    "SELECT user_id, ts, event_id, CAST(coalesce(ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE, true) AS INT) AS opens FROM events WHERE ts IS NOT NULL)) GROUP BY user_id, session",
)
_add(
    "s_sliding",
    lambda s, d: S.drained(S.sliding(_whole_stream(s, d), "ts", "cents"), "s_sliding", "append"),
    f"SELECT date_trunc('hour', ts) - back * INTERVAL 1 HOUR AS start, CAST(sum(cents) AS BIGINT) AS total, CAST(count(*) AS BIGINT) AS n FROM ({_cents_sql}), (SELECT unnest([0, 1]) AS back) WHERE ts IS NOT NULL GROUP BY 1",
)


def _late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event once; repeats of an id go wherever they stand, as all files come in one trigger."""
    return S.drained(S.deduplicated(_event_stream(spark, sf_dir, None), "ts", ["event_id"]).select("event_id", "event_type"), "s_late", "append")


_add("s_late", _late, "SELECT DISTINCT event_id, event_type FROM events")


def _running(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals per kind of event in custom state; of each kind's updates the last."""
    updates = S.drained(S.running_totals(_event_stream(spark, sf_dir), "event_type", "cents"), "s_running", "update")
    return updates.groupBy("event_type").agg(F.max("n").alias("n"), F.max_by("total", "n").alias("total"))


_add("s_custom_state", _running, f"SELECT event_type, CAST(count(*) AS BIGINT) AS n, CAST(sum(cents) AS BIGINT) AS total FROM ({_cents_sql.replace('user_id', 'event_type')}) GROUP BY 1")
