"""The rollup methods. Each is a list of copies with the levels they cover and the prefix they travel by.

All return the hierarchy's columns, lvl, gid and one column per aggregate. ``combine`` says whether
groups are pre-aggregated before they travel: "off", "coarse" (all copies but the first, by Catalyst),
"catalyst", "arrow", or "auto": "coarse" for the methods that make several copies, of which the first
keeps the finest level and would hardly shrink; "off" where an aggregate cannot be merged.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.accumulators import Accumulator
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.functions.aggregates import AggSpec, HolisticAggregateError
from tierfold.hierarchy import Hierarchy
from tierfold.operators import cascade, combine, levels, route
from tierfold.operators.levels import IDENTITY, SIDE, Copy

#: Heavy keys that may be broadcast.
HEAVY_KEYS = 100_000
METHODS = ("fanout", "prefix_pass", "pivot_fanout", "pivot_dual", "pivot_chain")


def copies_of(method: str, h: Hierarchy, p: int | None = None) -> list[Copy]:
    """The copies a method makes of each record in its (first) round."""
    n = h.n
    if method == "fanout":
        return [Copy(i, (i,), i) for i in range(n, 0, -1)]
    if method == "prefix_pass":
        return [Copy(n, tuple(range(1, n + 1)), 1)]
    p = h.pivot(p if p is not None else 1)
    fine = Copy(n, tuple(range(p, n + 1)), p)
    if method == "pivot_fanout":
        return [fine, *(Copy(i, (i,), i) for i in range(p - 1, 0, -1))]
    if method == "pivot_dual":
        return [fine] if p == 1 else [fine, Copy(p - 1, tuple(range(1, p)), 1)]
    if method == "pivot_chain":
        return [fine]
    raise ValueError(f"unknown method {method}")


def _mode(wanted: str, aggs: list[AggSpec]) -> str:
    if wanted not in combine.MODES:
        raise ValueError(f"combine is one of {combine.MODES}")
    if all(a.mergeable for a in aggs):
        return "coarse" if wanted == "auto" else wanted
    if wanted in ("auto", "off"):
        return "off"
    raise HolisticAggregateError(f"{[a.name for a in aggs if not a.mergeable]} cannot be pre-aggregated")


def _lift(df: DataFrame, h: Hierarchy, aggs: list[AggSpec]) -> DataFrame:
    h.check(df)
    return df.select(*h.columns, *(c for a in aggs for c in a.lifted()))


def _run(given: DataFrame, h: Hierarchy, aggs: list[AggSpec], copies: list[Copy], mode: str, parts: int | None, raw: bool, empty_total: bool) -> DataFrame:
    """States of all covered levels: hierarchy columns, lvl and the aggregates' states.

    One exchange carries the copies, hashed on side and route columns; every later aggregate keeps
    those among its keys and so stays within its partition.
    """
    if mode == "coarse" and raw:
        return _run_apart(given, h, aggs, copies, parts, empty_total)
    payload = [x for a in aggs for x in (a.values if raw else a.states)]
    names, states = levels.route_names(h, copies), [s for a in aggs for s in a.states]
    rows = levels.routed_copies(given, h, copies, payload)
    total_side = next((k for k, c in enumerate(copies) if 1 in c.covers), None)
    if empty_total and h.grand_total and total_side is not None:
        rows = rows.unionByName(levels.identity_row(rows, total_side))
    home, keys = [SIDE, *names], list(h.columns)
    alone = all(c.covers == (c.level,) for c in copies)
    if alone and mode == "catalyst" and raw:  # nothing to cascade: the combined groups are the result
        level_of = F.array(*(F.lit(c.level) for c in copies))[F.col(SIDE)]
        return combine.combine_catalyst(rows, [SIDE, *keys], aggs).select(*keys, level_of.alias("lvl"), *states)
    if mode != "off" and raw:
        rows = combine.combine_catalyst(rows, [*home, IDENTITY, *keys], aggs) if mode == "catalyst" else combine.combine_arrow(rows, [*home, IDENTITY, *keys], aggs)
        raw = False
    rows = route.route(rows, home if len(copies) > 1 else names, parts)
    holistic = raw and not all(a.mergeable for a in aggs)
    if not holistic and not alone:
        rows = cascade.finest(rows, [*home, IDENTITY, *keys], aggs, raw)
        raw = False
    of_side = [F.array(*(F.struct(F.lit(i).alias("lvl"), *levels.masked(rows, h, i)) for i in c.covers)) for c in copies]
    total = F.array(F.struct(F.lit(1).alias("lvl"), *levels.masked(rows, h, 1)))
    chosen = of_side[0] if len(copies) == 1 else F.when(F.col(SIDE) == 0, of_side[0])
    for k in range(1, len(copies)):
        chosen = chosen.when(F.col(SIDE) == k, of_side[k])
    chosen = F.when(F.col(IDENTITY), total).otherwise(chosen)
    # columns of every level's prefix on this side stay as they are, under the names they were routed by
    spread = rows.select(*home, *(states if not raw else payload), F.inline(chosen))
    out = cascade.finest(spread, [*home, "lvl", *keys], aggs, raw)
    return out.select(*keys, "lvl", *states)


def _run_apart(given: DataFrame, h: Hierarchy, aggs: list[AggSpec], copies: list[Copy], parts: int | None, empty_total: bool) -> DataFrame:
    """The same, with every record travelling once as it is, and its coarser copies combined by the map tasks.

    The coarser copies exchange a record per key and task, so nearly all that travels is the first copy.
    """
    alone = lambda some: all(c.covers == (c.level,) for c in some)
    if alone(copies):
        return _run(given, h, aggs, copies, "catalyst", parts, True, empty_total)
    first, rest = copies[:1], copies[1:]
    fine = _run(given, h, aggs, first, "off", parts, True, empty_total)
    if not rest:
        return fine
    if alone(rest):
        return fine.unionByName(_run(given, h, aggs, rest, "catalyst", parts, True, empty_total))
    keys = list(h.cols(max(c.level for c in rest)))
    combined = given.groupBy(*keys).agg(*(c for a in aggs for c in a.initials()))
    wide = combined.select(*levels.masked_like(combined, given, h, keys), *(s for a in aggs for s in a.states))
    return fine.unionByName(_run(wide, h, aggs, rest, "off", parts, False, empty_total))


def finished(states: DataFrame, h: Hierarchy, aggs: list[AggSpec]) -> DataFrame:
    return states.select(*h.columns, F.col("lvl").cast("int").alias("lvl"), h.gid_of(F.col("lvl")).alias("gid"), *(a.result() for a in aggs))


def _method(name: str, df: DataFrame, h: Hierarchy, aggs: list[AggSpec], p: int | None, mode: str, parts: int | None, empty_total: str) -> DataFrame:
    mode = _mode(mode, aggs)
    return finished(_run(_lift(df, h, aggs), h, aggs, copies_of(name, h, p), mode, parts, True, empty_total == "sql"), h, aggs)


def fanout(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], combine: str = "auto", parts: int | None = None, empty_total: str = "sql") -> DataFrame:
    """A copy of each record per level, then an ordinary grouped aggregate."""
    return _method("fanout", df, h, aggs, None, combine, parts, empty_total)


def prefix_pass(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], combine: str = "off", parts: int | None = None, engine: str = "explode", empty_total: str = "sql") -> DataFrame:
    """Each record once, routed by the coarsest level; all levels within a partition.

    Holistic aggregates take raw values at every level; the others reuse the finest level's states.
    """
    if engine == "explode":
        return _method("prefix_pass", df, h, aggs, None, combine, parts, empty_total)
    if engine not in cascade.ENGINES:
        raise ValueError(f"engine is one of {cascade.ENGINES}")
    if not all(a.mergeable for a in aggs):
        raise HolisticAggregateError(f"engine {engine} merges states; use explode")
    mode, lifted = _mode(combine, aggs), _lift(df, h, aggs)
    raw = mode in ("off", "coarse")  # there is one copy, and it is the first
    if mode == "catalyst":
        lifted = combine_.combine_catalyst(lifted, list(h.columns), aggs)
    elif mode == "arrow":
        lifted = combine_.combine_arrow(lifted, list(h.columns), aggs)
    routed = route.route(lifted, list(h.cols(1)), parts)
    states = cascade.finest(routed, list(h.columns), aggs, raw)
    if engine == "stream":
        raise ValueError("the stream engine takes StreamAgg aggregates: see prefix_stream")
    run = cascade.cascade_branches if engine == "branches" else cascade.cascade_window
    out = run(states, h, 1, h.n, aggs)
    result = finished(out, h, aggs)
    return with_empty_total(result, df, h, aggs) if empty_total == "sql" else result


def prefix_stream(df: DataFrame, h: Hierarchy, aggs: list[cascade.StreamAgg], parts: int | None = None, low: int = 1, watch: Accumulator | None = None) -> DataFrame:
    """The prefix pass as an on-line pass over sorted partitions, for built-in or users' own functions."""
    h.check(df)
    columns = [*h.columns, *dict.fromkeys(a.column for a in aggs)]
    out = cascade.cascade_stream(route.route(df.select(*columns), list(h.cols(low)), parts), h, low, aggs, watch)
    return out.select(*h.columns, "lvl", h.gid_of(F.col("lvl")).alias("gid"), *(a.name for a in aggs))


def pivot_fanout(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], p: int, combine: str = "auto", parts: int | None = None, empty_total: str = "sql") -> DataFrame:
    """Levels p..n by a prefix pass routed on level p; every coarser level by a copy of its own."""
    return _method("pivot_fanout", df, h, aggs, h.pivot(p), combine, parts, empty_total)


def pivot_dual(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], p: int, combine: str = "auto", parts: int | None = None, empty_total: str = "sql") -> DataFrame:
    """Two copies: one for levels p..n, one at level p - 1 for all coarser levels in a second pass."""
    return _method("pivot_dual", df, h, aggs, h.pivot(p), combine, parts, empty_total)


def materialized(states: DataFrame, how: str, path: str | None = None) -> DataFrame:
    """The boundary between rounds: leave it to exchange reuse, keep it cached, or write it as Parquet."""
    if how == "reuse":
        return states
    if how == "persist":
        return states.persist()
    if how == "parquet":
        from tierfold.sources.io import write_and_read

        return write_and_read(states, path)
    raise ValueError("materialize is reuse, persist or parquet")


def pivot_multichain(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], pivots: list[int], combine: str = "off", parts: int | None = None, materialize: str = "reuse", path: str | None = None, empty_total: str = "sql") -> DataFrame:
    """Rounds at ever coarser pivots; each starts from the states of the level where the last one ended."""
    for a in aggs:
        if not a.mergeable:
            raise HolisticAggregateError(f"{a.name} is holistic: a second round cannot reuse its results")
    pivots = [h.pivot(p) for p in pivots]
    if any(x <= y for x, y in zip(pivots, pivots[1:])):
        raise ValueError("pivots must grow coarser from round to round")
    stops = [*pivots, 1] if pivots[-1] != 1 else pivots
    mode = _mode(combine, aggs)
    at, high, raw, out = _lift(df, h, aggs), h.n, True, None
    keys, states = list(h.columns), [s for a in aggs for s in a.states]
    for k, low in enumerate(stops):
        copy = Copy(high, tuple(range(low, high + 1)), low)
        if k:  # partial results of the last level combine before they meet in fewer tasks
            at = at.groupBy(*keys).agg(*(c for a in aggs for c in a.merges()))
        done = _run(at, h, aggs, [copy], mode if raw else "off", parts, raw, empty_total == "sql" and low == 1)
        if low > 1:
            done = materialized(done, materialize, path)
            at = done.where(F.col("lvl") == low).select(*levels.masked(done, h, low - 1), *states)
        out = done if out is None else out.unionByName(done)
        high, raw = low - 1, False
    return finished(out, h, aggs)


def pivot_chain(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], p: int, combine: str = "off", parts: int | None = None, materialize: str = "reuse", path: str | None = None, empty_total: str = "sql") -> DataFrame:
    """Round 1: levels n..p, routed by level p. Round 2: levels p - 1..1 from level p's partial results."""
    return pivot_multichain(df, h, aggs, [p], combine, parts, materialize, path, empty_total)


def pivot_by_subtree(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], p: int, heavy: DataFrame, combine: str = "off", parts: int | None = None) -> DataFrame:
    """A chain whose heavy level-p groups travel by their level-(p + 1) keys, and are merged afterwards.

    ``heavy`` holds the level-p keys of such groups. It is counted, and broadcast only up to ``HEAVY_KEYS``
    rows; beyond that Spark joins it by size, and splits the heavy groups as the skew they are.
    """
    if not 1 < p < h.n:
        raise ValueError("a deeper pivot needs a level below p and one above")
    marks = heavy.select(*(F.col(c).alias(f"_h_{c}") for c in h.cols(p)), F.lit(True).alias("_heavy")).distinct()
    if marks.limit(HEAVY_KEYS + 1).count() <= HEAVY_KEYS:
        marks = F.broadcast(marks)
    same = F.lit(True)
    for c in h.cols(p):
        same = same & F.col(c).eqNullSafe(F.col(f"_h_{c}"))
    lifted = _lift(df, h, aggs).join(marks, same, "left")
    extra = [c for c in h.cols(p + 1) if c not in h.cols(p)]
    routed = lifted.select(*h.columns, *(x for a in aggs for x in a.values), *(F.when(F.col("_heavy"), F.col(c)).alias(f"_d_{c}") for c in extra))
    routed = route.route(routed, [*h.cols(p), *(f"_d_{c}" for c in extra)], parts)
    home = [*h.cols(p), *(f"_d_{c}" for c in extra)]
    fine = cascade.finest(routed, [*home, *(c for c in h.columns if c not in h.cols(p))], aggs, True)
    names = [s for a in aggs for s in a.states]
    parts_of = [F.struct(F.lit(i).alias("lvl"), *[c for c in levels.masked(fine, h, i)][len(h.cols(p)) :]) for i in range(p, h.n + 1)]
    spread = fine.select(*home, *names, F.inline(F.array(*parts_of)))
    merges = [c for a in aggs for c in a.merges()]
    local = spread.groupBy(*home, "lvl", *(c for c in h.columns if c not in h.cols(p))).agg(*merges)
    split = local.where(F.col("lvl") == p).groupBy("lvl", *h.columns).agg(*merges)
    deeper = local.where(F.col("lvl") > p).select("lvl", *h.columns, *names)
    done = deeper.unionByName(split.select("lvl", *h.columns, *names))
    top = split.select(*levels.masked(split, h, p - 1), *names)
    coarse = _run(top.groupBy(*h.columns).agg(*merges), h, aggs, [Copy(p - 1, tuple(range(1, p)), 1)], "off", parts, False, True)
    return finished(done.select(*h.columns, "lvl", *names).unionByName(coarse), h, aggs)


def rollup_reference(df: DataFrame, h: Hierarchy, aggs: list[AggSpec]) -> DataFrame:
    """One query per level: what every method must equal."""
    lifted, out = _lift(df, h, aggs), None
    for i in range(1, h.n + 1):
        one = lifted.groupBy(*h.cols(i)).agg(*(c for a in aggs for c in a.initials()))
        types = {f.name: f.dataType.simpleString() for f in lifted.schema.fields}
        one = one.select(*(F.col(c) if c in h.cols(i) else F.lit(None).cast(types[c]).alias(c) for c in h.columns), F.lit(i).alias("lvl"), *(s for a in aggs for s in a.states))
        out = one if out is None else out.unionByName(one)
    return finished(out, h, aggs)


def rollup_native(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], empty_total: str = "sql") -> DataFrame:
    """Spark's own grouping sets, untouched: Expand below a partial aggregate."""
    lifted = _lift(df, h, aggs)
    sets = [[F.col(c) for c in h.cols(i)] for i in range(1, h.n + 1)]
    grouped = lifted.groupingSets(sets, *(F.col(c) for c in h.columns)).agg(F.grouping_id(*h.columns).cast("long").alias("gid"), *(c for a in aggs for c in a.initials()))
    lvl = F.when(F.col("gid") == h.gid(1), 1)
    for i in range(2, h.n + 1):
        lvl = lvl.when(F.col("gid") == h.gid(i), i)
    result = grouped.select(*h.columns, lvl.cast("int").alias("lvl"), "gid", *(a.result() for a in aggs))
    return with_empty_total(result, df, h, aggs) if empty_total == "sql" else result


def with_empty_total(result: DataFrame, df: DataFrame, h: Hierarchy, aggs: list[AggSpec]) -> DataFrame:
    """Adds the total of no rows where the result is empty, as SQL's rollup has one."""
    if not h.grand_total:
        return result
    some = df.select(F.lit(1).alias("_some")).limit(1)
    none = df.sparkSession.range(1, numPartitions=1).join(some, F.lit(True), "left_anti")
    types = {f.name: f.dataType.simpleString() for f in df.schema.fields}
    blank = none.select(*(F.lit(None).cast(types[c]).alias(c) for c in h.columns))
    lifted = _lift(df, h, aggs).select(*(x for a in aggs for x in a.values))
    nulls = blank.select(*h.columns, *(F.lit(None).cast(lifted.schema[x].dataType).alias(x) for a in aggs for x in a.values))
    total = nulls.groupBy(*h.columns).agg(*(c for a in aggs for c in a.initials())).withColumn("lvl", F.lit(1))
    return result.unionByName(finished(total, h, aggs))


def rollup_histogram(df: DataFrame, h: Hierarchy, value: str, finish: dict[str, Callable], parts: int | None = None) -> DataFrame:
    """Holistic aggregates made mergeable, exactly: counts per key and value cascade, values stay distinct.

    ``finish`` maps result names to functions of (value column, count column) giving an aggregate.
    """
    h.check(df)
    counted = df.where(F.col(value).isNotNull()).groupBy(*h.columns, value).agg(F.count("*").alias("_n"))
    spread = levels.fan_levels(counted, h, list(range(1, h.n + 1)))
    merged = spread.groupBy("lvl", "gid", *h.columns, value).agg(F.sum("_n").alias("_n"))
    return merged.groupBy(*h.columns, "lvl", "gid").agg(*(f(F.col(value), F.col("_n")).alias(k) for k, f in finish.items()))


def group_ranks(df: DataFrame, keys: list[str], order: str, buckets: int = 200) -> DataFrame:
    """(keys, order, rank) of every distinct non-null value within its group, with gaps, in no single-task sort.

    Values fall into ranges between approximate quantiles of the whole table. The ranges of a group are
    summed up, at most ``buckets`` rows for each group, and values ranked within a group's range only.
    """
    from pyspark.sql import Window

    values = df.where(F.col(order).isNotNull()).groupBy(*keys, order).agg(F.count("*").alias("_n"))
    cuts = values.agg(F.approx_percentile(order, [i / buckets for i in range(1, buckets)], 10_000).alias("_cuts"))
    placed = values.join(F.broadcast(cuts), F.lit(True), "left")  # one row
    placed = placed.withColumn("_b", F.size(F.filter("_cuts", lambda c: c <= F.col(order)))).drop("_cuts")
    sums = placed.groupBy(*keys, "_b").agg(F.sum("_n").alias("_s"))
    before = Window.partitionBy(*keys).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(*(F.col(k).alias(f"_k_{k}") for k in keys), F.col("_b").alias("_at"), F.coalesce(F.sum("_s").over(before), F.lit(0)).alias("_o"))
    within = Window.partitionBy(*keys, "_b").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    inside = placed.withColumn("_i", F.coalesce(F.sum("_n").over(within), F.lit(0)))
    same = F.col("_b") == F.col("_at")
    for k in keys:
        same = same & F.col(k).eqNullSafe(F.col(f"_k_{k}"))
    offsets = offsets if keys else F.broadcast(offsets)  # without keys there are at most ``buckets`` rows
    return inside.join(offsets, same).select(*keys, order, (F.col("_o") + F.col("_i") + 1).cast("long").alias("rank"))


def global_ranks(df: DataFrame, order: str, buckets: int = 200) -> DataFrame:
    """(order, rank) of every distinct value over the whole table, with gaps."""
    return group_ranks(df, [], order, buckets)


def rank_by_level(df: DataFrame, h: Hierarchy, order: str, keep: list[str]) -> DataFrame:
    """Each row's rank, with gaps, within its group at every level; a null value has none and counts for none."""
    for i in range(1, h.n + 1):
        keys = list(h.cols(i))
        ranks = group_ranks(df, keys, order).select(*(F.col(k).alias(f"_g{i}_{k}") for k in keys), F.col(order).alias(f"_v{i}"), F.col("rank").alias(f"rank_{i}"))
        same = F.col(order) == F.col(f"_v{i}")
        for k in keys:
            same = same & F.col(k).eqNullSafe(F.col(f"_g{i}_{k}"))
        df = df.join(ranks, same, "left").drop(f"_v{i}", *(f"_g{i}_{k}" for k in keys))
    return df.select(*keep, *(f"rank_{i}" for i in range(1, h.n + 1)))


combine_ = combine  # the methods' parameter of that name hides the module
